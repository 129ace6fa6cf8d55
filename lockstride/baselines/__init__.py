"""baselines of the graph engine."""
