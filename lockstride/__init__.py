"""Bulk-synchronous graph analytics written as Spark DataFrame plans."""
