"""Global values: small ones read by the master, large ones kept sharded by key."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class AggregatorTooLarge(ValueError):
    pass


@dataclass(frozen=True)
class Aggregator:
    """A named commutative and associative aggregate over the state; scope 'persistent' merges with earlier steps.

    With `after`, only steps of stages of these names evaluate it; others leave it as it was.
    """

    name: str
    expr: Column
    scope: str = "step"
    merge: object = None
    after: tuple[str, ...] | None = None


@dataclass(frozen=True)
class ShardedAggregator:
    """Named values by key, held as a table that is hashed by its keys: the next step joins it, no node sees it whole.

    `source(state, ctx)` gives the rows to aggregate where they are not the state itself;
    `after` as in Aggregator.
    """

    name: str
    keys: tuple[str, ...]
    aggs: tuple[Column, ...]
    source: object = None
    after: tuple[str, ...] | None = None

    def table(self, state: DataFrame, ctx) -> DataFrame:
        return sharded(self.source(state, ctx) if self.source else state, list(self.keys), list(self.aggs))


def due(aggregators, stage: str | None) -> list:
    return [a for a in aggregators if stage is None or a.after is None or stage in a.after]


def evaluate(state: DataFrame, aggregators, before: dict, stage: str | None = None) -> dict:
    """One row to the driver, whatever the size of the graph."""
    now = due(aggregators, stage)
    if not now:
        return dict(before)
    row = state.agg(*[a.expr.alias(a.name) for a in now]).first()
    out = dict(before)
    for a in now:
        old = before.get(a.name)
        out[a.name] = a.merge(old, row[a.name]) if a.scope == "persistent" and old is not None else row[a.name]
    return out


def sharded(df: DataFrame, keys: list[str], aggs: list[Column]) -> DataFrame:
    """Each aggregator lives on the worker its key hashes to: partial sums, one shuffle by key, no node sees them all."""
    return df.groupBy(*keys).agg(*aggs)


def central(df: DataFrame, keys: list[str], aggs: list[Column], max_value_bytes: int | None = None) -> DataFrame:
    """Baseline: every partial value goes to one place. With a cap, as a small store would have, larger values fail."""
    out = df.repartition(1).groupBy(*keys).agg(*aggs)
    if max_value_bytes is not None:
        most = out.agg(F.max(F.length(F.to_json(F.struct(*out.columns)))).alias("n")).first()["n"] or 0
        if most > max_value_bytes:
            raise AggregatorTooLarge(f"a value of {most} bytes exceeds {max_value_bytes}")
    return out


def traffic(df: DataFrame, keys: list[str], workers: int, width: int) -> dict:
    """Bytes that reach the busiest node: all partials for a master, one share for a sharded owner."""
    n = df.select(*keys).distinct().count()
    return {"aggregators": n, "central_bytes": n * workers * width, "sharded_bytes": -(-n // workers) * workers * width}
