"""Stages: the reusable unit of a superstep, with declared message types that are checked before any job runs."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import types as T


class ChainError(TypeError):
    """Two stages were chained whose message types differ."""


def message(ddl: str | None) -> T.StructType:
    return T.StructType() if ddl is None else T._parse_datatype_string(ddl)


@dataclass(frozen=True)
class Stage:
    """One kind of superstep.

    gather(state, messages, ctx) gives the next state. Messages have a column dst and come
    from send(edges, state, ctx) of the stage before or from the stage's own
    scatter(edges, state, ctx), which is the same send made at the start of the step.
    combine holds aggregates over the columns of `by` that merge messages of one target
    on the sending side and again at the target. A stage receives messages of type in_msg
    and sends those of out_msg (None: no message); `width` is a message's size in bytes.
    `target` names the edge column whose hash class a split step keeps; `commutes` says
    that updates of parts may come in any order, `splits_state` that a part of the targets
    updates only its own vertices.
    """

    name: str
    gather: Callable[[DataFrame, DataFrame | None, object], DataFrame]
    scatter: Callable[[DataFrame, DataFrame, object], DataFrame] | None = None
    combine: tuple[Column, ...] | None = None
    by: tuple[str, ...] = ("dst",)
    in_msg: str | None = None
    out_msg: str | None = None
    send: Callable[[DataFrame, DataFrame, object], DataFrame] | None = None
    commutes: bool = False
    splits_state: bool = True
    target: str = "dst"
    width: int = 16


@dataclass(frozen=True)
class StageCall:
    """A stage as the master wants it run now: combiner and message types may differ from step to step, and the step may be split."""

    stage: Stage
    changes: dict = field(default_factory=dict)
    splits: int = 1

    @property
    def effective(self) -> Stage:
        return replace(self.stage, **self.changes) if self.changes else self.stage


def fits(a: Stage, b: Stage) -> bool:
    out, into = message(a.out_msg), message(b.in_msg)
    return [(f.name, f.dataType) for f in out] == [(f.name, f.dataType) for f in into]


def validate_chain(stages: list[Stage]) -> None:
    """What a stage sends must be what the next one receives."""
    for a, b in zip(stages, stages[1:]):
        if not fits(a, b):
            raise ChainError(f"{a.name} sends {message(a.out_msg).simpleString()}, {b.name} receives {message(b.in_msg).simpleString()}")
