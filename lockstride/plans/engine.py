"""The superstep loop: master, delivery, update, send; lineage cut after every step."""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockstride.functions.hashing import fingerprint
from lockstride.functions.scratch import cut, discard
from lockstride.sources.graph import PropertyGraph

from .aggregators import Aggregator, ShardedAggregator, due, evaluate
from .metrics import shuffle_bytes
from .stage import ChainError, Stage, StageCall, fits, message, validate_chain

HALT = None


@dataclass
class Hooks:
    """Driver-side phases around the job and around each step; each gets the context and may put shared values into it.

    `restore` runs when a job resumes from a snapshot, after `pre_app`: it rebuilds what
    the phases keep from the step, aggregates and tables in the context.
    """

    pre_app: Callable | None = None
    post_app: Callable | None = None
    pre_step: Callable | None = None
    post_step: Callable | None = None
    restore: Callable | None = None


@dataclass
class Context:
    """What stages, hooks and the master see: the step, the last aggregates, tables of sharded ones, shared read-only values.

    `notes` are plain values of the master's and the hooks' own; like the aggregates and tables they are part of a snapshot.
    """

    graph: PropertyGraph
    step: int = 0
    agg: dict = field(default_factory=dict)
    tables: dict = field(default_factory=dict)
    shared: dict = field(default_factory=dict)
    clock: Callable[[], float] = time.monotonic
    last: dict = field(default_factory=dict)
    notes: dict = field(default_factory=dict)

    def broadcast(self, name: str, value) -> None:
        """A shared member of bounded size, sent once to each executor."""
        self.shared[name] = self.graph.vertices.sparkSession.sparkContext.broadcast(value)


class Master:
    """Decides once per step what runs next; None halts."""

    stages: tuple[Stage, ...] = ()

    def plan(self, ctx: Context) -> StageCall | None:
        raise NotImplementedError


class FixedSteps(Master):
    def __init__(self, stages: list[Stage] | Stage, times: int = 1):
        own = [stages] if isinstance(stages, Stage) else list(stages)
        self.stages = tuple(own * times)

    def plan(self, ctx):
        return StageCall(self.stages[ctx.step]) if ctx.step < len(self.stages) else HALT


class UntilSettled(Master):
    """Repeat until an aggregate falls under `tol`, at most `most` times."""

    def __init__(self, stage: Stage, name: str, tol: float, most: int):
        self.stages, self.name, self.tol, self.most = (stage,), name, tol, most

    def plan(self, ctx):
        done = ctx.step >= self.most or (ctx.step and (ctx.agg.get(self.name) or 0) < self.tol)
        return HALT if done else StageCall(self.stages[0])


class Voting(Master):
    """Halts when no vertex is active: every vertex decides, the master only counts."""

    def __init__(self, stage: Stage, most: int = 1000):
        self.stages, self.most = (stage,), most

    def plan(self, ctx):
        return StageCall(self.stages[0]) if ctx.step == 0 or (ctx.agg.get("active") and ctx.step < self.most) else HALT


class Scripted(Master):
    """choose(ctx) names the call of every step; the stages are only listed, their chain is checked as it runs."""

    def __init__(self, choose: Callable[[Context], StageCall | None]):
        self.choose = choose

    def plan(self, ctx):
        return self.choose(ctx)


@dataclass(frozen=True)
class Every:
    """Due when `seconds` of the injected clock or `steps` have passed since the last time."""

    seconds: float | None = None
    steps: int | None = None

    def due(self, ctx: Context, name: str) -> bool:
        if self.steps is not None:
            return ctx.step > 0 and ctx.step % self.steps == 0
        now = ctx.clock()
        if now - ctx.last.setdefault(name, now) >= self.seconds:
            ctx.last[name] = now
            return True
        return False


@dataclass
class RunResult:
    state: DataFrame
    trace: list[dict]
    agg: dict
    plans: dict
    tables: dict = field(default_factory=dict)

    def explain(self, step: int) -> str:
        return self.plans.get(step, "")


@dataclass
class Snapshot:
    """A step's end as it stands in the shared folder."""

    state: DataFrame
    step: int
    agg: dict
    tables: dict
    notes: dict = field(default_factory=dict)


def formatted(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


class Engine:
    """Edges are moved to their source's partition once and kept; each step moves the small state and the combined messages.

    A step delivers what the step before sent (`send`) or what the stage asks for itself
    (`scatter`), updates the state, evaluates the aggregators and sends. `checkpoint_every`
    counts the steps between tables in the shared folder; the state of steps between is
    persisted on the executors. With None the plan is left whole. `snapshots` names a
    folder that gets a resumable snapshot with every such table.
    """

    def __init__(self, graph: PropertyGraph, aggregators: list[Aggregator | ShardedAggregator] | None = None, hooks: Hooks | None = None,
                 checkpoint_every: int | None = 1, trace: bool = False, clock=time.monotonic, count_messages: bool = False, snapshots: str | None = None):
        self.graph, self.hooks = graph, hooks or Hooks()
        self.central = [a for a in aggregators or [] if isinstance(a, Aggregator)]
        self.sharded = [a for a in aggregators or [] if isinstance(a, ShardedAggregator)]
        self.every, self.trace, self.count_messages, self.snapshots = checkpoint_every, trace, count_messages, snapshots
        self.ctx = Context(graph, clock=clock)

    @staticmethod
    def combined(sent: DataFrame, stage: Stage) -> DataFrame:
        return sent.groupBy(*stage.by).agg(*stage.combine) if stage.combine else sent

    def deliver(self, stage: Stage, edges: DataFrame, state: DataFrame) -> DataFrame | None:
        return None if stage.scatter is None else self.combined(stage.scatter(edges, state, self.ctx), stage)

    def in_parts(self, stage: Stage, edges: DataFrame, state: DataFrame, splits: int, row: dict) -> DataFrame:
        """One step as `splits` runs of it, one after another, each for one hash class of targets and written before the next begins."""
        from .splitting import of_class

        parts, peaks = [], []
        spark = edges.sparkSession
        for s in range(splits):
            before = shuffle_bytes(spark)
            self.ctx.shared["split"] = (splits, s)
            own = state if state is None or not stage.splits_state else of_class(state, "id", splits, s)
            got = self.deliver(stage, of_class(edges, stage.target, splits, s), state)
            parts.append(cut(stage.gather(own, got, self.ctx), stage.name))
            peaks.append(shuffle_bytes(spark) - before)
        del self.ctx.shared["split"]
        row |= {"splits": splits, "bytes_by_split": peaks, "peak_bytes": max(peaks)}
        return reduce(DataFrame.unionAll, parts)

    def run(self, master: Master, state: DataFrame | None, edges: DataFrame | None = None, start: Snapshot | None = None) -> RunResult:
        validate_chain(list(master.stages)) if len(master.stages) > 1 else None
        ctx, log, plans, pending, sender = self.ctx, [], {}, None, None
        ctx.notes.setdefault("ran", [])
        edges = self.graph.edges if edges is None else edges
        if self.hooks.pre_app:
            self.hooks.pre_app(ctx)
        if start is not None:
            state, ctx.step, ctx.agg, ctx.tables, ctx.notes = start.state, start.step, dict(start.agg), dict(start.tables), dict(start.notes)
            if self.hooks.restore:
                self.hooks.restore(ctx)
        kept, written = None, None
        while (call := master.plan(ctx)) is not HALT:
            if self.hooks.pre_step:
                self.hooks.pre_step(ctx)
            began, stage = time.perf_counter(), call.effective
            row = {"step": ctx.step, "stage": stage.name}
            if pending is not None and not fits(sender, stage):
                raise ChainError(f"{sender.name} sent {message(sender.out_msg).simpleString()}, {stage.name} receives {message(stage.in_msg).simpleString()}")
            if call.splits > 1:
                state = self.in_parts(stage, edges, state, call.splits, row)
            else:
                got = pending if stage.scatter is None else self.deliver(stage, edges, state)
                if self.count_messages and got is not None:
                    row["messages"] = got.count()
                    row["message_bytes"] = row["messages"] * stage.width
                state = stage.gather(state, got, ctx)
            if self.trace:
                plans[ctx.step] = formatted(state)
            if call.splits > 1:
                written = None  # each part has been written already
            elif self.every and (ctx.step + 1) % self.every == 0:
                done, state = (kept, written), cut(state, stage.name)
                kept, written = None, state
                if done[0] is not None:
                    done[0].unpersist()
                if pending is None and not self.snapshots:
                    discard(done[1])
            elif self.every:
                before, state = kept, state.persist()
                state.count()
                kept = state
                if before is not None:
                    before.unpersist()
            ctx.agg = evaluate(state, self.central, ctx.agg, stage.name)
            for a in due(self.sharded, stage.name):
                ctx.tables[a.name] = cut(a.table(state, ctx), a.name)
            # messages are made by the next step, from this step's state
            pending, sender = (self.combined(stage.send(edges, state, ctx), stage), stage) if stage.send else (None, None)
            if self.trace:
                row |= {"seconds": time.perf_counter() - began, "fingerprint": fingerprint(state)}
            ctx.notes["ran"].append(stage.name)
            log.append(row | {f"agg_{k}": v for k, v in ctx.agg.items()})
            if self.hooks.post_step:
                self.hooks.post_step(ctx)
            ctx.step += 1
            if self.snapshots and written is state and pending is None:
                write_manifest(self.snapshots, state, ctx)
        if kept is not None:
            state = cut(state, "last")
            kept.unpersist()
        if self.hooks.post_app:
            self.hooks.post_app(ctx)
        return RunResult(state, log, ctx.agg, plans, ctx.tables)


def run_with_retries(job: Callable[[], object], retries: int = 4):
    """The whole job again after a failure; the last error is the caller's."""
    for left in range(retries, -1, -1):
        try:
            return job()
        except Exception:
            if not left:
                raise


def require_slots(spark, n: int) -> None:
    """All task slots must be there before the job starts."""
    have = spark.sparkContext.defaultParallelism
    if have < n:
        raise RuntimeError(f"{n} slots wanted, the pool has {have}")


def local_edges(edges: DataFrame, partitions: int | None = None) -> DataFrame:
    """Edges at their source's partition, kept for all steps; lost blocks are recomputed from their lineage."""
    e = edges.repartition(partitions, "src") if partitions else edges.repartition("src")
    return e.persist()


def write_manifest(path: str, state: DataFrame, ctx: Context) -> None:
    """Step, aggregates and the places of the tables, as one line in a folder of its own that appears only when whole."""
    tables = {k: [t._scratch, t.schema.json()] for k, t in ctx.tables.items() if hasattr(t, "_scratch")}
    line = json.dumps({"step": ctx.step, "agg": ctx.agg, "state": [state._scratch, state.schema.json()], "tables": tables, "notes": ctx.notes}, default=str)
    state.sparkSession.createDataFrame([(line,)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path.rstrip('/')}/step={ctx.step:06d}")


def snapshot(result: DataFrame, ctx: Context, path: str) -> None:
    """A state of the caller's as a snapshot of its own."""
    write_manifest(path, cut(result, "snapshot"), ctx)


def resume(spark, path: str) -> Snapshot:
    """The last snapshot of a folder, for Engine.run(start=...)."""
    from pyspark.sql.types import StructType

    rows = spark.read.option("basePath", path).text(path).orderBy(F.col("step").desc()).limit(1).collect()
    if not rows:
        raise FileNotFoundError(f"no snapshot in {path}")
    m = json.loads(rows[0]["value"])

    def read(place):
        return spark.read.schema(StructType.fromJson(json.loads(place[1]))).parquet(place[0])

    return Snapshot(read(m["state"]), m["step"], m["agg"], {k: read(v) for k, v in m["tables"].items()}, m["notes"])
