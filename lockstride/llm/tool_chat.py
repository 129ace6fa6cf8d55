"""Chat formatting with tool-call linking.

Calls (conversation, id, tool, JSON arguments, ids that must come first) and results
(conversation, id, content) meet in a hash join on conversation and id. The calls of a
conversation are put into a topological order of their dependencies, ties by place in the
conversation, arguments are checked against the tool's schema, and everything is written
as canonical JSON: sorted keys, no spaces, plain Unicode.

Calls come from markup: an assistant turn whose text is a JSON object with `tool_calls`,
a turn of role tool whose text is one with `tool_call_id`. A conversation table without
markup is read as exchanges: each user turn is a call of the tool `reply` that depends on
the exchange before it, and the assistant turn that follows is its result.

Statuses: ok, no_result, unknown_tool, bad_arguments, cycle (a dependency on itself, direct
or not), missing_dependency. A result without a call is listed under `orphans`. Of several
calls or results with one id the first in the conversation counts, the others are
`duplicates`. Null texts are empty strings, a null role or turn sorts first, equal turns by role and text; rows with a null
conversation form a conversation of their own. An empty table gives no rows.
"""

from __future__ import annotations

import heapq
import json

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from pyspark.sql import types as T

SCHEMAS = {"reply": {"turn": ("integer", True), "prompt": ("string", True)}}
_TYPES = {"string": str, "integer": int, "number": (int, float), "boolean": bool, "array": list, "object": dict, "null": type(None)}


def canonical(value) -> str:
    return json.dumps(value, sort_keys=True, separators=(",", ":"), ensure_ascii=False)


def valid(arguments, schema: dict) -> bool:
    """Names and JSON types of the arguments against {name: (type, required)}; unknown names fail."""
    if not isinstance(arguments, dict) or set(arguments) - set(schema):
        return False
    for name, (kind, required) in schema.items():
        if name not in arguments:
            if required:
                return False
        elif not isinstance(arguments[name], _TYPES[kind]) or (isinstance(arguments[name], bool) and kind in ("integer", "number")):
            return False
    return True


def topological(ids: list[str], after: dict[str, list[str]]) -> tuple[list[str], set[str]]:
    """Kahn's order with the given order as tie-break; ids on or behind a cycle come last and are returned too."""
    place = {c: k for k, c in enumerate(ids)}
    waits = {c: len({d for d in after[c] if d in place}) for c in ids}
    next_of: dict[str, list[str]] = {}
    for c in ids:
        for d in {d for d in after[c] if d in place}:
            next_of.setdefault(d, []).append(c)
    ready, out = [place[c] for c in ids if waits[c] == 0], []
    heapq.heapify(ready)
    while ready:
        c = ids[heapq.heappop(ready)]
        out.append(c)
        for d in next_of.get(c, ()):
            waits[d] -= 1
            if waits[d] == 0:
                heapq.heappush(ready, place[d])
    seen = set(out)
    stuck = [c for c in ids if c not in seen]
    return out + stuck, set(stuck)


CALL = "struct<call_id:string,tool:string,arguments:string,after:array<string>>"


def from_markup(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of turns (conv, turn, role, text) written as JSON objects."""
    calls = (turns.where("role = 'assistant' and text like '%tool_calls%'")
             .select("conv", "turn", F.posexplode(F.from_json("text", "tool_calls array<struct<id:string,name:string,arguments:string,after:array<string>>>")["tool_calls"]).alias("k", "c"))
             .select("conv", "turn", "k", F.col("c.id").alias("call_id"), F.col("c.name").alias("tool"), F.coalesce("c.arguments", F.lit("{}")).alias("arguments"),
                     F.coalesce("c.after", F.expr("cast(array() as array<string>)")).alias("after")).where("call_id is not null"))
    results = (turns.where("role = 'tool'").select("conv", "turn", F.from_json("text", "tool_call_id string, content string").alias("r"))
               .select("conv", "turn", F.col("r.tool_call_id").alias("call_id"), F.coalesce("r.content", F.lit("")).alias("content")).where("call_id is not null"))
    return calls, results


def from_exchanges(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Every user turn as a call of `reply`; the assistant turn right after it as its result."""
    w = W.partitionBy("conv").orderBy("turn", "role", "text")
    users = turns.where("role = 'user'").withColumn("before", F.lag("turn").over(w))
    name = lambda c: F.concat(F.lit("t"), c.cast("string"))
    calls = users.select("conv", "turn", F.lit(0).alias("k"), name(F.col("turn")).alias("call_id"), F.lit("reply").alias("tool"),
                         F.to_json(F.struct(F.col("text").alias("prompt"), "turn")).alias("arguments"),
                         F.array_compact(F.array(name(F.col("before")))).alias("after"))
    seq = turns.withColumn("asked", F.lag(F.struct("role", "turn")).over(w))
    results = seq.where("role = 'assistant' and asked.role = 'user'").select("conv", "turn", name(F.col("asked.turn")).alias("call_id"), F.col("text").alias("content"))
    return calls, results


def link(calls: DataFrame, results: DataFrame, schemas: dict) -> DataFrame:
    """(conv, n_calls, n_linked, n_bad, json) of every conversation with calls or results."""
    def first(df, order):
        w = W.partitionBy("conv", "call_id").orderBy(*order)
        return df.withColumn("nth", F.row_number().over(w))

    calls, results = first(calls, ["turn", "k", "tool", "arguments"]), first(results, ["turn", "content"])
    # <=> keeps conversations with a null id together
    joined = calls.where("nth = 1").alias("c").join(results.where("nth = 1").alias("r"), (F.col("c.call_id") == F.col("r.call_id")) & F.col("c.conv").eqNullSafe(F.col("r.conv")), "full")
    rows = joined.select(F.when(F.col("c.call_id").isNotNull(), F.col("c.conv")).otherwise(F.col("r.conv")).alias("conv"),
                         F.struct(F.coalesce("c.turn", "r.turn").alias("turn"), F.coalesce("c.k", F.lit(0)).alias("k"), F.coalesce("c.call_id", "r.call_id").alias("call_id"),
                                  F.col("c.tool").alias("tool"), F.col("c.arguments").alias("arguments"), F.col("c.after").alias("after"),
                                  F.col("r.content").alias("content"), F.col("c.call_id").isNull().alias("orphan")).alias("e"))
    again = (calls.where("nth > 1").select("conv").unionAll(results.where("nth > 1").select("conv")).groupBy("conv").agg(F.count("*").alias("more")))
    per = rows.groupBy("conv").agg(F.array_sort(F.collect_list("e")).alias("es"))
    per = per.alias("p").join(again.alias("a"), F.col("p.conv").eqNullSafe(F.col("a.conv")), "left").select("p.conv", "es", F.coalesce("more", F.lit(0)).alias("more"))
    schema = T.StructType([T.StructField("conv", per.schema["conv"].dataType), T.StructField("n_calls", T.IntegerType()), T.StructField("n_linked", T.IntegerType()),
                           T.StructField("n_bad", T.IntegerType()), T.StructField("json", T.StringType())])

    def run(batches):
        for batch in batches:
            out = []
            for es, more in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                own = {e["call_id"]: e for e in es if not e["orphan"]}
                orphans = [e["call_id"] for e in es if e["orphan"]]
                order, stuck = topological(list(own), {c: own[c]["after"] or [] for c in own})
                items, bad, linked = [], 0, 0
                for c in order:
                    e = own[c]
                    try:
                        args = json.loads(e["arguments"])
                    except (TypeError, ValueError):
                        args = None
                    status = ("unknown_tool" if e["tool"] not in schemas else "bad_arguments" if not valid(args, schemas[e["tool"]])
                              else "cycle" if c in stuck else "missing_dependency" if set(e["after"] or []) - set(own)
                              else "no_result" if e["content"] is None else "ok")
                    linked += e["content"] is not None
                    bad += status not in ("ok", "no_result")
                    items.append({"id": c, "name": e["tool"], "arguments": args, "result": e["content"], "status": status})
                out.append((len(own), linked, bad, canonical({"calls": items, "duplicates": more, "orphans": orphans})))
            yield pa.RecordBatch.from_arrays([batch.column(0)] + [pa.array([o[i] for o in out], t) for i, t in enumerate((pa.int32(), pa.int32(), pa.int32(), pa.string()))],
                                             names=[f.name for f in schema])

    return per.mapInArrow(run, schema)


def format_conversations(conversations: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text",
                         schemas: dict | None = None, source: str = "exchanges") -> DataFrame:
    """(conv_id, n_calls, n_linked, n_bad, json) of every conversation; source is 'exchanges' or 'markup'."""
    turns = conversations.select(F.col(conv_col).alias("conv"), F.col(turn_col).alias("turn"), F.col(role_col).alias("role"), F.coalesce(text_col, F.lit("")).alias("text"))
    calls, results = (from_exchanges if source == "exchanges" else from_markup)(turns)
    linked = link(calls, results, SCHEMAS if schemas is None else schemas)
    every = turns.select("conv").distinct().alias("t").join(linked.alias("l"), F.col("t.conv").eqNullSafe(F.col("l.conv")), "left")
    zero = F.lit(0)
    return every.select(F.col("t.conv").alias("conv_id"), F.coalesce("n_calls", zero).alias("n_calls"), F.coalesce("n_linked", zero).alias("n_linked"),
                        F.coalesce("n_bad", zero).alias("n_bad"), F.coalesce("json", F.lit(canonical({"calls": [], "duplicates": 0, "orphans": []}))).alias("json"))


# exchanges form a chain, so their topological order is that of the turns
ORACLE = """
WITH t AS (SELECT conv_id, turn, role, coalesce(text, '') AS text,
    lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS role0, lag(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS turn0 FROM conversations),
r AS (SELECT conv_id, turn0 AS asked, text FROM t WHERE role = 'assistant' AND role0 = 'user'),
c AS (SELECT t.conv_id, t.turn, r.asked IS NOT NULL AS got,
    '{"arguments":{"prompt":' || CAST(to_json(t.text) AS VARCHAR) || ',"turn":' || t.turn || '},"id":"t' || t.turn || '","name":"reply","result":'
    || coalesce(CAST(to_json(r.text) AS VARCHAR), 'null') || ',"status":"' || CASE WHEN r.asked IS NULL THEN 'no_result' ELSE 'ok' END || '"}' AS j
  FROM t LEFT JOIN r ON t.conv_id = r.conv_id AND t.turn = r.asked WHERE t.role = 'user'),
g AS (SELECT conv_id, count(*) AS n, count(*) FILTER (WHERE got) AS l, string_agg(j, ',' ORDER BY turn) AS js FROM c GROUP BY conv_id),
k AS (SELECT DISTINCT conv_id FROM conversations)
SELECT k.conv_id, CAST(coalesce(n, 0) AS INTEGER) AS n_calls, CAST(coalesce(l, 0) AS INTEGER) AS n_linked, CAST(0 AS INTEGER) AS n_bad,
  '{"calls":[' || coalesce(js, '') || '],"duplicates":0,"orphans":[]}' AS json
FROM k LEFT JOIN g ON k.conv_id = g.conv_id
"""
