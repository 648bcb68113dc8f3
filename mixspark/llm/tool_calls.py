"""Chat formatting: tool calls linked with their results; DataFrame functions only.

Calls and results meet in a hash join on (conversation, call id). Results are pre-aggregated by id first, so ids that repeat,
however often, never multiply rows. Arguments are checked against schemas and written as canonical JSON: object keys sorted at
every level, no blanks, numbers in shortest form.

Order: where every dependency of a conversation points to an earlier turn, its turns are a topological order already and are
kept. Only conversations with a dependency that points forward are levelled: a call's level is the longest chain of dependencies
before it; calls on or behind a cycle get a null position. `position` sorts a conversation's calls topologically, `ordered_by`
says whether it is the turn or the level. Nothing is gathered by conversation, so one that holds a third of all rows is no hot spot.

Null conversation or call ids take no part in links: such calls are orphans. Arguments that are null or no JSON object are
invalid and written as null. A call with several results is `ambiguous` and takes the earliest (ties: the smaller content);
an id that several calls use is `repeated`. Unknown tools are invalid. Empty tables give no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut


@dataclass(frozen=True)
class Field:
    """name, JSON type (string, integer, number, boolean, object or array) and whether it must be there."""

    name: str
    kind: str
    required: bool = True


@dataclass(frozen=True)
class Tool:
    name: str
    fields: tuple[Field, ...]
    open: bool = False  # whether other fields may be there


CALLS = "conv_id long, turn long, call_id string, name string, arguments string, after array<string>"
RESULTS = "conv_id long, turn long, call_id string, content string"
_TYPES = {"string": "^STRING", "integer": "^BIGINT", "number": "^(BIGINT|DECIMAL|DOUBLE|FLOAT)", "boolean": "^BOOLEAN", "object": "^OBJECT", "array": "^ARRAY"}


def canonical_json(text: Column) -> Column:
    """Canonical form of a JSON text; null if it isn't JSON."""
    return F.to_json(F.try_parse_json(text))


def errors(tools: tuple[Tool, ...], name: Column, arguments: Column) -> Column:
    """What is wrong with a call's arguments, as an array of strings in the order of the schema; empty if they are valid."""
    value = F.try_parse_json(arguments)
    is_object = F.coalesce(F.schema_of_variant(value).startswith("OBJECT"), F.lit(False))
    keys = F.coalesce(F.json_object_keys(arguments), F.array().cast("array<string>"))
    of_tool = F.array(F.concat(F.lit("unknown tool:"), F.coalesce(name, F.lit("null"))))
    for t in tools:
        found: list[Column] = []
        for f in t.fields:
            there = F.array_contains(keys, f.name)
            kind = F.schema_of_variant(F.try_variant_get(value, f"$['{f.name}']", "variant"))
            right = F.coalesce(kind.rlike(_TYPES[f.kind]), F.lit(False))
            found.append(F.when(there & ~right, F.lit(f"type:{f.name}")).when(~there & F.lit(f.required), F.lit(f"missing:{f.name}")))
        more = F.array() if t.open else F.transform(F.array_sort(F.array_except(keys, F.array(*[F.lit(f.name) for f in t.fields]) if t.fields else F.array().cast("array<string>"))), lambda k: F.concat(F.lit("unknown:"), k))
        listed = F.concat(F.filter(F.array(*found) if found else F.array().cast("array<string>"), lambda e: e.isNotNull()), more.cast("array<string>"))
        of_tool = F.when(name == t.name, listed).otherwise(of_tool)
    return F.when(~is_object, F.array(F.lit("not an object"))).otherwise(of_tool)


def parse_messages(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results that messages (conv_id, turn, role, text) carry as JSON: an assistant's {"tool_calls": [{"id", "name",
    "arguments", "after"}]} and a tool's {"tool_call_id", "content"}. Other messages are plain text."""
    shape = "struct<tool_calls:array<struct<id:string,name:string,arguments:string,after:array<string>>>,tool_call_id:string,content:string>"
    looks = messages.filter(F.ltrim("text").startswith("{")).select("conv_id", "turn", "role", F.from_json("text", shape).alias("m"))
    calls = looks.filter("role = 'assistant'").select("conv_id", "turn", F.explode("m.tool_calls").alias("c")).select("conv_id", "turn", F.col("c.id").alias("call_id"), "c.name", "c.arguments", "c.after")
    results = looks.filter("role = 'tool' and m.tool_call_id is not null").select("conv_id", "turn", F.col("m.tool_call_id").alias("call_id"), F.col("m.content").alias("content"))
    return calls, results


def _positions(calls: DataFrame, edges: DataFrame) -> DataFrame:
    """conv_id, call_id, position (longest chain of dependencies before the call) for the conversations in which an edge points
    forward; null on or behind a cycle.

    Calls with one dependency make up chains: pointers along them are doubled until they end at a call with none or several, so a
    chain takes rounds by the logarithm of its length. Only calls with several dependencies are then placed round by round.
    """
    key = ["conv_id", "call_id"]
    bad = edges.filter("turn <= dep_turn").select("conv_id").distinct()
    arcs = cut(edges.join(bad, "conv_id", "left_semi").select(*key, "dep").distinct())
    degree = arcs.groupBy(*key).agg(F.count("*").alias("degree"))
    nodes = calls.filter("call_id is not null").join(bad, "conv_id", "left_semi").select(*key).distinct().join(degree, key, "left")
    nodes = cut(nodes.withColumn("degree", F.coalesce("degree", F.lit(0))))
    chain = cut(arcs.join(nodes.filter("degree = 1"), key).select(*key, F.col("dep").alias("end"), F.lit(1).cast("long").alias("steps")))
    longest = nodes.groupBy("conv_id").agg(F.count("*").alias("c")).agg(F.max("c")).first()[0] or 0
    for _ in range(max(1, longest.bit_length())):
        on = chain.select("conv_id", F.col("call_id").alias("end"), F.col("end").alias("end2"), F.col("steps").alias("steps2"))
        more = cut(chain.join(on, ["conv_id", "end"], "left").select(*key, F.coalesce("end2", "end").alias("end"), (F.col("steps") + F.coalesce("steps2", F.lit(0))).alias("steps"), F.col("end2").isNotNull().alias("moved")))
        chain = more.drop("moved")
        if more.filter("moved").isEmpty():
            break
    chain = chain.join(on.select("conv_id", "end"), ["conv_id", "end"], "left_anti")  # an end that is still inside a chain lies on a cycle of single dependencies
    heads = nodes.filter("degree = 0").select(*key, F.lit(0).cast("long").alias("position"))
    ends = chain.select("conv_id", F.col("call_id").alias("dep"), "end", "steps")
    several = nodes.filter("degree > 1").select(*key)
    # a dependency is a head or a call with several itself, or leads along its chain to one
    waits = arcs.join(several, key, "left_semi").join(ends, ["conv_id", "dep"], "left").join(nodes.select("conv_id", F.col("call_id").alias("dep"), "degree"), ["conv_id", "dep"])
    waits = cut(waits.select(*key, F.when(F.col("degree") == 1, F.col("end")).otherwise(F.col("dep")).alias("end"), (F.coalesce("steps", F.lit(0)) + 1).alias("steps")))
    placed = cut(heads)
    while not waits.isEmpty():
        known = waits.join(placed.select("conv_id", F.col("call_id").alias("end"), "position"), ["conv_id", "end"], "left")
        ready = known.groupBy(*key).agg(F.count_if(F.col("position").isNull()).alias("open"), F.max(F.col("position") + F.col("steps")).alias("position")).filter("open = 0").select(*key, "position")
        ready = cut(ready)
        if ready.isEmpty():
            break
        placed, waits = cut(placed.union(ready)), cut(waits.join(ready, key, "left_anti"))
    along = chain.join(placed.select("conv_id", F.col("call_id").alias("end"), F.col("position").alias("from")), ["conv_id", "end"]).select(*key, (F.col("from") + F.col("steps")).alias("position"))
    return nodes.select(*key).join(placed.union(along), key, "left")


def link(calls: DataFrame, results: DataFrame, tools: tuple[Tool, ...]) -> DataFrame:
    """One row for each call, and one for each result whose id no call has (status `orphan_result`).

    conv_id, call_id, turn, name, status (linked, ambiguous, repeated, orphan_call or orphan_result), result_turn, errors,
    valid, position (its order sorts the conversation's calls topologically), ordered_by (turn or level: what position is),
    arguments (canonical JSON), json (canonical record for training).
    """
    key = ["conv_id", "call_id"]
    calls = calls.select("conv_id", "turn", "call_id", "name", "arguments", "after")
    results = results.select("conv_id", "turn", "call_id", "content")
    answers = results.groupBy(*key).agg(F.count("*").alias("n_results"), F.min(F.struct(F.col("turn"), F.col("content"))).alias("answer"))
    uses = calls.groupBy(*key).agg(F.count("*").alias("n_calls"), F.min("turn").alias("first_turn"))
    edges = calls.select("conv_id", "call_id", "turn", F.explode("after").alias("dep")).join(uses.select("conv_id", F.col("call_id").alias("dep"), F.col("first_turn").alias("dep_turn")), ["conv_id", "dep"])
    edges = cut(edges.select("conv_id", "call_id", "turn", "dep", "dep_turn"))
    out = calls.join(uses.select(*key, "n_calls"), key, "left").join(answers, key, "left")
    forward = not edges.filter("turn <= dep_turn").isEmpty()
    if forward:
        levels = _positions(calls, edges)
        touched = levels.select("conv_id").distinct().withColumn("levelled", F.lit(True))
        out = out.join(levels, key, "left").join(touched, "conv_id", "left").withColumn("position", F.when(F.col("levelled"), F.col("position")).otherwise(F.col("turn"))).withColumn("ordered_by", F.when(F.col("levelled"), "level").otherwise("turn"))
    else:
        out = out.withColumn("position", F.col("turn")).withColumn("ordered_by", F.lit("turn"))
    status = F.when(F.col("n_results").isNull(), "orphan_call").when(F.col("n_calls") > 1, "repeated").when(F.col("n_results") > 1, "ambiguous").otherwise("linked")
    out = out.select("conv_id", "call_id", "turn", "name", status.alias("status"), F.col("answer.turn").alias("result_turn"), errors(tools, F.col("name"), F.col("arguments")).alias("errors"), "position", "ordered_by", canonical_json(F.col("arguments")).alias("arguments"), F.col("answer.content").alias("content"))
    lone = results.join(uses.select(*key), key, "left_anti").select("conv_id", "call_id", F.lit(None).cast("long").alias("turn"), F.lit(None).cast("string").alias("name"), F.lit("orphan_result").alias("status"), F.col("turn").alias("result_turn"), F.array().cast("array<string>").alias("errors"), F.lit(None).cast("long").alias("position"), F.lit(None).cast("string").alias("ordered_by"), F.lit(None).cast("string").alias("arguments"), "content")
    both = out.unionByName(lone).withColumn("valid", F.size("errors") == 0)
    record = F.concat(
        F.lit('{"arguments":'), F.coalesce("arguments", F.lit("null")), F.lit(',"content":'), json_string(F.col("content")), F.lit(',"id":'), json_string(F.col("call_id")),
        F.lit(',"name":'), json_string(F.col("name")), F.lit(',"status":'), json_string(F.col("status")), F.lit("}"),
    )
    return both.withColumn("json", record).drop("content")


def json_string(c: Column) -> Column:
    """A string as JSON; null as null."""
    wrapped = F.to_json(F.struct(c.alias("v")))
    return F.when(c.isNull(), F.lit("null")).otherwise(F.substring(wrapped, 6, F.length(wrapped) - 6))


# The tool that an exchange of plain chat turns is read as.
REPLY = Tool("reply", (Field("prompt", "string"), Field("turn", "integer")))


def exchanges(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Plain chat as calls and results: a user's turn calls `reply` with its text, the next turn is the result if an assistant's.

    The call's id is conversation:turn, and it depends on the user's turn two before, if there is one.
    Without a conversation or turn the id is null, so such messages are orphans.
    """
    m = messages.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    ident = lambda t: F.concat(F.col("conv_id").cast("string"), F.lit(":"), t.cast("string"))
    calls = m.filter("role = 'user'").select(
        "conv_id", "turn", ident(F.col("turn")).alias("call_id"), F.lit("reply").alias("name"),
        F.concat(F.lit('{"turn":'), F.coalesce(F.col("turn").cast("string"), F.lit("null")), F.lit(',"prompt":'), json_string(F.col("text")), F.lit("}")).alias("arguments"),
        F.array(ident(F.col("turn") - 2)).alias("after"),
    )
    results = m.filter("role = 'assistant'").select("conv_id", "turn", ident(F.col("turn") - 1).alias("call_id"), F.col("text").alias("content"))
    return calls, results
