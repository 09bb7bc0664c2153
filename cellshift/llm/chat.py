"""Chat formatting: tool calls are linked with their results (native: DataFrame functions only).

Calls and results of a conversation are hash-joined by identifier. Calls are ordered topologically: a call comes after the calls it refers
to. Where every reference points back in time (the usual case) the turn order already is topological; otherwise calls are settled layer by layer,
however long the chains are, and references in a circle are marked. Arguments are validated against a schema of names, types and
required keys by the types of the parsed values, and each linked call is serialised as canonical JSON: keys sorted, no white space, values as
parsed.

Positions are numbered inside ranges of turns and shifted by the sizes of the ranges before, so a very long conversation is no single task.

Defined cases: of repeated calls (or results) with one identifier the least row stays and the number is kept; a call without a result and a
result without a call keep a row with their status; null identifiers link with nothing; arguments that are not JSON, repeat a key or pass the
size limit of a variant are invalid and serialised as null; rows without a turn come first in their conversation, dealt by a hash of the identifier; empty
tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

PEEL = 4  #: layers of references that one job settles
NULL_RANGES = 64  #: ranges of calls and results without a turn
RANGE = 1024  #: turns in a range of positions

# The schema of the call that every user turn makes to the assistant.
REPLY_SCHEMA = {"reply": {"text": ("string", True), "reply_to": ("string", False)}}
_TYPES = {"string": ("STRING",), "integer": ("BIGINT",), "number": ("BIGINT", "DOUBLE", "DECIMAL"), "boolean": ("BOOLEAN",), "object": ("OBJECT",), "array": ("ARRAY",)}


def canonical(json: Column) -> Column:
    """Canonical form of a JSON text (null if it can't be parsed): a variant keeps its keys sorted."""
    return F.to_json(F.try_parse_json(json))


def valid_arguments(name: Column, arguments: Column, schemas: dict[str, dict[str, tuple[str, bool]]]) -> Column:
    """Whether the arguments are an object with the required keys, of the declared types, and with a non-empty text where a string is required."""
    value = F.try_parse_json(arguments)
    ok = F.lit(False)
    for call, fields in schemas.items():
        good = F.coalesce(F.schema_of_variant(value).startswith("OBJECT"), F.lit(False))
        for key, (kind, required) in fields.items():
            part = F.try_variant_get(value, f"$.{key}", "variant")
            kinds = F.schema_of_variant(part)
            fits = F.lit(False)
            for t in _TYPES[kind]:
                fits = fits | kinds.startswith(t)
            if kind == "string" and required:
                fits = fits & (F.length(F.try_variant_get(value, f"$.{key}", "string")) > 0)
            good = good & F.coalesce(fits, F.lit(not required) if required else kinds.isNull() | (kinds == "VOID"))
        ok = F.when(name == call, good).otherwise(ok)
    return F.coalesce(ok, F.lit(False))


def tool_messages(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of conversations whose assistants send ``{"tool_calls":[{"id","name","arguments"}]}`` and tools ``{"tool_call_id","content"}``."""
    shape = "tool_calls array<struct<id:string,name:string,arguments:string>>, tool_call_id string, content string"
    parsed = messages.withColumn("_p", F.from_json("text", shape))
    sent = parsed.filter("role = 'assistant'").select("conv_id", "turn", F.explode("_p.tool_calls").alias("c"))
    refs = F.array_distinct(F.regexp_extract_all(F.coalesce("c.arguments", F.lit("")), F.lit(r'"\$ref"\s*:\s*"([^"]*)"'), F.lit(1)))
    calls = sent.select("conv_id", "turn", F.col("c.id").alias("call_id"), F.col("c.name").alias("name"), F.col("c.arguments").alias("arguments"), refs.alias("after"))
    results = parsed.filter("role = 'tool'").select("conv_id", "turn", F.col("_p.tool_call_id").alias("call_id"), F.col("_p.content").alias("content"))
    return calls, results


def reply_messages(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Plain conversations as calls: a user turn calls ``reply`` with its text, the assistant turn after it is the result, and a call refers to
    the one two turns before."""
    turn = F.col("turn").cast("long")
    asked = messages.filter("role = 'user'")
    back = F.when(turn >= 2, (turn - 2).cast("string"))
    arguments = F.to_json(F.struct(F.col("text").alias("text"), F.when(back.isNotNull(), back).alias("reply_to")))
    calls = asked.select("conv_id", turn.alias("turn"), turn.cast("string").alias("call_id"), F.lit("reply").alias("name"), arguments.alias("arguments"), F.when(turn >= 2, F.array(back)).otherwise(F.array().cast("array<string>")).alias("after"))
    results = messages.filter("role = 'assistant'").select("conv_id", turn.alias("turn"), (turn - 1).cast("string").alias("call_id"), F.col("text").alias("content"))
    return calls, results


def topological_keys(nodes: DataFrame) -> DataFrame:
    """``key``, ``depth`` and ``cyclic`` of the nodes (keys, turn, after): sorting by (key, depth) puts every call after those it refers to.

    Only references to calls of the same conversation count. The key of a call is the largest of its turn and the keys it refers to; the depth
    counts references among equal keys. Where every reference points back in time that is the turn itself. Other conversations are peeled:
    calls whose references are all settled get their key, until no more can be; PEEL layers to a job, as many jobs as the longest chain asks for.
    What is left lies on a circle or refers to one: it is marked and keeps its turn.
    """
    base = nodes.withColumn("key", F.coalesce("turn", F.lit(-1).cast("long")))
    edges = base.select(*KEYS, "key", F.explode("after").alias("_dep"))
    targets = base.select(F.col("_c"), F.col("_n"), F.col("_i").alias("_dep"), F.col("key").alias("_their"))
    late = edges.join(targets, ["_c", "_n", "_dep"]).filter(F.col("_their") >= F.col("key"))
    state = base.select(*KEYS, "key", F.lit(0).alias("depth"), F.lit(False).alias("cyclic"), "after")
    if late.limit(1).count() == 0:
        return state.drop("after")
    # only conversations with such a reference are peeled
    troubled = cut(late.select("_c", "_n").distinct())
    calm = state.join(troubled, ["_c", "_n"], "left_anti").drop("after")
    own = base.join(troubled, ["_c", "_n"], "left_semi")
    links = cut(own.select(*KEYS, F.explode("after").alias("_dep")).join(own.select("_c", "_n", F.col("_i").alias("_dep")), ["_c", "_n", "_dep"], "left_semi").distinct())
    counts = links.groupBy(*KEYS).agg(F.count("*").alias("waits"))
    # depth is null until a call is settled
    state = cut(own.join(counts, KEYS, "left").select(*KEYS, "key", F.coalesce("waits", F.lit(0)).alias("waits"), F.when(F.col("waits").isNull(), 0).alias("depth")))
    settled = -1
    while True:
        for _ in range(PEEL):
            done = state.filter("depth is not null").select("_c", "_n", F.col("_i").alias("_dep"), F.col("key").alias("_k"), F.col("depth").alias("_p"))
            top = links.join(done, ["_c", "_n", "_dep"]).groupBy(*KEYS).agg(F.count("*").alias("_met"), F.max(F.struct("_k", "_p")).alias("top"))
            ready = F.col("depth").isNull() & (F.col("_met") == F.col("waits"))
            key = F.when(ready, F.greatest("key", "top._k")).otherwise(F.col("key"))
            depth = F.when(ready, F.when(F.col("top._k") >= F.col("key"), F.col("top._p") + 1).otherwise(0)).otherwise(F.col("depth"))
            state = state.join(top, KEYS, "left").select(*KEYS, key.alias("key"), "waits", depth.alias("depth"))
        state = cut(state)
        now = state.filter("depth is not null").count()
        if now == settled:
            break
        settled = now
    return calm.unionByName(state.select(*KEYS, "key", F.coalesce("depth", F.lit(0)).alias("depth"), F.col("depth").isNull().alias("cyclic")))


def _keyed(rows: DataFrame, side: str) -> DataFrame:
    """Null-free join keys: ``_c``, ``_n`` for the conversation and ``_i`` for the identifier; a null identifier meets none of the other side."""
    return rows.withColumn("_n", F.col("conv_id").isNull().cast("int")).withColumn("_c", F.coalesce(F.col("conv_id").cast("string"), F.lit(""))).withColumn("_i", F.coalesce("call_id", F.lit(f"\0{side}")))


KEYS = ["_c", "_n", "_i"]


def link(calls: DataFrame, results: DataFrame, schemas: dict | None = None) -> DataFrame:
    """One row per identifier: ``conv_id, call_id, call_turn, result_turn, status, valid, cyclic, position, repeats, json``.

    Order and positions are worked out on narrow rows; texts are shuffled once, to the join.
    """
    schemas = schemas or REPLY_SCHEMA
    calls, results = _keyed(calls, "call"), _keyed(results, "result")
    asked = calls.groupBy(*KEYS).agg(F.min("conv_id").alias("conv_id"), F.min("call_id").alias("call_id"), F.min(F.struct("turn", "after")).alias("x"), F.count("*").alias("n_calls")).select(*KEYS, "conv_id", "call_id", "x.turn", "x.after", "n_calls")
    told = results.groupBy(*KEYS).agg(F.min("conv_id").alias("_rc"), F.min("call_id").alias("_ri"), F.min("turn").alias("result_turn"), F.count("*").alias("n_results"))
    asked = cut(asked)
    keys = topological_keys(asked.select(*KEYS, "turn", "after"))
    both = asked.drop("after").join(keys, KEYS, "left").join(told, KEYS, "full_outer")
    both = both.withColumn("conv_id", F.coalesce("conv_id", "_rc")).withColumn("call_id", F.coalesce("call_id", "_ri")).drop("_rc", "_ri")
    placed = positions(both.withColumn("_key", F.coalesce("key", "result_turn", F.lit(-1).cast("long"))).withColumn("_depth", F.coalesce("depth", F.lit(0))))
    call = calls.groupBy(*KEYS).agg(F.min(F.struct("turn", "name", "arguments")).alias("c"))
    result = results.groupBy(*KEYS).agg(F.min(F.struct("turn", "content")).alias("r"))
    rows = placed.join(call.hint("shuffle_hash"), KEYS, "left").join(result.hint("shuffle_hash"), KEYS, "left")
    called, answered = F.col("n_calls").isNotNull(), F.col("n_results").isNotNull()
    name, arguments, content = F.col("c.name"), F.col("c.arguments"), F.col("r.content")
    status = F.when(called & answered, "linked").when(called, "no_result").otherwise("no_call")
    # parts in the order of their names
    body = F.concat(
        F.lit('{"arguments":'), F.coalesce(canonical(arguments), F.lit("null")), F.lit(',"id":'), _string(F.coalesce("call_id", F.lit(""))),
        F.lit(',"name":'), _string(F.coalesce(name, F.lit(""))), F.lit(',"result":'), F.when(answered & content.isNotNull(), _string(content)).otherwise("null"), F.lit("}"),
    )
    return rows.select(
        "conv_id", "call_id", F.col("turn").alias("call_turn"), "result_turn", status.alias("status"), (called & valid_arguments(name, arguments, schemas)).alias("valid"),
        F.coalesce("cyclic", F.lit(False)).alias("cyclic"), "position", (F.coalesce("n_calls", F.lit(0)) + F.coalesce("n_results", F.lit(0))).alias("repeats"), body.alias("json"),
    )


def _string(c: Column) -> Column:
    """A JSON string: the element of a one-element array as the JSON writer escapes it."""
    return F.regexp_replace(F.substring(F.to_json(F.array(c)), 2, 2_000_000_000), r"\]$", "")


def positions(rows: DataFrame) -> DataFrame:
    """0-based ``position`` of each row in its conversation by (_key, _depth, turn, id)."""
    group = ["_c", "_n"]
    untimed = -1 - F.pmod(F.xxhash64("_i"), F.lit(NULL_RANGES))
    ranged = rows.withColumn("_range", F.when(F.col("_key") < 0, untimed).otherwise(F.floor(F.col("_key") / RANGE)))
    counts = ranged.groupBy(*group, "_range").agg(F.count("*").alias("_m"))
    before = Window.partitionBy(*group).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("_off", F.coalesce(F.sum("_m").over(before), F.lit(0))).drop("_m")
    inside = Window.partitionBy(*group, "_range").orderBy("_key", "_depth", F.coalesce("turn", "result_turn"), "_i")
    numbered = ranged.withColumn("_r", F.row_number().over(inside) - 1)
    return numbered.join(offsets, [*group, "_range"]).withColumn("position", (F.col("_off") + F.col("_r")).cast("long")).drop("_range", "_off", "_r", "_key", "_depth")
