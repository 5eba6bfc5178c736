"""Chat formatting: linking tool calls with their results, in DataFrame operations only.

Messages are rows ``conv_id, turn, role, kind, call_id, tool, arguments, depends_on, content``; kind is
``call``, ``result`` or ``message``. Calls and results are joined by (conv_id, call_id). A call depends on
the calls named in ``depends_on``; a unit (a call with its result) gets the level after its deepest
dependency, and ``depth`` (2 * level for a call, one more for its result) with turn
gives a topological order of a conversation. Arguments are parsed as variants, which hold object
keys in order, so their text is canonical; schemas compile to column expressions over them.

Nothing collects a conversation: one row comes out per row that goes in.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Workspace

#: tool -> field -> (type name as ``schema_of_variant`` gives it, required)
Schemas = dict[str, dict[str, tuple[str, bool]]]
ANSWER: Schemas = {"answer": {"prompt": ("STRING", True), "turn": ("BIGINT", True), "hint": ("STRING", False)}}


def from_conversations(rows: DataFrame) -> DataFrame:
    """Plain conversations as messages: a user's turn calls the tool ``answer``, the assistant's next turn is
    its result, and a call depends on the call two turns before it. Other roles are messages."""
    turn, role = F.col("turn").cast("long"), F.col("role").cast("string")
    call, result = F.coalesce(role == "user", F.lit(False)), F.coalesce(role == "assistant", F.lit(False))
    name = lambda t: F.concat(F.lit("c"), t.cast("string"))
    text = F.col("text").cast("string")
    return rows.select(
        F.col("conv_id").cast("long").alias("conv_id"), turn.alias("turn"), role.alias("role"),
        F.when(call, "call").when(result, "result").otherwise("message").alias("kind"),
        F.when(call, name(turn)).when(result, name(turn - 1)).alias("call_id"),
        F.when(call, "answer").alias("tool"),
        F.when(call, F.to_json(F.struct(text.alias("prompt"), turn.alias("turn")))).alias("arguments"),
        F.when(call & (turn >= 2), F.array(name(turn - 2))).alias("depends_on"),
        F.when(~call, text).alias("content"),
    )


def schema_errors(schemas: Schemas, parsed: str = "parsed", tool: str = "tool") -> Column:
    """Sorted list of what is wrong with a call's arguments, as one column."""
    checks = []
    for name, fields in sorted(schemas.items()):
        mine = F.col(tool) == name
        for field, (kind, required) in sorted(fields.items()):
            value = F.variant_get(F.col(parsed), f"$.{field}", "variant")
            if required:
                checks.append(F.when(mine & value.isNull(), F.lit(f"missing:{field}")))
            checks.append(F.when(mine & value.isNotNull() & (F.schema_of_variant(value) != kind), F.lit(f"type:{field}")))
        extra = F.array_except(F.json_object_keys(F.to_json(F.col(parsed))), F.array(*[F.lit(x) for x in sorted(fields)]))
        checks.append(F.when(mine & (F.size(extra) > 0), F.concat(F.lit("unknown:"), F.array_join(F.array_sort(extra), ","))))
    known = F.coalesce(F.col(tool).isin(*sorted(schemas)), F.lit(False))
    broken = F.col(parsed).isNull() | ~F.coalesce(F.schema_of_variant(F.col(parsed)).startswith("OBJECT"), F.lit(False))
    found = F.array_sort(F.array_compact(F.array(*checks)))
    return F.when(~known, F.array(F.lit("no schema"))).when(broken, F.array(F.lit("not an object"))).otherwise(found)


def levels(units: DataFrame, edges: DataFrame, work: Workspace) -> DataFrame:
    """(conv_id, call_id, level) of units that no cycle is below; edges (conv_id, call_id, dep).

    The level is the length of the longest chain of dependencies. Units with one dependency jump to the
    nearest unit with none or several, doubling their reach each round, so that chains cost the logarithm
    of their length. Units with several dependencies are then settled level by level among themselves.
    """
    keys = ["conv_id", "call_id"]
    edges = edges.join(units.select("conv_id", F.col("call_id").alias("dep")), ["conv_id", "dep"], "left_semi").distinct()
    edges = work.write(edges.select("conv_id", "call_id", "dep"), "edges")
    need = work.write(edges.groupBy(*keys).agg(F.count("*").alias("need"), F.min("dep").alias("dep")), "need")
    jump = work.write(need.where("need = 1").select(*keys, F.col("dep").alias("stop"), F.lit(1).cast("long").alias("far")), "jump-0")
    for r in range(1, units.count().bit_length() + 2):  # whoever still moves after that runs in a circle
        on = jump.select("conv_id", F.col("call_id").alias("stop"), F.col("stop").alias("next"), F.col("far").alias("more"))
        x = jump.join(on, ["conv_id", "stop"], "left")
        x = x.select(*keys, F.coalesce("next", "stop").alias("stop"), (F.col("far") + F.coalesce("more", F.lit(0))).alias("far"), F.col("next").isNotNull().alias("moved"))
        x = work.write(x, f"jump-{r}")
        jump, done = x.drop("moved"), x.where("moved").isEmpty()
        if done:
            break
    settled = work.write(units.join(need, keys, "left_anti").select(*keys, F.lit(0).cast("long").alias("level")), "settled-0")
    several = need.where("need > 1").select(*keys, "need")
    if not several.isEmpty():
        via = edges.join(several, keys).join(jump.select("conv_id", F.col("call_id").alias("dep"), "stop", "far"), ["conv_id", "dep"], "left")
        via = work.write(via.select(*keys, "need", F.coalesce("stop", "dep").alias("stop"), (F.coalesce("far", F.lit(0)) + 1).alias("far")), "via")
        step = 0
        while True:
            step += 1
            met = via.join(settled.select("conv_id", F.col("call_id").alias("stop"), "level"), ["conv_id", "stop"]).groupBy(*keys, "need").agg(F.count("*").alias("met"), F.max(F.col("level") + F.col("far")).alias("level"))
            new = work.write(met.where("met = need").select(*keys, "level").join(settled.select(*keys), keys, "left_anti"), f"new-{step}")
            if new.isEmpty():
                break
            settled = work.write(settled.unionByName(new), f"settled-{step}")
    behind = jump.join(settled.select("conv_id", F.col("call_id").alias("stop"), "level"), ["conv_id", "stop"])
    return settled.unionByName(behind.select(*keys, (F.col("level") + F.col("far")).alias("level")))


def link(messages: DataFrame, schemas: Schemas = ANSWER) -> DataFrame:
    """Per message: conv_id, turn, kind, call_id, link, depth, valid, errors, canonical.

    link: ``linked`` (a call with a result, a result with a call), ``missing_result``, ``orphan_result``,
    ``repeated`` (a later call or result with the same id than the first), ``cycle`` (dependencies in a
    circle: no depth), ``none`` (messages). Dependencies on unknown calls are ignored. valid and errors are
    null but for calls. A null conv_id, call_id or turn links with nothing. Repeated rows (same ids and
    turn) get equal results. An empty table gives an empty result. Columns besides those named are not
    read. canonical is JSON with sorted keys and without blanks; null fields are left out and arguments
    that are not JSON appear as a string.
    """
    work = Workspace(messages.sparkSession, "tool-calls")
    m = messages.select("conv_id", "turn", "role", "kind", "call_id", "tool", "arguments", "depends_on", "content")
    usable = F.col("conv_id").isNotNull() & F.col("call_id").isNotNull() & F.col("turn").isNotNull()
    ids = m.where(usable & F.col("kind").isin("call", "result"))
    pair = work.write(ids.groupBy("conv_id", "call_id").agg(
        F.min(F.when(F.col("kind") == "call", F.col("turn"))).alias("call_turn"),
        F.min(F.when(F.col("kind") == "result", F.col("turn"))).alias("result_turn")), "pairs")
    units = pair.where("call_turn is not null").select("conv_id", "call_id")
    first = ids.where("kind = 'call'").join(pair, ["conv_id", "call_id"]).where("turn = call_turn")
    level = levels(units, first.select("conv_id", "call_id", F.explode("depends_on").alias("dep")).where("dep is not null"), work)
    pair = pair.join(level, ["conv_id", "call_id"], "left")

    x = m.withColumn("parsed", F.when(F.col("kind") == "call", F.try_parse_json("arguments"))).join(pair, ["conv_id", "call_id"], "left")
    call, result = F.col("kind") == "call", F.col("kind") == "result"
    state = (
        F.when(~(call | result), "none")
        .when(call & F.col("call_turn").isNull(), "missing_result")
        .when(result & F.col("call_turn").isNull(), "orphan_result")
        .when((call & (F.col("turn") != F.col("call_turn"))) | (result & (F.col("turn") != F.col("result_turn"))), "repeated")
        .when(F.col("level").isNull(), "cycle")
        .when(call & F.col("result_turn").isNull(), "missing_result")
        .otherwise("linked")
    )
    depth = F.when(state.isin("none", "orphan_result"), F.lit(0)).when(state == "cycle", None).otherwise(2 * F.coalesce("level", F.lit(0)) + result.cast("int"))
    start = F.coalesce(F.concat(F.lit('{"arguments":'), F.to_json("parsed")), F.regexp_replace(F.to_json(F.struct("arguments")), r"\}$", ""))
    plain = F.to_json(F.struct("call_id", "content", "kind", "role", "tool", "turn"))
    canonical = F.when(call & F.col("arguments").isNotNull(), F.concat(start, F.regexp_replace(plain, r"^\{", ","))).otherwise(plain)
    errors = F.when(call, schema_errors(schemas)).alias("e")
    x = x.select("conv_id", "turn", "kind", "call_id", state.alias("link"), depth.cast("long").alias("depth"), errors, canonical.alias("canonical"))
    valid = F.when(F.col("e").isNotNull(), F.size("e") == 0)
    return x.select("conv_id", "turn", "kind", "call_id", "link", "depth", valid.alias("valid"), F.array_join("e", ";").alias("errors"), "canonical")
