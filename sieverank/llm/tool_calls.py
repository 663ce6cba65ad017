"""Linking of tool calls and results in conversations.

Calls and results are separate tables, hash-joined by conversation and
identifier.  Calls may name calls they depend on; a call without dependencies
is on level 0, any other one above its dependencies, so that sorting a
conversation by (level, turn, call id) is a topological order.  Levels are
assigned by repeated joins without a bound on their number: rounds place calls
whose dependencies are placed, and between rounds calls with one open
dependency are put behind the end of their chain by pointer doubling.  A chain
of n calls takes about log2(n) joins; only calls that keep several open
dependencies on each other cost rounds in proportion to their depth.

Arguments are parsed once into a variant, which keeps JSON's types, and checked
against schemas of parameters, nested ones too.  Each linked call is written as
canonical JSON: keys sorted at every depth by UTF-16 units, no spaces, no
needless escapes, numbers without needless zeros (those with an exponent, or of
over 38 digits, as doubles).

All of it is DataFrame expressions, one row per call; a conversation is never
gathered into one row or task, so one that holds a third of all rows is no
different from others.

Defined cases: a call without result is ``unanswered``; a result without call
is left out of the links and counted by ``orphan_results``; of repeated calls
or results with one identifier the one of the least turn (then text) counts;
rows with a null conversation or identifier are left out; arguments that are
null, no JSON object, repeat a key at any depth, go on after the object, or hold
a number beyond a double's range are invalid and written as null; a dependency on an unknown call is ignored;
calls on a cycle, or behind one, keep a null level and come last.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import fresh_path, materialise


def quoted(text: Column) -> Column:
    """A JSON string: quotation mark, backslash and control characters escaped."""
    out = F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit('"'), F.lit('\\"'))
    for char, short in (("\b", "\\b"), ("\f", "\\f"), ("\n", "\\n"), ("\r", "\\r"), ("\t", "\\t")):
        out = F.replace(out, F.lit(char), F.lit(short))
    for k in range(32):
        if chr(k) not in "\b\f\n\r\t":
            out = F.replace(out, F.lit(chr(k)), F.lit(f"\\u{k:04X}"))
    return F.concat(F.lit('"'), out, F.lit('"'))


def _first(df: DataFrame, key: list[str]) -> DataFrame:
    """One row per key: the least of the remaining columns in their order."""
    rest = [c for c in df.columns if c not in key]
    return df.groupBy(*key).agg(F.min(F.struct(*rest)).alias("r")).select(*key, "r.*")


_KEY = ["conv_id", "call_id"]


def _chased(links: DataFrame) -> DataFrame:
    """``links`` with each target followed to the end of its chain.

    A row (conv_id, call_id, target, gain, floor) says that the call's level is
    its target's plus ``gain``, and ``floor`` at least.  Every round doubles the
    length of the paths followed; rows that have not ended after as many steps
    as their conversation has rows are on a cycle, or behind one, and left out.
    """
    size = links.groupBy("conv_id").count().agg(F.max("count")).first()[0] or 0
    now = links.withColumn("done", F.lit(False))
    ended = None
    for _ in range(size.bit_length() + 1):
        known = now if ended is None else ended.union(now)
        ahead = known.select("conv_id", F.col("call_id").alias("target"), F.col("target").alias("further"), F.col("gain").alias("more"), F.col("floor").alias("least"), F.col("done").alias("last"))
        moved = F.col("further").isNotNull()
        step = now.join(ahead, ["conv_id", "target"], "left").select(
            *_KEY, F.coalesce("further", "target").alias("target"), (F.col("gain") + F.coalesce("more", F.lit(0))).alias("gain"),
            F.when(moved, F.greatest("floor", F.col("least") + F.col("gain"))).otherwise(F.col("floor")).alias("floor"), F.when(moved, F.col("last")).otherwise(F.lit(True)).alias("done"),
        )
        step = materialise(step, "chains")
        ended = step.where("done") if ended is None else ended.union(step.where("done"))
        now = step.where("not done")
        if now.isEmpty():
            break
    return ended.drop("done")


def levels(calls: DataFrame, needs: DataFrame) -> DataFrame:
    """(conv_id, call_id, level) of each call: above all calls that it needs.

    ``needs`` has (conv_id, call_id, needed).  A round settles the dependencies
    on calls placed in the round before, places the calls that have none left,
    and takes those with one left out, to be placed behind the end of their
    chain when all rounds are over; dependencies on them pass on to that end.
    When a round places nothing, each call left needs another one left, so
    that all of them are on cycles or behind them.
    """
    spark = calls.sparkSession
    known = needs.join(calls.select("conv_id", F.col("call_id").alias("needed")), ["conv_id", "needed"], "left_semi").distinct()
    left = known.join(calls.select(*_KEY), _KEY, "left_semi").select(*_KEY, F.col("needed").alias("target"), F.lit(1).alias("gain"), F.lit(0).alias("floor"))
    left = materialise(left, "needs")
    placed, behind = fresh_path(spark, "levels"), fresh_path(spark, "behind")
    newest = calls.select(*_KEY).join(left.select(*_KEY).distinct(), _KEY, "left_anti").withColumn("level", F.lit(0))
    newest.write.parquet(placed)
    newest, kinds, chains = spark.read.schema(newest.schema).parquet(placed), newest.schema, 0
    while not newest.isEmpty() and not left.isEmpty():
        met = left.join(newest.select("conv_id", F.col("call_id").alias("target"), "level"), ["conv_id", "target"], "left")
        met = materialise(met.select(*_KEY, F.when(F.col("level").isNull(), F.col("target")).alias("target"), "gain", F.greatest("floor", F.col("level") + F.col("gain")).alias("floor")), "met")
        state = met.groupBy(*_KEY).agg(F.count("target").alias("open"), F.max("floor").alias("floor"), F.max(F.when(F.col("target").isNotNull(), F.struct("target", "gain"))).alias("only"))
        state = materialise(state, "state")
        newest = materialise(state.where("open = 0").select(*_KEY, F.col("floor").alias("level")), "newest")
        newest.write.mode("append").parquet(placed)
        single = state.where("open = 1").select(*_KEY, F.col("only.target").alias("target"), F.col("only.gain").alias("gain"), "floor")
        left = met.where("target is not null").drop("floor").join(state.where("open > 1").select(*_KEY, "floor"), _KEY)
        if not single.isEmpty():
            ends = _chased(single)
            ends.write.mode("append").parquet(behind)
            chains += 1
            ends = ends.select("conv_id", F.col("call_id").alias("target"), F.col("target").alias("end"), F.col("gain").alias("more"), F.col("floor").alias("least"))
            left = left.join(ends, ["conv_id", "target"], "left").select(
                *_KEY, F.coalesce("end", "target").alias("target"), (F.col("gain") + F.coalesce("more", F.lit(0))).alias("gain"), F.greatest("floor", F.col("least") + F.col("gain")).alias("floor")
            )
            left = left.groupBy(*_KEY, "target").agg(F.max("gain").alias("gain"), F.max("floor").alias("floor"))
        left = materialise(left, "needs")
    found = spark.read.schema(kinds).parquet(placed)
    if chains:
        links = spark.read.parquet(behind)
        links = links if chains == 1 else _chased(links)
        end = found.select("conv_id", F.col("call_id").alias("target"), F.col("level").alias("below"))
        found = found.union(links.join(end, ["conv_id", "target"]).select(*_KEY, F.greatest("floor", F.col("below") + F.col("gain")).alias("level")))
    return calls.select(*_KEY).join(found, _KEY, "left")


def _infinities(text: Column) -> Column:
    return F.char_length(text) - F.char_length(F.replace(text, F.lit('Infinity"'), F.lit("")))


def parsed(text: Column) -> Column:
    """The one JSON value that ``text`` is, as a variant; null where it is none, repeats a key, or goes on after it.

    A parser stops behind the first value.  Text that goes on can still close
    an array, or an object, put around it, but not the one and the other.
    Numbers that no double holds come back as infinities and make it null too.
    """
    row = F.try_parse_json(F.concat(F.lit("["), text, F.lit("]")))
    box = F.try_parse_json(F.concat(F.lit('{"v":'), text, F.lit("}")))
    single = F.try_variant_get(row, "$[0]", "variant").isNotNull() & F.try_variant_get(row, "$[1]", "variant").isNull()
    held = F.when(single, F.try_variant_get(box, "$.v", "variant"))
    return F.when(_infinities(F.to_json(held)) <= _infinities(text), held)


def _kind(value: Column) -> Column:
    return F.schema_of_variant(value)


def _members(value: Column) -> Column:
    return F.try_variant_get(value, "$", "map<string,variant>")


def _is(value: Column, kind: str) -> Column:
    own = _kind(value)
    if kind == "string":
        return own == "STRING"
    if kind == "boolean":
        return own == "BOOLEAN"
    if kind == "array":
        return own.startswith("ARRAY")
    if kind == "object":
        return own.startswith("OBJECT")
    if kind == "number":
        return own.isin("BIGINT", "DOUBLE") | own.startswith("DECIMAL")
    if kind == "integer":
        return (own == "BIGINT") | own.rlike("^DECIMAL[(][0-9]+,0[)]$") | F.coalesce((own == "DOUBLE") & (F.try_variant_get(value, "$", "double") % 1 == 0), F.lit(False))
    raise ValueError(f"no such type of parameter: {kind}")


def _is_no(kind: str) -> Callable[[Column], Column]:
    return lambda value: F.coalesce(~_is(value, kind), F.lit(True))


def schema_faults(value: Column, schema: list[dict], path: str = "") -> Column:
    """Array of what is wrong with a JSON object (a variant), by a list of parameters.

    A parameter is {name, type (string, integer, number, boolean, array,
    object), required, min_length, minimum, enum, items (a type), properties (a
    list of parameters)}; names outside the list are faults as well.  JSON null
    is of no type.  A number without a fraction is an integer, as 1.0 is.
    """
    inside = _members(value)
    faults = [F.array(F.when(F.coalesce(~_is(value, "object"), F.lit(True)), F.lit(f"{path or 'arguments'} not an object")))]
    for p in schema:
        name, kind, own = path + p["name"], p["type"], inside[p["name"]]
        there = F.map_contains_key(inside, F.lit(p["name"]))
        found = [F.when(there & ~_is(own, kind), F.lit(f"{name} is no {kind}"))]
        if p.get("required"):
            found.append(F.when(~there, F.lit(f"{name} missing")))
        if "min_length" in p:
            found.append(F.when(_is(own, "string") & (F.char_length(F.try_variant_get(own, "$", "string")) < p["min_length"]), F.lit(f"{name} too short")))
        if "minimum" in p:
            found.append(F.when(_is(own, "number") & (F.try_variant_get(own, "$", "double") < p["minimum"]), F.lit(f"{name} too small")))
        if "enum" in p:
            found.append(F.when(there & ~F.coalesce(F.try_variant_get(own, "$", "string").isin(p["enum"]), F.lit(False)), F.lit(f"{name} not allowed")))
        if "items" in p:
            wrong = F.exists(F.try_variant_get(own, "$", "array<variant>"), _is_no(p["items"]))
            found.append(F.when(wrong, F.lit(f"{name} has an item that is no {p['items']}")))
        faults.append(F.array(*found))
        if kind == "object" and "properties" in p:
            faults.append(F.when(there & _is(own, "object"), schema_faults(own, p["properties"], f"{name}.")))
    unknown = F.array_except(F.map_keys(inside), F.array(*(F.lit(p["name"]) for p in schema)) if schema else F.array().cast("array<string>"))
    faults.append(F.array(F.when(F.size(unknown) > 0, F.lit(f"{path}unknown parameter"))))
    return F.array_compact(F.flatten(F.array_compact(F.array(*faults))))


def link(calls: DataFrame, results: DataFrame, needs: DataFrame, schemas: dict[str, list[dict]]) -> DataFrame:
    """One row per call: its result, level, faults and canonical JSON.

    ``calls``: conv_id, call_id, turn, name, arguments; ``results``: conv_id,
    call_id, turn, content; ``needs``: conv_id, call_id, needed.
    """
    key = ["conv_id", "call_id"]
    calls = materialise(_first(calls.where("conv_id is not null and call_id is not null").select(*key, "turn", "name", "arguments"), key), "calls")
    results = _first(results.where("conv_id is not null and call_id is not null").select(*key, F.col("turn").alias("result_turn"), "content"), key)
    results = materialise(results.withColumn("answered", F.lit(True)), "results")
    placed = materialise(levels(calls, needs), "placed")
    joined = calls.join(results, key, "left").join(placed, key)
    joined = joined.withColumn("value", parsed(F.col("arguments")))
    faults = None
    for name, schema in schemas.items():
        found = schema_faults(F.col("value"), schema)
        faults = F.when(F.col("name") == name, found) if faults is None else faults.when(F.col("name") == name, found)
    strange = F.array(F.lit("unknown tool"))
    out = joined.withColumns({"faults": strange if faults is None else faults.otherwise(strange), "object": F.when(_is(F.col("value"), "object"), F.to_json("value"))})
    part = lambda name, value: F.concat(F.lit(f'"{name}":'), F.coalesce(value, F.lit("null")))
    text = F.concat(
        F.lit("{"),
        F.concat_ws(",", part("arguments", F.col("object")), part("id", quoted(F.col("call_id"))), part("name", quoted(F.col("name"))), part("result", quoted(F.col("content")))),
        F.lit("}"),
    )
    status = F.when(F.col("answered").isNull(), "unanswered").otherwise("answered")
    return out.select(*key, "turn", "level", status.alias("status"), "result_turn", (F.size("faults") == 0).alias("valid"), F.array_join("faults", "; ").alias("faults"), text.alias("canonical"))


def orphan_results(calls: DataFrame, results: DataFrame) -> DataFrame:
    """Results whose conversation has no call of their identifier."""
    return results.where("conv_id is not null and call_id is not null").join(calls.select("conv_id", "call_id").distinct(), ["conv_id", "call_id"], "left_anti")


#: The schema that plain turns are read by: a question asked of the assistant.
TURN_SCHEMA = {
    "respond": [
        {"name": "prompt", "type": "string", "required": True, "min_length": 1},
        {"name": "turn", "type": "integer", "required": True, "minimum": 0},
    ]
}


def turns_as_calls(turns: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Calls, results and dependencies that a table of plain turns stands for.

    A user turn calls the tool ``respond`` under the identifier of its turn; an
    assistant turn is the result for the turn before it.  A call depends on the
    call two turns earlier, whose result it follows.
    """
    own = turns.where("conv_id is not null and turn is not null").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", F.col("text").cast("string").alias("text"))
    name = lambda turn: F.concat(F.lit("turn-"), turn.cast("string"))
    arguments = F.concat(F.lit('{"turn":'), F.col("turn").cast("string"), F.lit(',"prompt":'), F.coalesce(quoted(F.col("text")), F.lit("null")), F.lit("}"))
    asked = own.where("role = 'user'")
    calls = asked.select("conv_id", name(F.col("turn")).alias("call_id"), "turn", F.lit("respond").alias("name"), arguments.alias("arguments"))
    results = own.where("role = 'assistant'").select("conv_id", name(F.col("turn") - 1).alias("call_id"), "turn", F.col("text").alias("content"))
    needs = asked.select("conv_id", name(F.col("turn")).alias("call_id"), name(F.col("turn") - 2).alias("needed"))
    return calls, results, needs


def linked_turns(turns: DataFrame) -> DataFrame:
    return link(*turns_as_calls(turns), TURN_SCHEMA)


_Q = "'\"' || replace(replace(replace(replace(replace({x}, chr(92), chr(92) || chr(92)), '\"', chr(92) || '\"'), chr(10), chr(92) || 'n'), chr(13), chr(92) || 'r'), chr(9), chr(92) || 't') || '\"'"
ORACLE = f"""
with recursive u as (select conv_id, turn, min(text) as text from conversations where role = 'user' and conv_id is not null and turn is not null group by all),
a as (select conv_id, turn, min(text) as text from conversations where role = 'assistant' and conv_id is not null and turn is not null group by all),
lv(conv_id, turn, level) as (
  select conv_id, turn, 0 from u where not exists (select 1 from u v where v.conv_id = u.conv_id and v.turn = u.turn - 2)
  union all select u.conv_id, u.turn, lv.level + 1 from lv join u on u.conv_id = lv.conv_id and u.turn = lv.turn + 2)
select u.conv_id, 'turn-' || u.turn as call_id, u.turn, lv.level,
  case when a.turn is null then 'unanswered' else 'answered' end as status, a.turn as result_turn,
  coalesce(length(u.text), 0) > 0 as valid,
  case when u.text is null then 'prompt is no string' when length(u.text) = 0 then 'prompt too short' else '' end as faults,
  '{{"arguments":{{"prompt":' || coalesce({_Q.format(x="u.text")}, 'null') || ',"turn":' || u.turn || '}},"id":"turn-' || u.turn || '","name":"respond","result":' || coalesce({_Q.format(x="a.text")}, 'null') || '}}' as canonical
from u join lv using (conv_id, turn) left join a on a.conv_id = u.conv_id and a.turn = u.turn + 1
"""

ORPHANS = """
select conv_id, 'turn-' || (turn - 1) as call_id, turn from conversations a
where role = 'assistant' and conv_id is not null and turn is not null
  and not exists (select 1 from conversations u where u.role = 'user' and u.conv_id = a.conv_id and u.turn = a.turn - 1)
"""
