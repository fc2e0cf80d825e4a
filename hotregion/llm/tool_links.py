"""Tool-call linking for chat formatting, inside Spark SQL.

Calls and results are joined by (conversation, identifier). A call may name an earlier call it builds on; a call's level is
the number of calls below it, found by pointer doubling (each round joins every unfinished call with the one its pointer
has reached, so a chain of n calls takes log2(n) equi-joins and no conversation is ever gathered); a result stands one
step after its call. Ordering rows by (level, step, turn) is a topological order. Arguments are checked against the
tool's schema, and messages are written as canonical JSON (keys sorted, no blanks).

Statuses of calls: ok, bad_json, unknown_tool, bad_arguments, unlinked (no result), missing_parent, cycle, duplicate. Of
results: ok, unlinked (no call), duplicate. The first that applies in the order duplicate, cycle, missing_parent,
bad_json, unknown_tool, bad_arguments, unlinked is given.

Defined results: rows without a conversation or identifier are unlinked; of repeated identifiers the row of the smallest
turn (then the smallest content) counts and the others are duplicates; null arguments are bad_json; null content is
written as null; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hotregion.llm.shared import Staged

#: Variant type names that a schema's type allows.
KINDS = {"string": ("STRING",), "integer": ("BIGINT",), "number": ("BIGINT", "DOUBLE", "DECIMAL"), "boolean": ("BOOLEAN",), "object": ("OBJECT",), "array": ("ARRAY",)}


def arguments_fault(name: Column, arguments: Column, tools: dict[str, dict]) -> Column:
    """null, bad_json, unknown_tool or bad_arguments. A tool: {"required": [...], "properties": {key: {"type", "minimum", "maximum", "maxLength"}}}."""
    value = F.try_parse_json(arguments)
    bad = F.lit(False)
    for tool, schema in tools.items():
        wrong = F.schema_of_variant(value).startswith("OBJECT") == F.lit(False)
        keys = F.map_keys(F.try_variant_get(value, "$", "map<string,variant>"))
        wrong = wrong | (F.size(F.array_except(keys, F.array(*(F.lit(k) for k in schema["properties"])))) > 0)
        for key in schema.get("required", []):
            wrong = wrong | ~F.array_contains(keys, key)
        for key, rule in schema["properties"].items():
            own = F.try_variant_get(value, f"$['{key}']", "variant")
            kind = F.schema_of_variant(own)
            there = F.array_contains(keys, key)
            fits = F.lit(False)
            for k in KINDS[rule["type"]]:
                fits = fits | kind.startswith(k)
            number = F.try_variant_get(value, f"$['{key}']", "double")
            if "minimum" in rule:
                fits = fits & (number >= rule["minimum"])
            if "maximum" in rule:
                fits = fits & (number <= rule["maximum"])
            if "maxLength" in rule:
                fits = fits & (F.length(F.try_variant_get(value, f"$['{key}']", "string")) <= rule["maxLength"])
            wrong = wrong | (there & ~F.coalesce(fits, F.lit(False)))
        bad = bad | ((name == tool) & F.coalesce(wrong, F.lit(True)))
    return F.when(value.isNull(), "bad_json").when(F.coalesce(~name.isin(list(tools)), F.lit(True)), "unknown_tool").when(bad, "bad_arguments")


def levels(calls: DataFrame, staged: Staged) -> DataFrame:
    """(conv_id, call_id, level, fault) of unique calls (conv_id, call_id, after): fault is null, missing_parent or cycle (level null).

    A call below a missing one counts from it. Rounds end when every pointer has reached a call without a parent; a pointer
    that is still on its way after as many doublings as the calls allow goes round in a circle.
    """
    parents = calls.select("conv_id", F.col("call_id").alias("after"), F.lit(True).alias("there"))
    start = calls.select("conv_id", "call_id", "after").join(parents, ["conv_id", "after"], "left")
    at = staged.write(
        start.select("conv_id", "call_id", F.when(F.col("there"), F.col("after")).alias("up"), F.when(F.col("there"), 1).otherwise(0).cast("long").alias("level"), (F.col("after").isNotNull() & F.col("there").isNull()).alias("missing"))
    )
    open_calls = at.where("up is not null").count()
    reach = 1
    while open_calls and reach <= open_calls:
        ahead = at.select("conv_id", F.col("call_id").alias("up"), F.col("up").alias("next"), F.col("level").alias("more"))
        moved = at.where("up is not null").join(ahead, ["conv_id", "up"])
        done = at.where("up is null")
        at = staged.write(moved.select("conv_id", "call_id", F.col("next").alias("up"), (F.col("level") + F.col("more")).alias("level"), "missing").unionByName(done))
        reach *= 2
        if not at.where("up is not null").limit(1).count():
            break
    circle = F.col("up").isNotNull()
    return at.select("conv_id", "call_id", F.when(~circle, F.col("level")).alias("level"), F.when(circle, "cycle").when(F.col("missing"), "missing_parent").alias("fault"))


def _first(rows: DataFrame, content: str) -> DataFrame:
    """rows with again: whether a row repeats the identifier of an earlier one. Only rows of repeated identifiers are ranked."""
    first = rows.groupBy("conv_id", "call_id").agg(F.count("*").alias("rows"))
    alone = rows.join(first.where("rows = 1").select("conv_id", "call_id"), ["conv_id", "call_id"], "left_semi").withColumn("again", F.lit(False))
    many = rows.join(first.where("rows > 1").select("conv_id", "call_id"), ["conv_id", "call_id"], "left_semi")
    ranked = many.withColumn("again", F.row_number().over(W.partitionBy("conv_id", "call_id").orderBy("turn", content)) > 1)
    loose = rows.where("conv_id is null or call_id is null").withColumn("again", F.lit(False))
    return alone.unionByName(ranked).unionByName(loose)


def link(calls: DataFrame, results: DataFrame, tools: dict[str, dict]) -> DataFrame:
    """One row for each call (step 0) and result (step 1): conv_id, turn, call_id, step, level, status, message.

    calls: conv_id, turn, call_id, name, arguments (JSON), after (call_id or null); results: conv_id, turn, call_id, content.
    """
    staged = Staged(calls.sparkSession, "links")
    calls = _first(calls.select("conv_id", "turn", "call_id", "name", "arguments", "after"), "arguments")
    results = _first(results.select("conv_id", "turn", "call_id", "content"), "content")
    usable = "conv_id is not null and call_id is not null and not again"
    level = levels(calls.where(usable), staged)
    answered = results.where(usable).select("conv_id", "call_id", F.lit(True).alias("answered"))
    left = calls.join(level, ["conv_id", "call_id"], "left").join(answered, ["conv_id", "call_id"], "left")
    status = F.when(F.col("again"), "duplicate").otherwise(F.coalesce(F.col("fault"), arguments_fault(F.col("name"), F.col("arguments"), tools), F.when(F.col("answered").isNull(), "unlinked"), F.lit("ok")))
    canonical = lambda *fields: F.to_json(F.struct(*fields), {"ignoreNullFields": "false"})
    arguments = F.to_json(F.try_parse_json("arguments"))
    message = F.concat(F.lit('{"arguments":'), F.coalesce(arguments, F.lit("null")), F.lit(","), F.substring(canonical(F.col("call_id").alias("id"), F.col("level"), F.col("name"), F.lit("tool_call").alias("type")), 2, 1 << 30))
    first = left.select("conv_id", "turn", "call_id", F.lit(0).alias("step"), "level", status.alias("status"), message.alias("message"))
    known = calls.where(usable).select("conv_id", "call_id", F.lit(True).alias("called")).join(level.select("conv_id", "call_id", "level"), ["conv_id", "call_id"])
    right = results.join(known, ["conv_id", "call_id"], "left")
    status = F.when(F.col("again"), "duplicate").when(F.col("called").isNull(), "unlinked").otherwise("ok")
    second = right.select("conv_id", "turn", "call_id", F.lit(1).alias("step"), "level", status.alias("status"), canonical(F.col("content"), F.col("call_id").alias("id"), F.col("level"), F.lit("tool_result").alias("type")).alias("message"))
    return first.unionByName(second)


#: The tool that a conversation's user turns are read as calls of.
TOOLS = {"answer": {"required": ["chars", "question"], "properties": {"question": {"type": "string", "maxLength": 400}, "chars": {"type": "integer", "minimum": 1}}}}


def from_conversations(table: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results that a table of turns holds: each user turn calls `answer` and builds on the user turn two before it;
    each assistant turn is the result of the turn before it."""
    own = table.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.col("role"), F.coalesce("text", F.lit("")).alias("text"))
    name = lambda back: F.concat(F.lit("call-"), (F.col("turn") - back).cast("string"))
    users = own.where("role = 'user'")
    # the turn two before, if a user's, by an equi-join on the shifted turn
    before = users.select("conv_id", (F.col("turn") + 2).alias("turn")).distinct().withColumn("follows", F.lit(True))
    arguments = F.to_json(F.struct(F.col("text").alias("question"), F.length("text").alias("chars")))
    calls = users.join(before, ["conv_id", "turn"], "left").select("conv_id", "turn", name(0).alias("call_id"), F.lit("answer").alias("name"), arguments.alias("arguments"), F.when(F.col("follows"), name(2)).alias("after"))
    results = own.where("role = 'assistant'").select("conv_id", "turn", name(1).alias("call_id"), F.col("text").alias("content"))
    return calls, results


ORACLE = """
with own as (select conv_id, turn, role, coalesce(text, '') as text from conversations),
users as (select *, turn - 2 * row_number() over (partition by conv_id order by turn) as island_even from own where role = 'user'),
chain as (select *, row_number() over (partition by conv_id, island_even order by turn) - 1 as level from users),
answers as (select * from own where role = 'assistant'),
calls as (
  select c.conv_id, c.turn, 'call-' || c.turn as call_id, 0 as step, c.level,
    case when length(c.text) not between 1 and 400 then 'bad_arguments' when a.turn is null then 'unlinked' else 'ok' end as status,
    '{"arguments":{"chars":' || length(c.text) || ',"question":' || to_json(c.text) || '},"id":"call-' || c.turn || '","level":' || c.level || ',"name":"answer","type":"tool_call"}' as message
  from chain c left join answers a on a.conv_id = c.conv_id and a.turn = c.turn + 1),
results as (
  select a.conv_id, a.turn, 'call-' || (a.turn - 1) as call_id, 1 as step, c.level,
    case when c.turn is null then 'unlinked' else 'ok' end as status,
    '{"content":' || to_json(a.text) || ',"id":"call-' || (a.turn - 1) || '","level":' || coalesce(c.level::varchar, 'null') || ',"type":"tool_result"}' as message
  from answers a left join chain c on c.conv_id = a.conv_id and c.turn = a.turn - 1)
select * from calls union all select * from results
"""
