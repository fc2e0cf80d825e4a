"""Quality rules as a short-circuit cascade inside Spark SQL.

Each rule is a condition under which a document is rejected. A sample tells what a rule costs (seconds beyond cutting the
text, which all share) and how much it rejects; rules run in falling order of rejection per cost, and a CASE expression
stops at the first that rejects: what only later rules measure is then not measured. The order decides what is spent, never
which documents are kept.

Defined results: a null or empty text has no word and fails the length rule; repeated rows are judged each; a null doc_id
is kept in the result; an empty table gives an empty result (rules then run in the given order); docs' columns are
kept as they are by filter_documents.
"""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hotregion.llm.native_text import let, occurrences, repeated_words, word_array, word_lines

#: Rows that costs and rejection rates are estimated on, one of how many by a hash of doc_id, the bytes of the longest text
#: that is sampled (at most SAMPLE times as many reach the driver), and how often a row is measured.
SAMPLE, ONE_OF, LONGEST, REPEATS = 400, 8, 1 << 16, 8
#: The least that a rule is taken to cost, in seconds.
LEAST_COST = 1e-3


def measures(text: Column, words: Column, lines: Column) -> dict[str, Column]:
    """What rules are made of. words and lines are columns, so that each text is cut once."""
    return {
        "n_words": F.size(words).cast("long"),
        "word_chars": F.length(F.array_join(words, "")).cast("long"),
        "n_symbols": occurrences(text, "#*$%&|<>"),
        "n_dup_lines": (F.size(lines) - F.size(F.array_distinct(lines))).cast("long"),
        "n_repeat_words": repeated_words(words),
        "n_lines": F.size(lines).cast("long"),
        "n_capitals": occurrences(text, "A-Z"),
        "n_shouts": occurrences(text, "!"),
    }


#: Rejecting conditions over measures: name, SQL. The first two are the base.
BASE = {"too_short": "n_words < 50", "repetitive": "100 * n_repeat_words > 50 * n_words"}
RULES = BASE | {
    "symbols": "5 * n_symbols > n_words",
    "repeated_lines": "2 * n_dup_lines > n_lines",
    "word_length": "word_chars < 2 * n_words or word_chars > 15 * n_words",
    "capitals": "2 * n_capitals > word_chars",
    "shouting": "2 * n_shouts > n_words",
}


def cut(docs: DataFrame) -> DataFrame:
    """doc_id, text and its words and lines."""
    return docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text")).select("doc_id", "text", word_array(F.col("text")).alias("words"), word_lines(F.col("text")).alias("lines"))


def condition(rule: str, of: dict[str, Column]) -> Column:
    """The rule's SQL with its measures put in, so that only those are evaluated."""
    names = sorted((n for n in of if n in rule), key=len, reverse=True)
    own = F.struct(*(of[n].alias(n) for n in names))
    return let(own, lambda m: _over(rule, names, m))


def _over(rule: str, names: list[str], m: Column) -> Column:
    """A small reader of rules: terms `a * name`, joined by < or > and by or."""

    def term(x: str) -> Column:
        parts = [p.strip() for p in x.split("*")]
        value = F.lit(1).cast("long")
        for p in parts:
            value = value * (m[p] if p in names else F.lit(int(p)))
        return value

    total = None
    for one in rule.split(" or "):
        left, sign, right = (one.partition("<") if "<" in one else one.partition(">"))
        test = term(left) < term(right) if sign == "<" else term(left) > term(right)
        total = test if total is None else total | test
    return total


def sampled(docs: DataFrame, sample: int) -> list:
    """Rows (doc_id, text): by a hash of doc_id, or any where that gives few."""
    short = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where(F.coalesce(F.octet_length("text"), F.lit(0)) <= LONGEST)
    rows = short.where(F.pmod(F.xxhash64("doc_id"), F.lit(ONE_OF)) == 0).take(sample)
    return rows if len(rows) > sample // 4 else short.take(sample)


def plan_order(docs: DataFrame, rules: dict[str, str] = RULES, sample: int = SAMPLE) -> list[tuple[str, float, float]]:
    """(rule, share rejected, seconds beyond cutting) in the order to run them: falling rejection per cost, estimated on a sample."""
    rows = sampled(docs, sample)
    if not rows:
        return [(name, 0.0, 0.0) for name in rules]
    held = docs.sparkSession.createDataFrame(rows, "doc_id long, text string").coalesce(1).withColumn("again", F.explode(F.sequence(F.lit(1), F.lit(REPEATS))))
    of = measures(F.col("text"), F.col("words"), F.col("lines"))

    def timed(value: Column) -> tuple[float, float]:
        test, seconds, total = cut(held).agg(F.sum(value)), [], 0.0
        for _ in range(2):
            began = time.perf_counter()
            total = float(test.first()[0] or 0)
            seconds.append(time.perf_counter() - began)
        return total, min(seconds)

    shared = timed(F.size("words") + F.size("lines"))[1]
    found = []
    for name, rule in rules.items():
        rejected, seconds = timed(F.when(condition(rule, of), 1).otherwise(0) + F.when(F.size("words") + F.size("lines") < 0, 1).otherwise(0))
        found.append((name, rejected / len(rows) / REPEATS, max(seconds - shared, LEAST_COST)))
    return sorted(found, key=lambda x: (-x[1] / x[2], x[0]))


def first_failure(order: list[str], of: dict[str, Column], rules: dict[str, str] = RULES) -> Column:
    """The first rule, in this order, that rejects; null: none does. Later rules aren't evaluated."""
    out = None
    for name in order:
        test = condition(rules[name], of)
        out = F.when(test, F.lit(name)) if out is None else out.when(test, F.lit(name))
    return out if out is not None else F.lit(None).cast("string")


def filter_documents(docs: DataFrame, rules: dict[str, str] = RULES, order: list[str] | None = None) -> DataFrame:
    """The rows of docs that no rule rejects, columns as they were; measures are made only as far as the cascade gets.

    One condition that adds no column: the text is cut once, and the cascade runs over the pieces.
    """
    order = order or [name for name, *_ in plan_order(docs, rules)]
    text = F.col("text").cast("string")
    pieces = F.struct(word_array(text).alias("words"), word_lines(text).alias("lines"))
    return docs.where(let(pieces, lambda p: first_failure(order, measures(text, p["words"], p["lines"]), rules).isNull()))


#: Measures that judged returns, or that cost nothing beside these; all others are made inside the cascade.
RETURNED = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")


def judged(docs: DataFrame, rules: dict[str, str] = RULES) -> DataFrame:
    """doc_id, the base measures, base_failed and kept of every row.

    The base measures are made for every row, as they are returned; a rule that needs another measure makes it where the cascade reaches it.
    """
    order = [name for name, *_ in plan_order(docs, rules)]
    raw = measures(F.col("text"), F.col("words"), F.col("lines"))
    measured = cut(docs).select("doc_id", "text", *(raw[n].alias(n) for n in RETURNED))
    of = {n: F.col(n) if n in RETURNED else c for n, c in raw.items()}
    failed = F.expr(" or ".join(f"({r})" for r in BASE.values()))
    kept = F.when(failed, F.lit(False)).when(first_failure([n for n in order if n not in BASE], of, rules).isNotNull(), F.lit(False)).otherwise(F.lit(True))
    return measured.select("doc_id", *RETURNED[:5], failed.alias("base_failed"), kept.alias("kept"))


ORACLE = r"""
with cut as (
  select doc_id, coalesce(text, '') as text,
    list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') as words,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) as lines
  from documents),
grams as (
  select doc_id, i, words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] as gram
  from (select doc_id, words, unnest(range(1, greatest(len(words) - 1, 1)::bigint)) as i from cut) t),
twice as (select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, gram) as c from grams) t where c > 1),
covered as (select doc_id, count(distinct i + k) as n from twice, (values (0), (1), (2)) as s(k) group by doc_id),
m as (
  select cut.doc_id, len(words)::bigint as n_words, length(array_to_string(words, ''))::bigint as word_chars,
    (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
    (len(lines) - len(list_distinct(lines)))::bigint as n_dup_lines, coalesce(n, 0)::bigint as n_repeat_words,
    len(lines) as n_lines,
    length(text) - length(regexp_replace(text, '[A-Z]', '', 'g')) as n_capitals,
    length(text) - length(regexp_replace(text, '!', '', 'g')) as n_shouts
  from cut left join covered on cut.doc_id = covered.doc_id)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  (n_words < 50 or 100 * n_repeat_words > 50 * n_words) as base_failed,
  not (n_words < 50 or 100 * n_repeat_words > 50 * n_words or 5 * n_symbols > n_words or 2 * n_dup_lines > n_lines
    or word_chars < 2 * n_words or word_chars > 15 * n_words or 2 * n_capitals > word_chars or 2 * n_shouts > n_words) as kept
from m
"""
