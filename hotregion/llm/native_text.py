"""Text measures as column expressions, for the operators that stay inside Spark SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

BLANK = r"[\x20\x09-\x0D]+"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body with value evaluated once a row, however often body uses it (also inside lambdas)."""
    return F.transform(F.array(value), body)[0]


def word_array(text: Column) -> Column:
    """Maximal runs without 0x20 and 0x09-0x0D; null: none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), BLANK), "")


def occurrences(text: Column, characters: str) -> Column:
    """How many characters of the class (a regular expression's brackets' inside) a text has; all must be ASCII."""
    whole = F.coalesce(text, F.lit(""))
    return (F.octet_length(whole) - F.octet_length(F.regexp_replace(whole, f"[{characters}]", ""))).cast("long")


def word_lines(text: Column) -> Column:
    """Lines that have a word."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda line: line.rlike(r"[^\x20\x09-\x0D]"))


def repeated_words(words: Column, size: int = 3) -> Column:
    """Words of an array that lie in a window of `size` words found twice or more in it.

    Windows are sorted with their places, so equal ones are neighbours: n log n for any text, and nothing if all differ.
    """

    def counted(w: Column) -> Column:
        grams = F.transform(F.sequence(F.lit(1), F.size(w) - (size - 1)), lambda i: F.concat_ws(" ", *(F.element_at(w, i + k) for k in range(size))))
        return let(grams, lambda g: F.when(F.size(F.array_distinct(g)) == F.size(g), F.lit(0)).otherwise(covered(g)))

    def covered(grams: Column) -> Column:
        placed = F.sort_array(F.transform(grams, lambda g, i: F.struct(g.alias("g"), i.alias("i"))))
        return let(placed, lambda p: joined(F.sort_array(F.transform(F.filter(F.sequence(F.lit(0), F.size(p) - 1), lambda j: same(p, j, j - 1) | same(p, j, j + 1)), lambda j: p[j]["i"]))))

    def same(p: Column, j: Column, k: Column) -> Column:
        return F.coalesce(F.when((k >= 0) & (k < F.size(p)), p[j]["g"] == p[k]["g"]), F.lit(False))

    def joined(places: Column) -> Column:
        start = F.struct(F.lit(-size).alias("last"), F.lit(0).alias("total"))
        step = lambda acc, x: F.struct(x.alias("last"), (acc["total"] + F.least(F.lit(size), x - acc["last"])).alias("total"))
        return F.aggregate(places, start, step, lambda acc: acc["total"])

    return F.when(F.size(words) >= size, let(words, counted)).otherwise(F.lit(0)).cast("long")
