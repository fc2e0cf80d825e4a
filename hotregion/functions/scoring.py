"""Monotone scores of the points inside a rectangle: as Spark aggregates, as SQL, and over windows of sorted arrays."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


class ScoreFunction:
    """by_category: points of one place differ by category, so records collapse by (x, y, cat)."""

    name = ""
    by_category = False
    submodular = True

    def column(self) -> Column:
        """Aggregate over columns w and cat."""
        raise NotImplementedError

    def scored(self, rows: DataFrame, *keys: str) -> DataFrame:
        """rows (keys, w, cat) grouped by the keys, with their score."""
        return rows.groupBy(*keys).agg(self.column().cast("long").alias("score"))

    def sql(self) -> str:
        raise NotImplementedError

    def windows(self, w: np.ndarray, cat: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Scores of the runs starts:ends of points; runs move forward."""
        raise NotImplementedError

    def of(self, w: np.ndarray, cat: np.ndarray) -> int:
        return int(self.windows(w, cat, np.array([0]), np.array([len(w)]))[0]) if len(w) else 0


@dataclass(frozen=True)
class Sum(ScoreFunction):
    name = "sum"

    def column(self):
        return F.sum("w")

    def sql(self):
        return "sum(w)::bigint"

    def windows(self, w, cat, starts, ends):
        total = np.zeros(len(w) + 1, np.int64)
        np.cumsum(w, out=total[1:])
        return total[ends] - total[starts]


@dataclass(frozen=True)
class Count(ScoreFunction):
    name = "count"

    def column(self):
        return F.count(F.lit(1))

    def sql(self):
        return "count(*)"

    def windows(self, w, cat, starts, ends):
        return (ends - starts).astype(np.int64)


class _Sliding(ScoreFunction):
    """Scores kept while a window slides over the points: what entering and leaving points change."""

    by_category = True

    def gain(self, counts: dict, cat, w: int) -> int:
        raise NotImplementedError

    def loss(self, counts: dict, cat, w: int) -> int:
        raise NotImplementedError

    def windows(self, w, cat, starts, ends):
        out = np.zeros(len(starts), np.int64)
        counts: dict = {}
        total = a = b = 0
        cats, weights = cat.tolist(), w.tolist()
        for n, (s, e) in enumerate(zip(starts.tolist(), ends.tolist())):
            while b < e:
                total += self.gain(counts, cats[b], weights[b])
                b += 1
            while a < s:
                total -= self.loss(counts, cats[a], weights[a])
                a += 1
            out[n] = total
        return out


@dataclass(frozen=True)
class Distinct(_Sliding):
    """Number of distinct categories."""

    name = "distinct"

    def column(self):
        return F.count_distinct("cat")

    def sql(self):
        return "count(distinct cat)"

    def gain(self, counts, cat, w):
        n = counts[cat] = counts.get(cat, 0) + 1
        return n == 1

    def loss(self, counts, cat, w):
        counts[cat] -= 1
        return counts[cat] == 0


@dataclass(frozen=True)
class Coverage(_Sliding):
    """Each category met pays its weight once."""

    weights: tuple[tuple[str, int], ...] = ()
    name = "coverage"

    def scored(self, rows, *keys):
        """By category first: what a task holds of a group is a row for each category."""
        paid = F.create_map(*(F.lit(v) for pair in self.weights for v in pair))
        once = rows.select(*keys, "cat").distinct()
        return once.groupBy(*keys).agg(F.sum(F.coalesce(F.try_element_at(paid, F.col("cat")), F.lit(0))).cast("long").alias("score"))

    def column(self):
        paid = F.create_map(*(F.lit(v) for pair in self.weights for v in pair))
        return F.aggregate(F.collect_set("cat"), F.lit(0).cast("long"), lambda a, c: a + F.coalesce(F.try_element_at(paid, c), F.lit(0)))

    def sql(self):
        return " + ".join(f"{int(v)} * max((cat = '{c}')::int)" for c, v in self.weights)

    def gain(self, counts, cat, w):
        n = counts[cat] = counts.get(cat, 0) + 1
        return dict(self.weights).get(cat, 0) if n == 1 else 0

    def loss(self, counts, cat, w):
        counts[cat] -= 1
        return dict(self.weights).get(cat, 0) if counts[cat] == 0 else 0


@dataclass(frozen=True)
class Saturating(_Sliding):
    """Sum over categories of their weight, at most cap each."""

    cap: int = 1
    name = "saturating"

    def scored(self, rows, *keys):
        """By category first: sums are made in part before they are moved, however many points a group has."""
        own = rows.groupBy(*keys, "cat").agg(F.sum("w").alias("w"))
        return own.groupBy(*keys).agg(F.sum(F.least(F.lit(self.cap).cast("long"), F.col("w"))).alias("score"))

    def column(self):
        kinds = F.collect_list(F.struct(F.col("cat").alias("c"), F.col("w").alias("w")))
        sums = lambda c: F.aggregate(kinds, F.lit(0).cast("long"), lambda a, p: a + F.when(p["c"].eqNullSafe(c), p["w"]).otherwise(0))
        return F.aggregate(F.collect_set("cat"), F.lit(0).cast("long"), lambda a, c: a + F.least(F.lit(self.cap).cast("long"), sums(c)))

    def sql(self):
        return f"list_sum(list_transform(list_distinct(list(cat)), lambda c: least({self.cap}, list_sum(list_transform(list({{'c': cat, 'w': w}}), lambda p: case when p.c = c then p.w else 0 end)))))::bigint"

    def gain(self, counts, cat, w):
        n = counts.get(cat, 0)
        counts[cat] = n + w
        return min(self.cap, n + w) - min(self.cap, n)

    def loss(self, counts, cat, w):
        n = counts[cat]
        counts[cat] = n - w
        return min(self.cap, n) - min(self.cap, n - w)


@dataclass(frozen=True)
class Max(ScoreFunction):
    name = "max"

    def column(self):
        return F.max("w")

    def sql(self):
        return "max(w)"

    def windows(self, w, cat, starts, ends):
        if not len(starts):
            return np.zeros(0, np.int64)
        padded = np.append(w, np.int64(0))
        both = np.stack([starts, ends], axis=1).ravel()
        out = np.maximum.reduceat(padded, both)[::2]
        return np.where(ends > starts, out, 0)


@dataclass(frozen=True)
class UserScore(ScoreFunction):
    """Any monotone function of the enclosed points' weights and categories (numpy arrays) to an integer."""

    function: Callable[[np.ndarray, np.ndarray], int] = field(default=lambda w, c: int(w.sum()))
    by_category: bool = False
    text: str = ""  # the same in SQL, if there is such a text
    name = "user"

    def sql(self):
        return self.text

    def column(self):
        from pyspark.sql.functions import pandas_udf

        own = self.function

        @pandas_udf("long")
        def score(w: pd.Series, cat: pd.Series) -> int:
            return int(own(w.to_numpy(), cat.to_numpy()))

        return score("w", "cat")

    def windows(self, w, cat, starts, ends):
        return np.array([self.function(w[s:e], cat[s:e]) if e > s else 0 for s, e in zip(starts, ends)], np.int64)


def check_monotone(score: ScoreFunction, rng: np.random.Generator, tries: int = 50) -> bool:
    """Whether the score never fell when points were added, over random sets; a guard for user functions."""
    for _ in range(tries):
        n = int(rng.integers(2, 12))
        w, cat = rng.integers(0, 9, n), np.array([str(c) for c in rng.integers(0, 4, n)], object)
        cut = int(rng.integers(1, n))
        if score.of(w[:cut], cat[:cut]) > score.of(w, cat):
            return False
    return True
