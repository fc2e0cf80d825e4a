"""Points from records, query-sized grid cells, and bounds that let most of the data go before it is moved."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hotregion.functions.geometry import cell_of
from hotregion.functions.overlap import Disjoint
from hotregion.spec import RegionQuery


def collapse(records: DataFrame, weight: str = "sum", by_category: bool = False) -> DataFrame:
    """One point for each location (and category): weight sum adds up w, count counts records; null coordinates go, null weights are 0."""
    keys = ["x", "y", *(["cat"] if by_category else [])]
    w = F.count(F.lit(1)) if weight == "count" else F.coalesce(F.sum("w"), F.lit(0))
    kept = records.where("x is not null and y is not null")
    out = kept.groupBy(*keys).agg(w.cast("long").alias("w"), *([] if by_category else [F.min("cat").alias("cat")]))
    return out.select("x", "y", "w", "cat")


def validate(points: DataFrame) -> DataFrame:
    """points with the contract's types; a negative weight fails the query (scores must be monotone)."""
    w = F.coalesce(F.col("w").cast("long"), F.lit(0))
    checked = F.when(w < 0, F.raise_error(F.lit("negative weight")).cast("long")).otherwise(w)
    return points.where("x is not null and y is not null").select(F.col("x").cast("long").alias("x"), F.col("y").cast("long").alias("y"), checked.alias("w"), F.col("cat").cast("string").alias("cat"))


def with_cells(points: DataFrame, w: int, h: int) -> DataFrame:
    return points.withColumns({"ci": cell_of(F.col("x"), w), "cj": cell_of(F.col("y"), h)})


def cell_stats(points: DataFrame, q: RegionQuery) -> DataFrame:
    """(ci, cj, score) of every cell that has a point."""
    return q.score.scored(with_cells(points, q.w, q.h), "ci", "cj")


def cell_bounds(stats: DataFrame, block: str = "2x2", anchors: bool = False) -> DataFrame:
    """(ci, cj, bound): the sum of scores of the cells that a rectangle anchored in (2x2) or centred in (3x3) the cell may touch.

    anchors: only cells in which a supported rectangle can be anchored (a point beside and a point above it, or one within).
    """
    shifts = [(a, b) for a in (0, 1) for b in (0, 1)] if block == "2x2" else [(a, b) for a in (-1, 0, 1) for b in (-1, 0, 1)]
    to = F.explode(F.array(*(F.struct((F.col("ci") - a).alias("ci"), (F.col("cj") - b).alias("cj")) for a, b in shifts)))
    out = stats.select(to.alias("c"), "ci", "cj", "score").select("c", (F.col("ci") - F.col("c.ci")).alias("a"), (F.col("cj") - F.col("c.cj")).alias("b"), "score").groupBy("c.ci", "c.cj")
    if not anchors:
        return out.agg(F.sum("score").alias("bound"))
    held = out.agg(F.sum("score").alias("bound"), F.bool_or(F.col("a") + F.col("b") == 0).alias("own"), F.bool_or((F.col("a") == 1) & (F.col("b") == 0)).alias("beside"), F.bool_or((F.col("a") == 0) & (F.col("b") == 1)).alias("above"))
    return held.where("own or (beside and above)").select("ci", "cj", "bound")


def sample_points(points: DataFrame, fraction: float, seed: int = 0) -> DataFrame:
    """A repeatable uniform sample by a hash of the place."""
    return points.where(F.pmod(F.xxhash64("x", "y", F.lit(seed)), F.lit(1_000_000)) < int(fraction * 1_000_000))


def prune_threshold(stats: DataFrame, k: int) -> int:
    """A score that at least k disjoint rectangles reach: the (4k - 3)-th best cell of the best of the four parity classes.

    Cells of one class are so far apart that their rectangles stay disjoint even when slid onto supported anchors, and a
    rectangle overlaps at most four disjoint ones. Each class takes a top-k; at most 4 * (4k - 3) rows reach the driver.
    """
    need = 4 * k - 3
    classes = [stats.where((F.pmod("ci", F.lit(2)) == a) & (F.pmod("cj", F.lit(2)) == b)).orderBy(F.desc("score")).limit(need).select(F.lit(2 * a + b).alias("of"), "score") for a in (0, 1) for b in (0, 1)]
    scores: dict[int, list[int]] = {}
    for r in classes[0].unionByName(classes[1]).unionByName(classes[2]).unionByName(classes[3]).collect():
        scores.setdefault(r["of"], []).append(r["score"])
    return max((min(s) for s in scores.values() if len(s) == need), default=0)


def prunable(q: RegionQuery) -> bool:
    """Whether cells' own scores tell which points no answer encloses."""
    return type(q.overlap) is Disjoint and q.universe != "continuum" and q.score.name != "user"


def prune_cold(points: DataFrame, q: RegionQuery) -> DataFrame:
    """Only the points that an answer's rectangle can enclose: those of blocks whose bound reaches the threshold."""
    return pruned(points, q)[0]


def pruned(points: DataFrame, q: RegionQuery) -> tuple[DataFrame, int]:
    """prune_cold's points, and the score that every answer reaches."""
    if q.k < 1:
        return points, 0
    stats = cell_stats(points, q)
    least = prune_threshold(stats, q.k)
    hot = cell_bounds(stats).where(F.col("bound") >= least)
    needed = hot.select(F.explode(F.array(*(F.struct((F.col("ci") + a).alias("ci"), (F.col("cj") + b).alias("cj")) for a in (0, 1) for b in (0, 1)))).alias("c")).select("c.ci", "c.cj").distinct()
    return with_cells(points, q.w, q.h).join(needed, ["ci", "cj"], "left_semi").select(*points.columns), least


def rank_key(score: Column | str = "score", x: Column | str = "x", y: Column | str = "y") -> Column:
    """Struct that sorts in rank order: best score, then smallest x, then smallest y."""
    return F.struct((-F.col(score) if isinstance(score, str) else -score).alias("s"), (F.col(x) if isinstance(x, str) else x).alias("x"), (F.col(y) if isinstance(y, str) else y).alias("y"))
