"""Simpler answers to compare with, and approximations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hotregion.functions.geometry import cell_of
from hotregion.plans import prep
from hotregion.plans.strategies import find_regions
from hotregion.spec import RegionQuery, RegionRun


def grid_hotspots(points: DataFrame, q: RegionQuery) -> DataFrame:
    """The k best cells of a fixed grid: rank, x0, y0, x1, y1, score. Placement is not free, so scores are at most the answer's."""
    top = prep.cell_stats(points, q).orderBy(F.desc("score"), "ci", "cj").limit(q.k)
    # one partition, of k rows
    rank = F.row_number().over(W.orderBy(F.desc("score"), "ci", "cj")).alias("rank")
    return top.select(rank, (F.col("ci") * q.w).alias("x0"), (F.col("cj") * q.h).alias("y0"), ((F.col("ci") + 1) * q.w).alias("x1"), ((F.col("cj") + 1) * q.h).alias("y1"), "score")


def range_aggregate(points: DataFrame, rects: DataFrame, q: RegionQuery) -> DataFrame:
    """Score and number of points of given rectangles (id, x0, y0, x1, y1; any size): an equi-join on the cells they touch, the range as residue."""
    cells = rects.select("*", F.explode(F.sequence(cell_of(F.col("x0"), q.w), cell_of(F.col("x1") - 1, q.w))).alias("ci")).select("*", F.explode(F.sequence(cell_of(F.col("y0"), q.h), cell_of(F.col("y1") - 1, q.h))).alias("cj"))
    hit = prep.with_cells(points, q.w, q.h).join(cells, ["ci", "cj"]).where((F.col("x") >= F.col("x0")) & (F.col("x") < F.col("x1")) & (F.col("y") >= F.col("y0")) & (F.col("y") < F.col("y1")))
    found = q.score.scored(hit, "id").join(hit.groupBy("id").agg(F.count(F.lit(1)).alias("n_points")), "id")
    return rects.join(found, "id", "left").select("id", "x0", "y0", "x1", "y1", F.coalesce("score", F.lit(0)).cast("long").alias("score"), F.coalesce("n_points", F.lit(0)).alias("n_points"))


def sampled(points: DataFrame, q: RegionQuery, fraction: float, seed: int = 0, **options) -> RegionRun:
    """The answer on a uniform sample, with the true scores of its rectangles; stats hold the sample's size."""
    part = prep.sample_points(points, fraction, seed)
    run = find_regions(part, q, **options)
    spark = points.sparkSession
    rects = spark.createDataFrame([(n, x, y, x + q.w, y + q.h) for n, (_, x, y) in enumerate(run.rows, 1)], "id int, x0 long, y0 long, x1 long, y1 long")
    true = range_aggregate(points, rects, q)
    run.regions = true.select(F.col("id").alias("rank"), "x0", "y0", "x1", "y1", "score")
    run.rows = [(r["score"], r["x0"], r["y0"]) for r in run.regions.orderBy("rank").collect()]
    return run


def grid(points: DataFrame, q: RegionQuery, exact: list[tuple[int, int, int]] | None = None) -> RegionRun:
    """The k best cells as an answer: disjoint, one aggregate, no search. A rectangle touches at most four cells, so under
    a subadditive score the best cell has at least a quarter of the best rectangle's score. exact: an answer to report the ratio to."""
    regions = grid_hotspots(points, q)
    rows = [(r["score"], r["x0"], r["y0"]) for r in regions.orderBy("rank").collect()]
    return RegionRun(regions, rows, {"rounds": 1} | ({"ratio": best_ratio(rows, exact)} if exact is not None else {}))


def best_ratio(found: list[tuple[int, int, int]], exact: list[tuple[int, int, int]]) -> float:
    """Total score of an answer over that of the exact one."""
    return sum(r[0] for r in found) / max(1, sum(r[0] for r in exact))


def recall(found: list[tuple[int, int, int]], exact: list[tuple[int, int, int]]) -> float:
    return len(set(found) & set(exact)) / max(1, len(exact))
