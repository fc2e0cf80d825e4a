"""SQL surface: point views, scalar functions, a table function for one tile's regions, and answers as views."""

from __future__ import annotations

from itertools import islice

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from hotregion.plans.local_search import Accepted, TileSearch
from hotregion.plans.strategies import find_regions
from hotregion.sources.carriers import CARRIERS
from hotregion.spec import RegionQuery
from hotregion.storage import ship


@udtf(returnType="tile_id long, rank int, x0 long, y0 long, score long")
class TileRegions:
    """The k best disjoint regions anchored anywhere among one tile's points: hot_tile_regions(w, h, k, TABLE(...) PARTITION BY tile_id).

    The table's columns are tile_id, x, y, w. These are a tile's own lists; answers over all tiles come from hot_regions().
    """

    def __init__(self):
        self.rows: list[tuple[int, int, int]] = []
        self.tile, self.query = None, None

    def eval(self, w: int, h: int, k: int, row):
        self.query = (w, h, k)
        self.tile = row["tile_id"]
        self.rows.append((row["x"], row["y"], row["w"]))

    def terminate(self):
        if not self.rows:
            return
        q = RegionQuery(*self.query)
        x, y, w = (np.array(c, np.int64) for c in zip(*self.rows))
        search = TileSearch(x, y, w, np.zeros(len(x), np.int8), q)
        for n, (s, a, b) in enumerate(islice(search.admissible(Accepted(q)), q.k), 1):
            yield self.tile, n, a, b, s


@udtf(returnType="tile_x long, tile_y long, is_halo boolean")
class HaloCopies:
    """The tiles (of wp x hp, from the origin) that need a point for rectangles of w x h: halo_copies(x, y, wp, hp, w, h), by LATERAL."""

    def eval(self, x: int, y: int, wp: int, hp: int, w: int, h: int):
        i, j = x // wp, y // hp
        for a in (0, 1) if x - i * wp < w else (0,):
            for b in (0, 1) if y - j * hp < h else (0,):
                yield i - a, j - b, bool(a or b)


@pandas_udf("long")
def rect_overlap_area(ax: pd.Series, ay: pd.Series, bx: pd.Series, by: pd.Series, w: pd.Series, h: pd.Series) -> pd.Series:
    """Area that two w x h rectangles share."""
    return (w - (ax - bx).abs()).clip(lower=0) * (h - (ay - by).abs()).clip(lower=0)


def register(spark: SparkSession, sf_dir: str | None = None) -> None:
    """Register the functions, and with a data folder the point views (ev_points and so on)."""
    ship(spark)
    spark.udtf.register("hot_tile_regions", TileRegions)
    spark.udtf.register("halo_copies", HaloCopies)
    spark.udf.register("rect_overlap_area", rect_overlap_area)
    for name, carrier in CARRIERS.items() if sf_dir else ():
        carrier.points(spark, sf_dir).createOrReplaceTempView(f"{name}_points")


def hot_regions(spark: SparkSession, view: str, w: int, h: int, k: int, into: str | None = None, strategy: str = "auto", **options) -> DataFrame:
    """The answer over a view of points (x, y, w, cat), also as a view if named."""
    run = find_regions(spark.table(view), RegionQuery(w, h, k), strategy, **options)
    if into:
        run.regions.createOrReplaceTempView(into)
    return run.regions
