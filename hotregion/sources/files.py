"""Points and answers in files: readers with the points' schema, and layouts clustered by tile."""

from __future__ import annotations

import json
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hotregion.plans.tiling import StoredTiles, TileLayout, assign, replicate
from hotregion.spec import POINTS
from hotregion.storage import read_text, write_text

FORMATS = ("parquet", "orc", "csv", "json")


def read_points(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Points of a folder; text forms need no inference, their schema is the points'."""
    if form not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    reader = spark.read.schema(POINTS)
    return (reader.option("header", True) if form == "csv" else reader).format(form).load(path)


def write_points(points: DataFrame, path: str, form: str = "parquet", mode: str = "overwrite") -> None:
    writer = points.select("x", "y", "w", "cat").write.mode(mode)
    (writer.option("header", True) if form == "csv" else writer).format(form).save(path)


def write_tiled(points: DataFrame, path: str, layout: TileLayout, w: int, h: int, files: int, coarse: int = 8, ring: str = "stats") -> StoredTiles:
    """Points with their copies for neighbours up to w x h, range-partitioned by tile and foldered by the tile number's high bits."""
    layout = layout.snap(w, h).over(points)
    tiles = replicate(points, layout, w, h, ring).withColumn("coarse", F.shiftright("tile_id", coarse))
    tiles.repartitionByRange(files, "coarse", "tile_id").sortWithinPartitions("tile_id").write.mode("overwrite").partitionBy("coarse").parquet(f"{path}/tiles")
    note = {"layout": asdict(layout), "w": w, "h": h, "ring": ring}
    write_text(points.sparkSession, f"{path}/layout.json", json.dumps(note))
    return read_tiled(points.sparkSession, path)


def read_tiled(spark: SparkSession, path: str, coarse: list[int] | None = None) -> StoredTiles:
    """A stored tiling, which strategies take in the place of points; only the named folders if given."""
    note = json.loads(read_text(spark, f"{path}/layout.json"))
    df = spark.read.parquet(f"{path}/tiles")
    return StoredTiles(spark, df if coarse is None else df.where(F.col("coarse").isin(coarse)), TileLayout(**note["layout"]), note["w"], note["h"], note["ring"])


def save_bucketed(points: DataFrame, name: str, layout: TileLayout, buckets: int) -> None:
    """A table bucketed by tile, so that later work by tile needs no shuffle."""
    assign(points, layout).write.mode("overwrite").bucketBy(buckets, "tile_id").sortBy("tile_id").saveAsTable(name)


def grid_points(spark: SparkSession, n: int, side: int) -> DataFrame:
    """n generated points on a side x side lattice, for trials without data."""
    return spark.range(n).select(F.pmod("id", F.lit(side)).alias("x"), F.pmod(F.floor(F.col("id") / side), F.lit(side)).cast("long").alias("y"), (F.pmod(F.xxhash64("id"), F.lit(9)) + 1).alias("w"), F.lit(None).cast("string").alias("cat"))
