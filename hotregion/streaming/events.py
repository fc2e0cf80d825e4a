"""Event-time statistics and continuous answers over a stream of event records (event_id, ts, user_id, x, y, w, cat).

Answers are kept current with a micro-batch function over a deduplicated stream (each event_id counts once within the
watermark; later rows are dropped and counted by Spark): a batch's points are appended to those in a folder, the tiles that
they touch are searched again, all other tiles keep their lists, and the ledgers are merged to the answer. Everything that
the next batch needs stands in the folder under the batch's number, so that a restart goes on where the last batch ended and
a batch that is tried again changes nothing.
"""

from __future__ import annotations

import json
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hotregion.functions.geometry import cell_of
from hotregion.plans import prep, strategies, workers
from hotregion.plans.tiling import TileLayout, replicate
from hotregion.spec import RegionQuery
from hotregion.storage import delete, names, read_text, ship, write_text


def read_events(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """A file stream of the events table's Parquet files, as records."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    e = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return records(e)


def records(events: DataFrame) -> DataFrame:
    ts = F.col("ts").cast("timestamp")
    x = F.timestamp_diff("SECOND", F.lit("2024-01-01 00:00:00").cast("timestamp"), ts)
    return events.select("event_id", ts.alias("ts"), "user_id", x.alias("x"), F.round(F.col("value") * 100).cast("long").alias("y"), F.lit(1).cast("long").alias("w"), F.col("event_type").alias("cat"))


def once(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event_id once within the watermark; rows later than it are dropped (numRowsDroppedByWatermark of the query's progress)."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def tumbling_cells(stream: DataFrame, q: RegionQuery, window: str = "1 day", late: str = "1 hour") -> DataFrame:
    cells = stream.withWatermark("ts", late).groupBy(F.window("ts", window).alias("t"), cell_of(F.col("x"), q.w).alias("ci"), cell_of(F.col("y"), q.h).alias("cj"))
    return cells.agg(F.sum("w").alias("score")).select(F.col("t.start").alias("start"), "ci", "cj", "score")


def sliding_counts(stream: DataFrame, window: str = "6 hours", step: str = "1 hour", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.window("ts", window, step).alias("t")).agg(F.count(F.lit(1)).alias("n")).select(F.col("t.start").alias("start"), "n")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("t")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("t.start").alias("start"), "n")


def running_cells(stream: DataFrame, q: RegionQuery) -> DataFrame:
    """Each cell's total so far, sent whenever it changes: a keyed state with one number."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def update(key: tuple, batches, state: GroupState):
        total = (state.get[0] if state.exists else 0) + sum(int(b["w"].sum()) for b in batches)
        state.update((total,))
        yield pd.DataFrame({"ci": [key[0]], "cj": [key[1]], "score": [total]})

    ship(stream.sparkSession)
    keyed = stream.select(cell_of(F.col("x"), q.w).alias("ci"), cell_of(F.col("y"), q.h).alias("cj"), "w")
    return keyed.groupBy("ci", "cj").applyInPandasWithState(update, "ci long, cj long, score long", "total long", "update", GroupStateTimeout.NoTimeout)


class Maintainer:
    """A foreachBatch function that keeps the k best regions of all points seen, with its state in a folder.

    folder/points/N: a batch's points with their copies for neighbours, or those of several batches put together;
    folder/lists/N: all tiles' lists after batch N; folder/state.json: the last batch done, the parts of points, the answer.
    The layout's range must hold all points to come. The policy is disjoint and the universe aligned.
    """

    def __init__(self, spark: SparkSession, q: RegionQuery, layout: TileLayout, on_answer: Callable[[int, list[tuple[int, int, int]]], None], folder: str, ask: int | str = "auto", peer: str = "cells", base: int = 8, together: int = 16):
        """together: parts of points that are put into one."""
        ship(spark)
        self.spark, self.q, self.layout, self.on_answer = spark, q, layout.snap(q.w, q.h), on_answer
        self.folder, self.ask, self.peer, self.base, self.together = folder.rstrip("/"), strategies.safe_ask(ask, q), peer, base, together
        self.state: dict = {"batch": -1, "parts": [], "lists": None, "rows": []}
        if "state.json" in names(spark, self.folder):
            self.state = json.loads(read_text(spark, f"{self.folder}/state.json"))
        self.searched = 0

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number > self.state["batch"]:
            self._take(batch, number)
        if number == self.state["batch"]:
            self.on_answer(number, [tuple(r) for r in self.state["rows"]])

    def _take(self, batch: DataFrame, number: int) -> None:
        q, lay = self.q, self.layout
        points = prep.validate(batch)
        i, j = cell_of(F.col("x"), lay.wp), cell_of(F.col("y"), lay.hp)
        inside = (i > lay.i0) & (i <= lay.i1) & (j > lay.j0) & (j <= lay.j1)
        points = points.withColumn("x", F.when(inside, F.col("x")).otherwise(F.raise_error(F.lit("a point lies outside the layout")).cast("long")))
        fresh = self._collapsed(replicate(points, lay, q.w, q.h, "stats"))
        part = self._write(fresh, f"points/{number}")
        dirty = self._read(part, POINTS).select("tile_id").distinct()
        parts, old = [*self.state["parts"], part], []
        lists = self._search(parts, self.ask, [], dirty)
        if self.state["lists"]:
            lists = lists.unionByName(self._read(self.state["lists"], workers.LIST).join(dirty, "tile_id", "left_anti"))
        kept = self._write(lists, f"lists/{number}")
        if len(parts) >= self.together:
            whole = self._write(self._collapsed(self._all(parts)), f"points/to-{number}")
            parts, old = [whole], parts
        run = strategies._Rounds(self.spark, q, lay)
        search = lambda ask, accepted, only: self._search(parts, ask, accepted, only)
        rounds = strategies.ask_rounds(run, search, self.ask, self.base, True, lists=self._read(kept, workers.LIST))
        rows = [r for new in rounds for r in new]
        run.work.close()
        if self.state["lists"]:
            old.append(self.state["lists"])
        self.state = {"batch": number, "parts": parts, "lists": kept, "rows": rows}
        write_text(self.spark, f"{self.folder}/state.json", json.dumps(self.state))
        for name in old:  # nothing reads them any more
            delete(self.spark, f"{self.folder}/{name}")

    def _collapsed(self, copies: DataFrame) -> DataFrame:
        keys = ["tile_id", "x", "y", *(["cat"] if self.q.score.by_category else [])]
        extra = [] if self.q.score.by_category else [F.min("cat").alias("cat")]
        return copies.groupBy(*keys).agg(F.sum("w").alias("w"), *extra).select("tile_id", "x", "y", "w", "cat")

    def _write(self, df: DataFrame, name: str) -> str:
        df.write.mode("overwrite").parquet(f"{self.folder}/{name}")
        return name

    def _read(self, name: str, schema: str) -> DataFrame:
        return self.spark.read.schema(schema).parquet(f"{self.folder}/{name}")

    def _all(self, parts: list[str]) -> DataFrame:
        return self.spark.read.schema(POINTS).parquet(*(f"{self.folder}/{p}" for p in parts))

    def _search(self, parts: list[str], ask: int, accepted: list[tuple[int, int]], only: DataFrame | None) -> DataFrame:
        points = self._all(parts) if only is None else self._all(parts).join(only, "tile_id", "left_semi")
        tiles = self._collapsed(points).select("tile_id", F.lit(workers.POINT).alias("kind"), "x", "y", "w", "cat")
        self.searched += 1
        return workers.safe_lists(tiles.repartition("tile_id").sortWithinPartitions("tile_id"), self.layout, self.q, ask, self.peer, accepted)


POINTS = "tile_id long, x long, y long, w long, cat string"
