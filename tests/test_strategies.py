"""Distributed strategies against brute force, on random and edge-case points, and the surfaces around them."""

import shutil

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from hotregion.functions.scoring import Distinct
from hotregion.plans import baselines, bruteforce, prep, strategies
from hotregion.plans.tiling import TileLayout, assign
from hotregion.spec import RegionQuery
from tests.conftest import DATA
from tests.test_search import brute, points

SCHEMA = "x long, y long, w long, cat string"


def frame(spark, x, y, w, cat):
    rows = [(int(a), int(b), int(c), str(d)) for a, b, c, d in zip(x, y, w, cat)]
    return prep.collapse(spark.createDataFrame(rows, SCHEMA)).persist()


def arrays(df):
    rows = df.collect()
    return (np.array([r[c] for r in rows], np.int64) for c in ("x", "y", "w")), np.array([r["cat"] for r in rows], object)


RUNS = [
    ("central", {}),
    ("multi_round", {"per_tile": 1}),
    ("multi_round", {"per_tile": 2, "combine": "tree", "base": 2}),
    ("single_round", {"peer": "none", "base": 2}),
    ("single_round", {"peer": "stats"}),
    ("hybrid", {"per_tile_safe": 1, "prune": True}),
    ("hybrid", {"per_tile_safe": 2, "peer": "max"}),
    ("single_round", {"peer": "regions", "base": 2, "order": "random"}),
    ("single_round", {"unsafe": "regions", "base": 2}),
    ("hybrid", {"per_tile_safe": 1, "requery": "consumed"}),
    ("hybrid", {"per_tile_safe": 1, "requery": "all", "layout": "auto"}),
]


@pytest.mark.parametrize("seed", [0, 1])
def test_strategies_agree(spark, seed):
    x, y, w, cat = points(seed + 40, 45)
    df = frame(spark, x, y, w, cat)
    (x, y, w), cat = arrays(df)
    q = RegionQuery(10, 7, 5)
    want = brute(x, y, w, cat, q)
    small = TileLayout.for_query(q.w, q.h, 2, 2)
    for name, options in RUNS:
        more = {} if name == "central" else {"layout": small}
        run = strategies.find_regions(df, q, name, **more | options)
        assert run.rows == want, (name, options)
    scored = bruteforce.score_all(df, q)
    assert bruteforce.greedy(scored, q) == want
    assert bruteforce.violations(scored, want, q) == {"order": 0, "overlap": 0, "missed": 0}
    assert run.regions.count() == len(want)


def test_union_of_local_lists_is_wrong(spark):
    rows = [(30, 14, 5), (9, 4, 2), (39, 21, 5), (0, 19, 4), (45, 22, 3), (38, 2, 1), (23, 23, 6)]
    df = spark.createDataFrame([(*r, "a") for r in rows], SCHEMA)
    q, layout = RegionQuery(10, 10, 3), TileLayout(30, 1000)
    assert [r[0] for r in strategies.naive_union(df, q, layout).rows] == [11, 4, 3]
    exact = strategies.hybrid(df, q, layout=layout).rows
    assert exact == [(11, 23, 14), (8, 39, 21), (4, 0, 19)]
    assert baselines.recall(strategies.naive_union(df, q, layout).rows, exact) < 1


@pytest.mark.parametrize("rows", [[], [(5, 5, 3)], [(0, 0, 1)] * 4, [(-10, -7, 0), (0, 0, 0)], [(i * 10, j * 7, 1) for i in range(-3, 3) for j in range(-3, 3)]], ids=["none", "one", "same", "weightless", "edges"])
def test_edge_cases(spark, rows):
    df = prep.collapse(spark.createDataFrame([(*r, "a") for r in rows], SCHEMA))
    q = RegionQuery(10, 7, 50)
    (x, y, w), cat = arrays(df)
    want = brute(x, y, w, cat, q) if len(x) else []
    for name, options in (("hybrid", {"per_tile_safe": 3}), ("multi_round", {"per_tile": 60})):
        assert strategies.find_regions(df, q, name, layout=TileLayout.for_query(10, 7, 2, 2), **options).rows == want


def test_rounds_are_bounded(spark):
    x, y, w, cat = points(7, 60)
    df = frame(spark, x, y, w, cat)
    q = RegionQuery(10, 7, 6)
    run = strategies.multi_round(df, q, per_tile=2, layout=TileLayout.for_query(10, 7, 2, 2))
    assert run.stats["rounds"] <= 6
    one = strategies.multi_round(df, q, per_tile=2, layout=TileLayout.for_query(10, 7, 64, 64))
    assert one.stats["rounds"] <= 6 and one.rows == run.rows


def test_bad_points_and_options(spark):
    df = spark.createDataFrame([(1, 1, -1, "a"), (None, 2, 1, "b")], SCHEMA)
    with pytest.raises(Exception, match="negative weight"):
        prep.validate(df).collect()
    assert prep.collapse(df).count() == 1
    with pytest.raises(ValueError):
        strategies.central(df, RegionQuery(1, 1, 1), most=0)
    with pytest.raises(ValueError):
        strategies.single_round(df, RegionQuery(1, 1, 1), peer="psychic")


def test_known_answers(spark):
    from hotregion.catalog import queries

    got = [tuple(r) for r in queries()["ev_hybrid_k5_ask_2"](spark, DATA).orderBy("rank").select("x0", "y0", "score").collect()]
    assert got == [(478877, 28, 7), (1498405, 431, 7), (1735736, 1481, 7), (895676, 123, 6), (1548478, 244, 6)]


def test_tile_numbers(spark):
    df = spark.createDataFrame([(i * 10, j * 10, 1, None) for i in range(4) for j in range(4)], SCHEMA)
    layout = TileLayout(10, 10)
    ids = {(r.ti, r.tj): r.tile_id for r in assign(df, layout).collect()}
    assert sorted(ids.values()) == list(range(16)) and {ids[i, j] >> 2 for i in (0, 1) for j in (2, 3)} == {2}
    assert all(layout.place(z) == key for key, z in ids.items())


def test_files_and_sql(spark, tmp_path):
    from hotregion import sqlfront
    from hotregion.sources import files

    df = files.grid_points(spark, 400, 20)
    for form in files.FORMATS:
        files.write_points(df, str(tmp_path / form), form)
        assert files.read_points(spark, str(tmp_path / form), form).agg(F.sum("w"), F.count("*")).first() == df.agg(F.sum("w"), F.count("*")).first()
    files.write_tiled(df, str(tmp_path / "tiled"), TileLayout(4, 4), 2, 2, 3, coarse=2)
    assert files.read_tiled(spark, str(tmp_path / "tiled")).owned().count() == 400
    sqlfront.register(spark)
    df.withColumn("tile_id", F.lit(0).cast("long")).createOrReplaceTempView("grid")
    own = spark.sql("select * from hot_tile_regions(2, 2, 3, TABLE(select tile_id, x, y, w from grid) PARTITION BY tile_id)").orderBy("rank").collect()
    assert [(r.score, r.x0, r.y0) for r in own] == [(r.score, r.x0, r.y0) for r in sqlfront.hot_regions(spark, "grid", 2, 2, 3, "found").orderBy("rank").collect()]
    assert spark.sql("select rect_overlap_area(0, 0, 1, 1, 2, 2) as a from found limit 1").first().a == 1


def test_bucketed_tables_and_halo_function(spark, tmp_path):
    """A table bucketed by tile is grouped by tile without a shuffle; the SQL function's copies are those of replicate."""
    from hotregion import sqlfront
    from hotregion.plans.tiling import replicate
    from hotregion.sources import files

    df, layout = files.grid_points(spark, 400, 20), TileLayout(4, 4).over(files.grid_points(spark, 400, 20))
    spark.sql(f"create database if not exists stored location 'file://{tmp_path}/warehouse'")
    files.save_bucketed(df, "stored.tiles", layout, 4)
    plan = spark.table("stored.tiles").groupBy("tile_id").agg(F.sum("w").alias("w"))
    assert "Exchange" not in plan._jdf.queryExecution().executedPlan().toString() and plan.agg(F.sum("w")).first() == df.agg(F.sum("w")).first()
    spark.sql("drop database stored cascade")
    sqlfront.register(spark)
    df.createOrReplaceTempView("lattice")
    own = spark.sql("select tile_x, tile_y, is_halo, x, y from lattice, lateral halo_copies(x, y, 4L, 4L, 2L, 1L)")
    want = replicate(df, layout, 2, 1).select("ti", "tj", "is_halo", "x", "y")
    assert sorted(map(tuple, own.collect())) == sorted(map(tuple, want.collect()))


@pytest.fixture(scope="module")
def event_files(spark, tmp_path_factory):
    """The events in three files by time, the second with some rows of the first again."""
    folder = tmp_path_factory.mktemp("events")
    e = spark.read.parquet(f"{DATA}/events.parquet").orderBy("ts").toPandas()
    for n, part in enumerate((e[:400], pd.concat([e[390:400], e[400:700]]), e[700:])):
        spark.createDataFrame(part).withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(str(folder / f"part{n}"))
    return folder


def run_stream(df, sink=None, name=None, state=None, mode="append"):
    out = df.writeStream.option("checkpointLocation", str(state)).trigger(availableNow=True)
    out = out.foreachBatch(sink) if sink else out.format("memory").queryName(name).outputMode(mode)
    query = out.start()
    query.awaitTermination()
    return query


def test_stream_keeps_the_answer(spark, event_files, tmp_path):
    """Batches one after another, over a restart, with rows sent twice and a batch tried again: the answer is that of all events."""
    from hotregion.sources.carriers import CARRIERS
    from hotregion.streaming import events as ev

    q = RegionQuery(21600, 1000, 3)
    layout = TileLayout(21600 * 18, 9000, -1, -1, 1 << 6, 1 << 6)
    answers, batches = {}, []
    (tmp_path / "in").mkdir()
    want = strategies.central(CARRIERS["ev"].points(spark, DATA), q).rows
    for n in range(3):
        for f in (event_files / f"part{n}").glob("*.parquet"):
            shutil.copy(f, tmp_path / "in" / f"{n}.parquet")
        keeper = ev.Maintainer(spark, q, layout, lambda n, rows: answers.update({n: rows}), str(tmp_path / "kept"), ask=2, together=2)  # as after a restart
        take = lambda df, n, keeper=keeper: (batches.append(df.collect()), keeper(df, n), keeper(df, n))
        run_stream(ev.once(ev.read_events(spark, str(tmp_path / "in"))), take, state=tmp_path / "state")
    events = spark.read.parquet(f"{DATA}/events.parquet").count()
    assert sum(map(len, batches)) == events and answers[max(answers)] == want
    again = ev.Maintainer(spark, q, layout, None, str(tmp_path / "kept"))
    assert [tuple(r) for r in again.state["rows"]] == want and len(again.state["parts"]) == 1
    far = spark.createDataFrame([(1 << 40, 0, 1, "a")], SCHEMA)
    with pytest.raises(Exception, match="outside the layout"):
        again(far, again.state["batch"] + 1)


def test_windows_of_a_stream(spark, event_files, tmp_path):
    """Tumbling, sliding and session windows and the running state against the same in batch; rows behind the watermark are left out."""
    from hotregion.streaming import events as ev

    q = RegionQuery(21600, 1000, 3)
    stream = lambda: ev.read_events(spark, str(event_files / "*"), 10)
    batch = ev.records(spark.read.schema("event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string").parquet(str(event_files / "*")))
    forms = {
        "tumbling": (ev.tumbling_cells(stream(), q), ev.tumbling_cells(batch, q)),
        "sliding": (ev.sliding_counts(stream()), ev.sliding_counts(batch)),
        "sessions": (ev.sessions(stream()), ev.sessions(batch)),
    }
    for name, (live, whole) in forms.items():
        run_stream(live, name=name, state=tmp_path / name)
        got, want = {tuple(r) for r in spark.table(name).collect()}, {tuple(r) for r in whole.collect()}
        assert got and got <= want and len(got) > 0.8 * len(want), name  # windows still open at the end aren't sent
    run_stream(ev.running_cells(stream(), q), name="running", state=tmp_path / "running", mode="update")
    want = {(r.ci, r.cj): r.score for r in prep.with_cells(batch, q.w, q.h).groupBy("ci", "cj").agg(F.sum("w").alias("score")).collect()}
    assert {(r.ci, r.cj): r.score for r in spark.table("running").groupBy("ci", "cj").agg(F.max("score").alias("score")).collect()} == want
    late = tmp_path / "late"
    rows = [[(1, "2024-01-05 12:00:00"), (2, "2024-01-05 12:10:00")], [(3, "2024-01-05 12:20:00")], [(4, "2024-01-03 12:00:00"), (3, "2024-01-05 12:20:00"), (5, "2024-01-05 12:30:00")]]
    late.mkdir()
    schema = "event_id long, ts string, user_id long, event_type string, value double, props string"
    for n, part in enumerate(rows):
        one = spark.createDataFrame([(i, ts, 1, "a", 1.0, "{}") for i, ts in part], schema).withColumn("ts", F.col("ts").cast("timestamp_ntz"))
        one.coalesce(1).write.parquet(str(tmp_path / f"l{n}"))
        for f in (tmp_path / f"l{n}").glob("*.parquet"):
            shutil.copy(f, late / f"{n}.parquet")
        query = run_stream(ev.once(ev.read_events(spark, str(late))).select("event_id"), name=f"once{n}", state=tmp_path / "once-state", mode="append") if n == 2 else None
    assert sorted(r.event_id for r in spark.table("once2").collect()) == [1, 2, 3, 5]
    dropped = sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])
    assert dropped == 1


def test_stored_tiles_serve_smaller_queries(spark, tmp_path):
    x, y, w, cat = points(77, 90)
    df = frame(spark, x, y, w, cat)
    from hotregion.sources import files

    stored = files.write_tiled(df, str(tmp_path / "tiles"), TileLayout(48, 40), 12, 10, 3)
    for q in (RegionQuery(12, 10, 6), RegionQuery(6, 5, 9), RegionQuery(4, 2, 4)):
        want = strategies.central(df, q).rows
        assert strategies.hybrid(stored, q, per_tile_safe=2).rows == want == strategies.multi_round(files.read_tiled(spark, str(tmp_path / "tiles")), q, per_tile=3).rows
    for bad in (RegionQuery(13, 10, 1), RegionQuery(7, 5, 1)):
        with pytest.raises(ValueError):
            strategies.hybrid(stored, bad)


def test_rounds_as_they_come(spark):
    x, y, w, cat = points(41, 60)
    df = frame(spark, x, y, w, cat)
    q, small = RegionQuery(10, 7, 6), TileLayout.for_query(10, 7, 2, 2)
    want = strategies.central(df, q).rows
    for name, options in (("hybrid", {"per_tile_safe": 1}), ("multi_round", {"per_tile": 1})):
        parts = list(strategies.stream_results(df, q, name, layout=small, **options))
        assert len(parts) > 1 and [r for p in parts for r in p] == want
    with pytest.raises(ValueError):
        strategies.stream_results(df, q, "central")
    run = strategies.hybrid(df, q, layout=small, graph=True)
    assert run.stats["points"] == df.count() and 1 < run.stats["replication"] <= 9 and run.stats["consumed"] == len(run.rows)


@pytest.mark.parametrize("strategy", ["hybrid", "multi_round", "central"])
def test_negative_weights_are_refused(spark, strategy):
    df = spark.createDataFrame([(1, 1, -4, "a"), (2, 2, 1, "b")], SCHEMA)
    with pytest.raises(Exception, match="negative weight"):
        strategies.find_regions(df, RegionQuery(5, 5, 1), strategy)


def test_user_score_as_an_aggregate(spark):
    from hotregion.functions.scoring import UserScore

    df = spark.createDataFrame([(1, 1, 2, "a"), (2, 2, 3, "b")], SCHEMA)
    q = RegionQuery(5, 5, 1, UserScore())
    assert bruteforce.greedy(bruteforce.score_all(df, q), q)[0][0] == 5 == strategies.central(df, q).rows[0][0]


def test_categories_need_their_own_points(spark):
    df = spark.createDataFrame([(1, 1, 1, "a"), (1, 1, 1, "b"), (2, 2, 1, "a")], SCHEMA)
    q = RegionQuery(5, 5, 1, Distinct())
    assert strategies.central(prep.collapse(df, by_category=True), q).rows[0][0] == 2


def test_unknown_options():
    for option in ({"requery": "stalled"}, {"peer": "psychic"}, {"unsafe": "rows"}):
        with pytest.raises(ValueError, match=next(iter(option))):
            strategies.hybrid(None, None, **option)
