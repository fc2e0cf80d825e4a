"""Small cases of what failed on larger tables."""

import tracemalloc
from itertools import islice

import numpy as np
import pytest
from pyspark.sql import functions as F

from hotregion import catalog
from hotregion.functions.overlap import Allowed, Disjoint, UpTo
from hotregion.functions.scoring import Count, Max, Sum
from hotregion.plans import bruteforce, local_search, strategies, workers
from hotregion.plans.ledger import UNSAFE, Ledger
from hotregion.plans.tiling import TileLayout
from hotregion.spec import RegionQuery
from tests.conftest import DATA
from tests.test_search import brute, points
from tests.test_strategies import SCHEMA, arrays, frame


def test_list_counters_beyond_32_bits(spark):
    rows = spark.createDataFrame([(0, 0, 1, 1, 1)], "tile_id long, kind int, x long, y long, w long")
    big = 5_000_000_000
    got = workers.per_tile(rows, lambda *_: [(0, 1, 1, 1, "safe", True, [], 0, 0, 0, False, big, big, big, big, big, None)] * 10_001, False)
    assert got.where(F.col("edges") == big).count() == 10_001


def test_ledger_counts_conflicting_pairs():
    rng = np.random.default_rng(3)
    for policy in (Disjoint(), UpTo(1, 4)):
        q = RegionQuery(10, 7, 5, overlap=policy)
        ledger, seen, edges = Ledger(q, lambda i, j: i != 0), [], 0
        for n in range(300):
            x, y = int(rng.integers(-25, 25)), int(rng.integers(-20, 20))
            if (x, y) not in seen and ledger.offer(1000 - n, x, y) == UNSAFE:
                edges += sum(policy.conflict(a, b, x, y, q.w, q.h) for a, b in seen) + len(ledger.entries[-1].cells)
                seen.append((x, y))
        assert ledger.graph()["edges"] == edges > 1000


def test_listed_regions_end_where_answers_do(spark):
    x, y, w, cat = points(7, 60)
    df = frame(spark, x, y, w, cat)
    (x, y, w), cat = arrays(df)
    q, small = RegionQuery(10, 7, 2), TileLayout.for_query(10, 7, 2, 2)
    runs = [strategies.single_round(df, q, peer="regions", layout=small, base=2, unsafe=how) for how in ("cells", "regions")]
    assert runs[0].rows == runs[1].rows == brute(x, y, w, cat, q)


def test_scores_of_tiles_are_those_of_joins(spark, monkeypatch):
    x, y, w, cat = points(11, 80)
    df = frame(spark, x, y, w, cat)
    for score in (Sum(), Count(), Max()):
        q = RegionQuery(10, 7, 5, score)
        want = sorted(map(tuple, bruteforce.score_by_joins(df, q).collect()))
        with monkeypatch.context() as m:
            m.setattr(bruteforce, "candidates", None)  # no pairs of points are joined
            assert sorted(map(tuple, bruteforce.score_all(df, q).collect())) == want
    none = df.where("false")
    assert bruteforce.score_all(none, RegionQuery(10, 7, 5)).count() == 0


@pytest.mark.parametrize("seed", [0, 1, 2])
def test_classes_are_kept_by_cell(spark, seed):
    x, y, w, cat = points(seed + 60, 40)
    df = frame(spark, x, y, w, cat)
    (x, y, w), cat = arrays(df)
    q, small = RegionQuery(10, 7, 6, universe="classes"), TileLayout.for_query(10, 7, 2, 2)
    want = strategies.central(df, q).rows
    for name, options in (("single_round", {"base": 2}), ("hybrid", {"per_tile_safe": 1, "base": 2}), ("single_round", {"peer": "none"}), ("single_round", {"unsafe": "regions"})):
        assert strategies.find_regions(df, q, name, layout=small, **options).rows == want, (name, options)
    assert strategies._ledgers(df, q, small, "cells", False, "cells")[1]


def test_central_takes_any_number_of_points(spark, monkeypatch):
    assert strategies.central.__defaults__ == (None,)
    x, y, w, cat = points(5, 60)
    df = frame(spark, x, y, w, cat)
    (x, y, w), cat = arrays(df)
    q = RegionQuery(10, 7, 2)
    passed = []
    monkeypatch.setattr(strategies.prep, "pruned", lambda *a, f=strategies.prep.pruned: passed.append(f(*a)) or passed[-1])
    assert strategies.central(df, q).rows == brute(x, y, w, cat, q)
    assert len(passed) == 1 and passed[0][1] >= 0


def test_grid_ratio_needs_no_single_task(spark, monkeypatch):
    monkeypatch.setitem(strategies.STRATEGIES, "central", None)
    got = catalog.ev_grid_ratio(spark, DATA).collect()
    assert [r["k"] for r in got] == [1, 5] and all(0 < r["thousandths"] <= 1000 for r in got)


def test_tolerated_overlap_ends_where_answers_do(spark):
    x, y, w, cat = points(9, 50)
    df = frame(spark, x, y, w, cat)
    q, small = RegionQuery(10, 7, 2, overlap=UpTo(1, 4)), TileLayout.for_query(10, 7, 2, 2)
    run, by_cell = strategies._ledgers(df, q, small, "cells", False, "cells")
    assert not by_cell and run.least is not None
    assert strategies.hybrid(df, q, layout=small).rows == strategies.central(df, q).rows


def test_tolerated_overlap_is_kept_by_cell(spark):
    x, y, w, cat = points(80, 45)
    df = frame(spark, x, y, w, cat)
    (x, y, w), cat = arrays(df)
    q, small = RegionQuery(10, 7, 7, overlap=UpTo(1, 4)), TileLayout.for_query(10, 7, 2, 2)
    want = brute(x, y, w, cat, q)
    assert strategies.hybrid(df, q, layout=small).rows == want
    runs = [strategies.single_round(df, q, layout=small, unsafe=how) for how in ("cells", "regions")]
    assert [r.rows for r in runs] == [want] * 2
    assert runs[0].stats["local_rows"] < runs[1].stats["local_rows"]


@pytest.mark.parametrize("policy", [Disjoint(), UpTo(1, 4), Allowed()], ids=repr)
def test_parts_give_what_strips_give(monkeypatch, policy):
    for seed in range(4):
        x, y, w, cat = points(seed + 90, 90)
        for score in (Sum(), Count()):
            q, got = RegionQuery(10, 7, 5, score, policy), []
            for bounded, dense in ((1 << 60, 1 << 60), (1, 1 << 60), (1, 1)):
                monkeypatch.setattr(local_search, "BOUNDED", bounded)
                monkeypatch.setattr(local_search, "DENSE", dense)
                monkeypatch.setattr(local_search, "AT_FIRST", 2)
                search = local_search.TileSearch(x, y, w, cat, q, (-20, -14, 20, 14))
                got.append([list(islice(search.ranked(local_search.Accepted(q), least=least), 200)) for least in (None, 3)])
            assert got[0] == got[1] == got[2] and got[0][0]


def test_dense_tiles_hold_few_windows():
    rng = np.random.default_rng(4)
    at = np.unique(rng.integers(0, (12000, 2000), (60000, 2)), axis=0)
    x, y = at[:, 0].copy(), at[:, 1].copy()
    q = RegionQuery(4000, 1000, 3)
    tracemalloc.start()
    search = local_search.TileSearch(x, y, np.ones(len(x), np.int64), np.zeros(len(x), np.int8), q)
    got = list(islice(search.admissible(local_search.Accepted(q)), 3))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert [int(((x >= a) & (x < a + q.w) & (y >= b) & (y < b + q.h)).sum()) for _, a, b in got] == [s for s, _, _ in got]
    assert peak < 100e6
