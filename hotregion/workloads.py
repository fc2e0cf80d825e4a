"""The experiments, re-expressed on the given tables: sweeps over k, size, list length, data, and the tuning of tiles and trees.

Each returns rows (workload, carrier, method, param, value, rounds, seconds, seconds_per_round, ratio, local_rows, shipped_rows,
vertices_avg, edges_avg, offered_avg, safe, unsafe, consumed, replication, matches). ratio: seconds over those of the first method
run with the same query; matches: whether the answer equals that method's.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession

from hotregion.functions.overlap import Allowed, Disjoint, Penalised, UpTo
from hotregion.functions.scoring import Count, Coverage, Distinct, Max, Saturating, Sum
from hotregion.plans import baselines
from hotregion.plans.prep import sample_points
from hotregion.plans.strategies import find_regions
from hotregion.plans.tiling import TileLayout
from hotregion.sources.carriers import CARRIERS
from hotregion.spec import RegionQuery

SCHEMA = """workload string, carrier string, method string, param string, value string, rounds int, seconds double, seconds_per_round double, ratio double, local_rows long,
shipped_rows long, vertices_avg double, edges_avg double, offered_avg double, safe long, unsafe long, consumed long, replication double, matches boolean"""
TOLD = ("shipped_rows", "vertices_avg", "edges_avg", "offered_avg", "safe", "unsafe", "consumed", "replication")
#: Values of the sweeps.
K_SWEEP = (50, 100, 200, 300, 400, 500)
SIZE_SWEEP = (0.25, 0.5, 0.75, 1.0, 1.25, 1.5)
ASK_MULTI = (3, 5, 10, 20, 30, 40, 50, 60, 300)
ASK_HYBRID = (3, 4, 5, 6, 10, 15)
FRACTIONS = (0.2, 0.4, 0.6, 0.8, 1.0)
Method = tuple[str, str, dict]  # label, strategy, options
MULTI: Method = ("multi_round", "multi_round", {})
SINGLE: Method = ("single_round", "single_round", {"graph": True})
HYBRID: Method = ("hybrid", "hybrid", {"per_tile_safe": 10, "graph": True})


class Lab:
    """One carrier's points, kept, and the queries of its size."""

    def __init__(self, spark: SparkSession, sf_dir: str, carrier: str = "ev"):
        self.spark, self.carrier = spark, CARRIERS[carrier]
        self.points = self.carrier.points(spark, sf_dir).persist()
        self.points.count()
        self.rows: list[tuple] = []

    def query(self, k: int, scale: float = 1.0, **more) -> RegionQuery:
        return RegionQuery(max(1, round(self.carrier.w * scale)), max(1, round(self.carrier.h * scale)), k, **more)

    def compare(self, workload: str, q: RegionQuery, methods: Iterable[Method], param: str, value, points: DataFrame | None = None) -> None:
        first = None
        for label, strategy, options in methods:
            began = time.perf_counter()
            run = find_regions(self.points if points is None else points, q, strategy, **options)
            s, seconds = run.stats, time.perf_counter() - began  # with the tiling, which the strategy's own clock leaves out
            first = first or (run.rows, seconds)
            self.rows.append((workload, self.carrier.name, label, param, str(value), s["rounds"], seconds, seconds / max(1, s["rounds"]), seconds / first[1], s["local_rows"], *(s.get(t) for t in TOLD), run.rows == first[0]))

    def table(self) -> DataFrame:
        self.points.unpersist()
        return self.spark.createDataFrame(self.rows, SCHEMA)


def w1_k_sweep(spark, sf_dir, ks=K_SWEEP, carrier="ev"):
    """Rounds and time of multi-round and single-round over k."""
    lab = Lab(spark, sf_dir, carrier)
    for k in ks:
        lab.compare("w1", lab.query(k), (SINGLE, MULTI), "k", k)
    return lab.table()


def w2_size_sweep(spark, sf_dir, k=300, scales=SIZE_SWEEP, carrier="ev"):
    """The same over the rectangle's size."""
    lab = Lab(spark, sf_dir, carrier)
    for s in scales:
        lab.compare("w2", lab.query(k, s), (SINGLE, MULTI), "scale", s)
    return lab.table()


def w3_peer_ablation(spark, sf_dir, ks=K_SWEEP, carrier="ev"):
    """Graph sizes and time without and with what tiles know of their neighbours."""
    lab = Lab(spark, sf_dir, carrier)
    for k in ks:
        lab.compare("w3", lab.query(k), [(f"peer_{p}", "single_round", {"peer": p, "graph": True}) for p in ("none", "cells")], "k", k)
    return lab.table()


def w4_ask_multi(spark, sf_dir, k=300, asks=ASK_MULTI, carrier="ev"):
    """Multi-round over the regions asked of a tile."""
    lab = Lab(spark, sf_dir, carrier)
    lab.compare("w4", lab.query(k), [(f"ask_{n}", "multi_round", {"per_tile": n}) for n in asks], "k", k)
    return lab.table()


def w5_ask_hybrid(spark, sf_dir, k=300, asks=ASK_HYBRID, carrier="ev"):
    """Hybrid over the safe regions asked of a tile, beside single-round."""
    lab = Lab(spark, sf_dir, carrier)
    lab.compare("w5", lab.query(k), [SINGLE, *((f"ask_{n}", "hybrid", {"per_tile_safe": n, "graph": True}) for n in asks)], "k", k)
    return lab.table()


def w6_single_vs_hybrid(spark, sf_dir, ks=K_SWEEP, carrier="ev"):
    lab = Lab(spark, sf_dir, carrier)
    for k in ks:
        lab.compare("w6", lab.query(k), [SINGLE, *((f"hybrid_{n}", "hybrid", {"per_tile_safe": n}) for n in (5, 10))], "k", k)
    return lab.table()


def w7_size_single_vs_hybrid(spark, sf_dir, k=300, scales=SIZE_SWEEP, carrier="ev"):
    lab = Lab(spark, sf_dir, carrier)
    for s in scales:
        lab.compare("w7", lab.query(k, s), (SINGLE, HYBRID), "scale", s)
    return lab.table()


def w8_data_growth(spark, sf_dir, k=300, fractions=FRACTIONS, carrier="sh"):
    """All strategies on growing uniform samples."""
    lab = Lab(spark, sf_dir, carrier)
    for f in fractions:
        lab.compare("w8", lab.query(k), (SINGLE, HYBRID, MULTI), "fraction", f, sample_points(lab.points, f))
    return lab.table()


def w9_cores(sf_dir, session: Callable[[int], SparkSession], cores=(1, 2, 4, 8), k=100, carrier="ev") -> list[tuple]:
    """Single-round and hybrid on a fifth of the data over the number of cores; session(n) opens one with n."""
    rows = []
    for n in cores:
        spark = session(n)
        lab = Lab(spark, sf_dir, carrier)
        lab.compare("w9", lab.query(k), (SINGLE, HYBRID), "cores", n, sample_points(lab.points, 0.2))
        rows += lab.rows
        spark.stop()
    return rows


def rows_of_w9(rows: list[tuple], spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(rows, SCHEMA)


def w10_central(spark, sf_dir, k=10, carrier="ev"):
    """The one-task search beside the others on all events."""
    lab = Lab(spark, sf_dir, carrier)
    lab.compare("w10", lab.query(k), (("central", "central", {}), HYBRID, MULTI), "k", k)
    return lab.table()


def w14_tuning(spark, sf_dir, k=100, bases=(2, 4, 8, 16), tiles=((4, 4), (9, 9), (18, 9), (36, 18)), carrier="ev"):
    """The tree's base and the tile's size."""
    lab = Lab(spark, sf_dir, carrier)
    q = lab.query(k)
    lab.compare("w14", q, [(f"base_{b}", "single_round", {"base": b}) for b in bases], "k", k)
    lab.compare("w14", q, [(f"tile_{a}x{b}", "hybrid", {"layout": TileLayout.for_query(q.w, q.h, a, b), "graph": True}) for a, b in tiles], "k", k)
    return lab.table()


def w15_merge_order(spark, sf_dir, k=100, carrier="ev"):
    """Merging neighbours first against merging at random."""
    lab = Lab(spark, sf_dir, carrier)
    lab.compare("w15", lab.query(k), [(o, "single_round", {"order": o, "base": 2}) for o in ("spatial", "random")], "k", k)
    return lab.table()


def w16_scores(spark, sf_dir, k=20):
    """Every score function on typed events."""
    lab = Lab(spark, sf_dir, "ev_typed")
    for score in (Sum(), Count(), Distinct(), Coverage((("click", 5), ("view", 1))), Max(), Saturating(4)):
        lab.compare("w16", lab.query(k, score=score), (HYBRID, MULTI), "score", score.name)
    return lab.table()


def w17_overlap(spark, sf_dir, k=20):
    """Every overlap policy on events."""
    lab = Lab(spark, sf_dir)
    for policy in (Disjoint(), UpTo(1, 4), Allowed(), Penalised(), Penalised("content")):
        methods = (("central", "central", {}), MULTI) if policy.penalised else (("central", "central", {}), HYBRID, MULTI)
        lab.compare("w17", lab.query(k, overlap=policy), methods, "policy", repr(policy))
    return lab.table()


def naive_recall(spark, sf_dir, k=100, carrier="ev") -> float:
    """Share of the exact answer that the union of local lists finds."""
    lab = Lab(spark, sf_dir, carrier)
    exact, naive = (find_regions(lab.points, lab.query(k), s).rows for s in ("hybrid", "naive"))
    lab.points.unpersist()
    return baselines.recall(naive, exact)


WORKLOADS = {f.__name__: f for f in (w1_k_sweep, w2_size_sweep, w3_peer_ablation, w4_ask_multi, w5_ask_hybrid, w6_single_vs_hybrid, w7_size_single_vs_hybrid, w8_data_growth, w10_central, w14_tuning, w15_merge_order, w16_scores, w17_overlap)}
__all__ = ["WORKLOADS", "Lab"]
