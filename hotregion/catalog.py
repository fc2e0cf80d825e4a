"""Registered region queries: name -> (query, oracle text or None)."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hotregion.functions.overlap import Allowed, Disjoint, Penalised, UpTo
from hotregion.functions.scoring import Count, Coverage, Distinct, Max, Saturating, Sum, UserScore
from hotregion.operators import relational
from hotregion.oracles import content_sql, naive_sql, region_sql, scored_sql
from hotregion.plans import baselines, bruteforce, strategies
from hotregion.sources.carriers import CARRIERS
from hotregion.spec import RegionQuery

Query = Callable[[SparkSession, str], DataFrame]
#: A user's function that is no sum: the weights, and three times the largest.
PEAKED = UserScore(lambda w, c: int(w.sum() + 3 * w.max()) if len(w) else 0, text="sum(w) + 3 * max(w)")
LANGS = (("en", 3), ("fr", 5), ("de", 7), ("es", 11))


def query_of(carrier: str, k: int = 5, score=None, overlap=None, universe: str = "aligned") -> RegionQuery:
    c = CARRIERS[carrier]
    return RegionQuery(c.w, c.h, k, score or Sum(), overlap or Disjoint(), universe)


def _run(carrier: str, q: RegionQuery, strategy: str, options: dict, spark: SparkSession, sf_dir: str) -> DataFrame:
    return strategies.find_regions(CARRIERS[carrier].points(spark, sf_dir), q, strategy, **options).regions


def _regions() -> dict[str, tuple[str, RegionQuery, str, dict]]:
    """name -> carrier, query, strategy, options."""
    out: dict[str, tuple[str, RegionQuery, str, dict]] = {}

    def add(name: str, carrier: str, strategy: str, q: RegionQuery | None = None, **options) -> None:
        out[name] = (carrier, q or query_of(carrier), strategy, options)

    for c in ("ev", "em", "sh"):
        add(f"{c}_best_region", c, "multi_round", query_of(c, 1), per_tile=1)
    for c in ("ev", "em", "ng"):
        add(f"{c}_central_sum_k5", c, "central")
    for n in (1, 2, 5, "shrinking", "adaptive"):
        add(f"ev_multi_k5_ask_{n}", "ev", "multi_round", per_tile=n)
    add("ev_multi_k5_requery_all", "ev", "multi_round", per_tile=2, requery="all")
    add("ev_multi_k5_tree", "ev", "multi_round", per_tile=2, combine="tree", base=2)
    add("ev_multi_k5_driver", "ev", "multi_round", per_tile=2, combine="driver")
    add("ng_multi_k5", "ng", "multi_round", per_tile=3)
    add("su_multi_k5", "su", "multi_round", per_tile=3)
    for peer in strategies.PEERS:
        add(f"ev_single_k5_peer_{peer}", "ev", "single_round", peer=peer)
    for base in (2, 4, 8):
        add(f"ev_single_k5_b{base}", "ev", "single_round", base=base)
    add("ev_single_k5_random_merge", "ev", "single_round", order="random", base=2)
    add("ng_single_k5", "ng", "single_round")
    add("sh_single_k5", "sh", "single_round")
    for n in (1, 2, 5, "auto"):
        add(f"ev_hybrid_k5_ask_{n}", "ev", "hybrid", per_tile_safe=n)
    add("ev_hybrid_k5_requery_all", "ev", "hybrid", per_tile_safe=2, requery="all")
    add("ev_hybrid_k5_pruned", "ev", "hybrid", prune=True)
    for c in ("evk", "em", "ng", "sh", "su", "dq"):
        add(f"{c}_hybrid_sum_k5", c, "hybrid", per_tile_safe=2)
    add("ev_hybrid_count_k5", "ev", "hybrid", query_of("ev", score=Count()))
    add("ev_hybrid_distinct_type_k5", "ev_typed", "hybrid", query_of("ev_typed", score=Distinct()))
    add("ev_hybrid_distinct_user_k5", "ev_users", "hybrid", query_of("ev_users", score=Distinct()))
    add("dq_hybrid_weighted_lang_k5", "dq_typed", "hybrid", query_of("dq_typed", score=Coverage(LANGS)))
    add("evk_hybrid_max_k5", "evk", "hybrid", query_of("evk", score=Max()))
    add("ng_hybrid_saturating_k5", "ng_typed", "hybrid", query_of("ng_typed", score=Saturating(3)))
    add("evk_hybrid_udf_k5", "evk", "hybrid", query_of("evk", score=PEAKED))
    for c in ("ev", "ng", "sh"):
        add(f"{c}_hybrid_k50", c, "hybrid", query_of(c, 50))
        add(f"{c}_single_k50", c, "single_round", query_of(c, 50))
    add("ng_multi_k50_ask_20", "ng", "multi_round", query_of("ng", 50), per_tile=20)
    add("ev_hybrid_k5_requery_consumed", "ev", "hybrid", per_tile_safe=2, requery="consumed")
    add("ng_single_k5_listed", "ng", "single_round", unsafe="regions", peer="regions")
    add("ev_hybrid_k5_layout_auto", "ev", "hybrid", layout="auto")
    add("ev_upto_quarter_k5", "ev", "hybrid", query_of("ev", overlap=UpTo(1, 4)))
    add("ev_any_k5", "ev", "multi_round", query_of("ev", overlap=Allowed()))
    add("ev_penalised_area_k5", "ev", "multi_round", query_of("ev", overlap=Penalised()))
    add("em_classes_k5", "em", "hybrid", query_of("em", universe="classes"))
    return out


REGION_QUERIES = _regions()


def oracle_of(name: str) -> str:
    carrier, q, _, _ = REGION_QUERIES[name]
    return region_sql(CARRIERS[carrier], q)


def ev_penalised_content_k3(spark, sf_dir):
    q = query_of("ev", 3, overlap=Penalised("content"))
    return strategies.find_regions(CARRIERS["ev"].points(spark, sf_dir), q).regions


def em_continuum_k5(spark, sf_dir):
    return strategies.find_regions(CARRIERS["em"].points(spark, sf_dir), query_of("em", universe="continuum")).regions


def ev_naive_union_k5(spark, sf_dir):
    return strategies.naive_union(CARRIERS["ev"].points(spark, sf_dir), query_of("ev")).regions


def ev_brute_force_k5(spark, sf_dir):
    q = query_of("ev")
    rows = bruteforce.greedy(bruteforce.score_all(CARRIERS["ev"].points(spark, sf_dir), q), q)
    return strategies.answer(spark, q, rows, {}).regions


def ev_candidates(spark, sf_dir):
    return bruteforce.score_all(CARRIERS["ev"].points(spark, sf_dir), query_of("ev"))


def ev_grid_hotspots(spark, sf_dir):
    return baselines.grid_hotspots(CARRIERS["ev"].points(spark, sf_dir), query_of("ev", 10))


def ev_range_aggregate(spark, sf_dir):
    rects = spark.createDataFrame([(n, n * 100_000, n * 50, n * 100_000 + 150_000, n * 50 + 2_500) for n in range(20)], "id int, x0 long, y0 long, x1 long, y1 long")
    return baselines.range_aggregate(CARRIERS["ev"].points(spark, sf_dir), rects, query_of("ev"))


def ev_sampled_k5(spark, sf_dir):
    return baselines.sampled(CARRIERS["ev"].points(spark, sf_dir), query_of("ev"), 0.5).regions


def run_metrics_ev(spark, sf_dir):
    """Counters of each strategy on one query."""
    points, q = CARRIERS["ev"].points(spark, sf_dir).persist(), query_of("ev", 20)
    rows = []
    exact = None
    for name, options in (("central", {}), ("multi_round", {"per_tile": 5}), ("single_round", {"peer": "none", "graph": True}), ("single_round", {"peer": "cells", "graph": True}), ("hybrid", {"graph": True}), ("naive", {})):
        run = strategies.find_regions(points, q, name, **options)
        exact = exact or run.rows
        s = run.stats
        rows.append((name, str(options.get("peer", options.get("per_tile", ""))), s["rounds"], s["local_rows"], s.get("vertices_avg"), s.get("edges_avg"), s.get("offered_avg"), s.get("popped_avg"), baselines.recall(run.rows, exact)))
    points.unpersist()
    return spark.createDataFrame(rows, "method string, param string, rounds int, local_rows long, vertices_avg double, edges_avg double, offered_avg double, popped_avg double, recall double")


def result_diff(spark, sf_dir):
    """How many regions the disjoint answer and the plain top-k share, and how many only one of them has."""
    points = CARRIERS["ng"].points(spark, sf_dir)
    a = strategies.find_regions(points, query_of("ng", 8), "hybrid").regions.drop("rank")
    b = strategies.find_regions(points, query_of("ng", 8, overlap=Allowed()), "multi_round").regions.drop("rank")
    both = a.withColumn("a", F.lit(1)).join(b.withColumn("b", F.lit(1)), a.columns, "full_outer")
    return both.agg(F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("shared"), F.count_if(F.col("b").isNull()).alias("only_first"), F.count_if(F.col("a").isNull()).alias("only_second"))


def ev_grid_ratio(spark, sf_dir):
    """The grid approximation's share of the exact answer's score, in thousandths, over k."""
    points, rows = CARRIERS["ev"].points(spark, sf_dir).persist(), []
    exact = strategies.find_regions(points, query_of("ev", 5), "hybrid", prune=True).rows  # begins with the answer of every smaller k
    for k in (1, 5):
        rows.append((k, int(1000 * baselines.grid(points, query_of("ev", k), exact[:k]).stats["ratio"])))
    points.unpersist()
    return spark.createDataFrame(rows, "k int, thousandths int")


RESULT_DIFF_SQL = f"""with a as ({region_sql(CARRIERS["ng"], query_of("ng", 8))}), b as ({region_sql(CARRIERS["ng"], query_of("ng", 8, overlap=Allowed()))})
select count(*) filter (where a.x0 is not null and b.x0 is not null) as shared, count(*) filter (where b.x0 is null) as only_first, count(*) filter (where a.x0 is null) as only_second
from a full outer join b on a.x0 = b.x0 and a.y0 = b.y0 and a.score = b.score"""
GRID_RATIO_SQL = " union all ".join(
    f"select {k}::int as k, floor(1000 * (select sum(score) from (select sum(w) as score from ({CARRIERS['ev'].sql()}) p group by floor(x / 21600.0), floor(y / 1000.0) order by 1 desc limit {k}) c)::double / (select sum(score) from ({region_sql(CARRIERS['ev'], query_of('ev', k))}) e))::int as thousandths" for k in (1, 5)
)


OTHERS: dict[str, tuple[Query, str | None]] = {
    "ev_penalised_content_k3": (ev_penalised_content_k3, content_sql(CARRIERS["ev"], query_of("ev", 3))),
    "em_continuum_k5": (em_continuum_k5, None),
    "ev_naive_union_k5": (ev_naive_union_k5, naive_sql(CARRIERS["ev"], query_of("ev"), 21600 * 18, 9000)),
    "ev_brute_force_k5": (ev_brute_force_k5, region_sql(CARRIERS["ev"], query_of("ev"))),
    "ev_candidates": (ev_candidates, scored_sql(CARRIERS["ev"], query_of("ev")) + "\nselect x0, y0, score from sc"),
    "ev_grid_hotspots": (
        ev_grid_hotspots,
        f"with pts as ({CARRIERS['ev'].sql()}), c as (select floor(x / 21600.0)::bigint as ci, floor(y / 1000.0)::bigint as cj, sum(w)::bigint as score from pts group by 1, 2) "
        "select row_number() over (order by score desc, ci, cj)::int as rank, ci * 21600 as x0, cj * 1000 as y0, ci * 21600 + 21600 as x1, cj * 1000 + 1000 as y1, score from c order by score desc, ci, cj limit 10",
    ),
    "ev_range_aggregate": (
        ev_range_aggregate,
        f"with pts as ({CARRIERS['ev'].sql()}), r as (select n::int as id, n * 100000 as x0, n * 50 as y0, n * 100000 + 150000 as x1, n * 50 + 2500 as y1 from range(20) t(n)) "
        "select id, x0, y0, x1, y1, coalesce(sum(w), 0)::bigint as score, count(w) as n_points from r left join pts on x >= x0 and x < x1 and y >= y0 and y < y1 group by id, x0, y0, x1, y1",
    ),
    "ev_sampled_k5": (ev_sampled_k5, None),
    "run_metrics_ev": (run_metrics_ev, None),
    "result_diff": (result_diff, RESULT_DIFF_SQL),
    "ev_grid_ratio": (ev_grid_ratio, GRID_RATIO_SQL),
}


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {name: partial(_run, c, q, s, o) for name, (c, q, s, o) in REGION_QUERIES.items()}
    return out | {name: f for name, (f, _) in (OTHERS | relational.ENTRIES).items()}


def oracles() -> dict[str, str]:
    return {name: oracle_of(name) for name in REGION_QUERIES} | {name: sql for name, (_, sql) in (OTHERS | relational.ENTRIES).items() if sql}
