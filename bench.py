"""Headline timings: python bench.py prints one JSON line. BENCH_SF_DIR and BENCH_CPUS choose data and cores.

python bench.py NAME[:CARRIER]... runs named workloads of hotregion.workloads (w9_cores among them) and prints their rows instead.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


CHECKPOINTS = os.environ.get("BENCH_CHECKPOINTS", os.path.join(tempfile.gettempdir(), "hotregion-bench"))


def session(cores: str | int = CPUS) -> SparkSession:
    builder = SparkSession.builder.master(f"local[{cores}]").appName("bench")
    for key, value in {"spark.sql.shuffle.partitions": "16", "spark.sql.session.timeZone": "UTC", "spark.driver.memory": "12g", "spark.ui.enabled": "false", "spark.checkpoint.dir": f"file://{CHECKPOINTS}", "spark.ui.showConsoleProgress": "false"}.items():
        builder = builder.config(key, value)
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def headline(spark: SparkSession) -> dict[str, float]:
    from hotregion.catalog import queries
    from hotregion.plans.strategies import find_regions
    from hotregion.sources.carriers import CARRIERS
    from hotregion.spec import RegionQuery

    times: dict[str, float] = {}

    def timed(name, run):
        began = time.perf_counter()
        run()
        times[name] = round(time.perf_counter() - began, 3)

    ask = lambda c, k: RegionQuery(CARRIERS[c].w, CARRIERS[c].h, k)
    for c in ("ev", "ng", "sh"):
        points = CARRIERS[c].points(spark, SF_DIR).persist()
        timed(f"{c}_points", points.count)
        if c == "ev":
            timed("ev_central_k10", lambda: find_regions(points, ask("ev", 10), "central"))
            for k in (10, 20):
                timed(f"ev_hybrid_k{k}", lambda k=k: find_regions(points, ask("ev", k), "hybrid"))
            timed("ev_single_k20", lambda: find_regions(points, ask("ev", 20), "single_round"))
            timed("ev_multi_ask5_k20", lambda: find_regions(points, ask("ev", 20), "multi_round", per_tile=5))
            timed("ev_single_nopeers_k100", lambda: find_regions(points, ask("ev", 100), "single_round", peer="none"))
            timed("ev_hybrid_k300", lambda: find_regions(points, ask("ev", 300), "hybrid"))
        timed(f"{c}_hybrid_k100", lambda: find_regions(points, ask(c, 100), "hybrid"))
        timed(f"{c}_single_k100", lambda: find_regions(points, ask(c, 100), "single_round"))
        timed(f"{c}_multi_ask20_k100", lambda: find_regions(points, ask(c, 100), "multi_round", per_tile=20))
        points.unpersist()
    for name in ("prune_cold_ev", "cell_bounds_2x2", "points_in_regions", "range_window_1d", "ship_priority_points"):
        timed(name, lambda name=name: queries()[name](spark, SF_DIR).write.format("noop").mode("overwrite").save())
    return times


def main() -> None:
    if sys.argv[1:]:
        from hotregion import workloads

        for name, _, carrier in (a.partition(":") for a in sys.argv[1:]):
            more = {"carrier": carrier} if carrier else {}
            if name == "w9_cores":
                rows = workloads.w9_cores(SF_DIR, session, **more)
                table = workloads.rows_of_w9(rows, session())
            else:
                table = workloads.WORKLOADS[name](session(), SF_DIR, **more)
            for row in table.collect():
                print(json.dumps({k: round(v, 3) if isinstance(v, float) else v for k, v in row.asDict().items()}), flush=True)
        return
    spark = session()
    times = headline(spark)
    print(json.dumps({"metric": "hot_regions_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
