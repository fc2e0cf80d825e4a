"""Ways to answer a region query: one task, rounds of ranked lists, one round of ledgers, rounds of small ledgers, and a wrong one."""

from __future__ import annotations

import time
from collections.abc import Callable, Generator
from itertools import islice

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hotregion.functions.geometry import cell_of
from hotregion.functions.overlap import Disjoint
from hotregion.functions.scoring import Count
from hotregion.plans import merge, prep, workers
from hotregion.plans.local_search import Accepted, TileSearch
from hotregion.plans.tiling import StoredTiles, TileLayout, replicate
from hotregion.spec import REGIONS, RegionQuery, RegionRun
from hotregion.storage import Workspace, ship

#: Listed regions that merging on the driver takes.
DRIVER_MOST = 200_000
#: Points of the densest tile that layout="auto" allows.
TILE_MOST = 20_000
#: States of the rows of lists that are regions.
REGION_STATES = ("safe", "unsafe")


def answer(spark: SparkSession, q: RegionQuery, rows: list[tuple[int, int, int]], stats: dict) -> RegionRun:
    """rows: score, x, y in rank order."""
    data = [(n, x, y, x + q.w, y + q.h, s) for n, (s, x, y) in enumerate(rows, 1)]
    return RegionRun(spark.createDataFrame(data, REGIONS), rows, stats)


class _Rounds:
    """What the rounds of a query share: lists, which tiles to ask again, and the time they took."""

    def __init__(self, spark: SparkSession, q: RegionQuery, layout: TileLayout):
        ship(spark)
        self.spark, self.q, self.layout = spark, q, layout
        self.work = Workspace(spark)
        self.began = time.perf_counter()
        self.rounds: list[float] = []
        self.local_rows = self.shipped = self.consumed = 0
        self.least: int | None = None
        self.lists: DataFrame | None = None

    def lap(self) -> None:
        now = time.perf_counter()
        self.rounds.append(now - self.began - sum(self.rounds))

    def stale(self, lists: DataFrame, new: list[tuple[int, int, int]], also: tuple[int, int, int] | None = None) -> DataFrame:
        """tile_ids whose list has a region that overlaps a new answer (or whose floor is `also`): few, as answers are at most k."""
        q = self.q
        rows = [(x // q.w + a, y // q.h + b, x, y) for _, x, y in new for a in (-1, 0, 1) for b in (-1, 0, 1)]
        answers = F.broadcast(self.spark.createDataFrame(rows, "ci long, cj long, ax long, ay long"))  # nine rows for each answer
        hit = lists.where(F.col("state").isin(*REGION_STATES)).withColumns({"ci": cell_of(F.col("x"), q.w), "cj": cell_of(F.col("y"), q.h)}).join(answers, ["ci", "cj"]).where((F.abs(F.col("x") - F.col("ax")) < q.w) & (F.abs(F.col("y") - F.col("ay")) < q.h)).select("tile_id")
        if also is not None:
            hit = hit.unionByName(lists.where(F.col("open") & (F.col("fs") == also[0]) & (F.col("fx") == also[1]) & (F.col("fy") == also[2])).select("tile_id"))
        return self.work.keep(hit.distinct())

    def gave(self, new: list[tuple[int, int, int]], floor: tuple[int, int, int] | None) -> DataFrame:
        """tile_ids of the tiles that hold a new answer's anchor; without any, of those that set the floor."""
        ids = {(self.layout.owner(x, y),) for _, x, y in new}
        if not ids and floor is not None:
            return self.stale(self.lists, [], floor)
        return self.spark.createDataFrame(sorted(ids), "tile_id long")

    def finish(self, rows: list[tuple[int, int, int]], **more) -> RegionRun:
        seconds = time.perf_counter() - self.began
        self.work.close()
        n = max(1, len(self.rounds))
        return answer(self.spark, self.q, rows, {"rounds": len(self.rounds), "seconds": seconds, "seconds_per_round": seconds / n, "local_rows": self.local_rows, "shortfall": self.q.k - len(rows), **more})


class _Query(_Rounds):
    """A query's gathered tiles; opened once, read in every round. points may be a stored tiling."""

    def __init__(self, points: DataFrame | StoredTiles, q: RegionQuery, layout: TileLayout | str | None, ring: str, prune: bool, bounds: bool = False):
        stored = points if isinstance(points, StoredTiles) else None
        super().__init__(stored.spark if stored else points.sparkSession, q, stored.layout if stored else layout)
        ring = "stats" if q.universe == "classes" else ring
        if stored:
            if prune or layout is not None:
                raise ValueError("a stored tiling has its layout and all its points")
            self.points = stored.owned()
            tiled = stored.rows(q, ring)
        else:
            points = prep.validate(points)
            if prune and prep.prunable(q):
                points, self.least = prep.pruned(points, q)
            if layout == "auto":
                layout = TileLayout.choose(prep.cell_stats(points, RegionQuery(q.w, q.h, q.k, Count())).withColumnRenamed("score", "n"), q.w, q.h, TILE_MOST)
            self.points, self.layout = points, (layout or TileLayout.for_query(q.w, q.h)).snap(q.w, q.h).over(points)
            tiled = replicate(points, self.layout, q.w, q.h, ring)
        tiled = tiled.select("tile_id", F.lit(workers.POINT).alias("kind"), "x", "y", "w", "cat")
        if bounds:
            tiled = tiled.unionByName(self._bounds(self.points))
        self.tiles = workers.gather(tiled)
        self.began = time.perf_counter()

    def measured(self) -> dict:
        """Points, and how many rows the tiles hold for each (copies for neighbours, and bounds)."""
        points, rows = self.points.count(), self.tiles.count()
        return {"points": points, "replication": rows / max(1, points)}

    def finish(self, rows: list[tuple[int, int, int]], **more) -> RegionRun:
        self.tiles.unpersist()
        return super().finish(rows, **more)

    def _bounds(self, points: DataFrame) -> DataFrame:
        """Each cell's bound, sent to the other tiles that its neighbours lie in."""
        q, lay = self.q, self.layout
        bounds = prep.cell_bounds(prep.cell_stats(points, q), anchors=q.universe == "aligned")
        tile = lambda i, j: F.struct(cell_of(i * q.w, lay.wp).alias("ti"), cell_of(j * q.h, lay.hp).alias("tj"))
        near = F.array_distinct(F.array(*(tile(F.col("ci") + a, F.col("cj") + b) for a in (-1, 0, 1) for b in (-1, 0, 1))))
        sent = bounds.select("ci", "cj", "bound", tile(F.col("ci"), F.col("cj")).alias("own"), F.explode(near).alias("t")).where("own <> t").where((F.col("t.ti") >= lay.i0) & (F.col("t.tj") >= lay.j0))
        return sent.select(lay.tile_id(F.col("t.ti"), F.col("t.tj")).alias("tile_id"), F.lit(workers.BOUND).alias("kind"), F.col("ci").alias("x"), F.col("cj").alias("y"), F.col("bound").cast("long").alias("w"), F.lit(None).cast("string").alias("cat"))


def _graph_stats(lists: DataFrame) -> dict:
    lists = lists.where(F.col("state").isin(*REGION_STATES))
    one = lists.groupBy("tile_id").agg(*(F.max(c).alias(c) for c in ("vertices", "foreign", "edges", "offered", "popped")), F.count(F.lit(1)).alias("n"))
    got = one.agg(F.count(F.lit(1)).alias("tiles"), *(F.avg(c).alias(f"{c}_avg") for c in ("vertices", "foreign", "edges", "offered", "popped")), F.sum("n").alias("listed")).first()
    states = {r["state"]: r["count"] for r in lists.groupBy("state").count().collect()}
    return got.asDict() | {"safe": states.get("safe", 0), "unsafe": states.get("unsafe", 0)}


def central(points: DataFrame, q: RegionQuery, most: int | None = None) -> RegionRun:
    """The whole search in one task, over the points that an answer can enclose; most: it refuses more points than that."""
    spark = points.sparkSession
    ship(spark)
    began = time.perf_counter()
    points = prep.validate(points)
    if most is not None and points.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} points; use a distributed strategy")
    points, least = prep.pruned(points, q) if prep.prunable(q) and q.universe == "aligned" else (points, None)

    def work(tile, kind, x, y, w, cat):
        search = TileSearch(x, y, w, cat, q)
        found = _continuum(search, q) if q.universe == "continuum" else search.admissible(Accepted(q), least)
        for s, a, b in islice(found, q.k):
            yield tile, s, a, b, "safe", True, [], 0, 0, 0, False, 0, 0, 0, 0, sum(search.popped.values()), None

    one = points.select(F.lit(0).cast("long").alias("tile_id"), F.lit(0).alias("kind"), "x", "y", "w", "cat").repartition(1)
    rows = [(r["score"], r["x"], r["y"]) for r in workers.per_tile(one, work, q.score.by_category).collect()]
    seconds = time.perf_counter() - began
    return answer(spark, q, rows, {"rounds": 1, "seconds": seconds, "seconds_per_round": seconds, "local_rows": len(rows), "shortfall": q.k - len(rows)})


def _continuum(search: TileSearch, q: RegionQuery):
    """Regions over all real positions: after each answer, rectangles pushed against it are candidates too."""
    accepted = Accepted(q)
    plain = search.ranked()
    ahead = next(plain, None)
    extra: dict[tuple[int, int], int] = {}
    pushed_x: set[int] = set()
    pushed_y: set[int] = set()
    while True:
        while ahead and accepted.blocks(ahead[1], ahead[2]):
            ahead = next(plain, None)
        best = min(((-s, x, y) for (x, y), s in extra.items() if not accepted.blocks(x, y)), default=None)
        if ahead and (best is None or (-ahead[0], ahead[1], ahead[2]) < best):
            best = (-ahead[0], ahead[1], ahead[2])
        if best is None:
            return
        accepted.add(best[1], best[2])
        yield -best[0], best[1], best[2]
        pushed_x.add(best[1] - q.w)
        pushed_y.add(best[2] - q.h)
        for x in pushed_x:
            inside = (search.x >= x) & (search.x < x + q.w)
            for y in {*search.y[inside].tolist(), *pushed_y}:
                extra.setdefault((x, y), search.content_score(x, y, []))
        for y in pushed_y:
            inside = (search.y >= y) & (search.y < y + q.h)
            for x in search.x[inside].tolist():
                extra.setdefault((x, y), search.content_score(x, y, []))
        extra = {a: s for a, s in extra.items() if s > 0}


def naive_union(points: DataFrame, q: RegionQuery, layout: TileLayout | None = None) -> RegionRun:
    """Greedy over the union of the tiles' own top-k lists: wrong where a tile dropped what a neighbour's region would have freed."""
    run = _Query(points, q, layout, "halo", False)
    lists = workers.ranked_lists(run.tiles, run.layout, q, q.k, [])
    accepted, rows = Accepted(q), []
    # a rectangle overlaps at most four disjoint ones of a tile's list, and those of at most nine tiles
    most = q.k * (1 + 4 * 9) if type(q.overlap) is Disjoint else DRIVER_MOST
    for r in lists.orderBy(F.desc("score"), "x", "y").select("score", "x", "y").limit(most).collect():
        if not accepted.blocks(r["x"], r["y"]):
            accepted.add(r["x"], r["y"])
            rows.append((r["score"], r["x"], r["y"]))
        if len(rows) == q.k:
            break
    run.lap()
    return run.finish(rows)


def _asked(per_tile: int | str | Callable[[int, int], int] | None, q: RegionQuery, rounds: int, have: int, last: int, gained: int) -> int:
    if callable(per_tile):
        return max(1, per_tile(rounds, have))
    if per_tile == "shrinking":
        return max(1, min(last or q.k, q.k - have))
    if per_tile == "adaptive":
        start = max(1, -(-q.k // 10))
        return start if not last else (2 * last if gained < last / 2 else last)
    return max(1, per_tile or q.k)


def multi_round(points: DataFrame, q: RegionQuery, per_tile: int | str | Callable[[int, int], int] | None = None, layout: TileLayout | None = None, requery: str = "stale", combine: str = "global", base: int = 8, prune: bool = False, graph: bool = False, on_round: Callable[[list], None] | None = None) -> RegionRun:
    """Each round, tiles list their best regions given the answers so far; the safe prefix of the union is accepted.

    per_tile: regions asked of a tile (None: k; shrinking, adaptive, or a function of round and answers).
    requery: all tiles, or only those whose list an answer touched. combine: global, tree or driver.
    """
    return _driven(_multi_rounds(points, q, per_tile, layout, requery, combine, base, prune, graph), on_round)


def _driven(rounds: Generator[list, None, RegionRun], on_round: Callable[[list], None] | None) -> RegionRun:
    while True:
        try:
            new = next(rounds)
        except StopIteration as end:
            return end.value
        if on_round:
            on_round(new)


def stream_results(points: DataFrame, q: RegionQuery, strategy: str = "hybrid", **options) -> Generator[list[tuple[int, int, int]], None, RegionRun]:
    """The answer's regions (score, x, y) round by round, each round's as soon as they are final; returns the whole run."""
    if strategy == "multi_round":
        return _multi_rounds(points, q, **options)
    if strategy == "hybrid":
        return _hybrid_rounds(points, q, **options)
    raise ValueError("multi_round and hybrid answer round by round")


def _multi_rounds(points: DataFrame, q: RegionQuery, per_tile: int | str | Callable[[int, int], int] | None = None, layout: TileLayout | str | None = None, requery: str = "stale", combine: str = "global", base: int = 8, prune: bool = False, graph: bool = False) -> Generator[list, None, RegionRun]:
    if requery not in ("stale", "all") or combine not in ("global", "tree", "driver"):
        raise ValueError("requery is stale or all; combine is global, tree or driver")
    run = _Query(points, q, layout, "halo", prune)
    rows: list[tuple[int, int, int]] = []
    lists = None
    asked = gained = 0
    stale = None
    while len(rows) < q.k:
        asked = _asked(per_tile, q, len(run.rounds), len(rows), asked, gained)
        accepted = [(x, y) for _, x, y in rows]
        fresh = workers.ranked_lists(run.tiles, run.layout, q, asked, accepted, stale)
        if lists is not None and stale is not None:
            fresh = fresh.unionByName(lists.join(F.broadcast(stale), "tile_id", "left_anti").select(*fresh.columns))
        lists = run.work.keep(fresh)
        run.local_rows += lists.count()
        keys = _combined(lists, run, combine, base, q.k - len(rows))
        new = [(-s, x, y) for s, x, y in merge.cut_at_conflict(keys, q)]
        gained = len(new)
        run.lap()
        if not new:
            break
        rows += new
        yield new
        stale = run.stale(lists, new) if requery == "stale" and len(rows) < q.k else None
    return run.finish(rows, **(run.measured() if graph else {}))


def _combined(lists: DataFrame, run: _Query, how: str, base: int, most: int) -> list[tuple[int, int, int]]:
    if how == "tree":
        root = merge.ranked_tree(lists, run.q, base, merge.levels_of(run.layout, base))
        return [(-r["score"], r["x"], r["y"]) for r in root.orderBy(F.desc("score"), "x", "y").limit(most).collect()]
    if how == "driver":
        listed = lists.select("score", "x", "y", "fs", "fx", "fy", "open").limit(DRIVER_MOST + 1).collect()
        if len(listed) > DRIVER_MOST:
            raise ValueError(f"more than {DRIVER_MOST} listed regions; use combine='global'")
        floors = [(r["fs"], r["fx"], r["fy"]) for r in listed if r["open"]]
        keys = sorted((-r["score"], r["x"], r["y"]) for r in listed)
        return [k for k in keys if not floors or k <= min(floors)][:most]
    return merge.prefix(lists, merge.global_floor(lists), most)


PEERS = ("none", "cells", "regions", "max", "stats")


UNSAFE_AS = ("cells", "regions")


def _ledgers(points: DataFrame, q: RegionQuery, layout: TileLayout | str | None, peer: str, prune: bool, unsafe: str) -> tuple[_Query, bool]:
    """The query's tiles, and whether a cell has one answer at most, so that nothing need end their lists."""
    if peer == "stats" and q.score.name == "user":
        raise ValueError("cells' own scores bound no user function over several cells; use another peer")
    if peer not in PEERS:
        raise ValueError(f"peer must be one of {PEERS}")
    if unsafe not in UNSAFE_AS:
        raise ValueError(f"unsafe must be one of {UNSAFE_AS}")
    if q.overlap.penalised:
        raise ValueError("counting safe regions needs a policy that excludes; use multi_round for penalised scores")
    if q.universe == "continuum":
        raise ValueError("the continuum universe is searched in one task only")
    run = _Query(points, q, layout, "stats" if peer in ("cells", "regions", "max") else "halo", prune, bounds=peer == "stats")
    by_cell = unsafe == "cells" and type(q.overlap) is Disjoint
    if not by_cell and run.least is None and q.k and q.score.name != "user":
        # listing every region, or cells of several answers, tiles need not go below what every answer reaches (an accepted one excludes at most four disjoint ones under any such policy)
        run.least = prep.prune_threshold(prep.cell_stats(run.points, q), q.k)
    return run, by_cell


def _root(lists: DataFrame, run: _Query, ask: int, base: int, accepted: list[tuple[int, int]], seed: int | None, by_cell: bool) -> list[tuple[int, int, int]]:
    """Regions that the merged ledger holds safe, in rank order: at most ask."""
    root = merge.ledger_tree(lists, run.layout, run.q, ask, base, accepted, seed, by_cell).where("state = 'safe'").select("score", "x", "y").collect()
    return [(-s, x, y) for s, x, y in sorted((-r["score"], r["x"], r["y"]) for r in root)]


def _count(lists: DataFrame) -> tuple[int, int]:
    """Regions listed, and rows shipped with them in all."""
    got = lists.agg(F.count_if(F.col("state").isin(*REGION_STATES)), F.count(F.lit(1))).first()
    return got[0], got[1]


def single_round(points: DataFrame, q: RegionQuery, peer: str = "cells", layout: TileLayout | str | None = None, base: int = 8, order: str = "spatial", seed: int = 0, prune: bool = False, graph: bool = False, unsafe: str = "cells") -> RegionRun:
    """Every tile searches until k of its regions are counted safe; ledgers merge up the tree to the answer.

    peer: what a tile knows of its neighbours' cells. order: spatial or random grouping in the tree. graph: add graph sizes to
    the stats. layout: auto sizes tiles by the densest. unsafe: regions lists each unsafe region; cells, the first of a cell
    and the cell's points (where answers exclude what overlaps them, wholly or by a share; regions otherwise).
    """
    run, _ = _ledgers(points, q, layout, peer, prune, unsafe)
    by_cell = unsafe == "cells" and q.excludes
    lists = run.work.keep(workers.safe_lists(run.tiles, run.layout, q, max(1, q.k), peer, [], None, by_cell, run.least))
    run.local_rows, shipped = _count(lists)
    rows = _root(lists, run, max(1, q.k), base, [], None if order == "spatial" else seed, by_cell)
    run.lap()
    return run.finish(rows[: q.k], shipped_rows=shipped, **(_graph_stats(lists) | run.measured() if graph else {}))


def hybrid(points: DataFrame, q: RegionQuery, per_tile_safe: int | str = "auto", peer: str = "cells", layout: TileLayout | str | None = None, base: int = 8, requery: str = "stale", prune: bool = False, graph: bool = False, on_round: Callable[[list], None] | None = None, unsafe: str = "cells") -> RegionRun:
    """Ledgers of few safe regions, merged down to the best floor; only tiles whose list was used or hit, or that set the floor, are asked again.

    per_tile_safe: auto is a tenth of k, at least 6. requery: stale; all; or consumed, which asks only tiles that gave one of
    the new answers, and the floor's tile where they give none (else it can stall). unsafe, layout: as in single_round.
    """
    return _driven(_hybrid_rounds(points, q, per_tile_safe, peer, layout, base, requery, prune, graph, unsafe), on_round)


def _hybrid_rounds(points: DataFrame, q: RegionQuery, per_tile_safe: int | str = "auto", peer: str = "cells", layout: TileLayout | str | None = None, base: int = 8, requery: str = "stale", prune: bool = False, graph: bool = False, unsafe: str = "cells") -> Generator[list, None, RegionRun]:
    if requery not in REQUERY:
        raise ValueError(f"requery must be one of {REQUERY}, not {requery!r}")
    run, _ = _ledgers(points, q, layout, peer, prune, unsafe)
    by_cell = unsafe == "cells" and q.excludes
    first: dict = {}

    def search(ask: int, accepted: list[tuple[int, int]], only: DataFrame | None) -> DataFrame:
        return workers.safe_lists(run.tiles, run.layout, q, ask, peer, accepted, only, by_cell, run.least)

    def seen(lists: DataFrame) -> None:
        if graph and not first:
            first.update(_graph_stats(lists) | run.measured())

    rows = yield from ask_rounds(run, search, safe_ask(per_tile_safe, q), base, by_cell, requery, seen)
    return run.finish(rows, per_tile_safe=safe_ask(per_tile_safe, q), shipped_rows=run.shipped, consumed=run.consumed, **first)


def safe_ask(per_tile_safe: int | str, q: RegionQuery) -> int:
    return min(max(1, q.k), max(6, -(-q.k // 10)) if per_tile_safe == "auto" else max(1, int(per_tile_safe)))


def ask_rounds(run: _Rounds, search: Callable[[int, list, DataFrame | None], DataFrame], ask: int, base: int, by_cell: bool, requery: str = "stale", seen: Callable[[DataFrame], None] = lambda lists: None, lists: DataFrame | None = None) -> Generator[list, None, list[tuple[int, int, int]]]:
    """Rounds of ledgers: search(ask, accepted, tiles to ask) lists tiles, the root's safe regions are answers. lists: the first round's, if there."""
    q = run.q
    rows: list[tuple[int, int, int]] = []
    stale, given = None, lists is not None
    while len(rows) < q.k:
        accepted = [(x, y) for _, x, y in rows]
        if given:
            given = False
        else:
            fresh = search(ask, accepted, stale)
            if stale is not None:
                fresh = fresh.unionByName(lists.join(F.broadcast(stale), "tile_id", "left_anti").select(*fresh.columns))
            lists = run.work.keep(fresh)
        run.lists = lists
        listed, sent = _count(lists)
        run.local_rows, run.shipped = run.local_rows + listed, run.shipped + sent
        seen(lists)
        new = _root(lists, run, q.k - len(rows), base, accepted, None, by_cell)[: q.k - len(rows)]
        run.lap()
        rows += new
        run.consumed += len(new)
        if new:
            yield new
        if len(rows) >= q.k:
            break
        floor = merge.global_floor(lists)
        if not new:
            if floor is None:
                break
            ask *= 2  # the floor's tile needs to look further
        stale = None if requery == "all" else run.stale(lists, new, floor) if requery == "stale" else run.gave(new, floor)
    return rows


REQUERY = ("stale", "consumed", "all")


STRATEGIES = {"central": central, "naive": naive_union, "multi_round": multi_round, "single_round": single_round, "hybrid": hybrid}


def find_regions(points: DataFrame, q: RegionQuery, strategy: str = "auto", **options) -> RegionRun:
    """The answer of a query. auto: hybrid, or multi_round for penalised scores, or central for the continuum."""
    if strategy == "auto":
        strategy = "central" if q.universe == "continuum" else "multi_round" if q.overlap.penalised else "hybrid"
    return STRATEGIES[strategy](points, q, **options)


def best_region(points: DataFrame, q: RegionQuery) -> RegionRun:
    """The single best rectangle, by one pass over the tiles."""
    return multi_round(points, RegionQuery(q.w, q.h, 1, q.score, q.overlap, q.universe), per_tile=1)


__all__ = ["STRATEGIES", "best_region", "central", "find_regions", "hybrid", "multi_round", "naive_union", "single_round", "stream_results"]
