"""Work on whole tiles inside tasks: rows of a tile stand together in a partition, many small tiles share a task."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from itertools import batched, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hotregion.plans.cell_ledger import AROUND, UNKNOWN, CellLedger
from hotregion.plans.ledger import DROPPED, SAFE, Ledger
from hotregion.plans.local_search import Accepted, TileSearch
from hotregion.plans.tiling import TileLayout, interleave
from hotregion.spec import RegionQuery

#: A tile's list: entries in rank order, each with the list's floor (key fs, fx, fy) and whether more lies below it (open).
LIST = "tile_id long, score long, x long, y long, state string, counted boolean, cells array<long>, fs long, fx long, fy long, open boolean, vertices long, foreign long, edges long, offered long, popped long, cat string"
LIST_ARROW = pa.schema([
    ("tile_id", pa.int64()), ("score", pa.int64()), ("x", pa.int64()), ("y", pa.int64()), ("state", pa.string()), ("counted", pa.bool_()), ("cells", pa.list_(pa.int64())), ("fs", pa.int64()), ("fx", pa.int64()), ("fy", pa.int64()), ("open", pa.bool_()),
    *((c, pa.int64()) for c in ("vertices", "foreign", "edges", "offered", "popped")), ("cat", pa.string()),
])
POINT, BOUND = 0, 1
#: Rows of a tile that are sent on together.
SENT = 10_000
#: States of rows that are no regions: points of deferred cells, bounds of foreign cells around them.
POINTS_OF, BOUND_OF = "point", "bound"


def gather(tiled: DataFrame) -> DataFrame:
    """tiled (tile_id, kind, x, y, w, cat) with each tile's rows in one partition, one after another; kept for later rounds."""
    return tiled.repartition("tile_id").sortWithinPartitions("tile_id").persist()


def per_tile(gathered: DataFrame, work: Callable[..., Iterable[tuple]], categories: bool, schema: str = LIST, arrow: pa.Schema = LIST_ARROW, only: DataFrame | None = None, columnar: bool = False) -> DataFrame:
    """Rows of work(tile_id, kind, x, y, w, cat) for every tile. only: tile_ids to work on. columnar: work gives columns of some rows at a time."""
    source = gathered if only is None else gathered.join(F.broadcast(only), "tile_id", "left_semi")
    columns = ["tile_id", "kind", "x", "y", "w", *(["cat"] if categories else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []

        def done() -> Iterator[pa.RecordBatch]:
            arrays = [np.concatenate(c) for c in zip(*held)]
            if not categories:
                arrays.append(np.zeros(len(arrays[0]), np.int8))
            found = work(int(arrays[0][0]), *arrays[1:])
            for part in found if columnar else (zip(*rows) for rows in batched(found, SENT)):
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(part, arrow)], schema=arrow)

        for batch in batches:
            tile = batch.column(0).to_numpy(zero_copy_only=False)
            if not len(tile):
                continue
            data = [tile, *(batch.column(n).to_numpy(zero_copy_only=False) for n in range(1, len(columns)))]
            cuts = [0, *(np.flatnonzero(np.diff(tile)) + 1).tolist(), len(tile)]
            for a, b in zip(cuts, cuts[1:]):
                if held and held[-1][0][-1] != tile[a]:
                    yield from done()
                    held = []
                held.append([c[a:b] for c in data])
        if held:
            yield from done()

    return source.select(*columns).mapInArrow(run, schema)


def box_of(layout: TileLayout, tile: int) -> tuple[int, int, int, int]:
    i, j = layout.place(tile)
    return i * layout.wp, j * layout.hp, (i + 1) * layout.wp, (j + 1) * layout.hp


def inside_prefix(layout: TileLayout, q: RegionQuery, prefix: int, shift: int) -> Callable[[int, int], bool]:
    """Whether a cell lies in the square of tiles whose Z-order numbers begin with a prefix (cells beyond all tiles count as inside: nothing is there)."""

    def inside(i: int, j: int) -> bool:
        a, b = i * q.w // layout.wp, j * q.h // layout.hp
        if not (layout.i0 <= a <= layout.i1 and layout.j0 <= b <= layout.j1):
            return True
        return interleave(a - layout.i0, b - layout.j0) >> shift == prefix

    return inside


def ranked_lists(gathered: DataFrame, layout: TileLayout, q: RegionQuery, ask: int, accepted: list[tuple[int, int]], only: DataFrame | None = None) -> DataFrame:
    """Up to `ask` regions of every tile that neither conflict with each other nor with accepted ones."""

    def work(tile, kind, x, y, w, cat):
        search = TileSearch(x, y, w, cat, q, box_of(layout, tile))
        got = list(islice(search.admissible(Accepted(q, accepted)), ask))
        is_open = len(got) == ask
        popped = sum(search.popped.values())
        for s, a, b in got:
            yield tile, s, a, b, SAFE, True, [], -got[-1][0], got[-1][1], got[-1][2], is_open, len(got), 0, 0, len(got), popped, None

    return per_tile(gathered, work, q.score.by_category, only=only)


def peer_bound(mode: str, search: TileSearch, layout: TileLayout, q: RegionQuery, bounds: dict[tuple[int, int], int]) -> Callable[[int, int], int]:
    """A foreign cell's bound, by what the tile knows of its neighbours; negative where it can hold no region."""
    if mode == "none":
        return lambda i, j: UNKNOWN
    known: dict[tuple[int, int], int] = {}

    def bound(i: int, j: int) -> int:
        if (i, j) not in known:
            if mode == "stats":
                known[i, j] = bounds.get((i, j), -1)
            elif mode == "regions":
                own = TileSearch.__new__(TileSearch)
                own.__dict__ = search.__dict__ | {"box": (i * q.w, j * q.h, (i + 1) * q.w, (j + 1) * q.h), "popped": {0: 0, 1: 0, 2: 0}}
                known[i, j] = next((s for s, _, _ in own.ranked()), -1)
            else:
                known[i, j] = search.cell_bound(i, j) if search.holds_anchor(i, j) else -1
        return known[i, j]

    if mode != "max":
        return bound
    best: dict[tuple[int, int], int] = {}

    def side(i: int, j: int) -> int:
        """Best bound among all border cells that face this tile from the tile of a foreign cell."""
        a, b = i * q.w // layout.wp, j * q.h // layout.hp
        if (a, b) not in best:
            x0, y0, x1, y1 = search.box
            near = [(c, d) for c in range(x0 // q.w - 1, x1 // q.w + 1) for d in range(y0 // q.h - 1, y1 // q.h + 1) if c * q.w // layout.wp == a and d * q.h // layout.hp == b]
            best[a, b] = max((bound(*c) for c in near), default=-1)
        return best[a, b]

    return side


def peer_test(mode: str, search: TileSearch, layout: TileLayout, q: RegionQuery, bounds: dict[tuple[int, int], int]) -> Callable[[int, int, int], bool]:
    """Whether a foreign cell may hold a region scoring at least s."""
    bound = peer_bound(mode, search, layout, q, bounds)
    return lambda i, j, s: bound(i, j) >= s


def foreign_cells(inside: Callable[[int, int], bool], bound: Callable[[int, int], int]) -> Callable[[int, int], list[tuple[tuple[int, int], int]]]:
    """The cells around a cell that lie outside a box and may hold a region, with their bounds."""
    known: dict[tuple[int, int], list] = {}

    def around(i: int, j: int) -> list[tuple[tuple[int, int], int]]:
        if (i, j) not in known:
            outside = [(i + a, j + b) for a, b in AROUND if not inside(i + a, j + b)]
            known[i, j] = [(c, v) for c in outside if (v := bound(*c)) >= 0]
        return known[i, j]

    return around


def safe_lists(gathered: DataFrame, layout: TileLayout, q: RegionQuery, ask: int, peer: str, accepted: list[tuple[int, int]], only: DataFrame | None = None, by_cell: bool = True, least: int | None = None) -> DataFrame:
    """Each tile's regions until `ask` of them are counted safe, or all that score at least `least`.

    by_cell: a cell's first unsafe region stands for the cell, whose points are listed too (see cell_ledger); else every region is listed.
    """

    def work(tile, kind, x, y, w, cat):
        point = kind == POINT
        bounds = {(int(i), int(j)): int(s) for i, j, s in zip(x[~point], y[~point], w[~point])}
        search = TileSearch(x[point], y[point], w[point], cat[point], q, box_of(layout, tile))
        inside = inside_prefix(layout, q, tile, 0)
        if by_cell:
            ledger = CellLedger(q, search, foreign_cells(inside, peer_bound(peer, search, layout, q, bounds)), accepted)
            last = ledger.run(ask, least=least)
            yield from listed(tile, ledger, last, ledger.offered, sum(search.popped.values()), q.score.by_category)
            return
        ledger = Ledger(q, inside, peer_test(peer, search, layout, q, bounds), accepted)
        last, is_open, offered = None, False, 0
        for s, a, b in search.ranked(ledger.safe, least=least):
            offered += 1
            ledger.offer(s, a, b)
            last = (-s, a, b)
            if ledger.safe_count >= ask:
                is_open = True
                break
        size = ledger.graph()
        for e in ledger.entries:
            yield tile, e.score, e.x, e.y, e.state, e.counted, [v for c in e.cells for v in c], *last, is_open, size["vertices"], size["foreign"], size["edges"], offered, sum(search.popped.values()), None

    return per_tile(gathered, work, q.score.by_category, only=only)


def listed(tile: int, ledger: CellLedger, floor: tuple[int, int, int] | None, offered: int, popped: int, categories: bool) -> Iterator[tuple]:
    """Rows of a cell ledger: its regions; then, for the cells it deferred, the points (score: weight) and foreign bounds (x, y: cell)."""
    size = ledger.graph()
    tail = (*(floor or (0, 0, 0)), floor is not None, size["vertices"], size["foreign"], size["edges"], offered, popped)
    for e in ledger.entries:
        yield tile, e.score, e.x, e.y, e.state, e.counted, [v for c in e.cells for v in c], *tail, None
    search, at = ledger.search, ledger.points()
    names = search.cat[at].tolist() if categories else [None] * len(at)
    for x, y, w, cat in zip(search.x[at].tolist(), search.y[at].tolist(), search.w[at].tolist(), names):
        yield tile, w, x, y, POINTS_OF, False, [], *tail, cat
    for (i, j), bound in ledger.bounds().items():
        yield tile, bound, i, j, BOUND_OF, False, [], *tail, None


__all__ = ["BOUND", "BOUND_OF", "DROPPED", "LIST", "POINT", "POINTS_OF", "gather", "listed", "per_tile", "ranked_lists", "safe_lists"]
