"""Merging ranked lists and ledgers: as pure values, as filters over a table of lists, and up a tree of tiles."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hotregion.plans.cell_ledger import AROUND, CellLedger
from hotregion.plans.ledger import SAFE, UNSAFE, merged
from hotregion.plans.local_search import TileSearch
from hotregion.plans.tiling import TileLayout
from hotregion.plans.workers import BOUND_OF, LIST, POINTS_OF, inside_prefix, listed
from hotregion.spec import RegionQuery

Key = tuple[int, int, int]  # -score, x, y


@dataclass(frozen=True)
class Ranked:
    """Items (keys in rank order) and the floor down to which they are all there is (None: everything).

    Merging is commutative and associative, with Ranked((), None) neutral: the items down to the best floor, cut before
    the first that conflicts with an earlier one; the key of the cut item, and of a k-th, becomes an exclusive floor.
    """

    items: tuple[Key, ...]
    floor: Key | None = None
    inclusive: bool = True

    def within(self, key: Key) -> bool:
        return self.floor is None or key < self.floor or (self.inclusive and key == self.floor)


def merge_ranked(a: Ranked, b: Ranked, q: RegionQuery) -> Ranked:
    floors = [(r.floor, r.inclusive) for r in (a, b) if r.floor is not None]
    floor, inclusive = min(floors, key=lambda f: (f[0], f[1])) if floors else (None, True)
    best = Ranked((), floor, inclusive)
    out: list[Key] = []
    for key in sorted({*a.items, *b.items}):
        if not best.within(key):
            break
        if any(q.overlap.conflict(x, y, key[1], key[2], q.w, q.h) for _, x, y in out):
            return Ranked(tuple(out), key, False)
        out.append(key)
    return Ranked(tuple(out), floor, inclusive)


def global_floor(lists: DataFrame) -> Key | None:
    """The best-ranked floor of the lists that have more below it; None if all are complete."""
    got = lists.where("open").agg(F.min(F.struct("fs", "fx", "fy")).alias("f")).first()["f"]
    return None if got is None else (got["fs"], got["fx"], got["fy"])


def _down_to(floor: Key) -> Column:
    key = F.struct((-F.col("score")).alias("fs"), F.col("x").alias("fx"), F.col("y").alias("fy"))
    return key <= F.struct(*(F.lit(v).cast("long").alias(n) for v, n in zip(floor, ("fs", "fx", "fy"))))


def prefix(lists: DataFrame, floor: Key | None, most: int) -> list[Key]:
    """The best `most` listed regions ranked down to the floor."""
    kept = lists if floor is None else lists.where(_down_to(floor))
    return [(-r["score"], r["x"], r["y"]) for r in kept.select("score", "x", "y").orderBy(F.desc("score"), "x", "y").limit(most).collect()]


def cut_at_conflict(keys: list[Key], q: RegionQuery) -> list[Key]:
    out: list[Key] = []
    for key in keys:
        if any(q.overlap.conflict(x, y, key[1], key[2], q.w, q.h) for _, x, y in out):
            break
        out.append(key)
    return out


def ranked_tree(lists: DataFrame, q: RegionQuery, base: int, levels: int) -> DataFrame:
    """Lists merged pairwise within groups of base**2 sibling tiles, level by level; the last level has one group."""

    def combine(part: pd.DataFrame) -> pd.DataFrame:
        total = Ranked((), None)
        for _, own in part.groupby("tile_id"):
            first = own.iloc[0]
            floor = (int(first.fs), int(first.fx), int(first.fy)) if first.open else None
            total = merge_ranked(total, Ranked(tuple((-int(s), int(x), int(y)) for s, x, y in zip(own.score, own.x, own.y)), floor, first.state != "cut"), q)
        f = total.floor or (0, 0, 0)
        rows = [(int(part.parent.iloc[0]), -s, x, y, "safe" if total.inclusive else "cut", True, [], *f, total.floor is not None, 0, 0, 0, 0, 0, None) for s, x, y in total.items]
        return pd.DataFrame(rows, columns=[c.split()[0] for c in LIST.split(", ")])

    step = 2 * (base.bit_length() - 1)
    for _ in range(levels):
        lists = lists.withColumn("parent", F.shiftright("tile_id", step)).groupBy("parent").applyInPandas(combine, LIST)
    return lists


def levels_of(layout: TileLayout, base: int) -> int:
    """Levels of a base**2-ary tree over the layout's tiles."""
    per = base.bit_length() - 1
    if base != 1 << per or per < 1:
        raise ValueError("the tree's base is a power of two, at least 2")
    return -(-layout.bits() // per)


def ledger_tree(lists: DataFrame, layout: TileLayout, q: RegionQuery, ask: int, base: int, accepted: list[tuple[int, int]], random_seed: int | None = None, by_cell: bool = True) -> DataFrame:
    """Ledger lists merged up the tree of tiles in Z-order; each level settles its groups' regions in a ledger of the joint box.

    random_seed: groups are drawn by a hash instead (no dependency can then be settled before the last level).
    by_cell: the lists are those of cell ledgers.
    """
    per = base.bit_length() - 1
    levels = levels_of(layout, base)
    whole = 2 * per * levels
    columns = [c.split()[0] for c in LIST.split(", ")]

    def box(shift: int, parent: int):
        if shift >= whole:
            return lambda i, j: True
        return inside_prefix(layout, q, parent, shift) if random_seed is None else lambda i, j: False

    # Below the best floor of all lists nothing is used at any level, so listed regions below it stay where they are.
    least = None if by_cell else global_floor(lists)
    if least is not None:
        lists = lists.where(_down_to(least))

    def floor_of(part: pd.DataFrame):
        floors = part.loc[part.open, ["fs", "fx", "fy"]]
        return min([*map(tuple, floors.drop_duplicates().astype("int64").values.tolist()), *([] if least is None else [least])], default=None)

    def combine_at(shift: int):
        def regions(part: pd.DataFrame) -> pd.DataFrame:
            parent = int(part.parent.iloc[0])
            lists = [[(int(s), int(x), int(y), tuple(zip(map(int, c[::2]), map(int, c[1::2])))) for s, x, y, c in zip(own.score, own.x, own.y, own.cells)] for _, own in part.groupby("tile_id")]
            ledger, floor = merged(lists, q, box(shift, parent), ask, floor_of(part), accepted)
            size = ledger.graph()
            f = floor or (0, 0, 0)
            rows = [(parent, e.score, e.x, e.y, e.state, e.counted, [v for c in e.cells for v in c], *f, floor is not None, size["vertices"], size["foreign"], size["edges"], len(ledger.entries) + ledger.dropped, 0, None) for e in ledger.entries]
            return pd.DataFrame(rows, columns=columns)

        def cells(part: pd.DataFrame) -> pd.DataFrame:
            parent = int(part.parent.iloc[0])
            ledger, floor = settled(part, q, box(shift, parent), ask, floor_of(part), accepted)
            return pd.DataFrame(listed(parent, ledger, floor, ledger.offered, sum(ledger.search.popped.values()), q.score.by_category), columns=columns)

        return cells if by_cell else regions

    for level in range(1, levels + 1):
        shift = 2 * per * level
        if random_seed is None or shift >= whole:
            parent = F.shiftright("tile_id", 2 * per) if random_seed is None else F.lit(0).cast("long")
        else:
            parent = F.pmod(F.hash("tile_id", F.lit(random_seed)), F.lit(max(1, 1 << whole - shift))).cast("long")
        lists = lists.withColumn("parent", parent).groupBy("parent").applyInPandas(combine_at(shift), LIST)
    return lists


def settled(part: pd.DataFrame, q: RegionQuery, inside: Callable[[int, int], bool], ask: int, floor: Key | None, accepted: list[tuple[int, int]]) -> tuple[CellLedger, Key | None]:
    """A cell ledger over a larger box from the rows of its parts' ledgers, and the floor it reached.

    What the parts hold safe is safe; the cells they deferred are searched again over the points that came with them, as far
    as they don't wait for cells outside the box. A cell's points come from one part only, as each part has all of them.
    """
    unsafe = part[part.state == UNSAFE]
    cells = set(zip((unsafe.x // q.w).tolist(), (unsafe.y // q.h).tolist()))
    points = part[part.state == POINTS_OF]
    of_cell = [points.x // q.w, points.y // q.h]
    points = points[points.tile_id == points.tile_id.groupby(of_cell).transform("min")] if len(points) else points
    cat = points.cat.to_numpy(object) if q.score.by_category else np.zeros(len(points), np.int8)
    search = TileSearch(*(points[c].to_numpy(np.int64) for c in ("x", "y", "score")), cat, q)
    known = part[part.state == BOUND_OF]
    bounds = {(i, j): s for i, j, s in zip(known.x.tolist(), known.y.tolist(), known.score.tolist()) if not inside(i, j)}
    ledger = CellLedger(q, search, lambda i, j: [((i + a, j + b), bounds[i + a, j + b]) for a, b in AROUND if (i + a, j + b) in bounds], accepted)
    safe = part[part.state == SAFE]
    return ledger, ledger.run(ask, floor, zip((-safe.score).tolist(), safe.x.tolist(), safe.y.tolist()), cells)
