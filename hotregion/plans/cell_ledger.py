"""The safe count kept cell by cell: a cell's first unsafe region stands for all that the cell may still hold.

Of the regions anchored in one cell at most one is in the answer, as any two overlap (disjoint policy). So the first region
of a cell that depends on others defers its whole cell: the cell's further regions are neither listed nor compared, and the
points they are made of travel up the tree instead of them. Where the cells it waits for lie in one box, the cell is
searched again. A tile thus lists at most a safe and an unsafe region for each cell, however many shifted copies it has.

Where some overlap is tolerated a cell may hold several answers: safe regions of a cell go on being listed until its first
unsafe one, which stands for all that follow.

Counting is that of the region-by-region ledger, with cells in the place of regions: an unsafe region and the cells it
depends on hold at least one answer ranked at or above it, which counts if nobody claimed any of these cells.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterable

import numpy as np

from hotregion.plans.ledger import SAFE, UNSAFE, Entry
from hotregion.plans.local_search import Accepted, TileSearch
from hotregion.spec import RegionQuery

Cell = tuple[int, int]
Key = tuple[int, int, int]  # -score, x, y
#: Bound of a foreign cell of which nothing is known.
UNKNOWN = 1 << 62
AROUND = [(a, b) for a in (-1, 0, 1) for b in (-1, 0, 1) if a or b]


class CellLedger:
    """foreign: the cells around a cell that lie outside the ledger's box and may hold a region, with a bound of its score."""

    def __init__(self, q: RegionQuery, search: TileSearch, foreign: Callable[[int, int], list[tuple[Cell, int]]], accepted: Iterable[tuple[int, int]] = ()):
        self.q, self.search, self.foreign = q, search, foreign
        self.taken = Accepted(q, accepted)
        self.entries: list[Entry] = []
        self.deferred: dict[Cell, Key] = {}
        self.claimed: set[Cell] = set()
        self.safe_count = self.offered = 0

    def offer(self, key: Key) -> str:
        """A region of a cell that isn't deferred, and that no safe region blocks, in rank order."""
        s, x, y = -key[0], key[1], key[2]
        i, j = x // self.q.w, y // self.q.h
        self.offered += 1
        outside = tuple(c for c, bound in self.foreign(i, j) if bound >= s)
        own = [d for d in ((i + a, j + b) for a, b in AROUND) if d in self.deferred and self.search.rival(*d, key, self.taken)]
        if not outside and not own:
            self.safe(key)
            return SAFE
        group = {(i, j), *outside, *own}
        fresh = not group & self.claimed
        if fresh:
            self.claimed |= group
            self.safe_count += 1
        self.deferred[i, j] = key
        self.entries.append(Entry(s, x, y, UNSAFE, outside, len(own), fresh))
        return UNSAFE

    def safe(self, key: Key) -> None:
        self.taken.add(key[1], key[2])
        self.safe_count += 1
        self.entries.append(Entry(-key[0], key[1], key[2], SAFE, (), 0, True))

    def run(self, ask: int, floor: Key | None = None, seeds: Iterable[Key] = (), cells: set[Cell] | None = None, least: int | None = None) -> Key | None:
        """Offers all there is down to the floor, or until ask regions are counted; returns the floor it reached (None: everything).

        seeds: regions known to be safe. cells: those that are searched (None: all). least: score below which nothing is asked for.
        """
        seeds = sorted(k for k in set(seeds) if not self.taken.blocks(k[1], k[2]))  # not those accepted before
        for _, x, y in seeds:
            self.taken.add(x, y)
        found = ((-s, x, y) for s, x, y in self.search.ranked(self.taken, cells, self.deferred, least))
        last: Key | None = None
        for key, known in heapq.merge(((k, 0) for k in seeds), ((k, 1) for k in found)):
            if floor is not None and key > floor:
                break
            if self.safe_count >= ask:
                return last if last is not None else floor
            last = key
            if known == 0:
                self.safe_count += 1
                self.entries.append(Entry(-key[0], key[1], key[2], SAFE, (), 0, True))
            else:
                self.offer(key)
        if self.safe_count >= ask and last is not None:
            return last
        return floor

    def graph(self) -> dict[str, int]:
        """Size of the dependency graph: regions, foreign cells, edges."""
        foreign = len({c for e in self.entries for c in e.cells})
        return {"vertices": len(self.entries) + foreign, "foreign": foreign, "edges": sum(len(e.cells) + e.regions for e in self.entries)}

    def points(self) -> np.ndarray:
        """Places of the points that regions of deferred cells can enclose or be held by, all points of a cell or none."""
        reach = (-1, 0, 1, 2) if self.search.classes else (0, 1)  # edges of classes hang on points all around
        near = {(i + a, j + b) for i, j in self.deferred for a in reach for b in reach}
        parts = [self.search.rows[c] for c in near if c in self.search.rows]
        return np.concatenate(parts) if parts else np.zeros(0, np.int64)

    def bounds(self) -> dict[Cell, int]:
        """Foreign cells around deferred ones, with their bounds."""
        return {c: bound for i, j in self.deferred for c, bound in self.foreign(i, j)}
