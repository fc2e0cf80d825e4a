"""The bookkeeping that tells, tile by tile, how many of its regions are certain to survive their neighbours.

Regions are offered in rank order. One that overlaps a safe region is dropped. One that overlaps unsafe regions, or whose
cell has neighbours outside the ledger's box, depends on them: whichever way those go, at least one of the group is in the
answer, which counts once if nobody counted any of its dependencies yet. One without dependencies is safe and counts.
A foreign cell is only a dependency if it may hold a region at least as good, as far as is known of it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass

import numpy as np

from hotregion.functions.overlap import Disjoint
from hotregion.plans.local_search import Accepted
from hotregion.spec import RegionQuery

SAFE, UNSAFE, DROPPED = "safe", "unsafe", "dropped"


@dataclass
class Entry:
    score: int
    x: int
    y: int
    state: str
    cells: tuple[tuple[int, int], ...]  # foreign cells it depends on
    regions: int  # how many listed regions it depends on (under the disjoint policy a ledger counts them together, in graph)
    counted: bool


def dominated(ax: np.ndarray, ay: np.ndarray, bx: np.ndarray, by: np.ndarray) -> int:
    """Pairs (a, b) with bx < ax and by < ay: the places by x are halved again and again, and each half's b counted below the other's a by y."""
    is_b = np.arange(len(ax) + len(bx)) >= len(ax)
    order = np.lexsort((is_b, np.concatenate([ax, bx])))
    y, is_b = np.unique(np.concatenate([ay, by]), return_inverse=True)[1][order], is_b[order]
    place, most, total, size = np.arange(len(y)), len(y) + 1, 0, 1
    while size < len(y):
        start, late = place // (2 * size) * most, place // size % 2 == 1
        low, high = np.sort((start + y)[~late & is_b]), late & ~is_b
        total += int((np.searchsorted(low, (start + y)[high]) - np.searchsorted(low, start[high])).sum())
        size *= 2
    return total


class Unsafe:
    """Unsafe regions by cell, in arrays: which of them conflict with a region, and which are claimed."""

    def __init__(self, q: RegionQuery):
        self.q = q
        self.disjoint = type(q.overlap) is Disjoint
        self.cells: dict[tuple[int, int], list] = {}  # x, y, claimed (arrays with room), how many, whether any is claimed

    def hits(self, x: int, y: int) -> list[tuple[list, np.ndarray]]:
        q, out = self.q, []
        i, j = x // q.w, y // q.h
        for a in (-1, 0, 1):
            for b in (-1, 0, 1):
                cell = self.cells.get((i + a, j + b))
                if cell is not None:
                    n = cell[3]
                    near = np.flatnonzero((np.abs(cell[0][:n] - x) < q.w) & (np.abs(cell[1][:n] - y) < q.h))
                    if len(near) and not self.disjoint:
                        near = near[q.overlap.conflicts(cell[0][near], cell[1][near], x, y, q.w, q.h)]
                    if len(near):
                        out.append((cell, near))
        return out

    def claimed_in(self, x: int, y: int) -> bool:
        """Whether a region of this place's cell is claimed; under the disjoint policy it conflicts with every other one of the cell."""
        cell = self.cells.get((x // self.q.w, y // self.q.h))
        return cell is not None and cell[4]

    def add(self, x: int, y: int, claimed: bool) -> None:
        key = (x // self.q.w, y // self.q.h)
        cell = self.cells.setdefault(key, [np.zeros(8, np.int64), np.zeros(8, np.int64), np.zeros(8, bool), 0, False])
        n = cell[3]
        if n == len(cell[0]):
            cell[:3] = [np.concatenate([c, np.zeros_like(c)]) for c in cell[:3]]
        cell[0][n], cell[1][n], cell[2][n], cell[3], cell[4] = x, y, claimed, n + 1, cell[4] or claimed

    def pairs(self) -> int:
        """How many pairs of regions conflict, under the disjoint policy."""
        q, total = self.q, 0
        for (i, j), cell in self.cells.items():
            n = cell[3]
            x, y = cell[0][:n], cell[1][:n]
            total += n * (n - 1) // 2
            for a, b in ((1, 0), (0, 1), (1, 1), (1, -1)):
                other = self.cells.get((i + a, j + b))
                if other is None:
                    continue
                u, v = other[0][: other[3]], other[1][: other[3]]
                if not b:
                    total += int(np.searchsorted(np.sort(u), x + q.w).sum())
                elif not a:
                    total += int(np.searchsorted(np.sort(v), y + q.h).sum())
                else:
                    total += dominated(x + q.w, b * y + q.h, u, b * v)
        return total


class Ledger:
    def __init__(self, q: RegionQuery, inside: Callable[[int, int], bool], may_beat: Callable[[int, int, int], bool] = lambda i, j, s: True, accepted: Iterable[tuple[int, int]] = ()):
        """inside: whether a cell belongs to the ledger's box; may_beat: whether a foreign cell may hold a region of that score or more."""
        self.q, self.inside, self.may_beat = q, inside, may_beat
        self.safe, self.unsafe = Accepted(q, accepted), Unsafe(q)
        self.claimed: set[tuple[int, int]] = set()  # foreign cells
        self.entries: list[Entry] = []
        self.safe_count = self.dropped = 0

    def foreign(self, x: int, y: int, score: int) -> tuple[tuple[int, int], ...]:
        i, j = x // self.q.w, y // self.q.h
        return tuple((i + a, j + b) for a in (-1, 0, 1) for b in (-1, 0, 1) if (a or b) and not self.inside(i + a, j + b) and self.may_beat(i + a, j + b, score))

    def offer(self, score: int, x: int, y: int, cells: tuple[tuple[int, int], ...] | None = None) -> str:
        """cells: foreign cells known from an earlier ledger (those now inside are left out), or None to find them."""
        if self.safe.blocks(x, y):
            self.dropped += 1
            return DROPPED
        cells = self.foreign(x, y, score) if cells is None else tuple(c for c in cells if not self.inside(*c))
        # a cell with a claimed region: all its others conflict with that one, whatever lies around
        quick = self.unsafe.disjoint and self.unsafe.claimed_in(x, y)
        hits = [] if quick else self.unsafe.hits(x, y)
        if not quick and not cells and not hits:
            self.safe.add(x, y)
            self.safe_count += 1
            self.entries.append(Entry(score, x, y, SAFE, (), 0, True))
            return SAFE
        fresh = not quick and not any(c in self.claimed for c in cells) and not any(cell[2][near].any() for cell, near in hits)
        if fresh:
            self.claimed.update(cells)
            for cell, near in hits:
                cell[2][near] = cell[4] = True
            self.safe_count += 1
        self.unsafe.add(x, y, fresh)
        self.entries.append(Entry(score, x, y, UNSAFE, cells, 0 if self.unsafe.disjoint else sum(len(near) for _, near in hits), fresh))
        return UNSAFE

    def graph(self) -> dict[str, int]:
        """Size of the dependency graph: regions, foreign cells, edges."""
        return {
            "vertices": len(self.entries) + len({c for e in self.entries for c in e.cells}),
            "foreign": len({c for e in self.entries for c in e.cells}),
            "edges": sum(len(e.cells) + e.regions for e in self.entries) + (self.unsafe.pairs() if self.unsafe.disjoint else 0),
        }


def merged(lists: Iterable[list[tuple]], q: RegionQuery, inside: Callable[[int, int], bool], ask: int, floor: tuple[int, int, int] | None, accepted: Iterable[tuple[int, int]] = ()) -> tuple[Ledger, tuple[int, int, int] | None]:
    """A ledger over a larger box from its parts' lists of (score, x, y, foreign cells), and its floor.

    Everything ranked down to the floor (the best of the parts' floors; keys -score, x, y) is known, nothing below is used.
    The merged floor is where it stopped: at ask counted regions, at the given floor, or None at the end of complete lists.
    """
    ledger = Ledger(q, inside, accepted=accepted)
    union = sorted({(-s, x, y): cells for part in lists for s, x, y, cells in part}.items())
    last = None
    for key, cells in union:
        if ledger.safe_count >= ask:
            return ledger, last or (BEST if floor is None else floor)
        if floor is not None and key > floor:
            return ledger, floor
        ledger.offer(-key[0], key[1], key[2], cells)
        last = key
    if ledger.safe_count >= ask and last is not None:
        return ledger, last if floor is None or last < floor else floor
    return ledger, floor


BEST = (-(1 << 62), -(1 << 62), -(1 << 62))
