"""Dependency graphs as explicit vertices and edges, merged in four steps: an independent check of ledgers that re-offer.

The steps: the union of two graphs; foreign cells that now lie inside give way to edges from the real regions they stood
for; whatever that decides is carried along the edges, depth first; all below the floor goes. The graph holds every
region listed, so it is for tests and small boxes; strategies merge ledgers.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

from hotregion.plans.local_search import Accepted
from hotregion.spec import RegionQuery

Cell = tuple[int, int]
Key = tuple[int, int, int]  # -score, x, y


@dataclass
class Graph:
    """waits: for each undecided region the better undecided regions and the foreign cells it depends on; safe: decided ones."""

    waits: dict[Key, tuple[set[Key], set[Cell]]] = field(default_factory=dict)
    safe: set[Key] = field(default_factory=set)
    floor: Key | None = None

    def edges(self) -> int:
        return sum(len(a) + len(b) for a, b in self.waits.values())


def build_graph(regions: Iterable[tuple[int, int, int, tuple[Cell, ...]]], q: RegionQuery, floor: Key | None = None) -> Graph:
    """The graph of regions (score, x, y, foreign cells that may hold better ones), decided as far as it can be."""
    return _settled({(-s, x, y): set(cells) for s, x, y, cells in regions}, set(), q, floor)


def merge_graphs(a: Graph, b: Graph, q: RegionQuery, inside: Callable[[int, int], bool], ask: int) -> Graph:
    """inside: the cells of the joint box. Regions ranked below the better floor, or below the ask-th safe one, are cut."""
    floors = [g.floor for g in (a, b) if g.floor is not None]
    floor = min(floors) if floors else None
    known = {key: {c for c in cells if not inside(*c)} for g in (a, b) for key, (_, cells) in g.waits.items()}
    out = _settled(known, a.safe | b.safe, q, floor)
    ranked = sorted(out.safe)
    if len(ranked) >= ask and (out.floor is None or ranked[ask - 1] < out.floor):
        out.floor = ranked[ask - 1]
    if out.floor is not None:
        out.safe = {k for k in out.safe if k <= out.floor}
        out.waits = {k: w for k, w in out.waits.items() if k <= out.floor}
    return out


def _settled(cells: dict[Key, set[Cell]], safe: set[Key], q: RegionQuery, floor: Key | None) -> Graph:
    taken = Accepted(q, ((x, y) for _, x, y in safe))
    open_ = {k for k in cells if k not in safe and not taken.blocks(k[1], k[2]) and (floor is None or k <= floor)}
    near = Accepted(q, ((x, y) for _, x, y in open_))
    by_place: dict[Cell, Key] = {(x, y): (s, x, y) for s, x, y in open_}
    after: dict[Key, set[Key]] = {k: set() for k in open_}
    before: dict[Key, set[Key]] = {k: set() for k in open_}
    for k in open_:
        for place in near.near(k[1], k[2]):
            other = by_place[place]
            if other != k and q.overlap.conflict(*place, k[1], k[2], q.w, q.h):
                first, last = min(k, other), max(k, other)
                after[first].add(last)
                before[last].add(first)
    safe = set(safe)
    stack = [k for k in open_ if not before[k] and not cells[k]]

    def gone(k: Key) -> None:
        open_.discard(k)
        for later in after[k] & open_:
            before[later].discard(k)
            if not before[later] and not cells[later]:
                stack.append(later)

    while stack:
        k = stack.pop()
        if k not in open_:
            continue
        safe.add(k)
        open_.discard(k)
        for worse in after[k] & open_:
            gone(worse)
    return Graph({k: (before[k] & open_, cells[k]) for k in open_}, safe, floor)
