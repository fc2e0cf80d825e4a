"""Regions of one tile in rank order, best bound first, over numpy arrays.

A cell's bound is the score of the two-by-two cells that its anchors' rectangles can touch; a strip (a bottom edge within
a cell) is bounded by the score of its points; a strip's windows have exact scores. Every entry of the heap stands for its
best unread item, so a cell gives its strips, and a strip its windows, only as far as the search gets. Bounds go before
scores of the same value, so regions come out exactly by falling score, then x, then y.

Where points are many and scores add up, a cell gives parts (squares of anchors) in the place of strips: a part's bound is
the score of little more than one rectangle, where a strip's is that of two, so few parts are searched. Only a part's best
windows stay in the heap; the others are made again if the search gets that far.
"""

from __future__ import annotations

import heapq
from collections.abc import Container, Iterable, Iterator

import numpy as np

from hotregion.functions.overlap import Disjoint
from hotregion.spec import RegionQuery

Region = tuple[int, int, int]  # score, x, y
CELL, STRIP, WINDOW, PART, AGAIN = 0, 1, 2, 3, 4
#: Strips of a cell that are searched together.
TOGETHER = 32
#: Points times strips of one search of strips; more points, fewer strips.
ROOM = 1 << 21
#: Blocks of cells whose points are kept sorted.
KEPT = 512
#: Points of a block up to which a deferred cell's windows are kept, and for how many cells.
SMALL, KEPT_WINDOWS = 1500, 64
BEFORE = -(1 << 62)
#: Points of a block from which its cell is bounded by its parts, and from which it is searched by parts; parts of a cell each way, at most.
BOUNDED, DENSE, PARTS = 128, 2048, 64
#: Parts that are searched together, their windows that stay in the heap at first, and points of the blocks whose parts are kept.
PARTS_TOGETHER, AT_FIRST, KEPT_PARTS = 16, 256, 1 << 21


class Accepted:
    """Accepted anchors, found by cell."""

    def __init__(self, q: RegionQuery, regions=()):
        self.q, self.cells = q, {}
        for x, y in regions:
            self.add(x, y)

    def add(self, x: int, y: int) -> None:
        self.cells.setdefault((x // self.q.w, y // self.q.h), []).append((x, y))

    def free(self, i: int, j: int, left: np.ndarray, edges: np.ndarray) -> np.ndarray:
        """Which rectangles, anchored in cell (i, j), conflict with no accepted one."""
        out = np.ones(len(left), bool)
        for di in (-1, 0, 1):
            for dj in (-1, 0, 1):
                for x, y in self.cells.get((i + di, j + dj), ()):
                    out &= ~self.q.conflicts(left, edges, x, y)
        return out

    def covers(self, x0: int, y0: int, x1: int, y1: int) -> bool:
        """Whether one accepted region alone rules out all rectangles anchored from x0, y0 to x1, y1, which lie in one cell (told under the disjoint policy only)."""
        if type(self.q.overlap) is not Disjoint:
            return False
        w, h = self.q.w, self.q.h
        return any(x1 - w < x < x0 + w and y1 - h < y < y0 + h for di in (-1, 0, 1) for dj in (-1, 0, 1) for x, y in self.cells.get((x0 // w + di, y0 // h + dj), ()))

    def near(self, x: int, y: int) -> list[tuple[int, int]]:
        i, j = x // self.q.w, y // self.q.h
        w, h = self.q.w, self.q.h
        return [a for di in (-1, 0, 1) for dj in (-1, 0, 1) for a in self.cells.get((i + di, j + dj), ()) if abs(a[0] - x) < w and abs(a[1] - y) < h]

    def blocks(self, x: int, y: int) -> bool:
        q = self.q
        return any(q.overlap.conflict(a, b, x, y, q.w, q.h) for a, b in self.near(x, y))


class Parts:
    """A cell's anchors in parts x parts squares, for scores that add up: their bounds, and the windows of each.

    What a rectangle anchored in part (a, b) encloses of parts a + 1 ... a + n - 1 each way it encloses whole, so that windows
    are made of the points of the two columns and two rows around these alone.
    """

    def __init__(self, q: RegionQuery, i: int, j: int, x: np.ndarray, y: np.ndarray, w: np.ndarray):
        """x, y, w: the points of the cell's block, by y."""
        self.q, self.n = q, min(PARTS, 1 << (len(x).bit_length() - 1) // 2)
        n = self.n
        self.xs = i * q.w + -(-np.arange(2 * n + 1) * q.w // n)
        self.ys = j * q.h + -(-np.arange(2 * n + 1) * q.h // n)
        place = ((x - i * q.w) * n // q.w) * (2 * n) + (y - j * q.h) * n // q.h
        self.zeros = bool(len(w)) and not w.min()
        self.total = self._running(place, w)
        number = self._running(place, np.ones(len(w), np.int64)) if self.zeros else self.total
        self.by_y, self.rows = (x, y, w), np.searchsorted(y, self.ys)
        order = np.argsort(x, kind="stable")
        self.by_x = (x[order], y[order], w[order])
        self.columns = np.searchsorted(self.by_x[0], self.xs)
        full = np.flatnonzero(self._around(number) > 0)
        bounds = self._around(self.total).ravel()[full]
        order = np.argsort(-bounds, kind="stable")
        self.bounds, self.parts = bounds[order], full[order]

    def _running(self, place: np.ndarray, w: np.ndarray) -> np.ndarray:
        out = np.zeros((2 * self.n + 1, 2 * self.n + 1), np.int64)
        flat = np.zeros(4 * self.n * self.n, np.int64)
        np.add.at(flat, place, w)
        out[1:, 1:] = flat.reshape(2 * self.n, -1).cumsum(0).cumsum(1)
        return out

    def _around(self, t: np.ndarray) -> np.ndarray:
        n = self.n
        return t[n + 1 :, n + 1 :] - t[:n, n + 1 :] - t[n + 1 :, :n] + t[:n, :n]

    def box(self, part):
        """Least and most x and y of a part's anchors."""
        a, b = np.divmod(part, self.n)
        return self.xs[a], self.ys[b], self.xs[a + 1] - 1, self.ys[b + 1] - 1

    def windows(self, part: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Scores, left and bottom edges of a part's supported windows, in no order."""
        q, n = self.q, self.n
        a, b = divmod(part, n)
        x0, y0, x1, y1 = (int(v) for v in self.box(part))
        picked = []
        for r in (b, b + n):
            some = [c[self.rows[r] : self.rows[r + 1]] for c in self.by_y]
            near = (some[0] >= x0) & (some[0] < x1 + q.w)
            picked.append([c[near] for c in some])
        for r in (a, a + n):
            some = [c[self.columns[r] : self.columns[r + 1]] for c in self.by_x]
            near = (some[1] >= self.ys[b + 1]) & (some[1] < self.ys[b + n])
            picked.append([c[near] for c in some])
        x, y, w = (np.concatenate(c) for c in zip(*picked))
        left, edges = np.unique(x[x <= x1]), np.unique(picked[0][1])
        if not len(left) or not len(edges):
            return (left[:0],) * 3
        k, size = len(left), 2 * len(left) + 1
        cuts = np.concatenate([left, [x1 + 1], left + q.w])  # what stands before left, from x1 + 1, and within left + w
        column = np.searchsorted(cuts, x, "right") - 1
        first, after = np.searchsorted(edges, y - q.h, "right"), np.searchsorted(edges, y, "right")

        def by_strip(values) -> np.ndarray:
            out = np.zeros((len(edges) + 1) * size, np.int64)
            np.add.at(out, first * size + column, values)
            np.subtract.at(out, after * size + column, values)
            return out.reshape(-1, size)[:-1].cumsum(0)

        def enclosed(values: np.ndarray) -> np.ndarray:
            running = np.zeros((len(edges), size + 1), np.int64)
            np.cumsum(values, axis=1, out=running[:, 1:])
            return running[:, k + 1 : size] - running[:, :k]

        total = by_strip(w)
        number = by_strip(np.ones(len(w), np.int64)) if self.zeros else total
        low = np.zeros(len(edges) * size, np.int64)
        at = y <= y1
        np.add.at(low, (after[at] - 1) * size + column[at], 1)
        strip, place = np.nonzero((number[:, :k] > 0) & (enclosed(low.reshape(-1, size)) > 0))
        t = self.total
        whole = t[a + n, b + n] - t[a + 1, b + n] - t[a + n, b + 1] + t[a + 1, b + 1]
        return enclosed(total)[strip, place] + whole, left[place], edges[strip]


class TileSearch:
    """The candidate regions of a set of points whose anchors lie in a box (x0, y0, x1, y1; None: anywhere)."""

    def __init__(self, x: np.ndarray, y: np.ndarray, w: np.ndarray, cat: np.ndarray, q: RegionQuery, box: tuple[int, int, int, int] | None = None):
        order = np.lexsort((x, y))
        self.x, self.y, self.w, self.cat = x[order], y[order], w[order], cat[order]
        self.q, self.box = q, box
        self.popped = {CELL: 0, STRIP: 0, WINDOW: 0}
        self.classes = q.universe == "classes"
        i, j = self.x // q.w, self.y // q.h
        self.kept: dict[tuple[int, int, int, int], np.ndarray] = {}
        self.deferred: dict[tuple[int, int], tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        self.rows: dict[tuple[int, int], np.ndarray] = {}
        self.additive = q.score.name in ("sum", "count")
        self.parted: dict[tuple[int, int], Parts] = {}
        self.parted_points = 0
        if len(i):
            key = np.lexsort((np.arange(len(i)), j, i))
            cuts = np.flatnonzero(np.diff(i[key], prepend=i[key][0] - 1) | np.diff(j[key], prepend=j[key][0] - 1))
            for part in np.split(key, cuts[1:]):
                self.rows[int(i[part[0]]), int(j[part[0]])] = part

    def block(self, i: int, j: int, low: int = 0, high: int = 1) -> np.ndarray:
        """Places of the points in cells i + low ... i + high each way, by y then x."""
        found = self.kept.get((i, j, low, high))
        if found is not None:
            return found
        parts = [self.rows[a, b] for a in range(i + low, i + high + 1) for b in range(j + low, j + high + 1) if (a, b) in self.rows]
        if len(self.kept) > KEPT:
            self.kept.clear()
        found = self.kept[i, j, low, high] = np.sort(np.concatenate(parts)) if parts else np.zeros(0, np.int64)
        return found

    def cells(self) -> Iterator[tuple[int, int]]:
        """Cells that may hold an anchor in the box."""
        near = {(i - a, j - b) for i, j in self.rows for a in (0, 1) for b in (0, 1)}
        q = self.q
        for i, j in near:
            if self.box is None or (self.box[0] <= i * q.w < self.box[2] and self.box[1] <= j * q.h < self.box[3]):
                yield i, j

    def holds_anchor(self, i: int, j: int) -> bool:
        """Whether a candidate can be anchored in the cell: supported ones need a point on either edge, so one beside and one above (or in) it."""
        full = [[(i + a, j + b) in self.rows for b in (0, 1)] for a in (0, 1)]
        if self.classes:
            return any(map(any, full))
        return full[0][0] or (full[1][0] and full[0][1])

    def dense(self, i: int, j: int, least: int | None = None) -> bool:
        """Whether a cell is searched by parts (or has that many points in its block)."""
        if not self.additive or self.classes:
            return False
        return sum(len(self.rows.get((i + a, j + b), ())) for a in (0, 1) for b in (0, 1)) >= (DENSE if least is None else least)

    def parts(self, i: int, j: int, keep: bool = True) -> Parts:
        found = self.parted.get((i, j))
        if found is None:
            at = self.block(i, j)
            if not keep:
                return Parts(self.q, i, j, self.x[at], self.y[at], self.w[at] if self.q.score.name == "sum" else np.ones(len(at), np.int64))
            self.parted_points += len(at)
            if self.parted_points > KEPT_PARTS:
                self.parted.clear()
                self.parted_points = len(at)
            w = self.w[at] if self.q.score.name == "sum" else np.ones(len(at), np.int64)
            found = self.parted[i, j] = Parts(self.q, i, j, self.x[at], self.y[at], w)
        return found

    def cell_bound(self, i: int, j: int) -> int:
        at = self.block(i, j)
        return self.q.score.of(self.w[at], self.cat[at])

    def strips(self, i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
        """Bounds and bottom edges of a cell's strips, best first."""
        q = self.q
        at = self.block(i, j)
        y = self.y[at]
        edges = y if not self.classes else self._edge_values(y, self.y[self.block(i, j, -1, 2)], q.h)
        edges = np.unique(edges[(edges >= j * q.h) & (edges < (j + 1) * q.h)])
        starts, ends = np.searchsorted(y, edges), np.searchsorted(y, edges + q.h)
        bounds = q.score.windows(self.w[at], self.cat[at], starts, ends)
        full = ends > starts
        order = np.lexsort((edges[full], -bounds[full]))
        return bounds[full][order], edges[full][order]

    @staticmethod
    def _edge_values(own: np.ndarray, around: np.ndarray, size: int) -> np.ndarray:
        return np.concatenate([around, around - size])

    def windows(self, i: int, j: int, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Scores, left and bottom edges of these strips' supported windows, best first."""
        found = self._windows_together(i, j, edges) if not self.classes and self.q.score.name in ("sum", "count") else [self._windows_of(i, j, int(e)) for e in edges]
        scores, left, bottom = (np.concatenate(c) for c in zip(*found))
        order = np.lexsort((bottom, left, -scores))
        return scores[order], left[order], bottom[order]

    def _windows_together(self, i: int, j: int, edges: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """All strips at once: a row of running sums over the block's points by x for each."""
        q = self.q
        at = self.block(i, j)
        at = at[np.argsort(self.x[at], kind="stable")]
        x, y = self.x[at], self.y[at]
        left = np.unique(x[(x >= i * q.w) & (x < (i + 1) * q.w)])
        if not len(left):
            return [(left, left, left)]
        starts, same, ends = np.searchsorted(x, left), np.searchsorted(x, left, "right"), np.searchsorted(x, left + q.w)
        inside = (y >= edges[:, None]) & (y < edges[:, None] + q.h)

        def running(values: np.ndarray) -> np.ndarray:
            out = np.zeros((len(edges), len(x) + 1), np.int64)
            np.cumsum(values, axis=1, out=out[:, 1:])
            return out

        number = running(inside)
        total = number if q.score.name == "count" else running(inside * self.w[at])
        low = running(y == edges[:, None])
        good = (number[:, same] > number[:, starts]) & (low[:, ends] > low[:, starts])
        strip, place = np.nonzero(good)
        return [((total[:, ends] - total[:, starts])[strip, place], left[place], edges[strip])]

    def _windows_of(self, i: int, j: int, edge: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        q = self.q
        at = self.block(i, j)
        at = at[(self.y[at] >= edge) & (self.y[at] < edge + q.h)]
        at = at[np.argsort(self.x[at], kind="stable")]
        x = self.x[at]
        left = self._supported(i, j, edge, at)
        left = np.unique(left[(left >= i * q.w) & (left < (i + 1) * q.w)])
        starts, ends = np.searchsorted(x, left), np.searchsorted(x, left + q.w)
        full = ends > starts
        left, starts, ends = left[full], starts[full], ends[full]
        return q.score.windows(self.w[at], self.cat[at], starts, ends), left, np.full(len(left), edge)

    def _supported(self, i: int, j: int, edge: int, at: np.ndarray) -> np.ndarray:
        q = self.q
        x = self.x[at]
        if not self.classes:
            low = np.sort(x[self.y[at] == edge])
            nearest = np.searchsorted(low, x)
            ok = nearest < len(low)
            ok[ok] = low[nearest[ok]] < x[ok] + q.w
            return x[ok]
        around = self.block(i, j, -1, 2)
        ax, ay = self.x[around], self.y[around]
        out = []
        for n in np.flatnonzero((ay == edge) | (ay == edge + q.h)):
            near = ax[(np.abs(ax - ax[n]) <= q.w) & (np.abs(ay - ay[n]) <= q.h)]
            out += [near, near - q.w]
        return np.concatenate(out) if out else np.zeros(0, np.int64)

    def content_score(self, x: int, y: int, taken: list[tuple[int, int]]) -> int:
        """Score of the points that the rectangle encloses and none of the taken ones does."""
        q = self.q
        at = self.block(x // q.w, y // q.h)
        px, py = self.x[at], self.y[at]
        keep = (px >= x) & (px < x + q.w) & (py >= y) & (py < y + q.h)
        for a, b in taken:
            keep &= ~((px >= a) & (px < a + q.w) & (py >= b) & (py < b + q.h))
        return q.score.of(self.w[at][keep], self.cat[at][keep])

    def together(self, i: int, j: int) -> int:
        """How many strips of a cell to search at once."""
        return max(1, min(TOGETHER, ROOM // max(1, len(self.block(i, j)))))

    def _parts(self, i: int, j: int, score: int, taken: Accepted) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """A cell's windows that conflict with no taken region, strip by strip, of strips that may reach the score."""
        bounds, edges = self.strips(i, j)
        step = self.together(i, j)
        for n in range(0, int(np.searchsorted(-bounds, -score, "right")), step):
            scores, left, bottom = self.windows(i, j, edges[n : n + step])
            free = taken.free(i, j, left, bottom)
            yield scores[free], left[free], bottom[free]

    def _parts_near(self, i: int, j: int, score: int, x: int, y: int, taken: Accepted) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """The same, part by part, of parts with rectangles that overlap the one at x, y."""
        parts, q = self.parts(i, j), self.q
        hopeful = parts.parts[: int(np.searchsorted(-parts.bounds, -score, "right"))]
        x0, y0, x1, y1 = parts.box(hopeful)
        for part in hopeful[(x0 < x + q.w) & (x1 > x - q.w) & (y0 < y + q.h) & (y1 > y - q.h)].tolist():
            if taken.covers(*(int(v) for v in parts.box(part))):
                continue
            scores, left, bottom = parts.windows(part)
            free = taken.free(i, j, left, bottom)
            yield scores[free], left[free], bottom[free]

    def rival(self, i: int, j: int, key: tuple[int, int, int], taken: Accepted) -> bool:
        """Whether a region anchored in the cell, blocked by no taken one, conflicts with the region with this key and ranks before it."""
        s, x, y = -key[0], key[1], key[2]

        def beats(scores, left, bottom) -> bool:
            over = self.q.conflicts(left, bottom, x, y)
            return bool((over & ((scores > s) | ((scores == s) & ((left < x) | ((left == x) & (bottom < y)))))).any())

        if len(self.block(i, j)) > SMALL:
            if self.dense(i, j):
                return any(beats(*part) for part in self._parts_near(i, j, s, x, y, taken))
            return any(beats(*part) for part in self._parts(i, j, s, taken))
        if (i, j) not in self.deferred:
            if len(self.deferred) >= KEPT_WINDOWS:
                self.deferred.clear()
            parts = [*self._parts(i, j, 0, taken), (np.zeros(0, np.int64),) * 3]
            self.deferred[i, j] = tuple(np.concatenate(c) for c in zip(*parts))
        return beats(*self.deferred[i, j])

    def ranked(self, taken: Accepted | None = None, cells: Iterable[tuple[int, int]] | None = None, skip: Container[tuple[int, int]] = (), least: int | None = None) -> Iterator[Region]:
        """All candidate regions in rank order, without those that conflict with a taken one by then (taken may grow; left alone under policies that exclude nothing).

        cells: those to search (None: all of the box). skip: cells to leave from now on (may grow). least: the search ends below this score.
        """
        if not self.q.excludes:
            taken = None
        heap: list[tuple] = []
        for i, j in self.cells() if cells is None else cells:
            heap.append((-self.cell_bound(i, j), BEFORE, BEFORE, CELL, i, j, 0, None))
        heapq.heapify(heap)
        serial = 0
        while heap:
            key, x, y, kind, i, j, n, items = heapq.heappop(heap)
            if least is not None and -key < least:
                return
            if (i, j) in skip:
                continue
            self.popped[kind if kind < PART else STRIP] += 1
            serial += 1
            if kind == CELL and not n and BOUNDED < DENSE and self.dense(i, j, BOUNDED) and not self.dense(i, j):
                bounds = self.parts(i, j, False).bounds
                if len(bounds):
                    heapq.heappush(heap, (-int(bounds[0]), BEFORE, BEFORE, CELL, i, j, 1, None))
            elif kind == CELL and self.dense(i, j):
                bounds = self.parts(i, j).bounds
                if len(bounds):
                    heapq.heappush(heap, (-int(bounds[0]), BEFORE, serial, PART, i, j, 0, bounds))
            elif kind in (PART, AGAIN):
                parts = self.parts(i, j)
                room = AT_FIRST
                if kind == PART:
                    m = n + PARTS_TOGETHER
                    group = parts.parts[n:m].tolist()
                    if m < len(items):
                        heapq.heappush(heap, (-int(items[m]), BEFORE, serial, PART, i, j, m, items))
                else:
                    group, room = items
                if taken is not None:
                    group = [p for p in group if not taken.covers(*(int(v) for v in parts.box(p)))]
                if not group:
                    continue
                scores, left, edges = (np.concatenate(c) for c in zip(*map(parts.windows, group)))
                keep = scores >= (0 if least is None else least)
                if kind == AGAIN:
                    keep &= (scores < -key) | ((scores == -key) & ((left > x) | ((left == x) & (edges >= y))))
                if taken is not None:
                    keep[keep] = taken.free(i, j, left[keep], edges[keep])
                at = np.flatnonzero(keep)
                if len(at) > room:  # only those that tie with the best that stay, or beat them, need an order
                    at = at[scores[at] >= np.partition(scores[at], len(at) - room - 1)[len(at) - room - 1]]
                at = at[np.lexsort((edges[at], left[at], -scores[at]))]
                if len(at) > room:
                    m = at[room]
                    heapq.heappush(heap, (-int(scores[m]), int(left[m]), int(edges[m]), AGAIN, i, j, 0, (group, 2 * room)))
                at = at[:room]
                if len(at):
                    items = (scores[at], left[at], edges[at])
                    heapq.heappush(heap, (-int(items[0][0]), int(items[1][0]), int(items[2][0]), WINDOW, i, j, 0, items))
            elif kind == CELL:
                bounds, edges = self.strips(i, j)
                if least is not None:
                    kept = int(np.searchsorted(-bounds, -least, "right"))
                    bounds, edges = bounds[:kept], edges[:kept]
                if len(bounds):
                    heapq.heappush(heap, (-int(bounds[0]), BEFORE, serial, STRIP, i, j, 0, (bounds, edges)))
            elif kind == STRIP:
                bounds, edges = items
                step = self.together(i, j)
                if n + step < len(bounds):
                    heapq.heappush(heap, (-int(bounds[n + step]), BEFORE, serial, STRIP, i, j, n + step, items))
                items = self.windows(i, j, edges[n : n + step])
                if least is not None:  # copies, not views of all the windows: many stay in the heap
                    kept = int(np.searchsorted(-items[0], -least, "right"))
                    items = tuple(c[:kept].copy() for c in items)
                if taken is not None:
                    free = taken.free(i, j, items[1], items[2])
                    items = tuple(c[free] for c in items)
                if len(items[0]):
                    heapq.heappush(heap, (-int(items[0][0]), int(items[1][0]), int(items[2][0]), WINDOW, i, j, 0, items))
            else:
                if taken is None or not taken.blocks(x, y):
                    yield -key, x, y
                    if (i, j) in skip:
                        continue
                n += 1
                scores, left, edges = items
                if taken is not None and n < len(scores):
                    if taken.blocks(int(left[n]), int(edges[n])):  # much may have been taken since: leave all that out
                        free = taken.free(i, j, left[n:], edges[n:])
                        scores, left, edges = items = tuple(c[n:][free] for c in items)
                        n = 0
                if n < len(scores):
                    heapq.heappush(heap, (-int(scores[n]), int(left[n]), int(edges[n]), WINDOW, i, j, n, items))

    def admissible(self, accepted: Accepted, least: int | None = None) -> Iterator[Region]:
        """Regions in rank order that conflict with no accepted one nor with one given before; penalised policies rank by what is left of scores.

        least: the search ends below this score (not under penalised policies).
        """
        if not self.q.overlap.penalised:
            for s, x, y in self.ranked(accepted, least=least):
                if not accepted.blocks(x, y):
                    accepted.add(x, y)
                    yield s, x, y
            return
        # Scores only fall as more is accepted, so an entry whose score was just made again and is still the best is exact.
        source = self.ranked()
        ahead = next(source, None)
        heap: list[tuple[int, int, int, int, int]] = []
        version = 0
        while ahead or heap:
            while ahead and (not heap or (-ahead[0], ahead[1], ahead[2]) <= heap[0][:3]):
                heapq.heappush(heap, (-ahead[0], ahead[1], ahead[2], ahead[0], -1))
                ahead = next(source, None)
            key, x, y, full, made = heapq.heappop(heap)
            if made != version:
                near = accepted.near(x, y)
                p = self.q.overlap
                now = full if not near else (p.area_score(full, x, y, near, self.q.w, self.q.h) if p.kind == "area" else self.content_score(x, y, near))
                if now > 0 or full == 0:
                    heapq.heappush(heap, (-now, x, y, full, version))
                continue
            accepted.add(x, y)
            version += 1
            yield -key, x, y
