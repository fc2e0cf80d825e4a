"""One tile's search and the ledger, in plain Python, against brute force."""

from itertools import islice

import numpy as np
import pandas as pd
import pytest

from hotregion.functions.geometry import interleave, overlap_area
from hotregion.functions.overlap import Allowed, Disjoint, Penalised, UpTo
from hotregion.functions.scoring import Count, Coverage, Distinct, Max, Saturating, Sum, UserScore, check_monotone
from hotregion.plans.cell_ledger import UNKNOWN, CellLedger
from hotregion.plans.graph_merge import build_graph, merge_graphs
from hotregion.plans.ledger import DROPPED, SAFE, UNSAFE, Ledger, merged
from hotregion.plans.local_search import Accepted, TileSearch
from hotregion.plans.merge import Ranked, merge_ranked, settled
from hotregion.plans.strategies import _continuum
from hotregion.plans.workers import LIST, foreign_cells, listed
from hotregion.spec import RegionQuery


def brute(x, y, w, cat, q):
    """Greedy over all candidates by definition."""
    pairs = {(a, b) for a in x.tolist() for b in y.tolist()}
    if q.universe == "classes":
        pairs = {(a - i * q.w, b - j * q.h) for n, a in enumerate(x.tolist()) for m, b in enumerate(y.tolist()) if abs(a - x[m]) <= q.w and abs(y[n] - b) <= q.h for i in (0, 1) for j in (0, 1)}
    scored = []
    for a, b in pairs:
        inside = (x >= a) & (x < a + q.w) & (y >= b) & (y < b + q.h)
        if inside.any() and (q.universe == "classes" or ((x[inside] == a).any() and (y[inside] == b).any())):
            scored.append((-q.score.of(w[inside], cat[inside]), a, b))
    out = []
    while len(out) < q.k and scored:
        best = min(scored)
        out.append((-best[0], best[1], best[2]))
        scored = [s for s in scored if s[1:] != best[1:] and not q.overlap.conflict(best[1], best[2], s[1], s[2], q.w, q.h)]
    return out


def points(seed, n=None):
    rng = np.random.default_rng(seed)
    n = n or int(rng.integers(1, 50))
    side = int(rng.integers(8, 70))
    return rng.integers(-side, side, n), rng.integers(-side, side, n), rng.integers(0, 6, n), np.array([f"c{c}" for c in rng.integers(0, 4, n)], object)


SCORES = [Sum(), Count(), Distinct(), Coverage((("c0", 2), ("c1", 5), ("c3", 1))), Max(), Saturating(5), UserScore()]


@pytest.mark.parametrize("score", SCORES, ids=lambda s: s.name)
@pytest.mark.parametrize("seed", range(12))
def test_search_is_greedy(score, seed):
    x, y, w, cat = points(seed)
    q = RegionQuery(10, 7, 6, score)
    assert list(islice(TileSearch(x, y, w, cat, q).admissible(Accepted(q)), q.k)) == brute(x, y, w, cat, q)


@pytest.mark.parametrize("policy", [Disjoint(), UpTo(1, 4), UpTo(0, 1), Allowed()], ids=repr)
@pytest.mark.parametrize("universe", ["aligned", "classes"])
@pytest.mark.parametrize("seed", range(6))
def test_policies_and_universes(policy, universe, seed):
    x, y, w, cat = points(seed + 100, 30)
    q = RegionQuery(10, 7, 5, Sum(), policy, universe)
    assert list(islice(TileSearch(x, y, w, cat, q).admissible(Accepted(q)), q.k)) == brute(x, y, w, cat, q)


def test_penalised_scores_fall():
    x, y, w, cat = points(3, 40)
    for policy in (Penalised(), Penalised("content")):
        q = RegionQuery(10, 7, 8, Sum(), policy)
        got = list(islice(TileSearch(x, y, w, cat, q).admissible(Accepted(q)), q.k))
        assert [s for s, _, _ in got] == sorted((s for s, _, _ in got), reverse=True)
        assert len({g[1:] for g in got}) == len(got)


def test_monotone_guard():
    rng = np.random.default_rng(0)
    assert all(check_monotone(s, rng) for s in SCORES)
    assert not check_monotone(UserScore(lambda w, c: int(w.min()) if len(w) else 0), rng)


def test_geometry():
    assert [interleave(i, j) for j in (0, 1) for i in (0, 1)] == [0, 1, 2, 3]
    assert overlap_area(0, 0, 5, 5, 10, 10) == 25 and overlap_area(0, 0, 10, 0, 10, 10) == 0


def test_ledger_states():
    """Two corner chains, safe regions inside, and a dropped one."""
    q = RegionQuery(10, 10, 9)
    inside = lambda i, j: 8 <= i < 16 and 8 <= j < 16
    offers = [(80, 85, 85), (70, 92, 92), (60, 99, 99), (50, 105, 105), (40, 120, 120), (35, 125, 125), (30, 140, 120), (20, 155, 130)]
    ledger, states, counts = Ledger(q, inside), [], []
    for o in offers:
        states.append(ledger.offer(*o))
        counts.append(ledger.safe_count)
    assert states == [UNSAFE, UNSAFE, UNSAFE, UNSAFE, SAFE, DROPPED, SAFE, UNSAFE]
    assert counts == [1, 1, 2, 2, 3, 3, 4, 5]
    assert set(ledger.entries[0].cells) == {(7, 7), (7, 8), (7, 9), (8, 7), (9, 7)}
    own = [(e.score, e.x, e.y, e.cells) for e in ledger.entries]
    root, floor = merged([own, [(90, 79, 86, ())]], q, lambda i, j: True, 9, None)
    assert [(e.x, e.y) for e in root.entries] == [(79, 86), (92, 92), (105, 105), (120, 120), (140, 120), (155, 130)] and floor is None
    known = Ledger(q, inside, lambda i, j, s: s <= 60)
    assert [known.offer(*o) for o in offers[:4]] == [SAFE, DROPPED, SAFE, DROPPED]


@pytest.mark.parametrize("seed", range(30))
def test_counted_regions_survive(seed):
    """A tile's count never exceeds the answers ranked at or above where it stopped, whatever stands in other tiles."""
    x, y, w, cat = points(seed, 60)
    q = RegionQuery(10, 7, 1000)
    answer = {(-s, a, b) for s, a, b in brute(x, y, w, cat, q)}
    box = (-20, -21, 20, 21)
    ledger = Ledger(q, lambda i, j: -2 <= i < 2 and -3 <= j < 3)
    for s, a, b in TileSearch(x, y, w, cat, q, box).ranked(ledger.safe):
        ledger.offer(s, a, b)
        assert ledger.safe_count <= sum(k <= (-s, a, b) for k in answer)


def tile_rows(x, y, w, cat, q, box, ask, around):
    """A tile's cell ledger over its own points and those of one cell below and two above, and its rows."""
    x0, y0, x1, y1 = box
    near = (x >= x0 - q.w) & (x < x1 + 2 * q.w) & (y >= y0 - q.h) & (y < y1 + 2 * q.h)
    search = TileSearch(x[near], y[near], w[near], cat[near], q, box)
    inside = lambda i, j: x0 <= i * q.w < x1 and y0 <= j * q.h < y1
    bound = lambda i, j: (search.cell_bound(i, j) if search.holds_anchor(i, j) else -1) if around else UNKNOWN
    ledger = CellLedger(q, search, foreign_cells(inside, bound))
    return ledger, ledger.run(ask)


@pytest.mark.parametrize("score", [Sum(), Distinct(), Max()], ids=lambda s: s.name)
@pytest.mark.parametrize("around", [True, False])
@pytest.mark.parametrize("seed", range(25))
def test_cell_ledgers(seed, around, score):
    """Tiles' counts never exceed the answers ranked down to where they stopped, and their lists settle to the answer."""
    x, y, w, cat = points(seed, 70)
    at = sorted({(a, b): n for n, (a, b) in enumerate(zip(x.tolist(), y.tolist()))}.values())
    x, y, w, cat = x[at], y[at], w[at], cat[at]
    q, ask = RegionQuery(10, 7, 1000, score), 1 + seed % 4
    answer = [(-s, a, b) for s, a, b in brute(x, y, w, cat, q)]
    rows, floors = [], []
    for n, (i, j) in enumerate((i, j) for i in range(-4, 4) for j in range(-6, 6)):
        ledger, floor = tile_rows(x, y, w, cat, q, (i * 20, j * 14, i * 20 + 20, j * 14 + 14), ask, around)
        own = [(e.score, e.x, e.y) for e in ledger.entries if e.state == SAFE]
        assert {(-s, a, b) for s, a, b in own} <= set(answer)
        if floor is not None:
            floors.append(floor)
            assert ask <= ledger.safe_count <= sum(k <= floor for k in answer)
        rows += listed(n, ledger, floor, ledger.offered, 0, score.by_category)
    part = pd.DataFrame(rows, columns=[c.split()[0] for c in LIST.split(", ")])
    root, floor = settled(part, q, lambda i, j: True, 1000, min(floors) if floors else None, [])
    got = [(-e.score, e.x, e.y) for e in root.entries]
    assert all(e.state == SAFE for e in root.entries) and got == [k for k in answer if floor is None or k <= floor]


@pytest.mark.parametrize("seed", range(25))
def test_graph_merge_is_the_ledgers(seed):
    """Explicit graphs of four tiles, merged two by two, hold the same regions safe as ledgers that are offered the union again, and as greedy."""
    x, y, w, cat = points(seed + 500, 60)
    at = sorted({(a, b): n for n, (a, b) in enumerate(zip(x.tolist(), y.tolist()))}.values())
    x, y, w, cat = x[at], y[at], w[at], cat[at]
    q = RegionQuery(10, 7, 1000)
    answer = [(-s, a, b) for s, a, b in brute(x, y, w, cat, q)]
    lists, graphs = [], []
    for i, j in ((0, 0), (0, 1), (1, 0), (1, 1)):
        box = (-1000 + 1000 * i, -1050 + 1050 * j, 1000 * i, 1050 * j)
        ledger = Ledger(q, lambda a, b, box=box: box[0] <= a * 10 < box[2] and box[1] <= b * 7 < box[3])
        for s, a, b in TileSearch(x, y, w, cat, q, box).ranked(ledger.safe):
            ledger.offer(s, a, b)
        own = [(e.score, e.x, e.y, e.cells) for e in ledger.entries]
        lists.append(own)
        graphs.append(build_graph(own, q))
        assert {(-e.score, e.x, e.y) for e in ledger.entries if e.state == SAFE} <= graphs[-1].safe <= set(answer)
    left = lambda a, b: a < 0
    halves = [merge_graphs(graphs[0], graphs[1], q, left, 1000), merge_graphs(graphs[2], graphs[3], q, lambda a, b: a >= 0, 1000)]
    assert all(h.edges() >= len(h.waits) for h in halves)
    ask = 1 + seed % 6
    root = merge_graphs(*halves, q, lambda a, b: True, ask)
    again, _ = merged(lists, q, lambda a, b: True, ask, None)
    assert not root.waits and sorted(root.safe) == [(-e.score, e.x, e.y) for e in again.entries] == answer[:ask]


@pytest.mark.parametrize("seed", range(10))
def test_continuum_is_greedy_over_all_positions(seed):
    """Against candidates at every position where a rectangle's edge meets a point or an accepted rectangle."""
    x, y, w, cat = points(seed + 300, 14)
    q = RegionQuery(10, 7, 4, universe="continuum")
    accepted, want = [], []
    for _ in range(q.k):
        xs = {*x.tolist(), *(a - q.w for _, a, _ in accepted), *(a + q.w for _, a, _ in accepted)}
        ys = {*y.tolist(), *(b - q.h for _, _, b in accepted), *(b + q.h for _, _, b in accepted)}
        found = []
        for a in xs:
            for b in ys:
                inside = (x >= a) & (x < a + q.w) & (y >= b) & (y < b + q.h)
                if inside.any() and not any(abs(a - c) < q.w and abs(b - d) < q.h for _, c, d in accepted):
                    found.append((-int(w[inside].sum()), a, b))
        if not found or min(found)[0] == 0:
            break
        accepted.append(min(found))
        want.append(-min(found)[0])
    got = [s for s, _, _ in islice(_continuum(TileSearch(x, y, w, cat, q), q), q.k)]
    assert got[: len(want)] == want


@pytest.mark.parametrize("seed", range(40))
def test_ranked_lists_merge_in_any_order(seed):
    rng = np.random.default_rng(seed)
    q = RegionQuery(4, 4, 5)

    def ranked():
        items = sorted({(-int(s), int(a), int(b)) for s, a, b in rng.integers(0, 15, (int(rng.integers(0, 6)), 3))})
        return Ranked(tuple(items), items[-1] if items and rng.random() < 0.6 else None)

    a, b, c = (merge_ranked(ranked(), Ranked((), None), q) for _ in range(3))
    assert merge_ranked(a, b, q) == merge_ranked(b, a, q)
    assert merge_ranked(merge_ranked(a, b, q), c, q) == merge_ranked(a, merge_ranked(b, c, q), q)
    assert merge_ranked(a, Ranked((), None), q) == a


def test_query_checks():
    with pytest.raises(ValueError):
        RegionQuery(0, 1, 1)
    with pytest.raises(ValueError):
        RegionQuery(1, 1, 1, universe="somewhere")
