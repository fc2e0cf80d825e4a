"""DuckDB texts of region queries: candidates and scores by cell equi-joins, then k unrolled greedy picks."""

from __future__ import annotations

from hotregion.functions.overlap import Allowed, Disjoint, Penalised, UpTo
from hotregion.sources.carriers import Carrier
from hotregion.spec import RegionQuery


def scored_sql(carrier: Carrier, q: RegionQuery) -> str:
    """CTEs up to sc(x0, y0, score)."""
    w, h = q.w, q.h
    both = "(values (0), (1)) as s(i), (values (0), (1)) as t(j)"
    if q.universe == "classes":
        cand = f"""cand as materialized (
  select distinct a.x - s.i * {w} as x0, b.y - t.j * {h} as y0
  from p a join (select p.x, p.y, p.ci + s.i as ci, p.cj + t.j as cj from p, (values (-1), (0), (1)) as s(i), (values (-1), (0), (1)) as t(j)) b on a.ci = b.ci and a.cj = b.cj, {both}
  where abs(a.x - b.x) <= {w} and abs(a.y - b.y) <= {h})"""
    else:
        cand = f"""cand as materialized (
  select distinct a.x as x0, b.y as y0
  from p a join (select p.x, p.y, p.ci - s.i as ci, p.cj + t.j as cj from p, {both}) b on a.ci = b.ci and a.cj = b.cj
  where b.x >= a.x and b.x < a.x + {w} and a.y >= b.y and a.y < b.y + {h})"""
    return f"""with pts as materialized ({carrier.sql()}),
g as materialized (select *, floor(x / {w}.0)::bigint as ci, floor(y / {h}.0)::bigint as cj from pts),
p as materialized (select distinct x, y, ci, cj from g),
{cand},
sc as materialized (
  select x0, y0, ({q.score.sql()})::bigint as score
  from (select x0, y0, floor(x0 / {w}.0)::bigint + s.i as ci, floor(y0 / {h}.0)::bigint + t.j as cj from cand, {both}) a join g on a.ci = g.ci and a.cj = g.cj
  where x >= x0 and x < x0 + {w} and y >= y0 and y < y0 + {h}
  group by x0, y0)"""


def _chained(w: int, h: int, k: int) -> list[str]:
    """Picks of what earlier ones leave, each from the set that the one before left."""
    out = []
    for n in range(1, k + 1):
        left = "sc" if n == 1 else f"left{n}"
        if n > 1:
            before = "sc" if n == 2 else f"left{n - 1}"
            out.append(f"left{n} as materialized (select l.* from {before} l, pick{n - 1} p where abs(l.x0 - p.x0) >= {w} or abs(l.y0 - p.y0) >= {h})")
        out.append(f"pick{n} as materialized (select * from {left} order by score desc, x0, y0 limit 1)")
    return out


def naive_sql(carrier: Carrier, q: RegionQuery, wp: int, hp: int) -> str:
    """Greedy over the union of greedy lists made tile by tile."""
    w, h, k = q.w, q.h, q.k
    out = [scored_sql(carrier, q).replace("sc as materialized", "every as materialized"), f"left1 as materialized (select *, floor(x0 / {wp}.0) as ti, floor(y0 / {hp}.0) as tj from every)"]
    for n in range(1, k + 1):
        out.append(f"own{n} as materialized (select * from left{n} qualify row_number() over (partition by ti, tj order by score desc, x0, y0) = 1)")
        out.append(f"left{n + 1} as materialized (select l.* from left{n} l join own{n} p using (ti, tj) where abs(l.x0 - p.x0) >= {w} or abs(l.y0 - p.y0) >= {h})")
    out.append("sc as materialized (" + " union all ".join(f"select x0, y0, score from own{n}" for n in range(1, k + 1)) + ")")
    picks = [c.replace("left", "rest") for c in _chained(w, h, k)]
    return ",\n".join(out + picks) + "\n" + _final(w, h, k)


def content_sql(carrier: Carrier, q: RegionQuery) -> str:
    """Picks by the sum of weights of points that no earlier pick encloses."""
    w, h, k = q.w, q.h, q.k
    hit = f"""hit1 as materialized (
  select x0, y0, x, y, w from (select x0, y0, floor(x0 / {w}.0)::bigint + s.i as ci, floor(y0 / {h}.0)::bigint + t.j as cj from cand, (values (0), (1)) as s(i), (values (0), (1)) as t(j)) a join g on a.ci = g.ci and a.cj = g.cj
  where x >= x0 and x < x0 + {w} and y >= y0 and y < y0 + {h})"""
    out = [scored_sql(carrier, q), hit]
    for n in range(1, k + 1):
        out.append(f"pick{n} as materialized (select x0, y0, sum(w)::bigint as score from hit{n} group by x0, y0 order by score desc, x0, y0 limit 1)")
        out.append(f"hit{n + 1} as materialized (select c.* from hit{n} c, pick{n} p where c.x < p.x0 or c.x >= p.x0 + {w} or c.y < p.y0 or c.y >= p.y0 + {h})")
    return ",\n".join(out) + "\n" + _final(w, h, k)


def _final(w: int, h: int, k: int) -> str:
    return " union all ".join(f"select {n}::int as rank, x0, y0, x0 + {w} as x1, y0 + {h} as y1, score from pick{n}" for n in range(1, k + 1))


def region_sql(carrier: Carrier, q: RegionQuery) -> str:
    w, h, k = q.w, q.h, q.k
    out = [scored_sql(carrier, q)]
    shape = f"x0, y0, x0 + {w} as x1, y0 + {h} as y1, score"
    if isinstance(q.overlap, Disjoint) and k > 5:
        return ",\n".join(out + _chained(w, h, k)) + "\n" + _final(w, h, k)
    if isinstance(q.overlap, Allowed):
        return f"{out[0]}\nselect row_number() over (order by score desc, x0, y0)::int as rank, {shape} from sc order by score desc, x0, y0 limit {k}"
    area = f"greatest(0, {w} - abs(sc.x0 - p.x0)) * greatest(0, {h} - abs(sc.y0 - p.y0))"
    for n in range(1, k + 1):
        before = " union all ".join(f"select x0, y0 from pick{m}" for m in range(1, n)) or "select 0 as x0, 0 as y0 where false"
        if isinstance(q.overlap, Penalised):
            whole = w * h * q.overlap.denominator
            most = f"coalesce((select max({area}) from ({before}) p), 0)"
            again = f"exists (select 1 from ({before}) p where p.x0 = sc.x0 and p.y0 = sc.y0)"
            out.append(f"pick{n} as materialized (select x0, y0, (score * greatest(0, {whole} - {q.overlap.numerator} * {most})) // {whole} as score from sc where not {again} order by score desc, x0, y0 limit 1)".replace("order by score", f"order by (sc.score * greatest(0, {whole} - {q.overlap.numerator} * {most})) // {whole}"))
            continue
        clash = f"{area} * {q.overlap.denominator} > {q.overlap.numerator * w * h}" if isinstance(q.overlap, UpTo) else f"abs(sc.x0 - p.x0) < {w} and abs(sc.y0 - p.y0) < {h}"
        out.append(f"pick{n} as materialized (select * from sc where not exists (select 1 from ({before}) p where {clash}) order by score desc, x0, y0 limit 1)")
    final = " union all ".join(f"select {n}::int as rank, {shape} from pick{n}" for n in range(1, k + 1))
    return ",\n".join(out) + "\n" + final
