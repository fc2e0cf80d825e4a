"""Scans, joins, aggregations, windows and functions that users of region queries need, on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hotregion.functions.geometry import cell_of, wkt, z_order
from hotregion.oracles import scored_sql
from hotregion.plans import bruteforce, prep
from hotregion.plans.tiling import TileLayout, assign, replicate
from hotregion.sources.carriers import CARRIERS, EPOCH, EVENT_SQL, RECORDS, event_records, table
from hotregion.spec import RegionQuery

Query = Callable[[SparkSession, str], DataFrame]
EV = RegionQuery(21600, 1000, 5)
#: Tiles of 18 x 9 cells, numbered from (-1, -1).
TILES = TileLayout(21600 * 18, 1000 * 9, -1, -1, 1 << 20, 1 << 20)
ENTRIES: dict[str, tuple[Query, str | None]] = {}


def entry(sql: str | None):
    def put(f: Query) -> Query:
        ENTRIES[f.__name__] = (f, sql)
        return f

    return put


def ev(spark, sf_dir):
    return CARRIERS["ev"].points(spark, sf_dir)


EV_SQL = CARRIERS["ev"].sql()
CELL = "floor(x / 21600.0)::bigint as ci, floor(y / 1000.0)::bigint as cj"
TILE = "floor(x / 388800.0)::bigint as ti, floor(y / 9000.0)::bigint as tj"


def _points(name: str):
    def own(spark, sf_dir):
        return CARRIERS[name].points(spark, sf_dir).select("x", "y", "w")

    own.__name__ = f"{name}_points"
    entry(f"select x, y, w from ({CARRIERS[name].sql()}) p")(own)


for _name in ("ev", "evk", "em", "sh", "su", "ng", "dq"):
    _points(_name)


# --- scans, filters, projections


@entry(f"select event_id, x, y from (select event_id, floor(epoch(ts))::bigint - {EPOCH} as x, round(value * 100)::bigint as y from events where value between 1 and 5) e")
def scan_points_ev(spark, sf_dir):
    e = table(spark, sf_dir, "events").where(F.col("value").between(1, 5))
    return e.select("event_id", F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp_ntz"), F.col("ts").cast("timestamp_ntz")).alias("x"), F.round(F.col("value") * 100).cast("long").alias("y"))


@entry("select l_orderkey, l_linenumber, round(l_extendedprice * 100)::bigint as y from lineitem where l_quantity >= 49 and l_returnflag in ('A', 'R')")
def scan_points_sh(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem").where((F.col("l_quantity") >= 49) & F.col("l_returnflag").isin("A", "R"))
    return li.select("l_orderkey", "l_linenumber", F.round(F.col("l_extendedprice") * 100).cast("long").alias("y"))


@entry("select vec_id, floor(embedding[1]::double * 1000000)::bigint as x, len(embedding) as n from embeddings where label = 3")
def scan_points_em(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings").where("label = 3")
    return e.select("vec_id", F.floor(F.col("embedding")[0].cast("double") * 1_000_000).cast("long").alias("x"), F.size("embedding").cast("long").alias("n"))


@entry(f"select x, y, w from ({EV_SQL}) p where x between 200000 and 900000 and y between 50 and 500 and cat like '%c%'")
def bbox_filter(spark, sf_dir):
    return ev(spark, sf_dir).where("x between 200000 and 900000 and y between 50 and 500 and cat like '%c%'").select("x", "y", "w")


@entry(f"select x, y, {CELL}, x - floor(x / 21600.0)::bigint * 21600 as dx, y - floor(y / 1000.0)::bigint * 1000 as dy from ({EV_SQL}) p")
def cell_ids(spark, sf_dir):
    return prep.with_cells(ev(spark, sf_dir), 21600, 1000).select("x", "y", "ci", "cj", (F.col("x") - F.col("ci") * 21600).alias("dx"), (F.col("y") - F.col("cj") * 1000).alias("dy"))


def _z_sql(i: str, j: str, bits: int = 12) -> str:
    return " + ".join(f"(({i} >> {b}) & 1) * {1 << 2 * b} + (({j} >> {b}) & 1) * {1 << 2 * b + 1}" for b in range(bits))


@entry(f"select ti, tj, {_z_sql('(ti + 1)', '(tj + 1)')} as tile_id, count(*) as n from (select {TILE} from ({EV_SQL}) p) t group by ti, tj")
def zorder_ids(spark, sf_dir):
    return assign(ev(spark, sf_dir), TILES).groupBy("ti", "tj", "tile_id").agg(F.count(F.lit(1)).alias("n"))


@entry(f"select ti, tj, count(*) as n, sum(w)::bigint as w from (select {TILE}, w from ({EV_SQL}) p) t group by ti, tj")
def tiles_ev(spark, sf_dir):
    return assign(ev(spark, sf_dir), TILES).groupBy("ti", "tj").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"))


@entry(f"""with p as (select *, {TILE} from ({EV_SQL}) q),
c as (select ti - a as ti, tj - b as tj, (a > 0 or b > 0) as is_halo, w from p, (values (0), (1)) s(a), (values (0), (1)) t(b) where (a = 0 or x - ti * 388800 < 21600) and (b = 0 or y - tj * 9000 < 1000))
select {_z_sql('(ti + 1)', '(tj + 1)')} as tile_id, is_halo, count(*) as n, sum(w)::bigint as w from c group by 1, 2""")
def halo_copies(spark, sf_dir):
    return replicate(ev(spark, sf_dir), TILES, EV.w, EV.h).groupBy("tile_id", "is_halo").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"))


# --- aggregation


@entry(f"select x, y, w from ({CARRIERS['su'].sql()}) p where w > 1")
def collapse_su(spark, sf_dir):
    return CARRIERS["su"].points(spark, sf_dir).where("w > 1").select("x", "y", "w")


CELLS_SQL = f"select {CELL}, sum(w)::bigint as score from ({EV_SQL}) p group by 1, 2"


@entry(CELLS_SQL)
def cell_stats_ev(spark, sf_dir):
    return prep.cell_stats(ev(spark, sf_dir), EV)


def _bounds_sql(shifts: str) -> str:
    return f"select ci - a as ci, cj - b as cj, sum(score)::bigint as bound from ({CELLS_SQL}) c, (values {shifts}) s(a), (values {shifts}) t(b) group by 1, 2"


@entry(_bounds_sql("(0), (1)"))
def cell_bounds_2x2(spark, sf_dir):
    return prep.cell_bounds(prep.cell_stats(ev(spark, sf_dir), EV))


@entry(_bounds_sql("(-1), (0), (1)"))
def cell_bounds_3x3(spark, sf_dir):
    return prep.cell_bounds(prep.cell_stats(ev(spark, sf_dir), EV), "3x3")


@entry(f"""with c as ({CELLS_SQL}), t as (select max(s) as t from (select coalesce((select score from c where ((ci % 2) + 2) % 2 = a and ((cj % 2) + 2) % 2 = b order by score desc limit 1 offset 16), 0) as s from (values (0), (1)) x(a), (values (0), (1)) y(b)) z),
b as ({_bounds_sql('(0), (1)')}), hot as (select distinct ci + i as ci, cj + j as cj from b, (values (0), (1)) x(i), (values (0), (1)) y(j) where bound >= (select t from t))
select x, y, w from (select *, {CELL} from ({EV_SQL}) p) p join hot using (ci, cj)""")
def prune_cold_ev(spark, sf_dir):
    return prep.prune_cold(ev(spark, sf_dir), EV).select("x", "y", "w")


@entry(f"""with n as (select ti, tj, count(*) as n from (select {TILE} from ({EV_SQL}) p) t group by 1, 2)
select count(*) as tiles, min(n) as least, max(n) as most, quantile_cont(n, 0.5) as mid, round(stddev_samp(n), 6) as spread, max_by(ti * 1000 + tj, n * 1000000 - ti * 1000 - tj) as densest from n""")
def tile_density(spark, sf_dir):
    n = assign(ev(spark, sf_dir), TILES).groupBy("ti", "tj").agg(F.count(F.lit(1)).alias("n"))
    return n.agg(F.count(F.lit(1)).alias("tiles"), F.min("n").alias("least"), F.max("n").alias("most"), F.percentile("n", 0.5).alias("mid"), F.round(F.stddev_samp("n"), 6).alias("spread"), F.max_by(F.col("ti") * 1000 + F.col("tj"), F.col("n") * 1000000 - F.col("ti") * 1000 - F.col("tj")).alias("densest"))


@entry(f"select {CELL}, count(distinct cat) as kinds, count(distinct user_id) as users from ({EVENT_SQL}) e group by 1, 2")
def distinct_types_per_cell(spark, sf_dir):
    return prep.with_cells(event_records(spark, sf_dir), 21600, 1000).groupBy("ci", "cj").agg(F.count_distinct("cat").alias("kinds"), F.count_distinct("user_id").alias("users"))


@entry(f"select {CELL}, " + ", ".join(f"count(*) filter (where cat = '{c}') as n_{c}" for c in ("click", "view", "purchase")) + f", coalesce(sum(w) filter (where cat = 'click'), 0)::bigint as w_click from ({EVENT_SQL}) e group by 1, 2")
def cell_by_type_pivot(spark, sf_dir):
    e = prep.with_cells(event_records(spark, sf_dir), 21600, 1000)
    return e.groupBy("ci", "cj").agg(*(F.count_if(F.col("cat") == c).alias(f"n_{c}") for c in ("click", "view", "purchase")), F.coalesce(F.sum(F.when(F.col("cat") == "click", F.col("w"))), F.lit(0)).alias("w_click"))


@entry(f"select ti // 2 as super_i, ti, tj, count(*) as n, sum(w)::bigint as w from (select {TILE}, w from ({EV_SQL}) p) t group by rollup (super_i, ti, tj)")
def tile_rollup(spark, sf_dir):
    t = assign(ev(spark, sf_dir), TILES).withColumn("super_i", F.floor(F.col("ti") / 2).cast("long"))
    return t.rollup("super_i", "ti", "tj").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"))


@entry(f"select ti, cat, count(*) as n from (select {TILE}, cat from ({EVENT_SQL}) e) t group by cube (ti, cat)")
def tile_type_cube(spark, sf_dir):
    return assign(event_records(spark, sf_dir), TILES).cube("ti", "cat").agg(F.count(F.lit(1)).alias("n"))


@entry(f"select ti, tj, to_json(map_from_entries(list_sort(list((cat, n))))) as kinds from (select {TILE}, cat, count(*) as n from ({EVENT_SQL}) e group by ti, tj, cat) t group by ti, tj")
def type_count_map(spark, sf_dir):
    t = assign(event_records(spark, sf_dir), TILES).groupBy("ti", "tj", "cat").agg(F.count(F.lit(1)).alias("n"))
    return t.groupBy("ti", "tj").agg(F.to_json(F.map_from_entries(F.array_sort(F.collect_list(F.struct("cat", "n"))))).alias("kinds"))


# --- joins


@entry("select o_orderpriority as cat, datediff('day', date '1995-01-01', l_shipdate::date)::bigint as x, sum(l_quantity)::bigint as w, count(*) as n from lineitem join orders on l_orderkey = o_orderkey group by 1, 2")
def ship_priority_points(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_shipdate", "l_quantity")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
    day = F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("long")
    return li.join(o.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_orderpriority").alias("cat"), day.alias("x")).agg(F.sum("l_quantity").cast("long").alias("w"), F.count(F.lit(1)).alias("n"))


#: Rectangles that stand in for an answer where an operator needs one.
RECTS = [(1, 274665, 320), (2, 1021422, 138), (3, 76042, 15), (4, 1072267, 500)]
RECTS_SQL = "(values " + ", ".join(f"({i}, {x}, {y})" for i, x, y in RECTS) + ") r(id, x0, y0)"


def rects(spark):
    return spark.createDataFrame(RECTS, "id int, x0 long, y0 long").withColumns({"x1": F.col("x0") + EV.w, "y1": F.col("y0") + EV.h})


@entry(f"select id, x, y, w from ({EV_SQL}) p join {RECTS_SQL} on x >= x0 and x < x0 + 21600 and y >= y0 and y < y0 + 1000")
def points_in_regions(spark, sf_dir):
    to = F.explode(F.array(*(F.struct((cell_of(F.col("x0"), EV.w) + a).alias("ci"), (cell_of(F.col("y0"), EV.h) + b).alias("cj")) for a in (0, 1) for b in (0, 1)))).alias("c")
    wide = rects(spark).select("*", to).select("id", "x0", "y0", "x1", "y1", "c.ci", "c.cj")
    hit = prep.with_cells(ev(spark, sf_dir), EV.w, EV.h).join(F.broadcast(wide), ["ci", "cj"])  # four rows a rectangle, at most k rectangles
    return hit.where("x >= x0 and x < x1 and y >= y0 and y < y1").select("id", "x", "y", "w")


@entry(f"select count(*) as n, sum(w)::bigint as w from ({EV_SQL}) p where not exists (select 1 from {RECTS_SQL} where x >= x0 and x < x0 + 21600 and y >= y0 and y < y0 + 1000)")
def uncovered_points(spark, sf_dir):
    inside = points_in_regions(spark, sf_dir).select("x", "y").distinct()
    return ev(spark, sf_dir).join(inside, ["x", "y"], "left_anti").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"))


def _affected(how: str):
    def own(spark, sf_dir):
        side = lambda c, own, size: F.explode(F.sequence(cell_of(F.col(c), size), cell_of(F.col(c) + own - 1, size)))
        hit = rects(spark).select("y0", side("x0", EV.w, TILES.wp).alias("ti")).select("ti", side("y0", EV.h, TILES.hp).alias("tj")).distinct()  # at most four tiles a rectangle
        tiles = assign(ev(spark, sf_dir), TILES).select("ti", "tj").distinct()
        return tiles.join(F.broadcast(hit), ["ti", "tj"], how)

    return own


for _n, _how, _not in (("tiles_affected", "left_semi", ""), ("tiles_untouched", "left_anti", "not ")):
    _f = _affected(_how)
    _f.__name__ = _n
    entry(f"select distinct ti, tj from (select {TILE} from ({EV_SQL}) p) t where {_not}exists (select 1 from {RECTS_SQL} where ti between floor(x0 / 388800.0) and floor((x0 + 21599) / 388800.0) and tj between floor(y0 / 9000.0) and floor((y0 + 999) / 9000.0))")(_f)


EM = RegionQuery(CARRIERS["em"].w, CARRIERS["em"].h, 5)


@entry(f"""{scored_sql(CARRIERS["em"], EM)}
select a.x0 as x, a.y0 as y, b.x0 as worse_x, b.y0 as worse_y from sc a join sc b on abs(a.x0 - b.x0) < {EM.w} and abs(a.y0 - b.y0) < {EM.h} and (a.score > b.score or (a.score = b.score and (a.x0 < b.x0 or (a.x0 = b.x0 and a.y0 < b.y0))))""")
def overlap_edges_em(spark, sf_dir):
    """The dependency graph's edges, from better to worse, among all candidate rectangles: an equi-join on nine neighbouring cells, the overlap as residue."""
    sc = bruteforce.score_all(CARRIERS["em"].points(spark, sf_dir), EM)
    a = sc.select(F.col("x0").alias("x"), F.col("y0").alias("y"), prep.rank_key("score", "x0", "y0").alias("key"), cell_of(F.col("x0"), EM.w).alias("ci"), cell_of(F.col("y0"), EM.h).alias("cj"))
    near = F.explode(F.array(*(F.struct((F.col("ci") + i).alias("ci"), (F.col("cj") + j).alias("cj")) for i in (-1, 0, 1) for j in (-1, 0, 1)))).alias("c")
    wide = a.select(F.col("x").alias("worse_x"), F.col("y").alias("worse_y"), F.col("key").alias("worse"), near).select("worse_x", "worse_y", "worse", "c.ci", "c.cj")
    return a.join(wide, ["ci", "cj"]).where(f"key < worse and abs(x - worse_x) < {EM.w} and abs(y - worse_y) < {EM.h}").select("x", "y", "worse_x", "worse_y")


@entry(f"""with c as (select distinct {CELL} from ({EV_SQL}) p)
select ci, cj, count(*) as foreign_cells from c, (values (-1), (0), (1)) s(a), (values (-1), (0), (1)) t(b) where floor((ci + a) / 18.0) <> floor(ci / 18.0) or floor((cj + b) / 9.0) <> floor(cj / 9.0) group by ci, cj""")
def foreign_cells_ev(spark, sf_dir):
    c = prep.with_cells(ev(spark, sf_dir), EV.w, EV.h).select("ci", "cj").distinct()
    near = c.select("ci", "cj", F.explode(F.array(*(F.struct((F.col("ci") + a).alias("i"), (F.col("cj") + b).alias("j")) for a in (-1, 0, 1) for b in (-1, 0, 1)))).alias("f"))
    other = (cell_of(F.col("f.i"), 18) != cell_of(F.col("ci"), 18)) | (cell_of(F.col("f.j"), 9) != cell_of(F.col("cj"), 9))
    return near.where(other).groupBy("ci", "cj").agg(F.count(F.lit(1)).alias("foreign_cells"))


@entry(f"""select id, (select max(struct_pack(x := x, y := y, event_id := event_id)).event_id from (select event_id, floor(epoch(ts))::bigint - {EPOCH} as x, round(value * 100)::bigint as y from events) e where x < x0) as event_id from {RECTS_SQL}""")
def event_asof(spark, sf_dir):
    """The last event before each region's start: both sides in one ordered window, the last event carried forward."""
    own = table(spark, sf_dir, "events")
    e = own.select(F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp_ntz"), F.col("ts").cast("timestamp_ntz")).alias("x"), F.round(F.col("value") * 100).cast("long").alias("y"), "event_id", F.lit(None).cast("int").alias("id"))
    marks = rects(spark).select(F.col("x0").alias("x"), F.lit(-(1 << 60)).alias("y"), F.lit(None).cast("long").alias("event_id"), "id")
    # day by day, with the last event of the days before: no one task orders all events
    day = F.floor(F.col("x") / 86400)
    both = e.unionByName(marks).withColumn("day", day)
    within = F.last("event_id", ignorenulls=True).over(W.partitionBy("day").orderBy("x", "y", "event_id").rowsBetween(W.unboundedPreceding, 0))
    last = both.where("event_id is not null").groupBy("day").agg(F.max(F.struct("x", "y", "event_id")).alias("m"))
    # one row a day
    before = both.select("day").distinct().join(last, "day", "left").select("day", F.last("m.event_id", ignorenulls=True).over(W.orderBy("day").rowsBetween(W.unboundedPreceding, -1)).alias("earlier"))
    return both.withColumn("found", within).where("id is not null").join(before, "day", "left").select("id", F.coalesce("found", "earlier").alias("event_id"))


@entry(f"""select id, user_id, count(*) as n, min(x) as first_x, max(x) as last_x from ({EVENT_SQL}) e join {RECTS_SQL} on x between x0 and x0 + 21599 group by id, user_id""")
def interval_hits(spark, sf_dir):
    """Users' events within each region's span of time: an equi-join on time slots of the span's length, the interval as residue."""
    slots = rects(spark).select("id", "x0", F.explode(F.sequence(cell_of(F.col("x0"), 21600), cell_of(F.col("x0") + 21599, 21600))).alias("slot"))
    e = event_records(spark, sf_dir).withColumn("slot", cell_of(F.col("x"), 21600))
    hit = e.join(F.broadcast(slots), "slot").where("x between x0 and x0 + 21599")
    return hit.groupBy("id", "user_id").agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("first_x"), F.max("x").alias("last_x"))


# --- windows, sorting, sets


@entry(f"""with c as (select {CELL}, sum(w)::bigint as score from ({EV_SQL}) p group by 1, 2), t as (select *, floor(ci / 18.0)::bigint as ti, floor(cj / 9.0)::bigint as tj from c),
r as (select *, row_number() over w as rn, rank() over w2 as rk, dense_rank() over w2 as dr, ntile(4) over w as q from t window w as (partition by ti, tj order by score desc, ci, cj), w2 as (partition by ti, tj order by score desc))
select ti, tj, ci, cj, score, rn, rk, dr, q from r where rn <= 3""")
def topcells_per_tile(spark, sf_dir):
    c = prep.cell_stats(ev(spark, sf_dir), EV).withColumns({"ti": cell_of(F.col("ci"), 18), "tj": cell_of(F.col("cj"), 9)})
    w, w2 = W.partitionBy("ti", "tj").orderBy(F.desc("score"), "ci", "cj"), W.partitionBy("ti", "tj").orderBy(F.desc("score"))
    out = c.select("*", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w2).cast("long").alias("rk"), F.dense_rank().over(w2).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("q"))
    return out.where("rn <= 3").select("ti", "tj", "ci", "cj", "score", "rn", "rk", "dr", "q")


@entry(f"""with c as (select {CELL}, sum(w)::bigint as score from ({EV_SQL}) p group by 1, 2), t as (select *, floor(ci / 18.0)::bigint as ti from c)
select ti, ci, cj, score, score - lag(score) over w as gap, lead(score) over w as below, (sum(score) over (partition by ti order by score desc, ci, cj rows between unbounded preceding and current row))::bigint as running from t window w as (partition by ti order by score desc, ci, cj)""")
def score_gaps(spark, sf_dir):
    c = prep.cell_stats(ev(spark, sf_dir), EV).withColumn("ti", cell_of(F.col("ci"), 18))
    w = W.partitionBy("ti").orderBy(F.desc("score"), "ci", "cj")
    return c.select("ti", "ci", "cj", "score", (F.col("score") - F.lag("score").over(w)).alias("gap"), F.lead("score").over(w).alias("below"), F.sum("score").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("running"))


@entry(f"select x, band, w, (sum(w) over (partition by band order by x range between current row and 21599 following))::bigint as ahead from (select x, floor(y / 1000.0)::bigint as band, sum(w)::bigint as w from ({EV_SQL}) p group by 1, 2) t")
def range_window_1d(spark, sf_dir):
    """The one-dimensional sweep as a range window: weight within w to the right of each point, band by band."""
    t = ev(spark, sf_dir).groupBy("x", cell_of(F.col("y"), 1000).alias("band")).agg(F.sum("w").alias("w"))
    return t.select("x", "band", "w", F.sum("w").over(W.partitionBy("band").orderBy("x").rangeBetween(0, 21599)).alias("ahead"))


@entry(f"select x, y, w from ({EV_SQL}) p order by w desc, x, y limit 25")
def topk_points(spark, sf_dir):
    return ev(spark, sf_dir).orderBy(F.desc("w"), "x", "y").select("x", "y", "w").limit(25)


@entry(f"""with c as ({CELLS_SQL}), a as (select ci, cj from c where score >= 3), b as (select ci, cj from c where cj = 0)
select 'both' as kind, count(*) as n from (select * from a intersect select * from b) t union all select 'only' as kind, count(*) as n from (select * from a except select * from b) t union all select 'all' as kind, count(*) as n from (select * from a union all select * from b) t union all select 'any' as kind, count(*) as n from (select * from a union select * from b) t""")
def cell_set_operations(spark, sf_dir):
    c = prep.cell_stats(ev(spark, sf_dir), EV)
    a, b = c.where("score >= 3").select("ci", "cj"), c.where("cj = 0").select("ci", "cj")
    parts = {"both": a.intersect(b), "only": a.subtract(b), "all": a.unionByName(b), "any": a.union(b).distinct()}
    out = None
    for kind, rows in parts.items():
        one = rows.agg(F.count(F.lit(1)).alias("n")).select(F.lit(kind).alias("kind"), "n")
        out = one if out is None else out.unionByName(one)
    return out


@entry(f"with p as (select distinct x, y from ({CARRIERS['em'].sql()}) p) select count(*) as anchors from (select distinct a.x, b.y from p a join p b on b.x >= a.x and b.x < a.x + 40000 and a.y >= b.y and a.y < b.y + 40000) t")
def distinct_anchors(spark, sf_dir):
    from hotregion.plans.bruteforce import candidates

    return candidates(CARRIERS["em"].points(spark, sf_dir), RegionQuery(40000, 40000, 1)).agg(F.count(F.lit(1)).alias("anchors"))


# --- functions


@entry("select event_id, year(ts)::int as y, month(ts)::int as m, day(ts)::int as d, hour(ts)::int as h, datediff('day', date '2024-01-01', ts::date)::int as days, date_trunc('hour', ts)::varchar as hour_start from events")
def events_time_parts(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    return e.select("event_id", F.year("ts").alias("y"), F.month("ts").alias("m"), F.dayofmonth("ts").alias("d"), F.hour("ts").alias("h"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("days"), F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH:mm:ss").alias("hour_start"))


@entry("select event_id, coalesce((props->>'$.k')::bigint, -1) as k, (props is not null and json_valid(props)) as valid from events")
def events_json_weight(spark, sf_dir):
    parsed = F.from_json("props", "k long")
    return table(spark, sf_dir, "events").select("event_id", F.coalesce(parsed["k"], F.lit(-1)).alias("k"), F.try_parse_json("props").isNotNull().alias("valid"))


@entry("select id, 'POLYGON((' || x0 || ' ' || y0 || ', ' || (x0 + 21600) || ' ' || y0 || ', ' || (x0 + 21600) || ' ' || (y0 + 1000) || ', ' || x0 || ' ' || (y0 + 1000) || ', ' || x0 || ' ' || y0 || '))' as wkt from " + RECTS_SQL)
def region_wkt(spark, sf_dir):
    return rects(spark).select("id", wkt(*(F.col(c) for c in ("x0", "y0", "x1", "y1"))).alias("wkt"))


@entry("""select id, '{"type":"Feature","id":' || id || ',"bbox":[' || x0 || ',' || y0 || ',' || (x0 + 21600) || ',' || (y0 + 1000) || '],"properties":{"rank":' || id || '}}' as feature from """ + RECTS_SQL)
def region_geojson(spark, sf_dir):
    return rects(spark).select("id", F.to_json(F.struct(F.lit("Feature").alias("type"), "id", F.array("x0", "y0", "x1", "y1").alias("bbox"), F.struct(F.col("id").alias("rank")).alias("properties"))).alias("feature"))


@entry("select page_id, regexp_extract(url, '^[a-z]+://([^/:]+)', 1) as host, length(html) as n from pages")
def page_hosts(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/:]+)", 1).alias("host"), F.length("html").cast("long").alias("n"))


@entry("select vec_id, list_sum(list_transform(embedding[1:8], lambda v: floor(v::double * 1000)::bigint))::bigint as total, len(list_filter(embedding, lambda v: v > 0)) as positive from embeddings")
def em_array_functions(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    total = F.aggregate(F.transform(F.slice("embedding", 1, 8), lambda v: F.floor(v.cast("double") * 1000).cast("long")), F.lit(0).cast("long"), lambda a, v: a + v)
    return e.select("vec_id", total.alias("total"), F.size(F.filter("embedding", lambda v: v > 0)).cast("long").alias("positive"))


@entry("select d.doc_id, case when quality is null then 'none' when quality = 1 then 'good' else 'bad' end as label, coalesce(nullif(toxic, 0), -1) as toxic, (n_chars & 255)::bigint as low, abs(n_chars - 1000) as off from documents d left join labels l on d.doc_id = l.doc_id")
def dq_conditionals(spark, sf_dir):
    d, label = table(spark, sf_dir, "documents").select("doc_id", "n_chars"), table(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    kind = F.when(F.col("quality").isNull(), "none").when(F.col("quality") == 1, "good").otherwise("bad")
    return d.join(label, "doc_id", "left").select("doc_id", kind.alias("label"), F.coalesce(F.nullif(F.col("toxic"), F.lit(0)), F.lit(-1)).alias("toxic"), F.col("n_chars").bitwiseAND(F.lit(255).cast("long")).alias("low"), F.abs(F.col("n_chars") - 1000).alias("off"))


TYPE_MAPS = f"(select floor(x / 21600.0)::bigint as ci, cat, count(*) as n, sum(w)::bigint as w from ({EVENT_SQL}) e group by 1, 2)"


@entry(f"select ci, array_to_string(list_sort(list(cat || '=' || (n * 1000 + w))), ' ') as kinds from {TYPE_MAPS} t where n >= 3 group by ci")
def type_map_functions(spark, sf_dir):
    """Per time slot, maps of counts and of weights by type, joined key by key and filtered."""
    own = event_records(spark, sf_dir).groupBy(cell_of(F.col("x"), 21600).alias("ci"), "cat").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"))
    pairs = lambda c: F.map_from_entries(F.collect_list(F.struct("cat", c)))
    maps = own.groupBy("ci").agg(pairs("n").alias("counts"), pairs("w").alias("weights"))  # a handful of types a slot
    both = F.map_zip_with(F.map_filter("counts", lambda k, v: v >= 3), "weights", lambda k, n, w: n * 1000 + w)
    kept = F.map_filter(both, lambda k, v: v.isNotNull())
    text = F.array_join(F.array_sort(F.transform(F.map_entries(kept), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string")))), " ")
    return maps.select("ci", text.alias("kinds")).where("kinds <> ''")


@entry(f"""with a as (select {CELL}, count(*) as n from ({EVENT_SQL}) e where cat = 'click' group by 1, 2), b as (select {CELL}, count(*) as n from ({EVENT_SQL}) e where cat = 'view' group by 1, 2)
select coalesce(a.ci, b.ci) as ci, coalesce(a.cj, b.cj) as cj, coalesce(a.n, 0) - coalesce(b.n, 0) as lead from a full outer join b on a.ci = b.ci and a.cj = b.cj""")
def cogrouped_types(spark, sf_dir):
    """Clicks less views of each cell, both sides of a cell in one grouped call."""
    import pandas as pd

    e = prep.with_cells(event_records(spark, sf_dir), EV.w, EV.h)
    count = lambda kind: e.where(F.col("cat") == kind).groupBy("ci", "cj").agg(F.count(F.lit(1)).alias("n"))

    def lead(key, a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"ci": [key[0]], "cj": [key[1]], "lead": [int(a.n.sum()) - int(b.n.sum())]})

    return count("click").groupBy("ci", "cj").cogroup(count("view").groupBy("ci", "cj")).applyInPandas(lead, "ci long, cj long, lead long")


@entry(None)
def approximate_users(spark, sf_dir):
    """Users of each time slot within five per cent, and a stratified sample's size by type, for planning."""
    e = event_records(spark, sf_dir)
    kinds = [r[0] for r in e.select("cat").distinct().limit(50).collect()]
    slots = e.groupBy(cell_of(F.col("x"), 21600).alias("ci")).agg(F.approx_count_distinct("user_id", 0.05).alias("users"))
    sample = e.sampleBy("cat", {k: 0.1 for k in kinds if k is not None}, seed=1).agg(F.count(F.lit(1)).alias("sampled"))
    return slots.withColumn("sampled", F.lit(sample.first()[0]))


# --- event-time windows in batch (their streaming forms are in hotregion.streaming)


@entry("select strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') as start, event_type, count(*) as n from events group by 1, 2")
def events_tumbling(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    return e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n")


@entry("select strftime(date_trunc('hour', ts) - h * interval 1 hour, '%Y-%m-%d %H:%M:%S') as start, count(*) as n from events, (values (0), (1), (2), (3), (4), (5)) v(h) group by 1")
def events_sliding(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    return e.groupBy(F.window("ts", "6 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@entry("""with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end as new from events),
s as (select *, sum(new) over (partition by user_id order by ts rows between unbounded preceding and current row) as s from g)
select user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, count(*) as n from s group by user_id, s""")
def events_session(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    return e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


__all__ = ["ENTRIES", "RECORDS", "z_order"]
