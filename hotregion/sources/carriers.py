"""Point views (x, y, w, cat) of the given tables, in integers, each as a DataFrame and as SQL with the same rows."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hotregion.plans.prep import collapse

#: Seconds of 2024-01-01, from which event times count.
EPOCH = 1704067200


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def seconds(ts) -> F.Column:
    """Whole seconds of a zone-less or zoned timestamp, read as UTC."""
    return F.timestamp_diff("SECOND", F.lit("2024-01-01 00:00:00").cast("timestamp_ntz"), F.col(ts).cast("timestamp_ntz")) + EPOCH


def event_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each event: x seconds from EPOCH, y hundredths of value, w the number k of props."""
    e = table(spark, sf_dir, "events")
    return e.select((seconds("ts") - EPOCH).alias("x"), F.round(F.col("value") * 100).cast("long").alias("y"), F.get_json_object("props", "$.k").cast("long").alias("w"), F.col("event_type").alias("cat"), "user_id")


EVENT_SQL = f"select floor(epoch(ts))::bigint - {EPOCH} as x, round(value * 100)::bigint as y, coalesce((props->>'$.k')::bigint, 0) as w, event_type as cat, user_id from events"


def ev(spark, sf_dir):
    return collapse(event_records(spark, sf_dir), "count")


def evk(spark, sf_dir):
    return collapse(event_records(spark, sf_dir))


def ev_typed(spark, sf_dir):
    return collapse(event_records(spark, sf_dir), "count", by_category=True)


def ev_users(spark, sf_dir):
    return collapse(event_records(spark, sf_dir).withColumn("cat", F.col("user_id").cast("string")), "count", by_category=True)


def em(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    axis = lambda n: F.floor(F.col("embedding")[n].cast("double") * 1_000_000).cast("long")
    return collapse(e.select(axis(0).alias("x"), axis(1).alias("y"), F.lit(1).alias("w"), F.col("label").cast("string").alias("cat")), "count")


def sh(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    return collapse(li.select(F.datediff(F.col("l_shipdate").cast("date"), F.lit("1995-01-01").cast("date")).cast("long").alias("x"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("y"), F.col("l_quantity").cast("long").alias("w"), F.col("l_returnflag").alias("cat")))


def su(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    return collapse(li.select(F.col("l_partkey").alias("x"), F.col("l_suppkey").alias("y"), F.lit(1).alias("w"), F.col("l_returnflag").alias("cat")), "count")


#: Multipliers of orderkey, custkey, orderkey that spread a nation's orders around its hub, for x and y.
NG_X, NG_Y = (48271, 69621, 16807), (39373, 40692, 30269)


def _ng_records(spark, sf_dir):
    o, c, n = (table(spark, sf_dir, t) for t in ("orders", "customer", "nation"))
    joined = o.select("o_orderkey", "o_custkey").join(c.select("c_custkey", "c_nationkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n.select("n_nationkey")), F.col("c_nationkey") == F.col("n_nationkey"))  # nation has 25 rows at every scale

    def axis(hub: int, by: tuple[int, int, int]) -> F.Column:
        spread = sum((F.pmod(F.col(k) * m, F.lit(4000)) for k, m in zip(("o_orderkey", "o_custkey", "o_orderkey"), by)), F.lit(0))
        return (F.pmod(F.col("n_nationkey").cast("long") * hub, F.lit(90)) * 20000 + spread).cast("long")

    return joined.select(axis(7919, NG_X).alias("x"), axis(6271, NG_Y).alias("y"), F.lit(1).alias("w"), F.col("c_mktsegment").alias("cat"))


def ng(spark, sf_dir):
    return collapse(_ng_records(spark, sf_dir), "count")


def ng_typed(spark, sf_dir):
    return collapse(_ng_records(spark, sf_dir), "count", by_category=True)


def _dq_records(spark, sf_dir):
    d, label = table(spark, sf_dir, "documents").select("doc_id", "n_chars", "lang"), table(spark, sf_dir, "labels").select("doc_id", "quality")
    return d.join(label, "doc_id", "left").select(F.col("n_chars").alias("x"), F.pmod("doc_id", F.lit(1000)).alias("y"), (F.coalesce("quality", F.lit(0)) + 1).cast("long").alias("w"), F.col("lang").alias("cat"))


def dq(spark, sf_dir):
    return collapse(_dq_records(spark, sf_dir))


def dq_typed(spark, sf_dir):
    return collapse(_dq_records(spark, sf_dir), by_category=True)


def _ng_sql(hub: int, by: tuple[int, int, int]) -> str:
    a, b, c = by
    return f"((n_nationkey::bigint * {hub}) % 90) * 20000 + (o_orderkey * {a}) % 4000 + (o_custkey * {b}) % 4000 + (o_orderkey * {c}) % 4000"


RECORDS = {
    "ev": EVENT_SQL,
    "evk": EVENT_SQL,
    "ev_typed": EVENT_SQL,
    "ev_users": f"select x, y, w, user_id::varchar as cat from ({EVENT_SQL}) e",
    "em": "select floor(embedding[1]::double * 1000000)::bigint as x, floor(embedding[2]::double * 1000000)::bigint as y, 1 as w, label::varchar as cat from embeddings",
    "sh": "select datediff('day', date '1995-01-01', l_shipdate::date)::bigint as x, round(l_extendedprice * 100)::bigint as y, l_quantity::bigint as w, l_returnflag as cat from lineitem",
    "su": "select l_partkey as x, l_suppkey as y, 1 as w, l_returnflag as cat from lineitem",
    "ng": f"select {_ng_sql(7919, NG_X)} as x, {_ng_sql(6271, NG_Y)} as y, 1 as w, c_mktsegment as cat from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey",
    "dq": "select n_chars as x, documents.doc_id % 1000 as y, (coalesce(quality, 0) + 1)::bigint as w, lang as cat from documents left join labels on documents.doc_id = labels.doc_id",
}
RECORDS |= {"ng_typed": RECORDS["ng"], "dq_typed": RECORDS["dq"]}


@dataclass(frozen=True)
class Carrier:
    name: str
    points: Callable[[SparkSession, str], DataFrame]
    weight: str
    w: int
    h: int
    by_category: bool = False

    def sql(self) -> str:
        """The same points as a DuckDB select."""
        w = "count(*)" if self.weight == "count" else "coalesce(sum(w), 0)"
        keys = "x, y, cat" if self.by_category else "x, y"
        cat = "cat" if self.by_category else "min(cat)"
        return f"select x, y, ({w})::bigint as w, {cat} as cat from ({RECORDS[self.name]}) r where x is not null and y is not null group by {keys}"


CARRIERS = {
    c.name: c
    for c in (
        Carrier("ev", ev, "count", 21600, 1000),
        Carrier("evk", evk, "sum", 21600, 1000),
        Carrier("ev_typed", ev_typed, "count", 21600, 1000, True),
        Carrier("ev_users", ev_users, "count", 21600, 1000, True),
        Carrier("em", em, "count", 40000, 40000),
        Carrier("sh", sh, "sum", 30, 100000),
        Carrier("su", su, "count", 10, 3),
        Carrier("ng", ng, "count", 1000, 1000),
        Carrier("ng_typed", ng_typed, "count", 1000, 1000, True),
        Carrier("dq", dq, "sum", 500, 100),
        Carrier("dq_typed", dq_typed, "sum", 500, 100, True),
    )
}
