"""Near-duplicate documents by circulant MinHash, banding and exact Jaccard confirmation.

Two permutations serve all signature coordinates: the first scatters shingles, the second is read at places shifted
circularly by the coordinate's number. Documents with equal shingle sets are one class and only its smallest doc_id is
banded. In a band's bucket every member is compared with the bucket's smallest member only (a star, not all pairs).
Where a bucket then still spans several components, its members go through an exact prefix filter (shingles ordered from
rare to common, so that two sets above the threshold must share one of their first few), which finds every remaining link
whatever the group's size.

Defined results: null, empty or wordless texts have n_shingles 0, are linked with nothing and kept; rows with a null
doc_id are counted, linked with nothing and kept, with a null component_id; repeated rows share class and component; of
different sets under one doc_id one (with the smallest class hash) is linked, the others are linked with nothing and kept;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hotregion.llm import sketch
from hotregion.llm.components import connected
from hotregion.llm.shared import Staged, as_bytes, ship
from hotregion.llm.words import Words, chunks, mix, window_hashes

SHINGLE = 5
BANDS, ROWS = 24, 4
#: Cells of the sketch that orders shingles from rare to common (any order is right; this one prunes well).
ORDER_BITS = 20
#: Rows of one prefix shingle or class above which they are dealt by salt as well, over how many salts at most, and rows of a block that meets another.
HOT, SALTS, BLOCK = 512, 64, 256

SIGNED = "doc_id long, n_shingles long, c1 long, c2 long, bands array<long>"
SIGNED_ARROW = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("c1", pa.int64()), ("c2", pa.int64()), ("bands", pa.list_(pa.int64()))])


def shingle_sets(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each document, sorted within it, and the bounds of each document's part."""
    words = Words(data, offsets, lower=True)
    per = np.where(words.counts > 0, np.maximum(words.counts - SHINGLE + 1, 1), 0)
    doc = np.repeat(np.arange(len(per)), per)
    at = np.arange(len(doc)) + np.repeat(words.first[:-1] - (np.cumsum(per) - per), per)
    h = window_hashes(words.hashes(), at, np.minimum(SHINGLE, words.counts)[doc])
    order = np.argsort(h)
    order = order[np.argsort(doc[order].astype(np.uint16 if len(per) < 65536 else np.int64), kind="stable")]
    h, doc = h[order], doc[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    h, doc = h[new], doc[new]
    return h, np.searchsorted(doc, np.arange(len(per) + 1))


def _scatter(x: np.ndarray) -> np.ndarray:
    """The second permutation, of 32-bit places."""
    x = x ^ (x >> np.uint32(16))
    x *= np.uint32(0x85EBCA6B)
    x ^= x >> np.uint32(13)
    x *= np.uint32(0xC2B2AE35)
    x ^= x >> np.uint32(16)
    return x


def signatures(sets: np.ndarray, bounds: np.ndarray, size: int = BANDS * ROWS) -> np.ndarray:
    """size coordinates for each non-empty document (rows in order of documents)."""
    starts = bounds[:-1][np.diff(bounds) > 0]
    place = (sets >> np.uint64(32)).astype(np.uint32)
    out = np.empty((len(starts), size), np.uint32)
    for k in range(size if len(starts) else 0):
        out[:, k] = np.minimum.reduceat(_scatter(place + np.uint32(k)), starts)
    return out


def class_hashes(sets: np.ndarray, bounds: np.ndarray, which: int) -> np.ndarray:
    """A hash of each document's whole set (0 for empty ones)."""
    out = np.zeros(len(bounds) - 1, np.uint64)
    full = np.flatnonzero(np.diff(bounds))
    if len(full):
        out[full] = np.add.reduceat(mix(sets ^ np.uint64((0x5851F42D4C957F2D, 0x14057B7EF767814F)[which])), bounds[:-1][full])
    return out


def sign(docs: DataFrame) -> DataFrame:
    """doc_id, set size, class (hash of the set) and band keys of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, data, offsets in chunks(batch):
                sets, bounds = shingle_sets(data, offsets)
                n = np.diff(bounds)
                full = np.flatnonzero(n)
                sig = signatures(sets, bounds).astype(np.uint64).reshape(len(full), BANDS, ROWS)
                key = np.zeros((len(full), BANDS), np.uint64)
                for r in range(ROWS):
                    key = mix(key * np.uint64(0x100000001B3) + sig[:, :, r])
                key = mix(key + np.arange(BANDS, dtype=np.uint64))
                c = [class_hashes(sets, bounds, i) for i in (0, 1)]
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(np.where(n > 0, BANDS, 0))]).astype(np.int32)), pa.array(key.reshape(-1).view(np.int64)))
                yield pa.RecordBatch.from_arrays([rows.column("doc_id").cast(pa.int64()), pa.array(n.astype(np.int64)), pa.array(c[0].view(np.int64)), pa.array(c[1].view(np.int64)), lists], schema=SIGNED_ARROW)

    return as_bytes(docs).mapInArrow(run, SIGNED)


def sets_of(docs: DataFrame, wanted: DataFrame, tasks: int) -> DataFrame:
    """doc_id and the sorted distinct shingle hashes of the documents whose doc_id and class hash c1 are in wanted.

    A bitmap of hashed ids (at most 32 MB, whatever the input) spares most other texts; the join that follows is exact.
    """
    bits = sketch.width_for(wanted.count())
    sent = docs.sparkSession.sparkContext.broadcast(sketch.id_filter(wanted, "doc_id", bits, tasks))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bitmap = np.frombuffer(sent.value, np.uint8)
        for batch in batches:
            hit = sketch.maybe_in(batch.column("doc_id").to_numpy(zero_copy_only=False), bitmap, bits)
            for rows, data, offsets in chunks(batch.filter(pa.array(hit))):
                sets, bounds = shingle_sets(data, offsets)
                shingles = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(sets.view(np.int64)))
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(class_hashes(sets, bounds, 0).view(np.int64)), shingles], names=["doc_id", "c1", "shingles"])

    found = as_bytes(docs).where("doc_id is not null").mapInArrow(run, "doc_id long, c1 long, shingles array<long>")
    return found.join(wanted, ["doc_id", "c1"], "left_semi").dropDuplicates(["doc_id"]).drop("c1")


def confirm(pairs: DataFrame, sets: DataFrame, threshold: int) -> DataFrame:
    """Of pairs (a, b), those with 100 * intersection >= threshold * union, on full sets."""
    left = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb"))
    both = pairs.join(right, "b").join(left, "a").select("a", "b", F.size("sa").alias("na"), F.size("sb").alias("nb"), F.size(F.array_intersect("sa", "sb")).alias("i"))
    return both.where(F.col("i") * 100 >= (F.col("na") + F.col("nb") - F.col("i")) * threshold).select("a", "b")


def _rarity(rest: DataFrame, tasks: int) -> np.ndarray:
    """Counts of shingle hashes over these sets in 2**ORDER_BITS shared cells, saturated at 255 (1 MB)."""
    parts = 16
    width = (1 << ORDER_BITS) // parts

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(1 << ORDER_BITS, np.int64)
        for b in batches:
            flat = b.column("shingles").flatten().to_numpy(zero_copy_only=False).view(np.uint64)
            cells += np.bincount((flat >> np.uint64(64 - ORDER_BITS)).astype(np.int64), minlength=len(cells))
        if cells.any():
            low = np.minimum(cells, 255).astype(np.uint8)
            yield pa.RecordBatch.from_arrays([pa.array(range(parts), pa.int32()), pa.array([low[i * width : (i + 1) * width].tobytes() for i in range(parts)], pa.binary())], names=["slice", "cells"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for b in batches:
            for s, cells in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                total[s] = np.minimum(total.get(s, np.zeros(width, np.int64)) + np.frombuffer(cells, np.uint8), 255)
        for s, cells in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([cells.astype(np.uint8).tobytes()], pa.binary())], names=["slice", "cells"])

    out = np.zeros(1 << ORDER_BITS, np.uint8)
    for s, cells in rest.mapInArrow(count, "slice int, cells binary").repartition(min(parts, tasks), "slice").mapInArrow(add, "slice int, cells binary").collect():
        out[s * width : (s + 1) * width] = np.frombuffer(cells, np.uint8)
    return out


class Frequent:
    """Join keys that may be frequent, by a bitmap (at most 32 MB) that says the same of both sides: one side's rows are dealt
    by salt, the other's (few, one for a key) go to every salt. Other keys have salt 0."""

    def __init__(self, keys: DataFrame, column: str, tasks: int):
        self.column, self.salts = column, min(SALTS, tasks)
        self.bits = sketch.width_for(keys.count())
        self.sent = keys.sparkSession.sparkContext.broadcast(sketch.id_filter(keys, column, self.bits, tasks))

    def often(self, keys: np.ndarray) -> np.ndarray:
        return sketch.maybe_in(keys, np.frombuffer(self.sent.value, np.uint8), self.bits)

    def salt(self, keys: np.ndarray, by: np.ndarray) -> np.ndarray:
        """Salts of rows with these keys, by a hash of other numbers; for use in a task that makes the rows, so that it needs no second worker."""
        return np.where(self.often(keys), (mix(by.astype(np.int64).view(np.uint64)) % np.uint64(self.salts)).astype(np.int64), 0)

    def _marked(self, rows: DataFrame, name: str, kind: str, value: Callable[[pa.RecordBatch], np.ndarray]) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                yield b.append_column(name, pa.array(value(b)))

        return rows.mapInArrow(run, ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.schema) + f", {name} {kind}")

    def dealt(self, rows: DataFrame, by: str) -> DataFrame:
        """rows with a salt, by a hash of a column (null: 0)."""
        key, place = rows.columns.index(self.column), rows.columns.index(by)
        numbers = lambda b, n: b.column(n).fill_null(0).to_numpy(zero_copy_only=False)
        return self._marked(rows, "salt", "long", lambda b: self.salt(numbers(b, key), numbers(b, place)))

    def everywhere(self, rows: DataFrame) -> DataFrame:
        key = rows.columns.index(self.column)
        flagged = self._marked(rows, "often", "boolean", lambda b: self.often(b.column(key).to_numpy(zero_copy_only=False)))
        upto = F.when(F.col("often"), F.lit(self.salts - 1)).otherwise(F.lit(0)).cast("long")
        return flagged.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), upto))).drop("often")


def remaining_pairs(rest: DataFrame, threshold: int, tasks: int, staged: Staged) -> DataFrame:
    """Every pair (a, b) of different components among sets (doc_id, component, shingles) that may reach the threshold.

    Prefix and positional filters: both are exact for any one order of shingles. Cells counted once hold no shared shingle.
    Rows of a frequent shingle are dealt by salt, then in blocks of which two meet in a task, so that no task has them all.
    """
    sent = rest.sparkSession.sparkContext.broadcast(_rarity(rest, tasks).tobytes())

    def prefixes(hot: Frequent | None = None) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            common = np.frombuffer(sent.value, np.uint8)
            for b in batches:
                out = [[np.zeros(0, np.int64)] for _ in range(5)]
                for doc, comp, shingles in zip(b.column("doc_id").to_pylist(), b.column("component").to_pylist(), b.column("shingles")):
                    h = shingles.values.to_numpy(zero_copy_only=False)
                    seen = common[(h.view(np.uint64) >> np.uint64(64 - ORDER_BITS)).astype(np.int64)]
                    n = len(h)
                    order = np.lexsort((h, seen))[: n - -(-threshold * n // 100) + 1]
                    at = np.flatnonzero(seen[order] > 1)
                    for o, v in zip(out, (h[order[at]], np.full(len(at), doc), np.full(len(at), comp), np.full(len(at), n), at)):
                        o.append(v)
                h, doc, *others = (np.concatenate(o).astype(np.int64) for o in out)
                salt = np.zeros(len(h), np.int64) if hot is None else hot.salt(h, doc)
                yield pa.RecordBatch.from_arrays([pa.array(o) for o in (h, doc, *others, salt)], names=["h", "doc", "component", "n", "pos", "salt"])

        return rest.mapInArrow(run, "h long, doc long, component long, n long, pos long, salt long")

    counts = staged.write(prefixes().groupBy("h").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("c")).where("lo < hi").select("h", "c"))
    hot = Frequent(counts.where(F.col("c") > HOT), "h", tasks)
    rows = prefixes(hot).join(hot.everywhere(counts), ["h", "salt"])
    blocks = F.ceil(F.col("c") / BLOCK).cast("long")
    rows = rows.withColumn("block", F.pmod(F.xxhash64("doc"), blocks)).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), blocks - 1)))
    rows = rows.select("h", F.least("block", "other").alias("p"), F.greatest("block", "other").alias("q"), "block", "doc", "component", "n", "pos")
    x, y = (rows.select("h", "p", "q", *(F.col(c).alias(f"{c}_{s}") for c in ("block", "doc", "component", "n", "pos"))) for s in "xy")
    bound = F.least(F.col("n_x") - F.col("pos_x"), F.col("n_y") - F.col("pos_y"))
    near = (F.col("component_x") < F.col("component_y")) & (bound * (100 + threshold) >= (F.col("n_x") + F.col("n_y")) * threshold)
    meet = (x["h"] == y["h"]) & (x["p"] == y["p"]) & (x["q"] == y["q"]) & ((x["p"] == x["q"]) | (F.col("block_x") != F.col("block_y")))
    return x.join(y, meet & near).select(F.least("doc_x", "doc_y").alias("a"), F.greatest("doc_x", "doc_y").alias("b")).distinct()


def near_duplicates(docs: DataFrame, threshold: int = 85) -> DataFrame:
    """One row for each row of docs: doc_id, n_shingles, component_id, kept.

    Documents are linked when 100 * |intersection| >= threshold * |union| of their sets of five-word shingles (ASCII
    lower case; a shorter text is one shingle). component_id is the smallest doc_id reachable over links.
    A link at similarity 0.85 escapes all 24 bands of 4 coordinates with probability 2e-8, one at 0.80 with 3e-6.
    """
    spark = docs.sparkSession
    ship(spark)
    staged = Staged(spark, "near")
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    signed = staged.write(sign(docs))
    classes = signed.where("n_shingles > 0 and doc_id is not null").groupBy("c1", "c2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("rows"))
    classes = classes.groupBy("rep").agg(F.min(F.struct("c1", "c2", "rows")).alias("c")).select("c.c1", "c.c2", "rep", "c.rows")  # one for a doc_id
    reps = signed.join(classes.select(F.col("rep").alias("doc_id"), "c1", "c2"), ["doc_id", "c1", "c2"], "left_semi")
    banded = reps.select(F.col("doc_id").alias("doc"), F.col("n_shingles").alias("n"), F.explode("bands").alias("key"))
    # two rows of one doc_id are one member
    heads = banded.groupBy("key").agg(F.min(F.struct("doc", "n")).alias("head"), F.max("doc").alias("last"), F.count("*").alias("members")).where("head.doc < last")
    # read by several jobs of this call only, and cheap to make again where an executor is lost: kept by the executors, not written
    members = banded.join(heads.select("key", "head", "members"), "key").select("key", "members", "doc", "n", F.col("head.doc").alias("head"), F.col("head.n").alias("head_n")).persist(StorageLevel.DISK_ONLY)
    star = members.where((F.col("doc") > F.col("head")) & (F.least("n", "head_n") * 100 >= F.greatest("n", "head_n") * threshold))
    pairs = star.select(F.col("head").alias("a"), F.col("doc").alias("b")).distinct()
    wanted = members.select(F.col("doc").alias("doc_id")).distinct().join(classes.select(F.col("rep").alias("doc_id"), "c1"), "doc_id")
    sets = sets_of(docs, wanted, tasks).persist(StorageLevel.DISK_ONLY)
    component = connected(confirm(pairs, sets, threshold), staged)
    # what the stars left open
    at = members.where("members > 2").join(component, F.col("doc") == F.col("node"), "left").select("key", "doc", F.coalesce("component", "doc").alias("component"))
    open_keys = at.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("key")
    rest_ids = at.join(open_keys, "key", "left_semi").select(F.col("doc").alias("doc_id"), "component").distinct()
    rest = staged.write(sets.join(rest_ids, "doc_id"))
    if not rest.isEmpty():
        more = confirm(remaining_pairs(rest, threshold, tasks, staged), sets, threshold)
        component = connected(component.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more), staged)
    for kept in (members, sets):
        kept.unpersist()
    of_class = classes.join(component, F.col("rep") == F.col("node"), "left").select("c1", "c2", F.coalesce("component", "rep").alias("found"))
    # a class of many copies is dealt over several tasks
    large = Frequent(classes.where(F.col("rows") > HOT), "c1", tasks)
    out = large.dealt(signed.select("doc_id", "n_shingles", "c1", "c2"), "doc_id").join(large.everywhere(of_class), ["c1", "c2", "salt"], "left")
    own = F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.coalesce("found", "doc_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", "n_shingles", own.alias("component_id"), F.coalesce(own == F.col("doc_id"), F.lit(True)).alias("kept"))


def without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """docs but for the rows whose doc_id is in gone. Most rows are told apart by a bitmap of hashed ids (at most 32 MB); only the others are joined."""
    spark = docs.sparkSession
    gone = Staged(spark, "gone").write(gone)
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    bits = sketch.width_for(gone.count())
    sent = spark.sparkContext.broadcast(sketch.id_filter(gone, "doc_id", bits, tasks))
    place = docs.columns.index("doc_id")

    def sift(want: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            bitmap = np.frombuffer(sent.value, np.uint8)
            for batch in batches:
                ids = batch.column(place).cast(pa.int64())
                hit = sketch.maybe_in(ids.fill_null(0).to_numpy(zero_copy_only=False), bitmap, bits) & ids.is_valid().to_numpy(zero_copy_only=False)
                yield batch.filter(pa.array(hit == want))

        return docs.mapInArrow(run, docs.schema)

    return sift(False).unionByName(sift(True).join(gone, "doc_id", "left_anti").select(*docs.columns))


def one_of_each(docs: DataFrame, threshold: int = 85) -> DataFrame:
    """docs without those near-duplicates that are not their component's smallest doc_id; rows repeated with doc_id and text count once.

    A doc_id all of whose rows are such duplicates goes; one that also has a row with a text to keep stays, with all its texts.
    """
    found = near_duplicates(docs, threshold)
    per = found.where("doc_id is not null").groupBy("doc_id").agg(F.bool_or("kept").alias("kept"), F.count("*").alias("n"))
    left = without(docs, per.where(~F.col("kept")).select("doc_id"))
    if per.where("n > 1").isEmpty():
        return left
    return left.where("doc_id is null").unionByName(left.where("doc_id is not null").dropDuplicates(["doc_id", "text"]))
