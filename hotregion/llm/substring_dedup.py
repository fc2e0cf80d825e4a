"""Removal of word passages that stand earlier in the corpus, with a count-min prefilter.

First pass: every window of `size` words is represented by its anchor, the smallest hash among its runs of `GRAM` words.
Equal windows have equal anchors at equal places, so a window's count is at most its anchor's count, and the partitions'
count-min sketches of anchors, merged, can only overestimate it further. Second pass: windows whose estimate is one are
unique and go no further; all others are grouped exactly by 128-bit hashes, first within the task (so that a frequent
passage sends one row from each task, however many documents share it), then over the corpus.

Defined results: null, empty or short texts lose nothing; rows with a null doc_id neither remove nor lose words; rows
repeating a doc_id stand at the same place, so neither is earlier than the other; an empty table gives an empty result.
dedupe with texts raises ValueError where a column has the name of a result's; cut_texts takes columns of any names.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hotregion.llm import sketch
from hotregion.llm.shared import Staged, as_bytes, ship
from hotregion.llm.words import Words, chunks, window_hashes

WINDOW = 20
GRAM = 8
#: Words whose windows are grouped together within a task before rows leave it; bounds its memory.
LOCAL_WORDS = 500_000
FOUND = "h1 long, h2 long, doc_id long, start int, gone array<int>"
FOUND_ARROW = pa.schema([("h1", pa.int64()), ("h2", pa.int64()), ("doc_id", pa.int64()), ("start", pa.int32()), ("gone", pa.list_(pa.int32()))])


def anchors(word_hash: np.ndarray, starts: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """For windows at these words: their anchor's hash and its place."""
    gram = min(GRAM, size)
    if not len(starts):
        return np.zeros(0, np.uint64), starts
    every = np.arange(len(word_hash) - gram + 1)
    g = window_hashes(word_hash, every, gram, 1)
    span, least, done = size - gram + 1, g, 1
    while done < span:  # minimum over span grams by doubling
        step = min(done, span - done)
        least = np.minimum(least[: len(least) - step], least[step:])
        done += step
    least = least[starts]
    place = np.full(len(starts), -1)
    for o in range(span - 1, -1, -1):
        hit = g[starts + o] == least
        place[hit] = starts[hit] + o
    return least, place


def sketched(docs: DataFrame, size: int, bits: int, tasks: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        count = 0
        for batch in batches:
            for _, data, offsets in chunks(batch):
                words = Words(data, offsets)
                starts, _ = words.windows(size)
                hashes, place = anchors(words.hashes(), starts, size)
                own = hashes[np.diff(place, prepend=-1) != 0]
                held.append(own)
                count += len(own)
                if count > LOCAL_WORDS:
                    yield from sketch.partial(np.concatenate(held), bits)
                    held, count = [], 0
        if count:
            yield from sketch.partial(np.concatenate(held), bits)

    return sketch.merge(docs.mapInArrow(run, sketch.PARTIAL), bits, tasks)


def _grouped(h1: np.ndarray, h2: np.ndarray, doc: np.ndarray, start: np.ndarray) -> Iterator[pa.RecordBatch]:
    """One row for each window hash with its first place; then, for each document, the starts that are surely later ones."""
    order = np.lexsort((start, doc, h2, h1))
    h1, h2, doc, start = h1[order], h2[order], doc[order], start[order]
    new = np.ones(len(h1), bool)
    new[1:] = (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])
    first = np.flatnonzero(new)
    group = np.cumsum(new) - 1
    later = ~new & ((doc != doc[first][group]) | (start != start[first][group]))  # not a repeated row of the same document
    own = [pa.array(h1[first].view(np.int64)), pa.array(h2[first].view(np.int64)), pa.array(doc[first]), pa.array(start[first].astype(np.int32)), pa.nulls(len(first), pa.list_(pa.int32()))]
    yield pa.RecordBatch.from_arrays(own, schema=FOUND_ARROW)
    if later.any():
        order = np.lexsort((start[later], doc[later]))
        doc, start = doc[later][order], start[later][order]
        cuts = np.append(np.flatnonzero(np.diff(doc, prepend=doc[0] - 1)), len(doc))
        ids = doc[cuts[:-1]]
        gone = pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), pa.array(start.astype(np.int32)))
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.nulls(len(ids), pa.int64()), pa.array(ids), pa.nulls(len(ids), pa.int32()), gone], schema=FOUND_ARROW)


def suspected(docs: DataFrame, size: int, bits: int, merged: list[bytes]) -> DataFrame:
    """Windows estimated repeated, grouped within each task."""
    sent = docs.sparkSession.sparkContext.broadcast(merged)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bitmaps = sketch.opened(sent)
        held: list[tuple[np.ndarray, ...]] = []
        count = 0
        for batch in batches:
            for rows, data, offsets in chunks(batch):
                words = Words(data, offsets)
                starts, doc = words.windows(size)
                hashes = words.hashes()
                least, place = anchors(hashes, starts, size)
                turn = np.flatnonzero(np.diff(place, prepend=-1))
                verdict = np.repeat(sketch.repeated(least[turn], bitmaps, bits), np.diff(turn, append=len(place)))
                ids = rows.column("doc_id").cast(pa.int64())
                verdict &= ids.is_valid().to_numpy(zero_copy_only=False)[doc]
                starts, doc = starts[verdict], doc[verdict]
                if len(starts):
                    h1 = window_hashes(hashes, starts, size, 0)
                    h2 = window_hashes(words.hashes(1), starts, size, 1)
                    held.append((h1, h2, ids.fill_null(0).to_numpy()[doc], starts - words.first[doc]))
                    count += len(starts)
                if count > LOCAL_WORDS:
                    yield from _grouped(*map(np.concatenate, zip(*held)))
                    held, count = [], 0
        if count:
            yield from _grouped(*map(np.concatenate, zip(*held)))

    return docs.mapInArrow(run, FOUND)


def later_windows(docs: DataFrame, size: int = WINDOW) -> DataFrame:
    """(doc_id, starts): the windows of each document whose word sequence starts earlier, by number of their first word."""
    spark = docs.sparkSession
    ship(spark)
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    raw = as_bytes(docs)
    volume = raw.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    bits = sketch.width_for(volume / 45)  # an anchor for every seven words or so
    merged = sketch.collected(sketched(raw, size, bits, tasks), bits)
    found = suspected(raw, size, bits, merged)
    place = F.struct("doc_id", "start")
    # a hash has a row from each task (and run of LOCAL_WORDS) that met the window, not one for each occurrence
    seen = found.withColumn("first", F.min(place).over(W.partitionBy("h1", "h2")))
    later = F.when(F.col("gone").isNotNull(), F.col("gone")).when(place != F.col("first"), F.array("start"))
    flat = seen.select("doc_id", later.alias("gone")).where("gone is not null")
    return flat.groupBy("doc_id").agg(F.flatten(F.collect_list("gone")).alias("starts"))


OUT = "n_words long, n_removed long, kept_sha256 string"


def dedupe(docs: DataFrame, size: int = WINDOW, texts: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row; with texts also every other column, and text cut to the kept words.

    A word goes if a window of `size` words that covers it also starts earlier (smaller doc_id, or the same document and an
    earlier start). Windows are judged on the input. A text that loses nothing stays as it is; else kept words are joined by one space.
    """
    spark = docs.sparkSession
    ship(spark)
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    starts = Staged(spark, "substring").write(later_windows(docs, size))
    # texts that surely lose nothing stay where they are; a bitmap of hashed ids (at most 32 MB) tells them apart
    bits = sketch.width_for(starts.count())
    sent = spark.sparkContext.broadcast(sketch.id_filter(starts, "doc_id", bits, tasks))
    more = [c for c in docs.columns if c not in ("doc_id", "text")] if texts else []
    clash = {"n_words", "n_removed", "kept_sha256", "starts"} & set(more)
    if clash:
        raise ValueError(f"columns {sorted(clash)} clash with the result's")
    raw = as_bytes(docs, *more)
    kinds = {f.name: f.dataType.simpleString() for f in docs.schema}
    schema = "doc_id long, " + OUT + (", text string" if texts else "") + "".join(f", `{c}` {kinds[c]}" for c in more)

    def touched(batch: pa.RecordBatch) -> np.ndarray:
        ids = batch.column("doc_id")
        hit = sketch.maybe_in(ids.fill_null(0).to_numpy(zero_copy_only=False), np.frombuffer(sent.value, np.uint8), bits)
        return hit & ids.is_valid().to_numpy(zero_copy_only=False)

    def affected(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(touched(batch)))

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = batch.filter(pa.array(~touched(batch)))
            yield from run([own.append_column("starts", pa.nulls(own.num_rows, pa.list_(pa.int32())))])

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, data, offsets in chunks(batch):
                words = Words(data, offsets)
                flags = rows.column("starts")
                listed = flags.flatten().to_numpy(zero_copy_only=False)
                bounds = np.concatenate([[0], np.cumsum(np.where(flags.is_valid(), flags.value_lengths().fill_null(0), 0))]).astype(np.int64)
                begin = listed + np.repeat(words.first[:-1], np.diff(bounds))
                cover = np.zeros(len(words.starts) + 1, np.int64)
                np.add.at(cover, begin.astype(np.int64), 1)
                np.add.at(cover, np.minimum(begin.astype(np.int64) + size, len(words.starts)), -1)
                keep = np.cumsum(cover[:-1]) == 0
                removed = np.zeros(len(words.counts), np.int64)
                full = words.counts > 0
                if full.any():
                    removed[full] = np.add.reduceat(~keep, words.first[:-1][full])
                digests, kept = [], []
                text = rows.column("text")
                for d in range(rows.num_rows):
                    whole = text[d].as_py() or b""
                    own = whole.split()
                    if removed[d]:
                        own = [w for w, k in zip(own, keep[words.first[d] : words.first[d + 1]]) if k]
                    joint = b" ".join(own)
                    digests.append(hashlib.sha256(joint).hexdigest())
                    kept.append(joint if removed[d] else text[d].as_py())
                columns = [rows.column("doc_id"), pa.array(words.counts.astype(np.int64)), pa.array(removed), pa.array(digests, pa.string())]
                if texts:
                    columns += [pa.array(kept, pa.binary()).cast(pa.string()), *(rows.column(c) for c in more)]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_words", "n_removed", "kept_sha256", *(["text", *more] if texts else [])])

    cut = raw.where("doc_id is not null").mapInArrow(affected, raw.schema).join(starts, "doc_id", "left").select("doc_id", "text", *more, "starts")
    return raw.mapInArrow(whole, schema).unionByName(cut.mapInArrow(run, schema))


def cut_texts(docs: DataFrame, length: str | None = None, size: int = WINDOW) -> DataFrame:
    """docs with their texts cut as by dedupe, all columns as they were; length names a column that holds the text's length, which follows."""
    others = {c: f"c{n}" for n, c in enumerate(docs.columns) if c not in ("doc_id", "text")}
    cut = dedupe(docs.select("doc_id", "text", *(F.col(f"`{c}`").alias(n) for c, n in others.items())), size, texts=True)
    kinds = {f.name: f.dataType for f in docs.schema}

    def back(c: str) -> F.Column:
        own = F.col(others.get(c, c))
        if c == length:
            own = F.when(F.col("n_removed") > 0, F.length("text")).otherwise(own)
        return own.cast(kinds[c]).alias(c)

    return cut.select(*(back(c) for c in docs.columns))
