"""Toxicity scores by a factorization machine over hashed terms.

Terms of a text are its distinct words (ASCII lower case, closing punctuation cut) and their first bytes, hashed to
2**BITS columns. A weight for each column gives the additive part; a short vector for each gives every pair of terms an
interaction, so that an insult next to a group's name can count for more than both alone. The machine is fitted with
adaptive gradient steps on a bounded sample of labelled rows (`most`, by hash of doc_id; the class ratio of all labelled
rows is put back into the intercept); every text is then scored whole, in parallel.

Defined results: a null, empty or wordless text has the score of no term at all (the intercept); repeated labels count
each; labels without a document and null labels are not used; without any usable label every score is 0; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hotregion.llm.shared import Staged, as_bytes, ship
from hotregion.llm.words import BYTE_BASE, Words, buffers, chunks, mix, rolling

BITS = 18
FACTORS = 4
HEADS = (3, 4, 5, 6, 7, 8)
CLOSING = np.zeros(256, bool)
CLOSING[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True
#: Bound on the labelled rows that the machine is fitted on: this many of each class.
MOST = 4000
EPOCHS, BATCH, RATE, RIDGE = 60, 512, 0.1, 1e-4
#: A term is used if the likelihood-ratio statistic of its presence against the label is at least this.
TELLING = 16.0


def terms(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Columns of each document's terms, and the bounds of each document's part."""
    words = Words(data, offsets, lower=True)
    n = len(words.counts)
    text = words.data  # a copy; Latin-1 capitals after their lead byte 0xC3 become small letters
    capital = np.flatnonzero(text[:-1] == 0xC3) + 1
    capital = capital[(text[capital] >= 0x80) & (text[capital] <= 0x9E) & (text[capital] != 0x97)]
    text[capital] += 0x20
    starts, ends = words.starts, words.ends.copy()
    for _ in range(4):
        ends -= (ends - starts > 1) & CLOSING[words.data[ends - 1]] if len(ends) else 0
    values = words.data.astype(np.uint64) + np.uint64(1)
    doc = np.repeat(np.arange(n), words.counts)
    own = mix(rolling(values, BYTE_BASE[0], starts, ends))
    order = np.argsort(own)
    order = order[np.argsort(doc[order].astype(np.uint16 if n < 65536 else np.int64), kind="stable")]
    new = np.ones(len(order), bool)
    new[1:] = (own[order][1:] != own[order][:-1]) | (doc[order][1:] != doc[order][:-1])
    order = order[new]
    starts, ends, doc, own = starts[order], ends[order], doc[order], own[order]
    columns = np.full((len(HEADS) + 1, len(starts)), -1, np.int32)
    columns[0] = own >> np.uint64(64 - BITS)
    for i, k in enumerate(HEADS, 1):
        long = np.flatnonzero(ends - starts > k)
        columns[i, long] = mix(rolling(values, BYTE_BASE[1], starts[long], starts[long] + k) + np.uint64(k)) >> np.uint64(64 - BITS)
    flat = columns.T.reshape(-1)
    owner = np.repeat(doc, len(HEADS) + 1)[flat >= 0]
    return flat[flat >= 0], np.searchsorted(owner, np.arange(n + 1))


class Machine:
    """Intercept, weights and interaction vectors."""

    def __init__(self, bias: float, weight: np.ndarray, vector: np.ndarray):
        self.bias, self.weight, self.vector = bias, weight, vector

    def scores(self, columns: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margins(columns, bounds)[0], -50, 50)))

    def margins(self, columns: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """bias + sum of weights + sum over pairs of terms of their vectors' products; and the sums of vectors."""
        n = len(bounds) - 1
        out, sums = np.full(n, self.bias), np.zeros((len(self.vector), n))
        full = np.flatnonzero(np.diff(bounds))
        if len(full):
            cut = bounds[:-1][full]
            out[full] += np.add.reduceat(self.weight[columns], cut, dtype=np.float64)
            for f, v in enumerate(self.vector):
                own = v[columns]
                sums[f, full] = np.add.reduceat(own, cut, dtype=np.float64)
                out[full] += 0.5 * (sums[f, full] ** 2 - np.add.reduceat(own * own, cut, dtype=np.float64))
        return out, sums


def blocks(bounds: np.ndarray, size: int = 250) -> Iterator[tuple[int, int]]:
    """Runs of documents that are handled together, so that no array of all terms in long form is made."""
    for a in range(0, len(bounds) - 1, size):
        yield a, min(a + size, len(bounds) - 1)


def presence(columns: np.ndarray, bounds: np.ndarray, label: np.ndarray) -> np.ndarray:
    """In how many documents of label 0 and 1 each column stands."""
    seen = np.zeros((2, 1 << BITS), np.int64)
    for a, b in blocks(bounds):
        doc = np.repeat(np.arange(a, b), np.diff(bounds[a : b + 1]))
        once = np.unique(doc << BITS | columns[bounds[a] : bounds[b]])
        doc, column = once >> BITS, once & (1 << BITS) - 1
        for t in (0, 1):
            seen[t] += np.bincount(column[label[doc] == t], minlength=1 << BITS)
    return seen


def telling(seen: np.ndarray, documents: np.ndarray) -> np.ndarray:
    """Likelihood-ratio statistic of each column's presence in a document against the document's label, from counts of each label's documents."""
    size = documents[:, None].astype(float)
    every = documents.sum()
    total, share = seen.sum(axis=0), size / every
    out = np.zeros(seen.shape[1])
    for part, whole in ((seen, total), (size - seen, every - total)):
        with np.errstate(divide="ignore", invalid="ignore"):
            out += 2 * np.nan_to_num(part * np.log(part / (share * whole)), nan=0, posinf=0, neginf=0).sum(axis=0)
    return out


def fit(columns: np.ndarray, bounds: np.ndarray, label: np.ndarray, prior: float, seed: int = 7) -> Machine:
    """AdaGrad on logistic loss over sampled rows; prior is the share of label 1 among all labelled rows."""
    rng = np.random.default_rng(seed)
    good = telling(presence(columns, bounds, label), np.array([(1 - label).sum(), label.sum()])) >= TELLING
    parts, sizes = [], [0]
    for a, b in blocks(bounds):
        own = columns[bounds[a] : bounds[b]]
        kept = good[own]
        parts.append(own[kept])
        sizes += np.diff(np.concatenate([[0], np.cumsum(kept)])[bounds[a : b + 1] - bounds[a]]).tolist()
    bounds = np.cumsum(sizes)
    used, columns = np.unique(np.concatenate(parts), return_inverse=True)
    size = len(used)
    share = min(max(label.mean(), 1e-6), 1 - 1e-6)
    m = Machine(float(np.log(share / (1 - share))), np.zeros(size), rng.normal(0, 0.003, (FACTORS, size)))
    memory_w, memory_v, memory_b = np.full(size, 1e-4), np.full((FACTORS, size), 1e-4), 1e-4
    lengths = np.diff(bounds)
    for _ in range(EPOCHS if size else 0):
        order = rng.permutation(len(label))
        for i in range(0, len(order), BATCH):
            rows = order[i : i + BATCH]
            n = lengths[rows]
            at = np.arange(n.sum()) + np.repeat(bounds[:-1][rows] - (np.cumsum(n) - n), n)
            own = columns[at]
            cut = np.concatenate([[0], np.cumsum(n)])
            margin, sums = m.margins(own, cut)
            error = (1 / (1 + np.exp(-np.clip(margin, -50, 50))) - label[rows]) / len(rows)
            each = np.repeat(error, n)
            g = np.bincount(own, each, size) + RIDGE * m.weight
            memory_w += g * g
            m.weight -= RATE * g / np.sqrt(memory_w)
            for f in range(FACTORS):
                v = m.vector[f]
                g = np.bincount(own, each * (np.repeat(sums[f], n) - v[own]), size) + 10 * RIDGE * v
                memory_v[f] += g * g
                v -= 0.3 * RATE * g / np.sqrt(memory_v[f])
            gb = error.sum()
            memory_b += gb * gb
            m.bias -= RATE * gb / np.sqrt(memory_b)
    weight, vector = np.zeros(1 << BITS, np.float32), np.zeros((FACTORS, 1 << BITS), np.float32)
    weight[used], vector[:, used] = m.weight, m.vector
    prior = min(max(prior, 1e-6), 1 - 1e-6)
    return Machine(m.bias + float(np.log(prior / (1 - prior)) - np.log(share / (1 - share))), weight, vector)


def train(docs: DataFrame, labels: DataFrame, most: int = MOST) -> Machine | None:
    """A machine for labels (doc_id, toxic), from at most `most` labelled documents of each class."""
    ship(docs.sparkSession)
    usable = labels.where("doc_id is not null and toxic in (0, 1)").select(F.col("doc_id").cast("long"), F.col("toxic").cast("int").alias("toxic"))
    totals = dict(usable.groupBy("toxic").count().collect())
    if not totals:
        return None
    picked = [usable.where(F.col("toxic") == t).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most) for t in sorted(totals)]
    sample = picked[0] if len(picked) == 1 else picked[0].unionByName(picked[1])
    # at most 2 * most rows of two integers: a proven bound
    texts = as_bytes(docs).join(F.broadcast(sample), "doc_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, data, offsets in chunks(batch):
                columns, bounds = terms(data, offsets)
                yield pa.RecordBatch.from_arrays([rows.column("toxic"), rows.column("doc_id"), pa.array([columns[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:])], pa.binary())], names=["toxic", "doc_id", "terms"])

    schema = "toxic int, doc_id long, terms binary"
    staged = Staged(docs.sparkSession, "toxic").write(texts.mapInArrow(run, schema))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, documents = np.zeros((2, 1 << BITS), np.int64), np.zeros(2, np.int64)
        for batch in batches:
            label = batch.column("toxic").to_numpy(zero_copy_only=False).astype(np.int64)
            data, offsets = buffers(batch.column("terms"))
            seen += presence(data[offsets[0] : offsets[-1]].view(np.int32), (offsets - offsets[0]).astype(np.int64) // 4, label)
            documents += np.bincount(label, minlength=2)
        if documents.any():
            yield pa.RecordBatch.from_arrays([pa.array([zlib.compress(seen.tobytes(), 1)], pa.binary()), pa.array([documents.tobytes()], pa.binary())], names=["seen", "documents"])

    seen, documents = np.zeros((2, 1 << BITS), np.int64), np.zeros(2, np.int64)
    for packed, n in staged.mapInArrow(counted, "seen binary, documents binary").toLocalIterator():  # a row from each task, one at a time
        seen += np.frombuffer(zlib.decompress(packed), np.int64).reshape(2, -1)
        documents += np.frombuffer(n, np.int64)
    if not documents.any():
        return None
    # only telling terms reach the driver, so long texts send little
    sent = docs.sparkSession.sparkContext.broadcast(np.packbits(telling(seen, documents) >= TELLING))

    def told(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        good = np.unpackbits(sent.value).astype(bool)
        for batch in batches:
            kept = [t[good[t]].tobytes() for t in (np.frombuffer(x, np.int32) for x in batch.column("terms").to_pylist())]
            yield batch.set_column(2, "terms", pa.array(kept, pa.binary()))

    got = staged.mapInArrow(told, schema).toArrow().combine_chunks()
    got = got.sort_by([("doc_id", "ascending"), ("toxic", "ascending")])
    data, offsets = buffers(got["terms"].combine_chunks())
    bounds = (offsets - offsets[0]).astype(np.int64) // 4
    return fit(data[offsets[0] : offsets[-1]].view(np.int32), bounds, got["toxic"].to_numpy().astype(float), totals.get(1, 0) / sum(totals.values()))


def score(docs: DataFrame, machine: Machine | None, threshold: float = 0.7) -> DataFrame:
    """doc_id, score, predicted of every row."""
    ship(docs.sparkSession)
    if machine is None:
        return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.lit(0.0).alias("score"), F.lit(0).alias("predicted"))
    sent = docs.sparkSession.sparkContext.broadcast(machine)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, data, offsets in chunks(batch):
                p = sent.value.scores(*terms(data, offsets))
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(p), pa.array((p >= threshold).astype(np.int32))], names=["doc_id", "score", "predicted"])

    return as_bytes(docs).mapInArrow(run, "doc_id long, score double, predicted int")


def held_out() -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))


def train_split(docs: DataFrame, labels: DataFrame) -> Machine | None:
    """Fitted on the labelled rows outside the held-out third."""
    return train(docs, labels.where(~held_out()))


def without_toxic(docs: DataFrame, machine: Machine | None, threshold: float = 0.7) -> DataFrame:
    """The rows of docs whose score is under the threshold, columns as they were (whole texts pass through the scorer once)."""
    ship(docs.sparkSession)
    if machine is None:
        return docs
    sent = docs.sparkSession.sparkContext.broadcast(machine)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column("text").cast(pa.binary())
            own = batch.set_column(batch.schema.get_field_index("text"), "text", text)
            for rows, data, offsets in chunks(own):
                good = rows.filter(pa.array(sent.value.scores(*terms(data, offsets)) < threshold))
                yield good.set_column(good.schema.get_field_index("text"), "text", good.column("text").cast(pa.string()))

    return docs.mapInArrow(run, docs.schema)
