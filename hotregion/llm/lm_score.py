"""Log-probabilities of whole texts under a hashed maximum-entropy model, beside a smoothed unigram base.

A token's probability is that of its class given the context times its own within the class. The class softmax has four
features for each class: a constant, the last token's bucket, the one before (skip) and a hash of both; the softmax
within a class has a constant (the token's count) and a hashed pair of last bucket and token. Buckets are the most
frequent tokens, hashes of all others, and the text's beginning. The HOT most frequent tokens have classes of about equal
mass of root counts; all others share the last class, within which they have smoothed counts, so every token of every
text, known or not, has a probability and they add up to one.

Buckets only smooth: beyond them every last token, every pair of last two tokens and every pair of last token and HOT token
that training texts hold has features of its own (lifts), on the classes or on the tokens of a class that follow it there. They
grow with the corpus. Occurrences are dealt over tasks by context, so that a task fits a context's weights on top of what
coarser features say and scores all texts' occurrences of that context; only a text's sums come back.

Training of the bucket features is gradient ascent on context counts gathered from all training texts: each step's gradient is
summed from the tasks that hold the counts. Counts of all tokens are a table; frequent ones travel to the tasks (a fixed bound),
all others are joined.

Defined results: a null or empty text is its end token alone; repeated rows count each; a null doc_id is never held out;
with no training text every token is unknown to both models; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hotregion.llm.shared import Staged, as_bytes, ship
from hotregion.llm.words import Words, chunks, mix

#: Tokens kept by tasks (about 6 MB of arrays, and their two scores); buckets of their own; buckets of hashed tokens; classes; tokens with pair features; hashed contexts.
HOT, OWN, HASHED, CLASSES, PAIRED, CONTEXTS = 1 << 18, 112, 15, 64, 4096, 4096
BUCKETS = OWN + HASHED + 1
BEGIN = BUCKETS - 1
TAIL = CLASSES - 1
STEPS, RIDGE = 10, 8.0
END = b""
#: Distinct tokens that a task counts before it hands them on.
HELD = 200_000
#: One occurrence in a context, as it is dealt. last: bucket (8 bits), token (56); key: bucket of the token before (8; WITHIN: only
#: the last token counts), that token (50), class that follows (6). Frequent tokens stand as ranks, others as hashes above COLD.
DEALT = np.dtype([("last", "<u8"), ("key", "<u8"), ("rank", "<i4"), ("row", "<u4")])
COLD, WITHIN, TRAINED = 1 << 55, 255, 1 << 31
#: What a text (its number within the task that read it) gains.
GAIN = np.dtype([("row", "<u4"), ("lift", "<f8")])
#: Shares of contexts that a task takes one after another; occurrences packed at once; contexts whose probabilities are held at once; features fitted at once.
SHARES, RUN, BLOCK, TOGETHER = 4, 1 << 20, 1 << 16, 1 << 13


def context_hash() -> np.ndarray:
    both = np.arange(BUCKETS * BUCKETS, dtype=np.uint32)
    return ((both * np.uint32(2654435761)) >> np.uint32(20)).astype(np.int64) % CONTEXTS


def count_tokens(texts: DataFrame) -> DataFrame:
    """(word, c): how often each token stands in these texts, ends included, added up within tasks first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(list(seen.keys()), pa.binary()), pa.array(list(seen.values()), pa.int64())], names=["word", "c"])

        for batch in batches:
            for text in batch.column("text").to_pylist():
                seen[END] += 1
                if text:
                    seen.update(text.lower().split())
                if len(seen) > HELD:
                    yield out()
                    seen.clear()
        if seen:
            yield out()

    return texts.select("text").mapInArrow(run, "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


def hashes_of(words: list[bytes]) -> np.ndarray:
    """The 64-bit hash of each word, as Words gives it within texts; the end token has 0."""
    out = np.zeros(len(words), np.uint64)
    full = np.array([len(w) > 0 for w in words], bool)
    ends = np.cumsum([0, *map(len, words)])
    out[full] = Words(np.frombuffer(b"".join(words), np.uint8), ends).hashes()
    return out


class Vocabulary:
    """The HOT most frequent tokens, by rank, with counts, buckets and classes; tasks find them by 64-bit hashes in a sorted array."""

    def __init__(self, words: list[bytes], counts: np.ndarray, total: int, distinct: int):
        self.counts, self.total, self.distinct = counts, total, distinct
        mass = np.cumsum(np.sqrt(counts)) if len(words) else np.zeros(0)
        self.classes = np.minimum((mass / (mass[-1] if len(mass) else 1) * TAIL).astype(np.int64), TAIL - 1).astype(np.int8)
        self.buckets = np.array([r if r < OWN else bucket_of(w) for r, w in enumerate(words)], np.uint8)
        self.tail_total = total - int(counts.sum())
        self.tail_distinct = distinct - len(words)
        keys = hashes_of(words)
        self.end = words.index(END) if END in words else -1
        self.order = np.argsort(keys).astype(np.int32)
        self.keys = keys[self.order]

    def __len__(self) -> int:
        return len(self.counts)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """Ranks of words by their hashes, -1 where not hot."""
        if not len(self):
            return np.full(len(hashes), -1, np.int64)
        at = np.minimum(np.searchsorted(self.keys, hashes), len(self) - 1)
        return np.where(self.keys[at] == hashes, self.order[at], -1).astype(np.int64)


def bucket_of(word: bytes) -> int:
    return OWN + zlib.crc32(word) % HASHED


def contexts(v: Vocabulary, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, list[bytes], np.ndarray]:
    """Tokens of a run of texts, an end after each: bounds of texts, ranks (-1: not hot), buckets of the last token and of the one before it, places and bytes of tokens that aren't hot, and numbers of all tokens (ranks, or hashes from COLD on)."""
    words = Words(data, offsets, lower=True)
    bounds = np.concatenate([[0], np.cumsum(words.counts + 1)])
    doc = np.repeat(np.arange(len(words.counts)), words.counts)
    rank = np.full(bounds[-1], v.end, np.int64)
    hashes = words.hashes()
    rank[np.arange(len(doc)) + doc] = v.find(hashes)
    bucket = v.buckets[rank].astype(np.int64) if len(v) else np.zeros(len(rank), np.int64)
    cold = np.flatnonzero(rank < 0)
    number = np.full(len(rank), -1, np.int64)
    number[np.arange(len(doc)) + doc] = np.arange(len(doc))
    raw = words.data.tobytes()
    names = [raw[words.starts[i] : words.ends[i]] if i >= 0 else END for i in number[cold].tolist()]
    if len(cold):
        bucket[cold] = [bucket_of(w) for w in names]
    before, skip = np.full(len(rank), BEGIN), np.full(len(rank), BEGIN)
    before[1:], skip[2:] = bucket[:-1], bucket[:-2]
    before[bounds[:-1]] = skip[bounds[:-1]] = BEGIN
    second = bounds[:-1] + 1
    skip[second[second < bounds[1:]]] = BEGIN
    token = rank.astype(np.uint64)
    token[cold] = np.where(number[cold] >= 0, hashes[number[cold]] >> np.uint64(9), 0) | np.uint64(COLD) if len(hashes) else np.uint64(COLD)
    return bounds, rank, before, skip, cold, names, token


def _summed(partials: DataFrame, size: int, tasks: int, kind: type) -> np.ndarray:
    """Sum of equally long vectors, added up in up to eight tasks first."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, any_row = np.zeros(size, kind), False
        for b in batches:
            for x in b.column(0).to_pylist():
                total += np.frombuffer(zlib.decompress(x), kind)
                any_row = True
        if any_row:
            yield pa.RecordBatch.from_arrays([pa.array([zlib.compress(total.tobytes(), 1)], pa.binary())], names=["v"])

    out = np.zeros(size, kind)
    for (x,) in partials.repartition(min(tasks, 8)).mapInArrow(add, "v binary").toLocalIterator():
        out += np.frombuffer(zlib.decompress(x), kind)
    return out


def count_contexts(texts: DataFrame, vocabulary, tasks: int) -> tuple[np.ndarray, np.ndarray]:
    """How often each class follows each pair of buckets, and each frequent token each bucket, over these texts."""
    cells = BUCKETS * BUCKETS * CLASSES
    size = cells + BUCKETS * PAIRED

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary.value
        total, held, n = np.zeros(size, np.int64), [], 0
        for batch in batches:
            for _, data, offsets in chunks(batch):
                _, rank, before, skip, *_ = contexts(v, data, offsets)
                kind = np.where(rank >= 0, v.classes[rank] if len(v) else TAIL, TAIL)
                held.append((before * BUCKETS + skip) * CLASSES + kind)
                often = np.flatnonzero((rank >= 0) & (rank < PAIRED))
                held.append(cells + before[often] * PAIRED + rank[often])
                n += 2 * len(rank)
                if n > 1_000_000:
                    total += np.bincount(np.concatenate(held), minlength=size)
                    held, n = [], 0
        if n:
            total += np.bincount(np.concatenate(held), minlength=size)
        if total.any():
            yield pa.RecordBatch.from_arrays([pa.array([zlib.compress(total.tobytes(), 1)], pa.binary())], names=["v"])

    both = _summed(texts.select("text").mapInArrow(run, "v binary"), size, tasks, np.int64)
    return both[:cells].reshape(BUCKETS * BUCKETS, CLASSES), both[cells:].reshape(BUCKETS, PAIRED)


def _log_softmax(x: np.ndarray) -> np.ndarray:
    x = x - x.max(axis=-1, keepdims=True)
    return x - np.log(np.exp(x).sum(axis=-1, keepdims=True))


class ClassModel:
    """Weights of the class softmax: constant, last bucket, bucket before it, hash of both."""

    def __init__(self, counts: np.ndarray):
        self.weights = [np.log(counts.sum(axis=0) + 1.0)[None], *(np.zeros((n, CLASSES)) for n in (BUCKETS, BUCKETS, CONTEXTS))]

    @staticmethod
    def features(rows: np.ndarray, hashed: np.ndarray) -> tuple[np.ndarray, ...]:
        return np.zeros(len(rows), np.int64), rows // BUCKETS, rows % BUCKETS, hashed[rows]

    def log_probabilities(self, rows: np.ndarray, hashed: np.ndarray) -> np.ndarray:
        return _log_softmax(sum(w[f] for w, f in zip(self.weights, self.features(rows, hashed))))


def fit_classes(spark, counts: np.ndarray, tasks: int) -> ClassModel:
    """Steps of damped, diagonally scaled gradient ascent; each task holds some contexts' counts and returns their part of the gradient."""
    hashed = context_hash()
    model = ClassModel(counts)
    met = np.flatnonzero(counts.sum(axis=1))
    parts = [p for p in np.array_split(met, max(1, min(tasks, 12))) if len(p)]
    rows = [(p.astype(np.int64).tobytes(), zlib.compress(counts[p].astype(np.int64).tobytes(), 1)) for p in parts]
    if not rows:
        return model
    held = spark.createDataFrame(rows, "contexts binary, counts binary").repartition(len(rows)).persist()
    sizes = [w.size for w in model.weights]
    for _ in range(STEPS):
        sent = spark.sparkContext.broadcast(model)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for where, packed in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                    at = np.frombuffer(where, np.int64)
                    seen = np.frombuffer(zlib.decompress(packed), np.int64).reshape(-1, CLASSES)
                    expected = np.exp(sent.value.log_probabilities(at, hashed)) * seen.sum(axis=1, keepdims=True)
                    out = []
                    for w, f in zip(sent.value.weights, sent.value.features(at, hashed)):
                        for what in (seen - expected, expected):
                            sums = np.zeros(w.shape)
                            np.add.at(sums, f, what)
                            out.append(sums.ravel())
                    yield pa.RecordBatch.from_arrays([pa.array([zlib.compress(np.concatenate(out).tobytes(), 1)], pa.binary())], names=["v"])

        total = _summed(held.mapInArrow(run, "v binary"), 2 * sum(sizes), tasks, np.float64)
        at = 0
        for w in model.weights:
            gradient, expected = (total[at + i * w.size : at + (i + 1) * w.size].reshape(w.shape) for i in (0, 1))
            w += np.clip((gradient - RIDGE * w) / (expected + RIDGE) / 2, -1, 1)
            at += 2 * w.size
        sent.unpersist()
    held.unpersist()
    return model


def fit_pairs(counts: np.ndarray, of_class: np.ndarray, v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """Natural log-probability of each frequent token within its class after each bucket, and the log of each class's mass there.

    counts: tokens after buckets; of_class: classes after buckets. Every bucket's weights stand alone, so they are fitted side by side.
    """
    n = min(PAIRED, len(v))
    kind, base = v.classes[:n], np.log(v.counts[:n].astype(float)) if n else np.zeros(0)
    rest = np.bincount(v.classes[n:], v.counts[n:], TAIL) if len(v) > n else np.zeros(TAIL)
    weight = np.zeros((BUCKETS, n))
    member = np.zeros((n, TAIL))
    member[np.arange(n), kind] = 1
    for step in range(STEPS + 1):
        mass = np.exp(base + weight) @ member + rest
        mass[mass == 0] = 1
        inside = base + weight - np.log(mass)[:, kind]
        if step < STEPS:
            expected = np.exp(inside) * of_class[:, :TAIL][:, kind]
            weight += np.clip((counts[:, :n] - expected - RIDGE * weight) / (expected + RIDGE), -1, 1)
    return inside, np.log(mass)


def own(bucket: np.ndarray) -> np.ndarray:
    """Whether a bucket stands for one token, or for the text's beginning."""
    return (bucket < OWN) | (bucket == BEGIN)


def changes(*sorted_keys: np.ndarray) -> np.ndarray:
    """Numbers from 0 on of runs of equal keys."""
    new = np.zeros(len(sorted_keys[0]), bool)
    for k in sorted_keys:
        new[1:] |= k[1:] != k[:-1]
    return np.cumsum(new)


def fit_features(p: np.ndarray, counts: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Weights of features, one for each outcome of a context, and the log of each context's norm; outcomes never counted keep 0.

    p: the outcome's probability so far; group: its context, ascending. A context's other outcomes only matter by their sum.
    """
    weight, norm = np.zeros(len(p)), np.ones(int(group.max()) + 1 if len(group) else 0)
    met = np.flatnonzero(counts > 0)  # all others add nothing to norms
    ends = np.flatnonzero(np.diff(group[met], append=-1)) + 1
    done = 0
    while done < len(met):
        upto = int(ends[min(np.searchsorted(ends, done + TOGETHER), len(ends) - 1)])  # whole contexts
        at = met[done:upto]
        q, seen, of = p[at], counts[at], changes(group[at])
        starts = np.flatnonzero(np.diff(of, prepend=-1))
        mass, w, lifted = np.add.reduceat(seen, starts), np.zeros(len(at)), q
        for step in range(STEPS + 1):
            total = np.maximum(1 + np.add.reduceat(lifted - q, starts), 1e-12)
            if step < STEPS:
                expected = (mass / total)[of] * lifted
                w += np.clip((seen - expected - RIDGE * w) / (expected + RIDGE), -1, 1)
                lifted = q * np.exp(w)
        weight[at], norm[group[at[starts]]] = w, total
        done = upto
    return weight, np.log(norm)


def fit_last(p: np.ndarray, mass: np.ndarray, group: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """As fit_features for last tokens, whose classes have other probabilities p after each bucket before: weights by token, norms by row of p.

    group: each row's token, ascending without gaps; mass: how often training texts have it; counts: classes after tokens.
    Tokens of as many rows are fitted side by side, as stacks of small matrices.
    """
    size = np.bincount(group)
    first, order = np.cumsum(size) - size, np.argsort(size, kind="stable")
    weight, norm = np.zeros(counts.shape), np.ones(len(p))
    done = 0
    while done < len(order):
        n = int(size[order[done]])
        upto = min(int(np.searchsorted(size[order], n, side="right")), done + max(1, TOGETHER // 2 // n))
        tokens = order[done:upto]
        rows = first[tokens][:, None] + np.arange(n)
        q, m, seen = p[rows], mass[rows], counts[tokens].ravel()
        at = np.flatnonzero(seen > 0)
        seen, w, lifted = seen[at], np.zeros(len(at)), np.ones(len(at))
        more = np.zeros(len(tokens) * CLASSES, p.dtype)
        for step in range(STEPS + 1):
            more[at] = lifted - 1
            total = np.maximum(1 + (q @ more.reshape(-1, CLASSES, 1))[:, :, 0], 1e-12)
            if step < STEPS:
                expected = ((m / total).astype(p.dtype)[:, None] @ q).ravel()[at] * lifted
                w += np.clip((seen - expected - RIDGE * w) / (expected + RIDGE), -1, 1)
                lifted = np.exp(w)
        own_weight = np.zeros(len(tokens) * CLASSES)
        own_weight[at] = w
        weight[tokens], norm[rows] = own_weight.reshape(-1, CLASSES), total
        done = upto
    return weight, np.log(norm)


def lift_own(log_p: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Natural log-probabilities of classes after pairs of buckets, with features for each pair of tokens that have buckets of their own."""
    rows = np.arange(BUCKETS * BUCKETS)
    at = np.flatnonzero(own(rows // BUCKETS) & own(rows % BUCKETS))
    group = np.repeat(np.arange(len(at)), CLASSES)
    weight, norm = fit_features(np.exp(log_p[at]).ravel(), counts[at].ravel(), group)
    out = log_p.copy()
    out[at] += weight.reshape(-1, CLASSES) - norm[:, None]
    return out


def lifts(model: Model, x: np.ndarray) -> np.ndarray:
    """What features of tokens and pairs of tokens add to the natural log-probability of each of these occurrences (DEALT).

    x holds all occurrences of its last tokens, or, of a last token with a bucket of its own, those after one token before or (WITHIN) of one class.
    """
    total = np.zeros(len(x))
    last_bucket = (x["last"] >> np.uint64(56)).astype(np.int64)
    bucket = (x["key"] >> np.uint64(56)).astype(np.int64)
    kind = (x["key"] & np.uint64(63)).astype(np.int64)
    trained = (x["row"] >= TRAINED).astype(float)
    log_10 = np.log(10)

    at = np.flatnonzero(bucket != WITHIN)
    at = at[np.lexsort((x["key"][at], x["last"][at]))]
    last, key, c, seen = x["last"][at], x["key"][at], kind[at], trained[at]
    rows = last_bucket[at] * BUCKETS + bucket[at]
    so_far = model.classes[rows, c].astype(np.float64) * log_10
    lift = np.zeros(len(at))
    shared = np.flatnonzero(~own(last_bucket[at]))
    if len(shared):
        token, context = changes(last[shared]), changes(last[shared], rows[shared])
        first = np.flatnonzero(np.diff(context, prepend=-1))
        ends = np.flatnonzero(np.diff(token[first], append=-1)) + 1  # contexts of whole tokens
        done = 0
        while done < len(first):
            k = np.searchsorted(ends, done + BLOCK, side="right")
            upto = int(ends[k - 1]) if k and ends[k - 1] > done else int(ends[k])
            a, b = first[done], first[upto] if upto < len(first) else len(shared)
            mine, t, r = shared[a:b], token[a:b] - token[a], context[a:b] - done
            p = np.exp(model.classes[rows[shared[first[done:upto]]]] * np.float32(log_10))
            counts = np.bincount(t * CLASSES + c[mine], seen[mine], (t[-1] + 1) * CLASSES).reshape(-1, CLASSES)
            weight, norm = fit_last(p, np.bincount(r, seen[mine], upto - done), token[first[done:upto]] - token[a], counts)
            lift[mine] = weight[t, c[mine]] - norm[r]
            done = upto
    if len(at):
        pair, feature = changes(last, key >> np.uint64(6)), changes(last, key)
        first = np.flatnonzero(np.diff(feature, prepend=-1))
        weight, norm = fit_features(np.exp(so_far + lift)[first], np.bincount(feature, seen), pair[first])
        total[at] = lift + weight[feature] - norm[pair]

    at = np.flatnonzero((x["rank"] >= 0) & ((bucket == WITHIN) | ~own(last_bucket)))
    at = at[np.lexsort((x["rank"][at], x["last"][at]))]
    if len(at):
        last, rank = x["last"][at], x["rank"][at]
        context, feature = changes(last, kind[at]), changes(last, rank)
        first = np.flatnonzero(np.diff(feature, prepend=-1))
        p = 10 ** model.within(rank[first], last_bucket[at[first]], kind[at[first]])
        weight, norm = fit_features(p, np.bincount(feature, trained[at]), context[first])
        total[at] += weight[feature] - norm[context]
    return total


class Model:
    """Tables of base-10 log-probabilities, ready for lookups."""

    def __init__(self, v: Vocabulary, classes: ClassModel, counts: np.ndarray, inside: np.ndarray, mass: np.ndarray):
        self.v = v
        self.classes = (lift_own(classes.log_probabilities(np.arange(BUCKETS * BUCKETS), context_hash()), counts) / np.log(10)).astype(np.float32)
        self.inside = (inside / np.log(10)).astype(np.float32)
        self.mass = (mass / np.log(10)).astype(np.float32)
        self.count = np.log10(np.maximum(v.counts, 1).astype(float))
        self.base = np.log10((v.counts + 1.0) / (v.total + 1.0 * (v.distinct + 1)))

    def hot(self, rank: np.ndarray, before: np.ndarray, skip: np.ndarray) -> np.ndarray:
        """For each token the class's part; for hot ones, also the part within it."""
        known = np.flatnonzero(rank >= 0)
        kind = np.full(len(rank), TAIL)
        kind[known] = self.v.classes[rank[known]]
        out = self.classes[before * BUCKETS + skip, kind].astype(np.float64)
        out[known] += self.within(rank[known], before[known], kind[known])
        return out

    def within(self, rank: np.ndarray, before: np.ndarray, kind: np.ndarray) -> np.ndarray:
        """Of hot tokens, the part within their class."""
        out = self.count[rank] - self.mass[before, kind]
        often = np.flatnonzero(rank < PAIRED)
        out[often] = self.inside[before[often], rank[often]]
        return out

    def occurrences(self, rank: np.ndarray, before: np.ndarray, skip: np.ndarray, token: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Occurrences that lifts is to see (DEALT), and hashes of the contexts that must meet in a task."""
        kind = np.where(rank >= 0, self.v.classes[rank] if len(self.v) else TAIL, TAIL).astype(np.uint64)
        last, two = np.zeros(len(rank), np.uint64), np.zeros(len(rank), np.uint64)
        last[1:], two[2:] = token[:-1], token[:-2]
        last[before == BEGIN] = two[skip == BEGIN] = 0
        x = np.empty(len(rank), DEALT)
        two = np.where(two >= COLD, two & np.uint64((1 << 49) - 1) | np.uint64(1 << 49), two)
        x["last"] = before.astype(np.uint64) << np.uint64(56) | last
        x["key"] = skip.astype(np.uint64) << np.uint64(56) | two << np.uint64(6) | kind
        x["rank"], x["row"] = rank, row
        single = own(before)
        met = np.where(single, x["last"] * np.uint64(0x9E3779B97F4A7C15) ^ x["key"] >> np.uint64(6), x["last"])
        pairs = np.flatnonzero(~(single & own(skip)))
        # Pairs of such a last token and a token below PAIRED have features already, so classes of those alone stay as they are.
        least = self.v.classes[PAIRED] if len(self.v) > PAIRED else TAIL
        inner = np.flatnonzero(single & (kind >= least) & (rank >= 0))
        more = x[inner]
        more["key"] = np.uint64(WITHIN << 56) | kind[inner]
        return np.concatenate([x[pairs], more]), mix(np.concatenate([met[pairs], x["last"][inner] + kind[inner] + np.uint64(1)]))


def pack(x: np.ndarray) -> bytes:
    return pa.compress(np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T).tobytes(), codec="zstd", asbytes=True)


def unpack(packed: bytes, n: int, kind: np.dtype = DEALT) -> np.ndarray:
    raw = pa.decompress(packed, n * kind.itemsize, codec="zstd", asbytes=True)
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(kind.itemsize, n).T).reshape(-1).view(kind)


SCORED = "row long, doc_id long, held_out boolean, n_tokens long, n_hot long, base double, score double, tail array<struct<word:binary,n:int>>"
WORD_N = pa.struct([("word", pa.binary()), ("n", pa.int32())])


NAMES = [c.split()[0] for c in SCORED.split(", ")[:7]] + ["tail"]
PACKED, SHARE = "n long, packed binary", "share int"
ARROW = [pa.field("row", pa.int64()), pa.field("doc_id", pa.int64()), pa.field("held_out", pa.bool_()), pa.field("n_tokens", pa.int64()), pa.field("n_hot", pa.int64()), pa.field("base", pa.float64()), pa.field("score", pa.float64()), pa.field("tail", pa.list_(WORD_N)), pa.field("n", pa.int64()), pa.field("packed", pa.binary())]


def padded(columns: dict[str, pa.Array], n: int, like: pa.Schema) -> pa.RecordBatch:
    """A batch with these columns and nulls for all others."""
    return pa.RecordBatch.from_arrays([columns.get(f.name, pa.nulls(n, f.type)) for f in like], names=like.names)


def score_hot(docs: DataFrame, sent, shares: int) -> DataFrame:
    """Each text's sums over hot tokens, and its other tokens with their numbers; between them rows of packed occurrences for each share of contexts."""
    kinds = pa.schema([*ARROW, pa.field("share", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = sent.value
        row = begin = TaskContext.get().partitionId() << 40
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def out() -> pa.RecordBatch:
            x = np.concatenate([a for a, _ in held])
            share = np.concatenate([b for _, b in held])
            order = np.argsort(share, kind="stable")
            x, share = x[order], share[order]
            cut = np.flatnonzero(np.diff(share, prepend=-1))
            parts = np.split(x, cut[1:])
            held.clear()
            return padded({"row": pa.array(np.full(len(cut), begin)), "share": pa.array(share[cut], pa.int32()), "n": pa.array([len(q) for q in parts], pa.int64()), "packed": pa.array([pack(q) for q in parts], pa.binary())}, len(cut), kinds)

        for batch in batches:
            for rows, data, offsets in chunks(batch):
                bounds, rank, before, skip, cold, names, token = contexts(model.v, data, offsets)
                at, known = bounds[:-1], rank >= 0
                base = np.zeros(len(rank))
                base[known] = model.base[rank[known]]
                words_flat, n_flat, ends = [], [], [0]
                upto = np.searchsorted(cold, bounds).tolist()
                for a, b in zip(upto[:-1], upto[1:]):
                    tail = Counter(names[a:b])
                    words_flat.extend(tail.keys())
                    n_flat.extend(tail.values())
                    ends.append(len(words_flat))
                tails = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.StructArray.from_arrays([pa.array(words_flat, pa.binary()), pa.array(n_flat, pa.int32())], fields=list(WORD_N)))
                sums = (pa.array(np.add.reduceat(x, at)) for x in (known.astype(np.int64), base, model.hot(rank, before, skip)))
                own_rows = row + np.arange(len(at))
                columns = [pa.array(own_rows), rows.column("doc_id"), rows.column("held_out"), pa.array(np.diff(bounds)), *sums, tails]
                yield padded(dict(zip(NAMES, columns)) | {"share": pa.array(own_rows % shares, pa.int32())}, len(at), kinds)
                marks = own_rows - begin + np.where(rows.column("held_out").to_numpy(zero_copy_only=False), 0, TRAINED)
                x, met = model.occurrences(rank, before, skip, token, np.repeat(marks, np.diff(bounds)))
                if len(x):
                    held.append((x, (met % np.uint64(shares)).astype(np.int64)))
                row += len(at)
                if sum(len(a) for a, _ in held) > RUN:
                    yield out()
        if held:
            yield out()

    return docs.mapInArrow(run, f"{SCORED}, {PACKED}, {SHARE}")


def added(rows: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows, ascending, and the sums of their values."""
    of, place = np.unique(rows, return_inverse=True)
    return of, np.bincount(place, values, len(of))


def gains(packed: DataFrame, tasks: int) -> DataFrame:
    """(row, lift): each text's sum over all shares; a task adds up the texts that one task read."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for begin, n, x in zip(*(batch.column(c).to_pylist() for c in ("row", "n", "packed"))):
                gain = unpack(x, n, GAIN)
                have, size = sums.get(begin, np.zeros(0)), int(gain["row"].max()) + 1
                if len(have) < size:
                    have = np.concatenate([have, np.zeros(size - len(have))])
                have[gain["row"]] += gain["lift"]
                sums[begin] = have
        for begin, have in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array(begin + np.arange(len(have))), pa.array(have)], names=["row", "lift"])

    return packed.select("row", "n", "packed").repartition(tasks, "row").mapInArrow(run, "row long, lift double")


def settle(dealt: DataFrame, sent) -> DataFrame:
    """Texts as they come, and what lifts adds (base 10) to texts in this task's shares of contexts, packed by the task that read them."""
    kinds = pa.schema(ARROW)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple[int, int, bytes]]] = {}
        for batch in batches:
            full = batch.column("packed").is_valid()
            texts = batch.filter(pc.invert(full))
            if texts.num_rows:
                yield padded({c: texts.column(c) for c in NAMES}, texts.num_rows, kinds)
            packs = batch.filter(full)
            for share, row, n, x in zip(*(packs.column(c).to_pylist() for c in ("share", "row", "n", "packed"))):
                held.setdefault(share, []).append((row, n, x))
        gained: list[tuple[np.ndarray, np.ndarray]] = []
        for share in list(held):
            parts = held.pop(share)
            x = np.concatenate([unpack(q, n) for _, n, q in parts])
            rows = np.repeat(np.array([r for r, _, _ in parts]), [n for _, n, _ in parts]) + (x["row"] & np.uint32(TRAINED - 1))
            gained.append(added(rows, lifts(sent.value, x) / np.log(10)))
        if gained:
            rows, sums = added(*(np.concatenate(z) for z in zip(*gained)))
            begins = rows >> 40 << 40
            cut = np.flatnonzero(np.diff(begins, prepend=-1))
            parts = np.split(np.rec.fromarrays([(rows - begins).astype(np.uint32), sums], dtype=GAIN).view(np.ndarray), cut[1:])
            yield padded({"row": pa.array(begins[cut]), "n": pa.array([len(q) for q in parts], pa.int64()), "packed": pa.array([pack(q) for q in parts], pa.binary())}, len(cut), kinds)

    return dealt.mapInArrow(run, f"{SCORED}, {PACKED}")


def held_out() -> F.Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2, F.lit(False))


def score(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row; training on rows that aren't held out."""
    spark = docs.sparkSession
    ship(spark)
    staged = Staged(spark, "lm")
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    texts = as_bytes(docs).withColumn("held_out", held_out())
    training = texts.where("not held_out").select("text")
    counts = staged.write(count_tokens(training))
    total, distinct = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    top = counts.orderBy(F.desc("c"), "word").limit(HOT).toArrow()
    v = Vocabulary(top["word"].to_pylist(), top["c"].to_numpy().astype(np.int64), total, distinct)
    seen, pairs = count_contexts(training, spark.sparkContext.broadcast(v), tasks)
    classes = fit_classes(spark, seen, tasks)
    model = Model(v, classes, seen, *fit_pairs(pairs, seen.reshape(BUCKETS, BUCKETS, CLASSES).sum(axis=1), v))
    sent = spark.sparkContext.broadcast(model)
    dealt = score_hot(texts, sent, tasks * SHARES).repartitionById(tasks, (F.col("share") % tasks).cast("int"))
    both = staged.write(settle(dealt, sent))
    hot = both.where("packed is null").drop("n", "packed")
    lifted = gains(both.where("packed is not null"), tasks)
    tail = hot.select("row", F.explode("tail").alias("t")).select("row", "t.word", "t.n")
    base_room, tail_room = float(total + distinct + 1), float(v.tail_total + v.tail_distinct + 1)
    met = tail.join(counts, "word", "left").select("row", "n", F.coalesce("c", F.lit(0)).alias("c"))
    sums = met.groupBy("row").agg(
        F.sum(F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("known"),
        F.sum(F.col("n") * F.log10((F.col("c") + 1) / F.lit(base_room))).alias("b"),
        F.sum(F.col("n") * F.log10((F.col("c") + 1) / F.lit(tail_room))).alias("s"),
    )
    out = hot.drop("tail").join(sums, "row", "left").join(lifted, "row", "left")
    add = lambda a, b: F.col(a) + F.coalesce(b, F.lit(0))
    return out.select("doc_id", "held_out", "n_tokens", add("n_hot", "known").cast("long").alias("n_known"), F.lit(total).cast("long").alias("train_tokens"), add("base", "b").alias("base_score"), (add("score", "s") + F.coalesce("lift", F.lit(0.0))).alias("score"))
