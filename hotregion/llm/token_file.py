"""A binary file format for token ids: canonical length-limited Huffman codes in blocks that decode alone.

The file is a Parquet folder in which a `table` row holds the code length of every id (from counts over all ids; lengths
alone fix a canonical code), and each `block` row holds the codes of a run of whole documents in ascending doc_id order,
the bit offset of every STEP-th id, and a directory of the documents. Decoding reads STEP ids from all offsets at once
through one table of 2**LIMIT entries, so it is vectorised across a block.

Defined results: a null text is empty, and an empty document is its end id; documents with equal doc_ids stand in any
order among themselves; a null doc_id comes first; an empty table gives a file with no block. One document's ids must fit
a worker's memory (about 40 bytes an id).
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hotregion.llm.shared import Staged, as_bytes, ship
from hotregion.llm.tokens import WORD_BPE, encoder
from hotregion.llm.words import chunks

#: Pieces that a worker keeps while it tokenises (about 200 MB).
KEPT_PIECES = 1_200_000
LIMIT = 16
STEP = 128
BLOCK = 1 << 18

TOKENS = "doc_id long, n long, ids binary, counts binary"
BLOCKS = "part int, block int, first long, n long, payload binary, offsets binary, doc_ids array<long>, doc_tokens array<long>"
NO_COUNTS = zlib.compress(np.zeros(0, np.int64).tobytes())


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Optimal code lengths of at most limit bits by package-merge; ids that never occur get none (0)."""
    used = np.flatnonzero(counts)
    out = np.zeros(len(counts), np.uint8)
    n = len(used)
    if n <= 1:
        out[used] = 1
        return out
    if n > 1 << limit:
        raise ValueError(f"{n} symbols don't fit codes of {limit} bits")
    order = np.argsort(counts[used], kind="stable")
    weight = counts[used][order].astype(np.float64)
    # A level's list is the symbols merged with the pairs of the level below; only which entries are symbols is kept.
    levels: list[np.ndarray] = []
    current, is_symbol = weight, np.ones(n, bool)
    levels.append(is_symbol)
    for _ in range(limit - 1):
        pairs = current[: len(current) // 2 * 2].reshape(-1, 2).sum(axis=1)
        both = np.concatenate([weight, pairs])
        at = np.argsort(both, kind="stable")
        current, is_symbol = both[at], at < n
        levels.append(is_symbol)
    take = 2 * n - 2
    lengths = np.zeros(n, np.uint8)
    for is_symbol in reversed(levels):
        symbols = int(is_symbol[:take].sum())
        lengths[:symbols] += 1
        take = 2 * (take - symbols)
    out[used[order]] = lengths
    return out


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Codes by ascending length, then id."""
    codes = np.zeros(len(lengths), np.uint32)
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    if len(order):
        size = lengths[order].astype(np.int64)
        room = np.concatenate([[0], np.cumsum(1 << (LIMIT - size))[:-1]])
        codes[order] = room >> (LIMIT - size)
    return codes


def decode_table(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For every LIMIT-bit prefix: the id, and the length of its code."""
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    times = 1 << (LIMIT - lengths[order].astype(np.int64))
    ids, size = np.zeros(1 << LIMIT, np.uint16), np.ones(1 << LIMIT, np.uint8)
    n = int(times.sum())
    ids[:n], size[:n] = np.repeat(order, times), np.repeat(lengths[order], times)
    return ids, size


def encode_block(ids: np.ndarray, codes: np.ndarray, lengths: np.ndarray) -> tuple[bytes, np.ndarray]:
    """The bits of these ids, padded for reading ahead, and the bit offset of every STEP-th."""
    size = lengths[ids].astype(np.int64)
    ends = np.cumsum(size)
    at = ends - size
    shifted = codes[ids].astype(np.int64) << (24 - (at & 7) - size)  # up to 16 bits within three bytes
    byte = at >> 3
    n = int(ends[-1] >> 3) + 4 if len(ids) else 4
    out = np.zeros(n, np.int64)
    for k in range(3):
        part = np.bincount(byte + k, weights=(shifted >> (16 - 8 * k)) & 255, minlength=n)
        out += part[:n].astype(np.int64)
    return out.astype(np.uint8).tobytes(), at[::STEP].astype(np.uint32)


def decode_block(payload: bytes, offsets: np.ndarray, n: int, table: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    ids, size = table
    raw = np.frombuffer(payload, np.uint8).astype(np.uint32)
    three = np.zeros(len(raw) + 1, np.uint32)
    three[: len(raw) - 2] = raw[:-2] << 16 | raw[1:-1] << 8 | raw[2:]
    at = offsets.astype(np.int64)
    most = (len(raw) - 3) * 8
    out = np.empty((STEP, len(at)), np.uint16)
    for k in range(STEP):
        peek = (three[at >> 3] >> (8 - (at & 7)).astype(np.uint32)) & 0xFFFF
        out[k] = ids[peek]
        at += size[peek]
        np.minimum(at, most, out=at)  # the last run may end early
    return out.T.reshape(-1)[:n]


def _tokenised(docs: DataFrame, tokenizer: str, end_id: int, vocabulary: int) -> DataFrame:
    """ids of every document as 16-bit integers; each task's last row has its counts of ids instead."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(vocabulary, np.int64)
        for batch in batches:
            for rows, _, _ in chunks(batch):
                ids, cuts = encoder(tokenizer, KEPT_PIECES).encode([t or b"" for t in rows.column("text").to_pylist()])
                counts += np.bincount(ids, minlength=vocabulary)
                counts[end_id] += rows.num_rows
                ids = ids.astype("<u2")
                end = np.array([end_id], "<u2").tobytes()
                own = [ids[a:b].tobytes() + end for a, b in zip(cuts[:-1], cuts[1:])]
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(np.diff(cuts) + 1), pa.array(own, pa.binary()), pa.nulls(rows.num_rows, pa.binary())], names=["doc_id", "n", "ids", "counts"])
        if counts.any():
            yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.array([0], pa.int64()), pa.nulls(1, pa.binary()), pa.array([zlib.compress(counts.tobytes())], pa.binary())], names=["doc_id", "n", "ids", "counts"])

    return as_bytes(docs).mapInArrow(run, TOKENS)


def _total(partials: DataFrame, tasks: int, vocabulary: int) -> np.ndarray:
    """Sum of partial counts, added up in tasks; the driver gets at most 16 rows of a vocabulary's size."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(vocabulary, np.int64)
        for b in batches:
            for x in b.column(0).to_pylist():
                total += np.frombuffer(zlib.decompress(x), np.int64)
        if total.any():
            yield pa.RecordBatch.from_arrays([pa.array([zlib.compress(total.tobytes())], pa.binary())], names=["counts"])

    out = np.zeros(vocabulary, np.int64)
    for (x,) in partials.select("counts").repartition(min(tasks, 16)).mapInArrow(add, "counts binary").collect():
        out += np.frombuffer(zlib.decompress(x), np.int64)
    return out


def write(docs: DataFrame, staged: Staged, tokenizer: str = WORD_BPE, end_id: int = 1, vocabulary: int = 49408) -> tuple[DataFrame, bytes]:
    """Tokenise docs, count all ids, write blocks in ascending doc_id order; the file's blocks, and its table of code lengths."""
    spark = docs.sparkSession
    ship(spark)
    if vocabulary > 1 << 16:
        raise ValueError("ids are stored as 16-bit integers")
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    tokens = staged.write(_tokenised(docs, tokenizer, end_id, vocabulary))
    lengths = code_lengths(_total(tokens.where("counts is not null"), tasks, vocabulary))
    sent = spark.sparkContext.broadcast(lengths.tobytes())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size = np.frombuffer(sent.value, np.uint8)
        codes = canonical(size)
        part, block, first = TaskContext.get().partitionId(), 0, 0
        held: list[tuple] = []
        waiting = 0

        def coded() -> pa.RecordBatch:
            nonlocal block, first, held, waiting
            ids = np.concatenate([np.frombuffer(x, "<u2") for _, x in held])
            payload, offsets = encode_block(ids, codes, size)
            row = [part, block, first, len(ids), payload, offsets.tobytes(), [d for d, _ in held], [len(x) // 2 for _, x in held]]
            block, first, held, waiting = block + 1, first + len(ids), [], 0
            kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64()))
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, kinds)], names=[c.split()[0] for c in BLOCKS.split(", ")])

        for batch in batches:
            for d, x in zip(batch.column("doc_id").to_pylist(), batch.column("ids").to_pylist()):
                held.append((d, x))
                waiting += len(x) // 2
                if waiting >= BLOCK:
                    yield coded()
        if held:
            yield coded()

    ordered = tokens.where("counts is null").select("doc_id", "ids").repartitionByRange(tasks, "doc_id").sortWithinPartitions("doc_id")
    blocks = staged.write(ordered.mapInArrow(run, BLOCKS), codec="none")
    staged.drop(1)
    return blocks, lengths.tobytes()


def read(blocks: DataFrame, table: bytes, with_ids: bool = False) -> DataFrame:
    """One row for each document of the file: doc_id, start, n_tokens, ids_crc32; with_ids: its ids."""
    spark = blocks.sparkSession
    sizes = blocks.groupBy("part").agg(F.sum("n")).collect()  # a row for each of the writer's tasks
    before, total = {}, 0
    for part, n in sorted(sizes):
        before[part], total = total, total + n
    sent = spark.sparkContext.broadcast((table, before))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lengths, starts = sent.value
        codes = decode_table(np.frombuffer(lengths, np.uint8))
        for b in batches:
            for r in range(b.num_rows):
                part, first, n, payload, offsets, docs, tokens = (b.column(c)[r].as_py() for c in ("part", "first", "n", "payload", "offsets", "doc_ids", "doc_tokens"))
                ids = decode_block(payload, np.frombuffer(offsets, np.uint32), n, codes).astype("<u4")
                ends = np.cumsum(tokens)
                own = [ids[e - t : e] for e, t in zip(ends, tokens)]
                columns = [pa.array(docs, pa.int64()), pa.array(ends - tokens + first + starts[part]), pa.array(tokens, pa.int64()), pa.array([zlib.crc32(x.tobytes()) for x in own], pa.int64())]
                names = ["doc_id", "start", "n_tokens", "ids_crc32"]
                if with_ids:
                    columns.append(pa.array([x.tolist() for x in own], pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(columns, names=[*names, *(["ids"] if with_ids else [])])

    return blocks.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids array<int>" if with_ids else ""))
