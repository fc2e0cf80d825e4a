"""Packing of token streams into fixed windows by multiway differencing.

Whole windows are cut from each document; what is left of it is cut into pieces of at most PIECE tokens. Pieces are packed
in groups of about GROUP windows, in the task that tokenised them: the differencing method starts from one partition of k
windows for each piece and keeps merging the two partitions of largest spread, fullest windows onto emptiest, which
leaves k nearly equal windows. If one exceeds the capacity, k rises by one and the group is packed anew.

Defined results: a null text is empty, and an empty document is its end token; repeated rows are packed each; a null
doc_id is kept; an empty table gives no sequence. Sequences hold at most `capacity` tokens; they are padded to it.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from hotregion.llm.shared import as_bytes, ship
from hotregion.llm.tokens import BYTE_BPE, encoder
from hotregion.llm.words import chunks

CAPACITY = 1024
PIECE = 256
GROUP = 128
#: sequence_id is the task's number in these high bits and a count within the task.
TASK_SHIFT = 40


def difference(sizes: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The window of each size, and the windows' sums, after merging partitions down to one (k at least 1)."""
    n = len(sizes)
    sums = {i: None for i in range(n)}  # leaves are made when met
    heap = [(-int(s) if k > 1 else 0, i) for i, s in enumerate(sizes)]
    heapq.heapify(heap)

    def full(i: int) -> np.ndarray:
        own = sums.pop(i)
        if own is None:
            own = np.zeros(k, np.int64)
            own[0] = sizes[i]
        return own

    merges: list[tuple[int, int, np.ndarray]] = []
    while len(heap) > 1:
        a, b = heapq.heappop(heap)[1], heapq.heappop(heap)[1]
        both = full(a) + full(b)[::-1]
        order = np.argsort(-both, kind="stable")
        both = both[order]
        i = n + len(merges)
        merges.append((a, b, order))
        sums[i] = both
        heapq.heappush(heap, (-int(both[0] - both[-1]), i))
    last = heap[0][1]
    final = full(last)
    window = np.zeros(n, np.int64)
    placed = {last: np.arange(k)}
    for i in range(len(merges) - 1, -1, -1):
        a, b, order = merges[i]
        of = np.empty(k, np.int64)
        of[order] = placed.pop(n + i)
        for child, place in ((a, of), (b, of[::-1])):
            if child < n:
                window[child] = place[0]
            else:
                placed[child] = place
    if last < n:
        window[last] = 0
    return window, final


def fit(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, int]:
    """Windows of at most capacity for these sizes (none above it), as few as differencing finds from the bound upwards."""
    k = max(1, -(-int(sizes.sum()) // capacity))
    while True:
        window, sums = difference(sizes, k)
        if sums.max() <= capacity:
            return window, k
        k += 1


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
NAMES = [c.split()[0] for c in SCHEMA.split(", ")]


def pack(docs: DataFrame, tokenizer: str = BYTE_BPE, end_id: int = 0, capacity: int = CAPACITY, with_ids: bool = True) -> DataFrame:
    """One row for each piece: its document, place there, length, digest, document's tokens, sequence, place there; with_ids: the ids."""
    ship(docs.sparkSession)
    piece = max(1, min(PIECE, capacity // 4))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get().partitionId() << TASK_SHIFT
        made = 0
        held: list[tuple] = []  # (doc_id, start, ids, doc_tokens) of pieces that wait
        waiting = 0

        def emit(rows: list[tuple]) -> pa.RecordBatch:
            """rows: doc_id, start, ids, doc_tokens, sequence, offset."""
            doc, start, ids, total, seq, off = zip(*rows)
            columns = [pa.array(doc, pa.int64()), pa.array(start, pa.int64()), pa.array([len(x) for x in ids], pa.int64()), pa.array([zlib.crc32(x.tobytes()) for x in ids], pa.int64()), pa.array(total, pa.int64()), pa.array(seq, pa.int64()), pa.array(off, pa.int64())]
            if with_ids:
                bounds = np.concatenate([[0], np.cumsum([len(x) for x in ids])]).astype(np.int32)
                return pa.RecordBatch.from_arrays([*columns, pa.ListArray.from_arrays(pa.array(bounds), pa.array(np.concatenate(ids).astype(np.int32)))], names=[*NAMES, "ids"])
            return pa.RecordBatch.from_arrays(columns, names=NAMES)

        def packed() -> list[tuple]:
            nonlocal made, held, waiting
            sizes = np.fromiter((len(p[2]) for p in held), np.int64, len(held))
            window, k = fit(sizes, capacity)
            order = np.argsort(window, kind="stable")
            ends = np.cumsum(sizes[order])
            begins = ends - sizes[order]
            first = np.searchsorted(window[order], window[order])
            offset = begins - begins[first]
            used = np.cumsum(np.bincount(window, minlength=k) > 0) - 1
            rows = [(*held[i], task + made + int(used[window[i]]), int(o)) for i, o in zip(order, offset)]
            made += int(used[-1]) + 1
            held, waiting = [], 0
            return rows

        for batch in batches:
            for rows, _, _ in chunks(batch):
                texts = [t or b"" for t in rows.column("text").to_pylist()]
                ids, cuts = encoder(tokenizer).encode(texts)
                ids = ids.astype("<u4")
                out = []
                for d, doc in enumerate(rows.column("doc_id").to_pylist()):
                    own = np.append(ids[cuts[d] : cuts[d + 1]], np.uint32(end_id))
                    n = len(own)
                    whole = n // capacity * capacity
                    for at in range(0, whole, capacity):
                        out.append((doc, at, own[at : at + capacity], n, task + made, 0))
                        made += 1
                    for at in range(whole, n, piece):
                        held.append((doc, at, own[at : at + piece], n))
                        waiting += len(held[-1][2])
                    if waiting > (GROUP - 1) * capacity:
                        out += packed()
                if out:
                    yield emit(out)
        if held:
            yield emit(packed())

    return as_bytes(docs).mapInArrow(run, SCHEMA + (", ids array<int>" if with_ids else ""))
