"""Saturating counting sketches that partitions build apart and merge by slices.

A sketch is `rows` tables of 2**bits cells that count up to two. Adding can only raise a cell, and cells are shared, so the
estimate of an item is never under its true count (saturated at two). Partial sketches leave a partition as sorted cell
numbers, cut into slices, so that no task and no message holds more than its part; the merged sketch is of a fixed size.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame

from hotregion.llm.words import mix

SLICE_BITS = 6
PARTIAL = "slice int, once binary, twice binary"
PARTIAL_ARROW = pa.schema([("slice", pa.int32()), ("once", pa.binary()), ("twice", pa.binary())])
MERGED = "slice int, twice binary"
MERGED_ARROW = pa.schema([("slice", pa.int32()), ("twice", pa.binary())])
ROWS = 2


def cells(items: np.ndarray, row: int, bits: int) -> np.ndarray:
    """Cell number in a row of the sketch for 64-bit item hashes."""
    return mix(items + np.uint64(row * 0x632BE59BD9B4E019 & (1 << 64) - 1)) >> np.uint64(64 - bits)


def pack(sorted_cells: np.ndarray) -> bytes:
    return zlib.compress(np.diff(sorted_cells.astype(np.uint32), prepend=np.uint32(0)).tobytes(), 1)


def unpack(data: bytes) -> np.ndarray:
    return np.cumsum(np.frombuffer(zlib.decompress(data), np.uint32), dtype=np.uint32)


def partial(items: np.ndarray, bits: int) -> Iterator[pa.RecordBatch]:
    """The partial sketch of these items (with repeats), by slices of the cell range of each row."""
    for row in range(ROWS):
        cell, n = np.unique(cells(items, row, bits), return_counts=True)
        part = (cell >> np.uint64(bits - SLICE_BITS)).astype(np.int64)
        cuts = np.searchsorted(part, np.arange((1 << SLICE_BITS) + 1))
        local = cell & np.uint64((1 << bits - SLICE_BITS) - 1)
        out: list[tuple[int, bytes, bytes]] = []
        for s in range(1 << SLICE_BITS):
            a, b = cuts[s], cuts[s + 1]
            if a < b:
                own, many = local[a:b], n[a:b] > 1
                out.append((row << SLICE_BITS | s, pack(own[~many]), pack(own[many])))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int32(), pa.binary(), pa.binary()))], schema=PARTIAL_ARROW)


def merge(partials: DataFrame, bits: int, tasks: int) -> DataFrame:
    """One row for each slice: the bitmap of cells counted at least twice over all partitions."""
    size = 1 << bits - SLICE_BITS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        once: dict[int, np.ndarray] = {}
        twice: dict[int, np.ndarray] = {}
        for b in batches:
            for s, one, two in zip(*(c.to_pylist() for c in b.columns)):
                if s not in once:
                    once[s], twice[s] = np.zeros(size, bool), np.zeros(size, bool)
                for cell in (unpack(one), unpack(two)):
                    twice[s][cell[once[s][cell]]] = True
                    once[s][cell] = True
                twice[s][unpack(two)] = True
        for s, bitmap in twice.items():
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([np.packbits(bitmap).tobytes()], pa.binary())], schema=MERGED_ARROW)

    return partials.repartition(tasks, "slice").mapInArrow(run, MERGED)


def collected(merged: DataFrame, bits: int) -> list[bytes]:
    """The whole merged sketch on the driver: ROWS * 2**bits / 8 bytes, whatever the input's size."""
    out = [bytearray(1 << bits - 3) for _ in range(ROWS)]
    width = 1 << bits - SLICE_BITS - 3
    for s, bitmap in merged.toLocalIterator():
        row, at = s >> SLICE_BITS, (s & (1 << SLICE_BITS) - 1) * width
        out[row][at : at + width] = bitmap
    return [bytes(x) for x in out]


def repeated(items: np.ndarray, sketch: list[np.ndarray], bits: int) -> np.ndarray:
    """True where the estimate is two or more."""
    out = np.ones(len(items), bool)
    for row, bitmap in enumerate(sketch):
        at = np.flatnonzero(out)
        cell = cells(items[at], row, bits)
        out[at] = (bitmap[(cell >> np.uint64(3)).astype(np.int64)] >> (7 - (cell & np.uint64(7)).astype(np.uint8))) & 1
    return out


def opened(sent: Broadcast) -> list[np.ndarray]:
    return [np.frombuffer(x, np.uint8) for x in sent.value]


def width_for(items: float, least: int = 16, most: int = 28) -> int:
    """Bits so that cells are at least four times the items, within a fixed bound (2**28 cells: 32 MB a row)."""
    return int(min(max(np.ceil(np.log2(max(items, 1) * 4)), least), most))


def id_filter(ids: DataFrame, column: str, bits: int, tasks: int) -> bytes:
    """A bitmap of 2**bits cells in which every id of the column has its cell set; built by slices like a sketch."""
    size = 1 << bits - SLICE_BITS

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have = np.zeros(1 << bits, bool)
        for b in batches:
            have[id_cells(b.column(0).to_numpy(zero_copy_only=False), bits)] = True
        full = np.flatnonzero(have.reshape(-1, size).any(axis=1))
        if len(full):
            yield pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array([zlib.compress(np.packbits(have[s * size : (s + 1) * size]).tobytes(), 1) for s in full], pa.binary())], names=["slice", "cells"])

    def either(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for b in batches:
            for s, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                total[s] = total.get(s, np.uint8(0)) | np.frombuffer(zlib.decompress(x), np.uint8)
        for s, x in total.items():
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32()), pa.array([x.tobytes()], pa.binary())], names=["slice", "cells"])

    out = bytearray(1 << bits - 3)
    marked = ids.select(column).coalesce(tasks).mapInArrow(mark, "slice int, cells binary")
    for s, x in marked.repartition(tasks, "slice").mapInArrow(either, "slice int, cells binary").toLocalIterator():
        out[s * size // 8 : (s + 1) * size // 8] = x
    return bytes(out)


def id_cells(ids: np.ndarray, bits: int) -> np.ndarray:
    return (mix(ids.astype(np.int64).view(np.uint64)) >> np.uint64(64 - bits)).astype(np.int64)


def maybe_in(ids: np.ndarray, bitmap: np.ndarray, bits: int) -> np.ndarray:
    """False only for ids that were not marked."""
    cell = id_cells(ids, bits)
    return ((bitmap[cell >> 3] >> (7 - (cell & 7)).astype(np.uint8)) & 1).astype(bool)
