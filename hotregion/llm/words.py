"""Vectorised word handling over Arrow binary columns: word bounds, word hashes, rolling hashes of word windows.

A word is a maximal run of bytes other than 0x20 and 0x09-0x0D. Those bytes are ASCII, so cutting UTF-8 there is cutting text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

# Freed buffers go back to the system, so that workers that are reused don't grow.
pa.set_memory_pool(pa.system_memory_pool())

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Odd 64-bit multipliers of the polynomial hashes, one for bytes and one for words in each of two families.
BYTE_BASE = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
WORD_BASE = (0xC2B2AE3D27D4EB4F, 0xA0761D6478BD642F)
MASK = (1 << 64) - 1
CHUNK_BYTES = 1 << 19
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n; kept between calls up to a chunk's length."""
    have = _powers.get(base)
    if have is None or len(have[0]) < n:
        size = max(n, CHUNK_BYTES + 1024)
        up, down = np.ones(size, np.uint64), np.ones(size, np.uint64)
        for out, b in ((up, base), (down, pow(base, -1, 1 << 64))):
            done, step = 1, b
            while done < size:
                k = min(done, size - done)
                out[done : done + k] = out[:k] * np.uint64(step)
                done, step = done + k, step * step & MASK
        have = (up, down)
        if size <= 2 * CHUNK_BYTES:
            _powers[base] = have
    return have


def rolling(values: np.ndarray, base: int, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of values[start:end], independent of where the run stands."""
    up, down = powers(base, len(values) + 1)
    total = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * up[: len(values)], out=total[1:])
    return (total[ends] - total[starts]) * down[starts]


class Words:
    """The words of a run of documents: byte bounds of each, and doc d owns words first[d]:first[d + 1]."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, lower: bool = False):
        base = int(offsets[0]) if len(offsets) else 0
        self.data = data[base : int(offsets[-1])] if len(offsets) else data[:0]
        if lower:
            self.data = LOWER[self.data]
        bounds = offsets.astype(np.int64) - base
        n = len(self.data)
        inside = ~SPACE[self.data]
        edge = np.zeros(n + 1, bool)
        edge[bounds] = True
        begins = inside.copy()
        begins[1:] &= ~inside[:-1] | edge[1:n]
        finish = inside.copy()
        finish[:-1] &= ~inside[1:] | edge[1:n]
        self.starts = np.flatnonzero(begins)
        self.ends = np.flatnonzero(finish) + 1
        self.first = np.searchsorted(self.starts, bounds)
        self.counts = np.diff(self.first)

    def hashes(self, family: int = 0) -> np.ndarray:
        raw = rolling(self.data.astype(np.uint64) + np.uint64(1), BYTE_BASE[family], self.starts, self.ends)
        return mix(raw + (self.ends - self.starts).astype(np.uint64) * np.uint64(WORD_BASE[family]))

    def windows(self, size: int) -> tuple[np.ndarray, np.ndarray]:
        """First word of every window of that many words that lies in one document, and that document."""
        per = np.maximum(self.counts - size + 1, 0)
        doc = np.repeat(np.arange(len(per)), per)
        skip = np.repeat(self.first[:-1] - (np.cumsum(per) - per), per)
        return np.arange(len(doc)) + skip, doc


def window_hashes(word_hash: np.ndarray, starts: np.ndarray, size: int | np.ndarray, family: int = 0) -> np.ndarray:
    return mix(rolling(word_hash, WORD_BASE[family], starts, starts + size))


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a binary column (nulls: empty)."""
    if column.null_count:
        column = column.fill_null(b"")
    large = pa.types.is_large_binary(column.type)
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64 if large else np.int32)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)), offsets


def chunks(batch: pa.RecordBatch, column: str = "text", most: int = CHUNK_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of a batch holding about `most` bytes of text each (a longer text stands alone), with bytes and offsets."""
    if not batch.num_rows:
        return
    data, offsets = buffers(batch.column(column))
    at = 0
    while at < batch.num_rows:
        upto = int(np.searchsorted(offsets, int(offsets[at]) + most, side="right")) - 1
        upto = min(max(upto, at + 1), batch.num_rows)
        yield batch.slice(at, upto - at), data, offsets[at : upto + 1]
        at = upto
