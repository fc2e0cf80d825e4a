"""Telephony audio columns: mu-law and A-law by lookup tables, IMA ADPCM blocks decoded side by side, resampled PCM.

Sound is held as WAVE bytes (format 7: mu-law, 6: A-law, 0x11: IMA ADPCM, 1: 16-bit PCM), one channel. The logarithmic
formats keep every byte, so any payload of bytes is stored in them without loss.

Defined results: null bytes decode to null; bytes that aren't such a WAVE file decode to null samples; no samples resample
to none; other columns are kept; an empty table gives an empty result; a null or empty text is stored as UNIT zero bytes; rows
without a WAVE file have null digests of their payload and a null feature, and a WAVE file that store did not write (another
format, or no whole number of units) has digests but a null feature; repeated rows are described each.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from hotregion.llm.shared import Staged, as_bytes, ship
from hotregion.llm.words import chunks

PCM, A_LAW, MU_LAW, IMA = 1, 6, 7, 0x11
RATE = 8000
UNIT = 64
#: Stored rows that Spark decodes at once, as each has about five bytes for one of the text's.
READ_ROWS = 512
#: Rate of resampled PCM, twice the telephone's, and the lower one that round_trip takes where none is named.
WIDE_RATE, STORED_RATE = 16000, 4000
#: Bytes of one IMA block: four of header, then two samples a byte.
IMA_BLOCK = 64
#: Fixed values of the IMA ADPCM standard: quantiser steps, and the change of step index by a code's low three bits.
IMA_STEPS = np.array([
    7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118,
    130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166,
    1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845,
    8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767,
], np.int32)
IMA_CHANGE = np.array([-1, -1, -1, -1, 2, 4, 6, 8], np.int32)


def mu_law_table() -> np.ndarray:
    """16-bit samples of the 256 mu-law codes: inverted bits, a sign, a segment of three bits, four bits within it, bias 132."""
    code = ~np.arange(256, dtype=np.int32) & 255
    size = ((((code & 15) << 3) + 132) << (code >> 4 & 7)) - 132
    return np.where(code & 128, -size, size).astype(np.int16)


def a_law_table() -> np.ndarray:
    """16-bit samples of the 256 A-law codes: even bits inverted, a sign, a segment, four bits within it."""
    code = np.arange(256, dtype=np.int32) ^ 0x55
    segment, low = code >> 4 & 7, (code & 15) << 4
    size = np.where(segment == 0, low + 8, (low + 264) << np.maximum(segment - 1, 0))
    return np.where(code & 128, size, -size).astype(np.int16)


MU_TABLE, A_TABLE = mu_law_table(), a_law_table()


def decode_ima(blocks: np.ndarray) -> np.ndarray:
    """Samples of IMA ADPCM blocks (one a row of bytes): the header's first, then low and high half of each byte, all blocks at once."""
    n, size = blocks.shape
    level = (blocks[:, 0].astype(np.int32) | blocks[:, 1].astype(np.int8).astype(np.int32) << 8)
    index = np.minimum(blocks[:, 2].astype(np.int32), len(IMA_STEPS) - 1)
    out = np.empty((1 + 2 * (size - 4), n), np.int16)
    out[0] = level
    columns = np.ascontiguousarray(blocks[:, 4:].T)
    for i in range(size - 4):
        for half, shift in enumerate((0, 4)):
            code = (columns[i] >> shift & 15).astype(np.int32)
            step = IMA_STEPS[index]
            move = (step >> 3) + np.where(code & 4, step, 0) + np.where(code & 2, step >> 1, 0) + np.where(code & 1, step >> 2, 0)
            level = np.clip(np.where(code & 8, level - move, level + move), -32768, 32767)
            index = np.clip(index + IMA_CHANGE[code & 7], 0, len(IMA_STEPS) - 1)
            out[1 + 2 * i + half] = level
    return out.T


def wave(tag: int, data: bytes, samples: int, rate: int = RATE, block: int = 1) -> bytes:
    """A WAVE file of one channel; samples (in its fact chunk) counts those that mean something."""
    bits = {PCM: 16, IMA: 4}.get(tag, 8)
    extra = struct.pack("<HH", 2, 2 * (block - 4) + 1) if tag == IMA else struct.pack("<H", 0)
    form = struct.pack("<HHIIHH", tag, 1, rate, rate * max(bits, 8) // 8, block, bits) + extra
    body = b"fmt " + struct.pack("<I", len(form)) + form + b"fact" + struct.pack("<II", 4, samples) + b"data" + struct.pack("<I", len(data)) + data
    return b"RIFF" + struct.pack("<I", len(body) + 4) + b"WAVE" + body


def parse(media: bytes) -> tuple[int, int, int, int, bytes] | None:
    """Format tag, rate, block size, fact samples and data of a WAVE file, or None."""
    if media is None or len(media) < 12 or media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        return None
    at, form, fact = 12, None, -1
    while at + 8 <= len(media):
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"fmt " and size >= 16 and at + 24 <= len(media):
            tag, channels, rate, _, block, _ = struct.unpack_from("<HHIIHH", media, at + 8)
            form = (tag, rate, block) if channels == 1 and rate else None
        elif name == b"fact" and size >= 4 and at + 12 <= len(media):
            fact = struct.unpack_from("<I", media, at + 8)[0]
        elif name == b"data" and form:
            return (*form, fact, media[at + 8 : at + 8 + size])
        at += 8 + size + size % 2
    return None


def samples_of(media: bytes) -> tuple[int, np.ndarray] | None:
    """Rate and 16-bit samples of a WAVE file in one of the four formats, or None."""
    got = parse(media)
    if got is None:
        return None
    tag, rate, block, _, data = got
    raw = np.frombuffer(data, np.uint8)
    if tag in (MU_LAW, A_LAW):
        return rate, (MU_TABLE if tag == MU_LAW else A_TABLE)[raw]
    if tag == PCM:
        return rate, np.frombuffer(data[: len(data) // 2 * 2], "<i2").astype(np.int16)
    if tag == IMA and block > 4:
        return rate, decode_ima(raw[: len(raw) // block * block].reshape(-1, block)).reshape(-1)
    return None


def resample(x: np.ndarray, rate: int, target: int) -> np.ndarray:
    """Linear interpolation at the target's instants, rounded down; the last sample is held."""
    if not len(x) or rate == target:
        return x
    n = len(x) * target // rate
    place = np.arange(n, dtype=np.int64) * rate
    left = np.minimum(place // target, len(x) - 1)
    right = np.minimum(left + 1, len(x) - 1)
    part = place - left * target
    return ((x[left].astype(np.int64) * (target - part) + x[right].astype(np.int64) * part) // target).astype(np.int16)


def between(even: np.ndarray, n: int) -> np.ndarray:
    """What odd samples of n would be if they lay midway between their neighbours (the last even one is held)."""
    wide = even.astype(np.int32)
    return ((wide[: n // 2] + np.append(wide[1:], wide[-1:])[: n // 2]) >> 1).astype("<i2")


def shrink(x: np.ndarray) -> bytes:
    """16-bit samples without loss, in as many bytes that pack better: even samples, then by how much odd ones differ from between."""
    even = x[::2].astype("<i2")
    return even.tobytes() + (x[1::2] - between(even, len(x))).astype("<i2").tobytes()


def unshrink(data: bytes) -> bytes:
    """The PCM that shrink was given."""
    n = len(data) // 2
    stored, out = np.frombuffer(data, "<i2"), np.empty(n, "<i2")
    out[::2] = even = stored[: n - n // 2]
    out[1::2] = stored[n - n // 2 :] + between(even, n)
    return out.tobytes()


def pcm_of(media: bytes, target: int, shrunk: bool = False) -> bytes | None:
    """PCM of a WAVE file's samples at the target rate."""
    got = samples_of(media)
    if got is None:
        return None
    x = resample(got[1], got[0], target).astype("<i2")
    return shrink(x) if shrunk else x.tobytes()


def to_pcm(table: DataFrame, column: str = "media", target: int = WIDE_RATE, out: str = "pcm") -> DataFrame:
    """table with a column of 16-bit little-endian PCM at the target rate, decoded from the WAVE bytes of another."""
    ship(table.sparkSession)
    if out in table.columns:
        raise ValueError(f"column {out} is there already")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, _, _ in chunks(batch, column):
                pcm = [pcm_of(media, target) for media in rows.column(column).to_pylist()]
                yield rows.append_column(out, pa.array(pcm, pa.binary()))

    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in table.schema)
    return table.mapInArrow(run, f"{kinds}, `{out}` binary")


def store(docs: DataFrame, rate: int | None = None) -> DataFrame:
    """doc_id and media: the bytes of each text, zero-padded to a positive multiple of UNIT, as mu-law samples of a WAVE file.

    With a rate there is also pcm, its samples decoded, resampled to that rate and shrunk, made in the same pass.
    """
    ship(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, _, _ in chunks(batch):
                media = []
                for text in rows.column("text").to_pylist():
                    raw = text or b""
                    media.append(wave(MU_LAW, raw + bytes(-len(raw) % UNIT if raw else UNIT), len(raw)))
                columns = {"doc_id": rows.column("doc_id"), "media": pa.array(media, pa.binary())}
                if rate is not None:
                    columns["pcm"] = pa.array([pcm_of(m, rate, shrunk=True) for m in media], pa.binary())
                yield pa.RecordBatch.from_pydict(columns)

    return as_bytes(docs).mapInArrow(run, "doc_id long, media binary" + ("" if rate is None else ", pcm binary"))


FEATURES = "n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def features(stored: DataFrame, shrunk: bool = False) -> DataFrame:
    """Digests of stored media and its payload, and what its sound is like under each decoder (integers, so that equal media give equal text).

    stored has doc_id, media and pcm, the stored samples (shrunk or not), whose digest is part of the feature.
    """
    ship(stored.sparkSession)
    squares = [t.astype(np.int64) ** 2 for t in (MU_TABLE, A_TABLE)]

    def described(data: np.ndarray, bounds: np.ndarray, pcm: list[bytes]) -> list[str]:
        """data: payloads of multiples of UNIT bytes, one after another."""
        if len(bounds) == 1:
            return []
        cut, n = bounds[:-1], np.diff(bounds)
        sound = MU_TABLE[data]
        level = [np.sqrt(np.add.reduceat(s[data], cut) / n).astype(np.int64) for s in squares]
        peak = np.maximum.reduceat(np.abs(sound.astype(np.int32)), cut)
        turns = np.zeros(len(data), np.int64)
        turns[1:] = (sound[1:] < 0) != (sound[:-1] < 0)
        turns[cut] = 0
        ima = decode_ima(data.reshape(-1, IMA_BLOCK)).astype(np.int64)
        energy = np.add.reduceat((ima**2).sum(axis=1), cut // IMA_BLOCK)
        ima_level = np.sqrt(energy / (n // IMA_BLOCK * ima.shape[1])).astype(np.int64)
        crossings = np.add.reduceat(turns, cut)
        sums = [zlib.crc32(x) for x in pcm]
        return [f"mu_rms={a};a_rms={b};peak={p};crossings={z};ima_rms={i};pcm_bytes={len(x)};pcm_crc32={c}" for a, b, p, z, i, x, c in zip(*level, peak, crossings, ima_level, pcm, sums)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rows, _, _ in chunks(batch, "media"):
                media = rows.column("media").to_pylist()
                parsed = [parse(m) for m in media]
                pcm = [x if x is None or not shrunk else unshrink(x) for x in rows.column("pcm").to_pylist()]
                own = [i for i, p in enumerate(parsed) if p is not None and p[0] == MU_LAW and p[4] and not len(p[4]) % UNIT and pcm[i] is not None]
                bounds = np.concatenate([[0], np.cumsum([len(parsed[i][4]) for i in own])]).astype(np.int64)
                text = dict(zip(own, described(np.frombuffer(b"".join(parsed[i][4] for i in own), np.uint8), bounds, [pcm[i] for i in own])))
                each = lambda f: [None if p is None else f(p) for p in parsed]
                columns = [
                    rows.column("doc_id"),
                    pa.array(each(lambda p: p[3]), pa.int64()),
                    pa.array(each(lambda p: len(p[4])), pa.int64()),
                    pa.array(each(lambda p: hashlib.sha256(p[4]).hexdigest()), pa.string()),
                    pa.array(each(lambda p: zlib.crc32(p[4][-UNIT:])), pa.int64()),
                    pa.array([None if m is None else len(m) for m in media], pa.int64()),
                    pa.array([None if m is None else hashlib.sha256(m).hexdigest() for m in media], pa.string()),
                    pa.array([text.get(i) for i in range(len(media))], pa.string()),
                ]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", *(c.split()[0] for c in FEATURES.split(", "))])

    return stored.select("doc_id", "media", "pcm").mapInArrow(run, "doc_id long, " + FEATURES)


def round_trip(docs: DataFrame, rate: int = STORED_RATE) -> DataFrame:
    """Every text stored as sound in the shared folder, with its samples decoded, resampled and stored as PCM without loss; both read back and described."""
    spark = docs.sparkSession
    if int(spark.conf.get("spark.sql.parquet.columnarReaderBatchSize")) > READ_ROWS:
        spark.conf.set("spark.sql.parquet.columnarReaderBatchSize", str(READ_ROWS))
    return features(Staged(spark, "media").write(store(docs, rate), level=6), shrunk=True)
