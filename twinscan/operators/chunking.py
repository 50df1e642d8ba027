"""Cutting files into chunks: ``(backup_id, file_id, seq, start, len, data, fp, prev_fp, next_fp)``.

A file is one row, so its chunks know their neighbours' fingerprints as they are
cut: recipes need neither a sort nor a window afterwards.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.batches import STEP_BYTES, by_bytes

SCHEMA = "backup_id long, file_id long, seq long, start long, len int, data binary"
CUT = SCHEMA + ", fp binary, prev_fp binary, next_fp binary"
#: Offsets within a chunk fit two bytes.
LONGEST_CHUNK = 65_535
FINGERPRINT_BYTES = 20
#: Bytes of a file that are hashed or searched for separators at once.
SEGMENT = 8 << 20
#: Of files that come in parts.
PART_COLUMNS = ("part_start", "part_lead", "part_bytes")


def fingerprint(data: Column) -> Column:
    """20-byte content hash, the key of a chunk."""
    return F.unhex(F.sha1(data))


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with ``value`` computed once per row."""
    return F.element_at(F.transform(F.array(value), body), 1)


def chunk_fixed(files: DataFrame, size: int) -> DataFrame:
    """Pieces of ``size`` bytes, the last one shorter; an empty file has none.

    A part of a file (``sources.corpus``) begins at a multiple of ``size`` and has a chunk before and behind it, of which only the fingerprints count.
    """
    numbers = F.sequence(F.lit(0), F.ceil(F.octet_length("data") / size).cast("int") - 1)
    # a column that is read for every piece is copied whole each time, a variable is not
    pieces = _let(F.col("data"), lambda d: F.transform(numbers, lambda i: F.substring(d, i * size + 1, F.lit(size))))

    def named(p: Column, f: Column) -> Column:
        beside = lambda x, i: F.struct(x.alias("data"), F.get(f, i).alias("fp"), F.get(f, i - 1).alias("prev_fp"), F.get(f, i + 1).alias("next_fp"))
        return F.transform(p, beside)

    cut = _let(pieces, lambda p: _let(F.transform(p, fingerprint), lambda f: named(p, f)))
    parts = [c for c in PART_COLUMNS if c in files.columns]
    rows = files.where(F.octet_length("data") > 0).select("backup_id", "file_id", *parts, F.posexplode(cut).alias("seq", "c"))
    place = F.col("seq").cast("long")
    if parts:
        offset = place * size - F.col("part_lead")
        rows, place = rows.where((offset >= 0) & (offset < F.col("part_bytes"))), F.floor((F.col("part_start") + offset) / size)
    return rows.select("backup_id", "file_id", place.alias("seq"), (place * size).alias("start"), F.octet_length("c.data").alias("len"), "c.data", "c.fp", "c.prev_fp", "c.next_fp")


@dataclass(frozen=True)
class Fixed:
    """``chunk_fixed`` as a chunker that says how long its chunks are and where they end."""

    size: int

    def __call__(self, files: DataFrame) -> DataFrame:
        return chunk_fixed(files, self.size)

    @property
    def inline(self) -> bool:
        """Whether no chunk is longer than a fingerprint, so that a reference would outweigh what it stands for."""
        return self.size <= FINGERPRINT_BYTES

    def ends(self, raw: bytes) -> np.ndarray:
        return np.minimum(np.arange(self.size, len(raw) + self.size, self.size, dtype=np.int64), len(raw))


def _cut(files: DataFrame, cuts: Callable[[bytes], np.ndarray]) -> DataFrame:
    def pieces(backup: int, file: int, raw: bytes) -> Iterator[pa.RecordBatch]:
        ends = cuts(raw)
        starts = np.concatenate(([0], ends[:-1]))
        before, s = None, 0
        while s < len(ends):
            e = max(s + 1, int(np.searchsorted(ends, starts[s] + STEP_BYTES, side="right")))
            data = [raw[i:j] for i, j in zip(starts[s:e], ends[s:e])]
            own = [hashlib.sha1(d).digest() for d in data]
            behind = [hashlib.sha1(raw[starts[e] : ends[e]]).digest()] if e < len(ends) else [None]
            n = e - s
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([backup] * n, pa.int64()), pa.array([file] * n, pa.int64()), pa.array(np.arange(s, e)), pa.array(starts[s:e].astype(np.int64)),
                    pa.array((ends[s:e] - starts[s:e]).astype(np.int32)), pa.array(data, pa.binary()), pa.array(own, pa.binary()),
                    pa.array([before, *own[:-1]], pa.binary()), pa.array([*own[1:], *behind], pa.binary()),
                ],
                ["backup_id", "file_id", "seq", "start", "len", "data", "fp", "prev_fp", "next_fp"],
            )
            before, s = own[-1], e

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in by_bytes(batches, 2):
            for backup, file, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                raw = data.as_py()
                if raw:
                    yield from pieces(backup, file, raw)

    if "part_start" in files.columns:
        raise ValueError("parts of files are for chunks of a fixed size")
    return files.select("backup_id", "file_id", "data").mapInArrow(run, CUT)


def segments(raw: bytes, find: Callable[[np.ndarray], np.ndarray], overlap: int) -> np.ndarray:
    """Places that ``find`` gives over a file, a segment at a time; ``overlap`` bytes before a segment are seen again."""
    code, out = np.frombuffer(raw, np.uint8), []
    for s in range(0, len(code), SEGMENT):
        a = max(0, s - overlap)
        at = find(code[a : s + SEGMENT]) + a
        out.append(at[at >= s])
    return np.concatenate(out)


def bounded(candidates: np.ndarray, total: int, least: int, most: int) -> np.ndarray:
    """Ends of chunks: the first candidate at least ``least`` on, at most ``most`` on."""
    ends, at = [], 0
    while at < total:
        i = int(np.searchsorted(candidates, at + least))
        end = int(candidates[i]) if i < len(candidates) else total
        at = min(end, at + most, total)
        ends.append(at)
    return np.array(ends, np.int64)


_GEAR = np.random.default_rng(20).integers(0, 1 << 32, 256, dtype=np.uint32)


def gear(code: np.ndarray) -> np.ndarray:
    """Rolling hash of the last 32 bytes at each place, by doubling the window five times."""
    h = _GEAR[code]
    for k in range(5):
        w = 1 << k
        if len(h) > w:
            h[w:] = h[w:] + (h[:-w] << np.uint32(w))
    return h


def chunk_content_defined(files: DataFrame, average: int, least: int | None = None, most: int | None = None) -> DataFrame:
    """Content-defined chunks: cut where the rolling hash hits one value in ``average``."""
    least, most = least or average // 4, min(most or average * 4, LONGEST_CHUNK)
    limit = np.uint32((1 << 32) // max(1, average - least))
    places = lambda raw: segments(raw, lambda code: np.flatnonzero(gear(code) < limit), 31) + 1
    return _cut(files, lambda raw: bounded(places(raw), len(raw), least, most))


def chunk_delimited(files: DataFrame, separator: bytes = b"\n") -> DataFrame:
    """Chunks end behind each one-byte separator; longer ones are cut at ``LONGEST_CHUNK``."""
    if len(separator) != 1:
        raise ValueError("the separator is one byte")
    places = lambda raw: segments(raw, lambda code: np.flatnonzero(code == separator[0]), 0) + 1
    return _cut(files, lambda raw: bounded(places(raw), len(raw), 1, LONGEST_CHUNK))
