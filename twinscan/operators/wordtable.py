"""The two passes with keywords that stay in a table, for dictionaries too large for every task.

With many keywords a chunk's end is a piece of very many of them, so a record per
(chunk, keyword) would be as many rows.  Here the edges are compared once a pair of
neighbours is known: the record of an edge is its bytes.

Scan pass: every distinct chunk is read once; each place whose first bytes, as many
as the shortest keyword has, hash to a bit that a keyword set is joined with the
keywords by that hash and compared.  Attribution pass: the bytes on both sides of
each distinct pair of neighbours are looked up alike, and recipes are joined with
what was found.  The bits only save look-ups; they go to all tasks, the keywords don't.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.batches import by_bytes
from ..plans.lineage import staged
from ..sources.store import DedupStore
from .scan import BROADCAST_BYTES

#: Bits for each keyword, and the least and most of them as powers of two (the most take 32 MB).
BITS_EACH, LEAST_BITS, MOST_BITS = 32, 20, 28
#: Bytes whose places are hashed at once; arrays take eight times as much.
STEP = 2 << 20
_BYTE = np.random.default_rng(24).integers(0, 1 << 64, 256, dtype=np.uint64)
_BASE = 0x9E3779B97F4A7C15


def hashes(code: np.ndarray, m: int) -> np.ndarray:
    """Hash of the ``m`` bytes from each place on, put together from those of powers of two."""
    n = len(code) - m + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    power, width, block = _BASE, 1, _BYTE[code]  # block: hashes of ``width`` bytes
    out, done = np.zeros(n, np.uint64), 0
    while True:
        if m & width:
            out = out * np.uint64(power) + block[done : done + n]
            done += width
        if done == m:
            break
        block = block[:-width] * np.uint64(power) + block[width:]
        power, width = power * power % (1 << 64), 2 * width
    out ^= out >> np.uint64(32)
    return out * np.uint64(0xD6E8FEB86659FD93)


def _flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a binary column without nulls, and where each row begins and the last one ends."""
    kind = np.int64 if pa.types.is_large_binary(column.type) else np.int32
    ends = np.frombuffer(column.buffers()[1], kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = column.buffers()[2]
    code = np.zeros(0, np.uint8) if data is None else np.frombuffer(data, np.uint8)[ends[0] : ends[-1]]
    return code, ends - ends[0]


def _hashed(words: DataFrame, m: int) -> DataFrame:
    """``words(kw)`` with the hash ``h`` of their first ``m`` bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in by_bytes(batches, 0, STEP):
            code, ends = _flat(b.column(0))
            h = hashes(code, m)[ends[:-1]]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(h.view(np.int64))], ["kw", "h"])

    return words.select("kw").mapInArrow(run, "kw binary, h long")


def _bits(words: DataFrame, n: int) -> tuple[int, np.ndarray]:
    """How far to shift a hash, and the bits that the hashes of ``words(h)`` set."""
    size = min(MOST_BITS, max(LEAST_BITS, (BITS_EACH * n - 1).bit_length()))
    slot = F.shiftrightunsigned("h", 64 - size)
    rows = words.groupBy(F.shiftright(slot, 15).alias("at")).agg(F.bitmap_construct_agg(slot.bitwiseAND(F.lit(32_767).cast("long"))).alias("b"))
    out = np.zeros((1 << size) // 8, np.uint8)
    for r in rows.toLocalIterator():
        out[r.at << 12 : (r.at + 1) << 12] = np.frombuffer(r.b, np.uint8)
    return 64 - size, out


def table_search(store: DedupStore, keywords: DataFrame, column: str, *, recipes: DataFrame | None = None) -> DataFrame:
    """``(backup_id, file_id, kw, offset, via)``: all places of the distinct values of a column in one chunk or two neighbouring ones.

    Chunks behind which a keyword still goes on must not be shorter than the
    longest keyword less two, as for ``two_pass_search`` without ``spanning``.
    """
    spark = keywords.sparkSession
    words = keywords.select(F.col(column).cast("binary").alias("kw")).where("kw is not null and octet_length(kw) > 0").distinct()
    words = staged(words)
    size = words.agg(F.min(F.octet_length("kw")).alias("least"), F.max(F.octet_length("kw")).alias("most"), F.count("*").alias("n"), F.sum(F.octet_length("kw")).alias("bytes")).first()
    if not size.n:
        raise ValueError("a search needs a keyword")
    least, most = size.least, size.most
    words = staged(_hashed(words, least))
    shift, bits = _bits(words, size.n)
    told = spark.sparkContext.broadcast(bits)

    def places(b: pa.RecordBatch, column: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[bytes]]:
        """Row, offset, hash and following bytes of the places that may begin a keyword."""
        code, ends = _flat(b.column(column))
        h = hashes(code, least)
        slot = h >> np.uint64(shift)
        at = np.flatnonzero((told.value[(slot >> np.uint64(3)).astype(np.int64)] >> (slot & np.uint64(7)).astype(np.uint8)) & 1)
        row = np.searchsorted(ends, at, side="right") - 1
        own = at + least <= ends[row + 1]
        at, row = at[own], row[own]
        raw, stop = code.tobytes(), np.minimum(at + most, ends[row + 1])
        return row, at - ends[row], h[at].view(np.int64), [raw[i:j] for i, j in zip(at.tolist(), stop.tolist())]

    def inside(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in by_bytes(batches, 1, STEP):
            row, off, h, piece = places(b, 1)
            fp = b.column(0).take(pa.array(row))
            yield pa.RecordBatch.from_arrays([pa.nulls(len(row), fp.type), fp, pa.array(off.astype(np.int32)), pa.array(h), pa.array(piece, b.column(1).type)], ["prev_fp", "fp", "off", "h", "piece"])

    def across(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Offsets from the second chunk's start, so they are negative."""
        for b in by_bytes(batches, 2, STEP):
            row, off, h, piece = places(b, 2)
            off = off - b.column(3).to_numpy()[row]
            left = np.flatnonzero(off < 0)
            at = pa.array(row[left])
            yield pa.RecordBatch.from_arrays([b.column(0).take(at), b.column(1).take(at), pa.array(off[left].astype(np.int32)), pa.array(h[left]), pa.array([piece[i] for i in left.tolist()], b.column(2).type)], ["prev_fp", "fp", "off", "h", "piece"])

    schema = "prev_fp binary, fp binary, off int, h long, piece binary"
    recipes = store.recipes if recipes is None else recipes
    spots = store.chunks.select("fp", "data").mapInArrow(inside, schema)
    reach = most - 1
    if reach:
        head = store.chunks.select("fp", F.substring("data", 1, reach).alias("head"))
        tail = store.chunks.select(F.col("fp").alias("prev_fp"), F.when(F.octet_length("data") > reach, F.substring("data", -reach, reach)).otherwise(F.col("data")).alias("tail"))
        pairs = recipes.where("prev_fp is not null").select("prev_fp", "fp").distinct().join(tail, "prev_fp").join(head, "fp")
        pairs = pairs.select("prev_fp", "fp", F.concat("tail", "head").alias("seam"), F.octet_length("tail").alias("border"))
        spots = spots.unionByName(pairs.mapInArrow(across, schema))
    names = F.broadcast(words) if size.bytes + 64 * size.n <= BROADCAST_BYTES else words
    found = spots.join(names, "h").where(F.startswith("piece", "kw") & (F.octet_length("kw") + F.col("off") > 0))
    found = staged(found.select("prev_fp", "fp", "off", "kw"))
    total = found.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length("kw")), F.lit(0)).alias("bytes")).first()
    side = F.broadcast if 128 * total.n + total.bytes <= BROADCAST_BYTES else lambda df: df
    own = ["backup_id", "file_id", "kw", (F.col("start") + F.col("off")).alias("offset")]
    exact = recipes.select("backup_id", "file_id", "start", "fp").join(side(found.where("prev_fp is null").drop("prev_fp")), "fp").select(*own, F.lit("exact").alias("via"))
    seams = recipes.select("backup_id", "file_id", "start", "prev_fp", "fp").join(side(found.where("prev_fp is not null")), ["prev_fp", "fp"]).select(*own, F.lit("seam").alias("via"))
    return exact.unionByName(seams)
