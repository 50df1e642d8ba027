"""SimHash near-duplicates by anchor-point covering.

A fingerprint is cut into two halves of 32 bits.  Two fingerprints that differ
in at most ``2 t + 1`` bits differ in at most ``t`` bits of one half, so it is
enough to find half pairs within ``t`` (here 1).  The anchors of a half are a
covering code: the perfect Hamming code of length 31, covering radius 1, times
the one bit left over.  Each fingerprint goes to every anchor within covering
radius + t = 2 of its half (17 of 2^27 at most).  Of two halves within 1, the
anchor nearest to one is within 2 of the other, so both meet there.

Each anchor's fingerprints are compared where they meet; a search from an
unvisited fingerprint absorbs what it links to, so a large group of near copies
costs few comparisons and gives one edge per fingerprint, never all pairs.

Defined cases: texts of any length are read whole; null and empty texts have fingerprint zero and link like any
other; exact copies are folded into one fingerprint before anything is
replicated; a null doc_id never names a component unless all its members are
null; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import materialise
from .common import attach, components, table

SHINGLE = 3
SEED = 42
MAX_DIFFER = 3
#: A bucket over this size is searched group by group, smaller ones all at once.
SMALL_BUCKET = 48
_HASHES_AT_ONCE = 1 << 16


def fingerprint(text: str | None) -> int:
    """64-bit SimHash of the word 3-grams of a text, A-Z lower-cased."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    if len(words) <= SHINGLE:
        return xxhash.xxh64_intdigest(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    starts = np.concatenate(([0], ends[: -SHINGLE])).tolist()
    parts = map(joined.__getitem__, map(slice, starts, (ends[SHINGLE - 1 :] - 1).tolist()))
    n = len(starts)
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, parts, repeat(SEED)), np.uint64, n)
    ones = np.zeros(64, np.int64)
    for i in range(0, n, _HASHES_AT_ONCE):
        bits = np.unpackbits(hashes[i : i + _HASHES_AT_ONCE].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > n, bitorder="little").view(np.uint64)[0])


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        found = np.fromiter((fingerprint(t.as_py()) for t in b.column(1)), np.uint64, b.num_rows)
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found.view(np.int64))], ["doc_id", "fp"])


def fingerprints(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``(doc_id, fp long)``, one row per input row, whole texts."""
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    return rows.mapInArrow(_fingerprints, "doc_id long, fp long")


def _syndrome() -> np.ndarray:
    """XOR of the 1-based positions of the set bits, for each 16-bit number."""
    s = np.zeros(1 << 16, np.uint8)
    for bit in range(16):
        s[1 << bit : 2 << bit] = s[: 1 << bit] ^ (bit + 1)
    return s


_LOW = _syndrome()
_HIGH = np.array([0] * (1 << 16), np.uint8)
for _bit in range(15):
    _HIGH[1 << _bit : 2 << _bit] = _HIGH[: 1 << _bit] ^ (_bit + 17)
#: For syndrome s: the masks of at most two bits whose positions add up to s.
_MASKS = np.zeros((32, 16), np.uint32)
for _s in range(1, 32):
    _pairs = [(i, i ^ _s) for i in range(1, 32) if i < i ^ _s]
    _MASKS[_s] = [1 << (_s - 1)] + [(1 << (i - 1)) | (1 << (j - 1)) for i, j in _pairs]


def anchors(half: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers and anchors within distance 2 of each 32-bit half."""
    code, free = half & np.uint32(0x7FFFFFFF), half & np.uint32(0x80000000)
    s = _LOW[code & np.uint32(0xFFFF)] ^ _HIGH[code >> np.uint32(16)]
    rows = np.arange(len(half))
    zero, other = rows[s == 0], rows[s != 0]
    near = code ^ _MASKS[s, 0]  # the codeword within 1
    two = (code[other, None] ^ _MASKS[s[other]]) | free[other, None]
    at = np.concatenate([zero, rows, np.repeat(other, 16)])
    to = np.concatenate([half[zero], near | (free ^ np.uint32(0x80000000)), two.ravel()])
    return at, to


def _replicas(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        fp = b.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
        for i in range(0, len(fp), 4096):
            x = fp[i : i + 4096]
            for half in (0, 1):
                at, to = anchors((x >> np.uint64(32 * half)).astype(np.uint32))
                key = to.astype(np.int64) * 2 + half
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(x[at].view(np.int64))], ["anchor", "fp"])


def bucket_roots(fp: np.ndarray) -> np.ndarray:
    """For each of one bucket's fingerprints the number of the first in its group."""
    root = np.full(len(fp), -1)
    for first in range(len(fp)):
        if root[first] >= 0:
            continue
        root[first], stack = first, [first]
        rest = np.flatnonzero(root < 0)
        while stack and len(rest):
            hit = np.bitwise_count(fp[rest] ^ fp[stack.pop()]) <= MAX_DIFFER
            new, rest = rest[hit], rest[~hit]
            root[new] = first
            stack.extend(new.tolist())
    return root


def _links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by anchor -> edges between fingerprints within MAX_DIFFER bits."""

    def edges(anchor: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
        cut = np.flatnonzero(np.diff(anchor)) + 1
        begin, end = np.concatenate(([0], cut)), np.concatenate((cut, [len(anchor)]))
        large = end - begin > SMALL_BUCKET
        a, b = [], []
        small = np.repeat(~large, end - begin)
        key, x = anchor[small], fp[small]
        for lag in range(1, SMALL_BUCKET):
            same = np.flatnonzero(key[lag:] == key[:-lag]) if len(key) > lag else ()
            if not len(same):
                break
            near = same[np.bitwise_count(x[same] ^ x[same + lag]) <= MAX_DIFFER]
            a.append(x[near])
            b.append(x[near + lag])
        for i in np.flatnonzero(large):
            group = fp[begin[i] : end[i]]
            root = bucket_roots(group)
            own = np.flatnonzero(root != np.arange(len(group)))
            a.append(group[own])
            b.append(group[root[own]])
        pair = np.unique(np.stack([np.concatenate(a), np.concatenate(b)], 1), axis=0) if a else np.empty((0, 2), np.uint64)
        return pa.RecordBatch.from_arrays([pa.array(pair[:, 0].copy().view(np.int64)), pa.array(pair[:, 1].copy().view(np.int64))], ["a", "b"])

    held: list[tuple[np.ndarray, np.ndarray]] = []
    for b in batches:
        if not b.num_rows:
            continue
        anchor = b.column(0).to_numpy(zero_copy_only=False)
        fp = b.column(1).to_numpy(zero_copy_only=False).view(np.uint64)
        last = int(np.searchsorted(anchor, anchor[-1]))  # the last bucket may go on in the next batch
        if last or (held and held[-1][0][-1] != anchor[-1]):
            held.append((anchor[:last], fp[:last]))
            yield edges(np.concatenate([x for x, _ in held]), np.concatenate([x for _, x in held]))
            held = []
        held.append((anchor[last:], fp[last:]))
    if held:
        yield edges(np.concatenate([x for x, _ in held]), np.concatenate([x for _, x in held]))


def near_links(distinct: DataFrame) -> DataFrame:
    """``fp long`` (distinct) -> edges ``(a, b)`` that connect what links."""
    sent = distinct.select("fp").mapInArrow(_replicas, "anchor long, fp long")
    met = sent.repartition("anchor").sortWithinPartitions("anchor")
    return met.mapInArrow(_links, "a long, b long")


def simhash_groups(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``(doc_id, fp long, component_id)``, one row per input row."""
    prints = materialise(fingerprints(docs, doc_id, text))
    distinct = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("first")))
    tree = components(near_links(distinct)).withColumnRenamed("node", "fp")
    tree = materialise(tree.join(distinct, "fp"))
    named = attach(tree.select("fp", "root"), tree.groupBy("root").agg(F.min("first").alias("component_id")), "root")
    nodes = distinct.join(named.select("fp", "component_id", F.lit(True).alias("linked")), "fp", "left")
    nodes = nodes.select("fp", F.when(F.col("linked"), F.col("component_id")).otherwise(F.col("first")).alias("component_id"))
    return attach(prints, nodes, "fp")


def drop_near_duplicates(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One document of each group, the one with the smallest id; columns unchanged.

    Of repeated rows with that id one stays.  Documents with a null id, which
    can't be told apart by name, all stay.
    """
    groups = simhash_groups(docs, doc_id=doc_id, text=text)
    keep = groups.where("doc_id = component_id").groupBy(F.col("doc_id").alias(doc_id)).agg(F.count("*").alias("__n"))
    named = attach(docs.where(F.col(doc_id).isNotNull()), keep, doc_id)
    once = named.where("__n = 1").drop("__n")
    several = named.where("__n > 1").drop("__n").dropDuplicates([doc_id])  # partial aggregates, so that no id meets in one task
    return once.unionByName(several).unionByName(docs.where(F.col(doc_id).isNull()))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash_groups(table(spark, sf_dir, "documents"))
    return groups.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
