"""Approximate nearest neighbours by inner product: score-aware quantisation.

A vector is cut into pairs of dimensions and each pair is coded by one of 16
centres, four bits.  Centres and codes minimise an anisotropic loss in which the
part of the residual that is parallel to the vector weighs ``eta`` times the
rest, since it is that part which moves large inner products.  Scanning a block
of vectors for a query adds up entries of small tables (two codes, so one byte,
at a time).  The best of each block are reranked exactly on the original vectors,
and so is every other vector that the error of its code does not rule out: within
a block no neighbour is lost, however many vectors share a code.

The index is spread over cells of a coarse quantiser; how many cells a query
probes is calibrated on the sample so that ``recall`` is met: few on clustered
data, all of them on data without structure.  A query goes on to further cells
until those it has probed hold ``k`` other vectors.  Cells and query groups are dealt
out in units of bounded size, so neither a hot cell nor many queries meet in one
task; a block is sent once per ``QUERIES`` queries of its cell, a query once per
block it probes.  Codebooks, cells and calibration come from a bounded sample; every row is
indexed.

Defined cases: vectors that are null, zero, of another length than most, or
holding null or non-finite components take no part, nor do rows with a null id;
repeated query rows count once; candidates are rows with another id than the
query's; equal scores are ordered by smaller id; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans.lineage import materialise
from .common import table

CODES = 16
SAMPLE = 6_000
PARALLEL = 0.2
#: Vectors of a block and queries of a group that one unit of work compares.
BLOCK, QUERIES = 8192, 8192
#: Vectors of a block reranked first; their exact scores bound what else is reranked.
SHORTLIST = 160
RECALL = 0.97
MAX_CELLS = 1024


class Quantiser:
    """Anisotropic product quantiser with four-bit codes; pairs of dimensions."""

    def __init__(self, dim: int, parallel: float = PARALLEL):
        self.dim, self.parts = dim, -(-dim // 4) * 2  # even, so that two codes fill a byte
        self.eta = max(1.0, (dim - 1) * parallel**2 / (1 - parallel**2))
        self.books = np.zeros((self.parts, CODES, 2))

    def _split(self, x: np.ndarray) -> np.ndarray:
        wide = np.zeros((len(x), self.parts * 2))
        wide[:, : self.dim] = x
        return wide.reshape(len(x), self.parts, 2)

    def codes(self, x: np.ndarray, sweeps: int = 2, start: np.ndarray | None = None) -> np.ndarray:
        """Codes by coordinate descent on the anisotropic loss, [n, parts]."""
        v = self._split(x)
        u = v / np.linalg.norm(x, axis=1)[:, None, None]
        if start is None:
            code = np.stack([((v[:, s, None] - self.books[s]) ** 2).sum(2).argmin(1) for s in range(self.parts)], 1)
        else:
            code = start.copy()
        part = np.arange(self.parts)
        slant = np.einsum("nsd,nsd->ns", u, v - self.books[part, code])  # each part's share of the parallel residual
        total = slant.sum(1)
        for _ in range(sweeps):
            for s in range(self.parts):
                off = v[:, s, None] - self.books[s]
                along = np.einsum("nd,nkd->nk", u[:, s], off)
                loss = (off**2).sum(2) + (self.eta - 1) * ((total - slant[:, s])[:, None] + along) ** 2
                code[:, s] = loss.argmin(1)
                new = along[np.arange(len(x)), code[:, s]]
                total += new - slant[:, s]
                slant[:, s] = new
        return code

    def fit(self, x: np.ndarray, rounds: int = 6) -> Quantiser:
        v = self._split(x)
        u = v / np.linalg.norm(x, axis=1)[:, None, None]
        spread = np.linspace(0, len(x) - 1, CODES).astype(int)
        for s in range(self.parts):
            self.books[s] = v[np.argsort(np.arctan2(v[:, s, 1], v[:, s, 0]), kind="stable"), s][spread]
        code = None
        for _ in range(rounds):
            code = self.codes(x, 1, code)
            slant = np.einsum("nsd,nsd->ns", u, v - self.books[np.arange(self.parts), code])
            total = slant.sum(1)
            for s in range(self.parts):
                rest = total - slant[:, s] + np.einsum("nd,nd->n", u[:, s], v[:, s])
                for k in range(CODES):
                    own = code[:, s] == k
                    if own.any():
                        w = u[own, s]
                        left = own.sum() * np.eye(2) + (self.eta - 1) * w.T @ w
                        self.books[s, k] = np.linalg.solve(left, v[own, s].sum(0) + (self.eta - 1) * w.T @ rest[own])
                new = np.einsum("nd,nd->n", u[:, s], v[:, s] - self.books[s, code[:, s]])
                total += new - slant[:, s]
                slant[:, s] = new
        return self

    def pack(self, code: np.ndarray) -> np.ndarray:
        return (code[:, ::2] | code[:, 1::2] << 4).astype(np.uint8)

    def decode(self, packed: np.ndarray) -> np.ndarray:
        """What packed codes stand for, [n, dim]."""
        code = np.stack([packed & 15, packed >> 4], 2).reshape(len(packed), self.parts)
        return self.books[np.arange(self.parts), code].reshape(len(packed), -1)[:, : self.dim]

    def tables(self, q: np.ndarray) -> np.ndarray:
        """[queries, bytes, 256]: inner products with what a byte's two codes stand for."""
        dots = np.einsum("qsd,skd->qsk", self._split(q), self.books)
        low, high = dots[:, ::2], dots[:, 1::2]
        return (high[..., :, None] + low[..., None, :]).reshape(len(q), self.parts // 2, 256).astype(np.float32)

    def scan(self, q: np.ndarray, packed: np.ndarray) -> np.ndarray:
        """Approximate inner products [queries, vectors] from table entries."""
        t = self.tables(q)
        out = np.zeros((len(q), len(packed)), np.float32)
        for byte in range(t.shape[1]):
            out += t[:, byte].take(packed[:, byte], axis=1)
        return out


def dots(q: np.ndarray, x: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Inner products of the pairs (i, j), all summed in one way, so that equal vectors have equal scores."""
    out = np.empty(len(i))
    step = max(1, (1 << 22) // q.shape[1])
    for s in range(0, len(i), step):
        out[s : s + step] = np.einsum("nd,nd->n", q[i[s : s + step]], x[j[s : s + step]])
    return out


def search_block(quantiser: Quantiser, q: np.ndarray, q_id: np.ndarray, x: np.ndarray, x_id: np.ndarray, packed: np.ndarray, k: int, shortlist: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of the query, row of the vector, score): each query's best of a block, by id where scores tie.

    ``x_id`` ascends.  The ``shortlist`` best of the scan give a score that the k-th
    best reaches at least.  With ``y`` what a vector's code stands for, ``x = along * y + w``
    and ``w`` at right angles to ``y``; so the scan's score bounds the exact one, and
    all whose bound reaches that score are compared exactly.
    """
    at, to, score = [], [], []
    short = min(max(shortlist, k), len(x))
    y = quantiser.decode(packed)
    y2 = (y**2).sum(1)
    along = (x * y).sum(1) / np.maximum(y2, 1e-300)
    y_norm, x_norm = np.sqrt(y2), np.linalg.norm(x, axis=1)
    off = np.linalg.norm(x - along[:, None] * y, axis=1)
    for s in range(0, len(q), 64):
        part, ids = q[s : s + 64], q_id[s : s + 64]
        own = ids[:, None] == x_id[None]
        rough = quantiser.scan(part, packed).astype(np.float64)
        rows, q_norm = np.arange(len(part)), np.linalg.norm(part, axis=1)[:, None]
        first = np.argpartition(np.where(own, -np.inf, rough), len(x) - short, axis=1)[:, len(x) - short :]
        sure = dots(part, x, np.repeat(rows, short), first.ravel()).reshape(first.shape)
        sure[np.take_along_axis(own, first, 1)] = -np.inf
        least = np.partition(sure, short - k, axis=1)[:, short - k, None] if short >= k else np.full((len(part), 1), -np.inf)
        slip = 2e-7 * (quantiser.parts + 8) * q_norm * y_norm  # rounding of the scan, single precision
        wide = np.sqrt(np.maximum(0, q_norm**2 - (np.maximum(0, np.abs(rough) - slip) / np.maximum(y_norm, 1e-300)) ** 2))
        bound = along * rough + np.abs(along) * slip + off * wide + 1e-9 * q_norm * x_norm
        keep = ~(bound < least) & ~own
        some = np.flatnonzero(keep.any(0))
        keep = keep[:, some]
        exact = np.where(keep, part @ x[some].T, -np.inf)
        if len(some) > k:
            kth = np.partition(exact, len(some) - k, axis=1)[:, len(some) - k, None]
            keep = exact >= kth - 1e-9 * q_norm * x_norm[some]  # the rest is surely below
        i, j = np.nonzero(keep & (exact > -np.inf))
        found = dots(part, x, i, some[j])
        order = np.lexsort((j, -found, i))
        i, j, found = i[order], some[j[order]], found[order]
        best = np.arange(len(i)) - np.searchsorted(i, i) < k
        at.append(i[best] + s)
        to.append(j[best])
        score.append(found[best])
    return np.concatenate(at), np.concatenate(to), np.concatenate(score)


def fit_cells(x: np.ndarray, cells: int, rounds: int = 8) -> np.ndarray:
    """k-means centres; deterministic."""
    c = x[np.linspace(0, len(x) - 1, cells).astype(int)].copy()
    for _ in range(rounds if cells > 1 else 1):
        own = nearest_cell(x, c)
        sums = np.zeros_like(c)
        np.add.at(sums, own, x)
        n = np.bincount(own, minlength=cells)
        c[n > 0] = sums[n > 0] / n[n > 0, None]
    return c


def nearest_cell(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return ((c**2).sum(1) - 2 * x @ c.T).argmin(1)


def calibrate(x: np.ndarray, centres: np.ndarray, k: int, recall: float) -> int:
    """Cells a query must probe so that the sample's own neighbours are found."""
    if len(centres) == 1 or len(x) < 2:
        return len(centres)
    q = x[:: max(1, len(x) // 256)]
    dots = q @ x.T
    dots[np.arange(len(q)), np.arange(0, len(x), max(1, len(x) // 256))] = -np.inf
    best = np.argsort(-dots, axis=1)[:, : min(k, len(x) - 1)]
    rank = np.argsort(np.argsort(-(q @ centres.T), axis=1), axis=1)
    seen = np.sort(np.take_along_axis(rank, nearest_cell(x, centres)[best], 1).ravel())
    return int(seen[min(len(seen) - 1, int(np.ceil(recall * len(seen))))]) + 1


def nearest(rows: DataFrame, is_query, *, k: int = 20, vec_id: str = "vec_id", vector: str = "embedding", recall: float = RECALL, shortlist: int = SHORTLIST, block: int = BLOCK) -> DataFrame:
    """``(query_id, rank, vec_id, score)``: each query's ``k`` nearest of all other rows.

    ``is_query`` is a condition on ``vec_id``.
    """
    spark = rows.sparkSession
    finite = lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) != float("inf"))
    v = F.col("vector")
    # vectors of floats are sent as floats, which lose nothing, and multiplied as doubles
    kind = np.float32 if rows.schema[vector].dataType.simpleString() == "array<float>" else np.float64
    rows = rows.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("vector"))
    rows = rows.where(F.col("vec_id").isNotNull() & F.coalesce(F.forall(v, finite) & F.exists(v, lambda e: e != 0), F.lit(False)))
    schema = "query_id long, rank int, vec_id long, score double"
    dims = rows.groupBy(F.size("vector").alias("d")).count().orderBy(F.desc("count"), "d").first()
    if dims is None:
        return spark.createDataFrame([], schema)
    dim, total = dims["d"], dims["count"]
    rows = rows.where(F.size("vector") == dim)
    share = F.pmod(F.xxhash64("vec_id", F.lit("sample")), F.lit(1 << 24)) < max(1, int((1 << 24) * min(1.0, SAMPLE / total)))
    got = rows.where(share).limit(2 * SAMPLE).select("vec_id", "vector").collect() or rows.limit(1).collect()
    got.sort()  # the same model on every run
    sample = np.array([r["vector"] for r in got], float)
    centres = fit_cells(sample, int(min(MAX_CELLS, len(sample), max(1, total // block))))
    probes = calibrate(sample, centres, k, recall)
    quantiser = Quantiser(dim).fit(sample)
    model = spark.sparkContext.broadcast((quantiser, centres))

    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        quantiser, centres = model.value
        for b in batches:
            for s in range(0, b.num_rows, 4096):
                part = b.slice(s, 4096)
                x = part.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)
                packed = quantiser.pack(quantiser.codes(x))
                raw = lambda a: pa.FixedSizeBinaryArray.from_buffers(pa.binary(a.shape[1] * a.itemsize), len(a), [None, pa.py_buffer(np.ascontiguousarray(a).tobytes())]).cast(pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(nearest_cell(x, centres).astype(np.int32)), raw(packed), raw(x.astype(kind))], ["vec_id", "cell", "code", "vector"])

    indexed = materialise(rows.mapInArrow(index, "vec_id long, cell int, code binary, vector binary"))

    held = np.zeros(len(centres), np.int64)
    for r in indexed.groupBy("cell").count().collect():  # at most MAX_CELLS rows
        held[r["cell"]] = r["count"]

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, centres = model.value
        for b in batches:
            x = np.frombuffer(b"".join(b.column(1).to_pylist()), kind).astype(float).reshape(-1, dim)
            order = np.argsort(-(x @ centres.T), axis=1, kind="stable").astype(np.int32)
            # rows of the query's own id, wherever they are, are not among its neighbours
            few = held[order].cumsum(1) < k + b.column(2).to_numpy(zero_copy_only=False)[:, None]
            to = [row[:n] for row, n in zip(order.tolist(), np.maximum(probes, few.sum(1) + 1).tolist())]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(to, pa.list_(pa.int32())), b.column(1)], ["vec_id", "cells", "vector"])

    asked = indexed.where(is_query).groupBy("vec_id").agg(F.first("vector").alias("vector"), F.count("*").alias("copies"))
    asked = asked.mapInArrow(route, "vec_id long, cells array<int>, vector binary")
    asked = asked.select("vec_id", "vector", F.explode("cells").alias("cell"))
    asked = materialise(asked)
    # at most MAX_CELLS rows each
    blocks = indexed.groupBy("cell").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    groups = asked.groupBy("cell").agg(F.ceil(F.count("*") / QUERIES).cast("int").alias("groups"))
    grid = F.broadcast(materialise(blocks.join(groups, "cell")))
    place = lambda c: F.pmod(F.xxhash64("vec_id", F.lit("place")), F.col(c)).cast("int")
    every = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    a = indexed.join(grid, "cell").withColumn("blk", place("blocks")).withColumn("grp", every("groups"))
    b = asked.join(grid, "cell").withColumn("grp", place("groups")).withColumn("blk", every("blocks"))
    both = a.select("cell", "blk", "grp", "vec_id", "code", "vector").unionByName(b.select("cell", "blk", "grp", "vec_id", F.lit(None).cast("binary").alias("code"), "vector"))

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        quantiser, _ = model.value
        asks = pdf["code"].isna().to_numpy()
        q, x = pdf[asks], pdf[~asks].sort_values("vec_id")
        if not len(q) or not len(x):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []})
        wide = lambda f: np.frombuffer(b"".join(f["vector"]), kind).astype(float).reshape(-1, dim)
        packed = np.frombuffer(b"".join(x["code"]), np.uint8).reshape(len(x), -1)
        q_id, x_id = q["vec_id"].to_numpy(), x["vec_id"].to_numpy()
        i, j, score = search_block(quantiser, wide(q), q_id, wide(x), x_id, packed, k, max(shortlist, 4 * k))
        return pd.DataFrame({"query_id": q_id[i], "vec_id": x_id[j], "score": score})

    found = both.groupBy("cell", "blk", "grp").applyInPandas(work, "query_id long, vec_id long, score double")
    order = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    out = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return out.select("query_id", "rank", "vec_id", "score")


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)
