"""Sharding in Hilbert-curve order.

Several metadata dimensions (source, language, length) are quantised to a grid
whose Hilbert index orders the documents; runs of that order become shards, so
each shard, and each file of it, covers a compact part of every dimension and
can be pruned by its minima and maxima.  Equal texts are a group: a group has
one place on the curve (its first source and language), so its members are
neighbours and only a cut can part them.

The law is ``rows``: shards hold counts at most one apart.  The order is total
(curve, text hash, id), so a group of any size is dealt over several range
partitions; places come from counts per partition, not from one global window.

Defined cases: null text has size 1 and CRC 0; texts of any length count whole;
null source and language have grid place 0; repeated rows are interchangeable; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import ONE_TASK, materialise, running_totals
from .common import attach, table

SHARDS = 8
BITS = 8


def curve_index(grid: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Hilbert index of integer points [n, dims], each coordinate of ``bits`` bits.

    Works down the bits of all points at once: each level exchanges or inverts
    the lower bits as the curve turns, and Gray-decodes what is left.
    """
    x = grid.astype(np.int64).copy()
    dims = x.shape[1]
    for level in range(bits - 1, 0, -1):
        low = (1 << level) - 1
        for d in range(dims):
            turned = (x[:, d] >> level & 1).astype(bool)
            swap = np.where(turned, 0, (x[:, 0] ^ x[:, d]) & low)
            x[:, 0] ^= np.where(turned, low, swap)
            x[:, d] ^= swap
    for d in range(1, dims):
        x[:, d] ^= x[:, d - 1]
    flip = np.zeros(len(x), np.int64)
    for level in range(bits - 1, 0, -1):
        flip ^= np.where(x[:, -1] >> level & 1, (1 << level) - 1, 0)
    x ^= flip[:, None]
    out = np.zeros(len(x), np.int64)
    for level in range(bits - 1, -1, -1):
        for d in range(dims):
            out = out << 1 | (x[:, d] >> level & 1)
    return out


def _curve(dims: int, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            grid = np.stack([b.column(f"g{d}").to_numpy(zero_copy_only=False) for d in range(dims)], 1)
            kept = [n for n in b.schema.names if n[0] != "g"]
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in kept), pa.array(curve_index(grid, bits))], [*kept, "curve"])

    return run


def ranked(rows: DataFrame, column: str, name: str, bits: int = BITS, one_task: int = ONE_TASK) -> DataFrame:
    """Add ``name``: the place of a value among the distinct ones, scaled to ``bits`` bits."""
    values = materialise(rows.select(column).distinct().where(F.col(column).isNotNull()))
    last = max(1, values.count() - 1)
    values = running_totals(values, [column], {"__at": F.lit(1)}, one_task)
    values = values.select(column, F.floor(F.col("__at") * ((1 << bits) - 1) / F.lit(last)).cast("int").alias(name))
    return attach(rows, values, column).withColumn(name, F.coalesce(F.col(name), F.lit(0)))


def hilbert_order(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", dims: tuple[str, ...] = ("source", "lang"), bits: int = BITS) -> DataFrame:
    """``(doc_id, size, text_crc32, place, total, curve, *dims)``: place counts from 0 in curve order."""
    body = F.col(text).cast("string")
    rows = docs.select(
        F.col(doc_id).alias("doc_id"),
        (F.coalesce(F.octet_length(body), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(body, F.lit("")).cast("binary")).alias("text_crc32"),
        F.xxhash64(body).alias("h"),
        *(F.col(d).cast("string").alias(f"d{i}") for i, d in enumerate(dims)),
    )
    rows = materialise(rows)
    groups = rows.groupBy("h", "size").agg(*(F.min(f"d{i}").alias(f"s{i}") for i in range(len(dims))))
    placed = materialise(attach(rows, groups, ["h", "size"]))
    for i in range(len(dims)):
        placed = ranked(placed, f"s{i}", f"g{i}", bits)
    top = float((1 << bits) - 1)
    placed = placed.withColumn(f"g{len(dims)}", F.least(F.lit(top), F.floor(F.log2("size") * F.lit(top / 32))).cast("int"))
    kept = ["doc_id", "size", "text_crc32", "h", *(f"d{i}" for i in range(len(dims)))]
    placed = placed.select(*kept, *(f"g{i}" for i in range(len(dims) + 1)))
    kinds = ", ".join(f"{n} {placed.schema[n].dataType.simpleString()}" for n in kept)
    placed = materialise(placed.mapInArrow(_curve(len(dims) + 1, bits), f"{kinds}, curve long"))
    out = running_totals(placed, ["curve", "h", "doc_id", "size"], {"place": F.lit(1)})
    named = [F.col(f"d{i}").alias(d) for i, d in enumerate(dims)]
    return out.select("doc_id", "size", "text_crc32", F.col("place").cast("long").alias("place"), F.lit(placed.count()).cast("long").alias("total"), "curve", *named)


def shard(docs: DataFrame, shards: int = SHARDS, **options) -> DataFrame:
    """Adds ``shard`` and ``slot`` (from 0 in each shard) to ``hilbert_order``: runs of equal length."""
    ordered = hilbert_order(docs, **options)
    n = F.lit(shards)
    number = F.expr(f"place * {shards} div total")
    first = F.ceil(number * F.col("total") / n)
    return ordered.withColumn("shard", number.cast("int")).withColumn("slot", (F.col("place") - first).cast("long"))


def zone_map(sharded: DataFrame, *columns: str) -> DataFrame:
    """Rows, bytes, minimum and maximum of each column by shard: what a reader prunes by."""
    edges = [f(c).alias(f"{f.__name__}_{c}") for c in columns for f in (F.min, F.max)]
    return sharded.groupBy("shard").agg(F.count("*").alias("rows"), F.sum("size").alias("bytes"), *edges)


def write_shards(docs: DataFrame, path: str, shards: int = SHARDS, *, doc_id: str = "doc_id") -> None:
    """Write the documents as Parquet, one folder per shard, each sorted along the curve."""
    at = shard(docs, shards, doc_id=doc_id).select(F.col("doc_id").alias("__id"), "shard", "slot").dropDuplicates(["__id"])
    full = docs.join(at, docs[doc_id].eqNullSafe(at["__id"])).drop("__id")
    full.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = shard(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve")
