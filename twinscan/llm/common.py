"""Helpers shared by the training-data operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import materialise

#: Words of a text: runs of characters other than space, tab, LF, VT, FF, CR.
WORD = r"[^\x20\x09-\x0D]+"
#: A key is hot if it holds more than one in HOT rows; so fewer than HOT keys are.
HOT = 4096
#: Rows up to which a small table is broadcast.
BROADCAST_ROWS = HOT


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def same(a: Column, b: Column) -> Column:
    return a.eqNullSafe(b)


def _on(left: DataFrame, right: DataFrame, keys: list[str]) -> Column:
    """Equality of ``keys``, which ``right`` calls ``__k0``, ``__k1``..., nulls matching nulls."""
    on = None
    for i, k in enumerate(keys):
        one = left[k].eqNullSafe(right[f"__k{i}"])
        on = one if on is None else on & one
    return on


def hot_keys(rows: DataFrame, keys: list[str]) -> DataFrame:
    """``(__k0, __k1...)``: the keys that hold more than one in ``HOT`` rows, so fewer than ``HOT``."""
    total = rows.count()
    named = rows.groupBy(*(F.col(k).alias(f"__k{i}") for i, k in enumerate(keys))).agg(F.count("*").alias("__n"))
    return named.where(F.col("__n") * HOT > total).drop("__n")


def attach(rows: DataFrame, small: DataFrame, keys: str | list[str], limit: int = BROADCAST_ROWS) -> DataFrame:
    """Left-join ``small`` (one row per key, nulls match nulls) onto ``rows``.

    ``small`` is written out and counted; up to ``limit`` rows are broadcast.
    Beyond that both sides are shuffled, but for the hot keys of ``rows``: these
    are fewer than ``HOT``, so their part of ``small`` is broadcast, and no key
    meets in one task.
    """
    keys = [keys] if isinstance(keys, str) else keys
    own = [f"__k{i}" for i in range(len(keys))]
    right = materialise(small.withColumnsRenamed(dict(zip(keys, own))))
    if right.count() <= limit:
        return rows.join(F.broadcast(right), _on(rows, right, keys), "left").drop(*own)
    hot = materialise(hot_keys(rows, keys))
    if not hot.count():
        return rows.join(right, _on(rows, right, keys), "left").drop(*own)
    asked = hot.withColumnsRenamed({o: f"__h{i}" for i, o in enumerate(own)})
    few = right.join(F.broadcast(asked), _on(asked, right, [f"__h{i}" for i in range(len(own))]), "right").drop(*own)
    few = few.withColumnsRenamed({f"__h{i}": o for i, o in enumerate(own)})
    near = rows.join(F.broadcast(few), _on(rows, few, keys)).drop(*own)
    cold = rows.join(F.broadcast(hot), _on(rows, hot, keys), "left_anti")
    return near.unionByName(cold.join(right, _on(cold, right, keys), "left").drop(*own))


def _lowest(edges: DataFrame, total: int) -> DataFrame:
    """``edges(u, v)`` with ``m``: the smallest ``v`` of their ``u``; hot ``u`` are looked up in a broadcast table."""
    low = edges.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("__n"))
    hot = F.col("__n") * HOT > total
    few = F.broadcast(low.where(hot).select("u", "m"))  # fewer than HOT
    far = edges.join(few, "u", "left_anti").join(low.where(~hot).select("u", "m"), "u")
    return edges.join(few, "u").unionByName(far)


def components(edges: DataFrame, max_rounds: int = 50) -> DataFrame:
    """Connected components of ``edges(a long, b long)`` -> ``(node, root)``.

    ``root`` is the smallest node reachable.  Only nodes with an edge to another
    node come out, roots included.  Alternates large-star and small-star steps
    until the edge set no longer changes; each round is checkpointed.  The hub of
    a large star is never a join key: hubs are few and their minima broadcast.
    """
    e = materialise(
        edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()
    )
    before = None
    for _ in range(max_rounds):
        mark = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == before or mark[0] == 0:
            break
        before = mark
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _lowest(both, 2 * mark[0]).where("v > u").select(F.col("v").alias("u"), F.least("u", "m").alias("v")).distinct()
        met = _lowest(large, mark[0])
        small = met.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = materialise(small.unionByName(met.select("u", F.col("m").alias("v"))).where("u <> v").distinct())
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
