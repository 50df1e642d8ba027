"""Cutting lineage, and running totals without a global window."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Rows up to which a running total may be one window in one task.
ONE_TASK = 50_000
#: Folders of the tables staged in each ``scratch`` that is open.
_scopes: list[list[str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The shared folder that ``spark.checkpoint.dir`` names.

    Only a local session may do without that setting: a temporary folder of a
    cluster's driver can't be seen by its executors, so there it is an error.
    """
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        folder = sc.getConf().get("spark.checkpoint.dir")
        if not folder:
            if not (sc.master == "local" or sc.master.startswith("local[")):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            folder = tempfile.mkdtemp(prefix="twinscan-")
        sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get()


def materialise(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def staged(df: DataFrame) -> DataFrame:
    """A table written once to the shared folder as Parquet: later readers take the columns they need."""
    path = f"{shared_folder(df.sparkSession)}/staged-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if _scopes:
        _scopes[-1].append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """Tables that are staged within are deleted when it ends: what is wanted of them has to be materialised before.

    Spark deletes shuffle files and, if told to, checkpoints once their objects are collected, so that is asked for.
    """
    _scopes.append([])
    try:
        yield
    finally:
        for name in _scopes.pop():
            path = spark._jvm.org.apache.hadoop.fs.Path(name)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        gc.collect()
        spark._jvm.System.gc()


def forget(spark: SparkSession) -> None:
    """Delete what this session has checkpointed and staged; DataFrames built on it can't be read any more."""
    path = spark._jvm.org.apache.hadoop.fs.Path(shared_folder(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def running_totals(df: DataFrame, order: list[str | Column], sums: dict[str, str | Column], one_task: int = 0) -> DataFrame:
    """Add for each ``name: value`` the sum of ``value`` over all rows before, in ``order`` (which must be total).

    Rows are range-partitioned and summed per partition; the sums before each
    partition come from one row per partition.  A table of at most ``one_task``
    rows is summed in one task instead.
    """
    values = {n: (F.col(v) if isinstance(v, str) else v) for n, v in sums.items()}
    zero = lambda c: F.coalesce(c, F.lit(0))
    if one_task and df.limit(one_task + 1).count() <= one_task:
        run = W.orderBy(*order).rowsBetween(W.unboundedPreceding, -1)
        return df.select("*", *(zero(F.sum(v).over(run)).alias(n) for n, v in values.items()))
    ranged = df.repartitionByRange(*order).sortWithinPartitions(*order)
    number = F.monotonically_increasing_id()
    ranged = materialise(ranged.withColumn("__part", F.shiftright(number, 33)).withColumn("__row", number))
    parts = ranged.groupBy("__part").agg(*(F.sum(v).alias(f"__sum_{n}") for n, v in values.items()))
    ahead = W.orderBy("__part").rowsBetween(W.unboundedPreceding, -1)  # one row per partition
    parts = parts.select("__part", *(zero(F.sum(f"__sum_{n}").over(ahead)).alias(f"__sum_{n}") for n in values))
    run = W.partitionBy("__part").orderBy("__row").rowsBetween(W.unboundedPreceding, -1)
    out = ranged.select("*", *(zero(F.sum(v).over(run)).alias(n) for n, v in values.items())).join(F.broadcast(parts), "__part")
    for n in values:
        out = out.withColumn(n, F.col(n) + F.col(f"__sum_{n}"))
    return out.drop("__part", "__row", *(f"__sum_{n}" for n in values))


def running_total(df: DataFrame, order: list[str], value: str, name: str) -> DataFrame:
    """``running_totals`` of one whole number."""
    return running_totals(df, order, {name: value}).withColumn(name, F.col(name).cast("long"))
