"""The set of byte strings to search for."""

from __future__ import annotations

from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A dictionary lives on the driver and in every task.
MAX_BYTES = 64 << 20


@dataclass(frozen=True)
class Dictionary:
    """Keywords in order; a keyword's id is its position."""

    keywords: tuple[bytes, ...]
    longest: int = field(init=False)

    def __post_init__(self):
        if not self.keywords:
            raise ValueError("a dictionary needs a keyword")
        if any(not k for k in self.keywords):
            raise ValueError("a keyword can't be empty")
        if len(set(self.keywords)) < len(self.keywords):
            raise ValueError("a keyword occurs twice")
        if sum(map(len, self.keywords)) > MAX_BYTES:
            raise ValueError(f"a dictionary may have {MAX_BYTES} bytes")
        object.__setattr__(self, "longest", max(map(len, self.keywords)))

    @staticmethod
    def of(*keywords: str | bytes) -> Dictionary:
        return Dictionary(tuple(k.encode("utf-8") if isinstance(k, str) else bytes(k) for k in keywords))

    @staticmethod
    def from_df(df: DataFrame, column: str) -> Dictionary:
        """Distinct values of a column in byte order; its size is checked before it is collected."""
        words = df.select(F.col(column).cast("binary").alias("kw")).where("kw is not null and octet_length(kw) > 0").distinct()
        if (words.agg(F.sum(F.octet_length("kw"))).first()[0] or 0) > MAX_BYTES:
            raise ValueError(f"a dictionary may have {MAX_BYTES} bytes")
        return Dictionary(tuple(bytes(r.kw) for r in words.orderBy("kw").collect()))

    @staticmethod
    def from_files(spark: SparkSession, path: str, fmt: str = "text", column: str | None = None) -> Dictionary:
        """Keywords from text (a line each), CSV with a header, JSON, Parquet or ORC files."""
        reader = spark.read.option("header", "true") if fmt == "csv" else spark.read
        rows = reader.format(fmt).load(path)
        return Dictionary.from_df(rows, column or rows.columns[0])

    def __len__(self) -> int:
        return len(self.keywords)

    def table(self, spark: SparkSession) -> DataFrame:
        """``(kw_id, kw, n)``"""
        ids, sizes = pa.array(range(len(self)), pa.int32()), pa.array([len(k) for k in self.keywords], pa.int32())
        return spark.createDataFrame(pa.table([ids, pa.array(self.keywords, pa.binary()), sizes], ["kw_id", "kw", "n"]), "kw_id int, kw binary, n int")
