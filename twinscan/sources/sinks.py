"""Where matches go."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

FORMATS = ("parquet", "orc", "json", "csv")
#: Columns that text formats are read back with.
KINDS = {"backup_id": "long", "file_id": "long", "kw_id": "int", "kw": "string", "offset": "long", "via": "string"}


def write_matches(matches: DataFrame, path: str | None, fmt: str = "parquet", mode: str = "error") -> None:
    """Matches as files, partitioned by backup; ``noop`` runs the search to the end and keeps nothing.

    Offsets of a backup are written as they are found: nothing is sorted or collected.
    """
    if fmt == "noop":
        matches.write.format("noop").mode("overwrite").save()
        return
    if fmt not in FORMATS:
        raise ValueError(f"the format is noop or one of {FORMATS}")
    out = matches.write.format(fmt).mode(mode)
    if fmt == "csv":
        out = out.option("header", "true").option("escape", '"')
    (out.partitionBy("backup_id") if "backup_id" in matches.columns else out).save(path)


def read_matches(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    reader = spark.read.format(fmt)
    if fmt in ("json", "csv"):
        names = spark.read.format(fmt).option("header", "true").load(path).columns
        reader = reader.schema(", ".join(f"`{n}` {KINDS[n]}" for n in names))
        if fmt == "csv":
            reader = reader.option("header", "true").option("escape", '"')
    return reader.load(path)
