"""Files to ingest: ``(backup_id, file_id, path, kind, owner, mtime, n_bytes, attrs, data)``.

A file too long for a row comes in *parts*, a row each, with three columns more: a part's own
bytes begin at ``part_start`` of the file and are the ``part_bytes`` behind the first ``part_lead``
of ``data``; what lies around them is the chunk before and the chunk behind.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from operator import and_

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.chunking import _let
from ..plans.lineage import materialise, running_totals, staged

#: Bytes of a part.
PART = 1 << 20
#: Places of merged files that are broadcast to the files (about 120 bytes each); more are shuffled.
STARTS = 500_000


def as_files(df: DataFrame, file_id: Column, data: Column, *, backup_id: int | Column = 0, path: Column | None = None, kind: Column | None = None, owner: Column | None = None, mtime: Column | None = None, attrs: Column | None = None, beside: dict[str, Column] | None = None) -> DataFrame:
    """Null data is an empty file; ``beside`` are columns more."""
    text = lambda c: F.lit(None).cast("string") if c is None else c.cast("string")
    out = df.select(
        (F.lit(backup_id) if isinstance(backup_id, int) else backup_id).cast("long").alias("backup_id"),
        file_id.cast("long").alias("file_id"),
        text(path).alias("path"),
        text(kind).alias("kind"),
        text(owner).alias("owner"),
        (F.lit(None) if mtime is None else mtime).cast("timestamp").alias("mtime"),
        (F.lit(None) if attrs is None else attrs).cast("map<string,string>").alias("attrs"),
        F.coalesce(data.cast("binary"), F.lit(bytearray())).alias("data"),
        *(c.alias(name) for name, c in (beside or {}).items()),
    )
    return out.withColumn("n_bytes", F.octet_length("data").cast("long"))


def from_table(df: DataFrame, id_col: str, text_col: str, *, kind: str | None = None, owner: str | None = None, path: str | None = None, attrs: list[str] | None = None, backup_id: int = 0) -> DataFrame:
    """One file per row, its bytes the UTF-8 of ``text_col``."""
    pick = lambda c: None if c is None else F.col(c)
    extra = F.create_map(*(x for a in attrs for x in (F.lit(a), F.col(a).cast("string")))) if attrs else None
    return as_files(df, F.col(id_col), F.encode(F.col(text_col), "UTF-8"), backup_id=backup_id, kind=pick(kind), owner=pick(owner), path=pick(path), attrs=extra)


def from_files(spark: SparkSession, path: str, *, glob: str | None = None, modified_after: str | None = None, backup_id: int = 0) -> DataFrame:
    """One file per file below ``path``; the id is a hash of the path."""
    reader = spark.read.format("binaryFile").option("recursiveFileLookup", "true")
    if glob:
        reader = reader.option("pathGlobFilter", glob)
    if modified_after:
        reader = reader.option("modifiedAfter", modified_after)
    df = reader.load(path)
    return as_files(df, F.xxhash64("path"), F.col("content"), backup_id=backup_id, path=F.col("path"), kind=F.substring_index("path", ".", -1), mtime=F.col("modificationTime"))


def from_rows(df: DataFrame, key: Column, order: list[str], line: Column, *, separator: str = "\n", backup_id: int = 0, owner: Column | None = None) -> DataFrame:
    """One file per key: its rows' lines in order, joined by the separator."""
    rows = df.select(key.alias("__key"), F.struct(*order, line.alias("__line")).alias("r"), (F.lit(None).cast("string") if owner is None else owner.cast("string")).alias("__owner"))
    whole = rows.groupBy("__key").agg(F.sort_array(F.collect_list("r")).alias("r"), F.min("__owner").alias("__owner"))
    text = F.concat_ws(separator, F.transform("r", lambda x: x["__line"]))
    return as_files(whole, F.col("__key"), F.encode(text, "UTF-8"), backup_id=backup_id, owner=F.col("__owner"))


def from_vectors(df: DataFrame, id_col: str, vector: str, *, per_file: int = 64, backup_id: int = 0) -> DataFrame:
    """Binary files: little-endian float32 vectors, ``per_file`` consecutive ids in a file."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw = [np.array(v.as_py(), "<f4").tobytes() if v.is_valid else b"" for v in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(raw, pa.binary())], ["id", "raw"])

    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(vector).cast("array<float>").alias("v")).mapInArrow(pack, "id long, raw binary")
    whole = rows.groupBy(F.floor(F.col("id") / per_file).alias("f")).agg(F.sort_array(F.collect_list(F.struct("id", "raw"))).alias("r"))
    data = F.aggregate("r", F.lit(bytearray()), lambda acc, x: F.concat(acc, x["raw"]))
    return as_files(whole, F.col("f"), data, backup_id=backup_id)


def _joined(pieces: Column, separator: bytes) -> Column:
    """Binary pieces in a row: joined as ISO-8859-1 text, once, instead of copying what is there for every piece."""
    text = F.array_join(F.transform(pieces, lambda x: F.decode(x, "ISO-8859-1")), separator.decode("latin-1"))
    return F.encode(text, "ISO-8859-1")


def merge_files(files: DataFrame, by: list[str], *, separator: bytes = b"", order: list[str] | None = None, chunk: int | None = None) -> DataFrame:
    """Concatenate the files of each group, in order of ``order``, into one file.

    Its id is the smallest of the group.  A merged file is one row, so groups must
    fit one, unless ``chunk`` names the size of the fixed chunks it will be cut
    into: then it comes in parts, and may be of any length.
    """
    order = order or ["file_id"]
    if chunk:
        return _merged_parts(files, by, order, separator, max(1, PART // chunk) * chunk, chunk)
    piece = F.struct(*order, F.col("data").alias("__d"))
    whole = files.groupBy(*by).agg(F.min("backup_id").alias("__b"), F.min("file_id").alias("__f"), F.sort_array(F.collect_list(piece)).alias("__r"))
    return as_files(whole, F.col("__f"), _joined(F.transform("__r", lambda x: x["__d"]), separator), backup_id=F.col("__b"))


def _same(names: list[str], others: list[str]) -> Column:
    """Equal, or both null."""
    return reduce(and_, (F.col(a).eqNullSafe(F.col(b)) for a, b in zip(names, others)))


def _merged_parts(files: DataFrame, by: list[str], order: list[str], separator: bytes, part: int, lap: int) -> DataFrame:
    """Merged files in parts of ``part`` bytes with ``lap`` bytes around them.

    Where a file begins in the merged one is a running total of lengths, without
    the bytes; these are then sent once, to the parts they lie in.
    """
    keys = [f"__k{i}" for i in range(len(by) + len(order))]
    group, k, c = keys[: len(by)], len(separator), F.col
    rows = files.select(*(c(n).alias(key) for n, key in zip([*by, *order], keys)), c("backup_id").alias("__b"), c("file_id").alias("__f"), c("data").alias("__d"))
    sizes = lambda df: staged(df.select(*keys, "__b", "__f", F.octet_length("__d").cast("long").alias("__n")))
    own = sizes(rows)
    if not own.groupBy(*keys).agg(F.count("*").alias("n")).where("n > 1").isEmpty():  # equal in order: by their bytes
        tied = rows.groupBy(*keys).agg(F.min("__b").alias("__b"), F.min("__f").alias("__f"), F.sort_array(F.collect_list("__d")).alias("__d"))
        rows = tied.withColumn("__d", _joined(c("__d"), separator))
        own = sizes(rows)
    at = materialise(running_totals(own, keys, {"__at": c("__n") + k}))
    groups = at.groupBy(*group).agg(F.min("__at").alias("__base"), F.min("__b").alias("__file_b"), F.min("__f").alias("__file_f"), (F.sum(c("__n") + k) - k).alias("__total"))
    theirs, found = [f"__g{n}" for n in group], [f"__s{n}" for n in keys]
    starts = at.select(*keys, "__at").join(groups.withColumnsRenamed(dict(zip(group, theirs))), _same(group, theirs))
    starts = materialise(starts.select(*(c(n).alias(s) for n, s in zip(keys, found)), (c("__at") - c("__base")).alias("__start"), "__file_b", "__file_f", "__total"))
    rows = rows.drop("__b", "__f").join(F.broadcast(starts) if starts.count() <= STARTS else starts, _same(keys, found))
    # a separator goes with the file behind it
    rows = rows.withColumn("__d", F.when(c("__start") > 0, F.concat(F.lit(bytearray(separator)), "__d")).otherwise(c("__d")))
    rows = rows.withColumn("__start", F.greatest(c("__start") - k, F.lit(0)))

    def pieces(d: Column) -> Column:
        start, end = c("__start"), c("__start") + F.octet_length(d)
        numbers = F.sequence(F.floor(F.greatest(start - lap, F.lit(0)) / part), F.floor((F.greatest(end - 1, start) + lap) / part))

        def piece(p: Column) -> Column:
            a, b = F.greatest(start, p * part - lap), F.least(end, p * part + part + lap)
            return F.struct(p.alias("__part"), a.alias("__a"), F.substring(d, (a - start + 1).cast("int"), (b - a).cast("int")).alias("__p"))

        return F.transform(numbers, piece)

    rows = rows.select(*group, "__file_b", "__file_f", "__total", F.inline(_let(c("__d"), pieces)))
    met = rows.groupBy(*group, "__part").agg(*(F.min(n).alias(n) for n in ("__file_b", "__file_f", "__total")), F.sort_array(F.collect_list(F.struct("__a", "__p"))).alias("__r"))
    lead = F.when(c("__part") > 0, lap).otherwise(0)
    met = met.withColumn("__d", _joined(F.transform("__r", lambda x: x["__p"]), b"")).withColumn("__own", F.least(F.lit(part), F.octet_length("__d") - lead))
    beside = {"part_start": c("__part") * part, "part_lead": lead, "part_bytes": c("__own"), "__total": c("__total")}
    out = as_files(met.where("__part = 0 or __own > 0"), c("__file_f"), c("__d"), backup_id=c("__file_b"), beside=beside)
    return out.withColumn("n_bytes", c("__total")).drop("__total")


def snapshot_series(df: DataFrame, text_col: str, id_col: str, versions: int, period: int, mode: str = "insert") -> DataFrame:
    """``(backup_id, file_id, text)``: versions of a table with controlled churn.

    By version g a document d has had ``(d + g) div period - d div period``
    revisions; if any, a tag with their number is inserted at half of the
    characters, overwrites there, or is appended.  Pure arithmetic, so SQL can
    rebuild it.
    """
    g, d, text = F.col("backup_id"), F.col(id_col).cast("long"), F.coalesce(F.col(text_col), F.lit(""))
    rows = df.withColumn("backup_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(versions - 1).cast("long"))))
    edits = F.floor((d + g) / period) - F.floor(d / period)
    tag = F.concat(F.lit(" [rev "), F.lpad(edits.cast("string"), 4, "0"), F.lit("] "))
    half = F.floor(F.length(text) / 2).cast("int")
    after = {"insert": half + 1, "overwrite": half + 1 + F.length(tag), "append": None}[mode]
    changed = F.concat(text, tag) if after is None else F.concat(F.substring(text, F.lit(1), half), tag, F.substring(text, after, F.length(text)))
    return rows.select("backup_id", d.alias("file_id"), F.when(edits > 0, changed).otherwise(text).alias("text"))


def series_files(df: DataFrame, text_col: str, id_col: str, versions: int, period: int, mode: str = "insert") -> DataFrame:
    """The series as files."""
    rows = snapshot_series(df, text_col, id_col, versions, period, mode)
    return as_files(rows, F.col("file_id"), F.encode("text", "UTF-8"), backup_id=F.col("backup_id"))
