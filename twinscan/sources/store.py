"""A deduplicated store: distinct chunks in containers, recipes, files.

``chunks(fp, len, data, container_id, slot, container_off)``
``recipes(backup_id, file_id, seq, fp, prev_fp, next_fp, start, len)``
``files(backup_id, file_id, path, kind, owner, mtime, n_bytes, attrs)``

A recipe row knows its neighbours, so attribution joins rows and never sorts a
recipe again.  On disk, recipes and files are partitioned by ``backup_id`` and
chunks are sorted in container order; a row group is about a container.

Files are cut once, into a staged table.  Which occurrence of a chunk is stored,
and where, is decided on fingerprints and places alone; the bytes are only read
for the chosen places, which are broadcast to them while they are few.  Without
containers any occurrence will do: those chosen are bits in bitmaps over the
staged rows' numbers, an eighth of a byte for each.

Chunks no longer than a fingerprint are kept *inline*: ``inline(backup_id, file_id,
data)`` has the chunks of a file end to end, and the chunker knows where they end.
A table of references with three fingerprints each would be many times the data, so
nothing is staged; ``chunks`` and ``recipes`` are as ever, but cut when they are read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..operators.chunking import PART_COLUMNS, Fixed, fingerprint
from ..plans.lineage import materialise, running_total, staged

CONTAINER_BYTES = 4 << 20
#: Chosen places that are broadcast to the cut chunks (about 100 bytes each); more are shuffled.
PLACES = 300_000
PLACE = ["backup_id", "file_id", "seq"]
#: Bits of a bitmap (Spark makes them of 4 KB), and bitmaps that are broadcast; more are shuffled.
BITS = 1 << 15
BITMAPS = 8_192


@dataclass
class DedupStore:
    chunks: DataFrame
    recipes: DataFrame
    files: DataFrame
    #: Only of stores whose chunks are inline: the files' chunks end to end, and where they end.
    inline: DataFrame | None = None
    cut: Fixed | None = None

    def kept(self) -> DedupStore:
        """The same store with its plans cut off."""
        return DedupStore(materialise(self.chunks), materialise(self.recipes), materialise(self.files), self.inline, self.cut)


def first_writers(occurrences: DataFrame, *carried: str) -> DataFrame:
    """``(fp, backup_id, file_id, seq, len)``: where each distinct chunk occurs first; no bytes are read but ``carried`` ones."""
    rows = occurrences.select("fp", F.struct(*PLACE, "len", *carried).alias("at"))
    return rows.groupBy("fp").agg(F.min("at").alias("at")).select("fp", "at.*")


def pack_containers(first: DataFrame, size: int = CONTAINER_BYTES) -> DataFrame:
    """First writers with ``(container_id, slot, container_off)``: a chunk is in the container its first byte falls in."""
    rows = running_total(first, PLACE, "len", "at").withColumn("container_id", F.floor(F.col("at") / size).cast("long"))
    own = W.partitionBy("container_id").orderBy("at")
    rows = rows.withColumn("slot", F.row_number().over(own) - 1).withColumn("container_off", F.col("at") - F.first("at").over(own))
    return rows.drop("at")


def with_bytes(occurrences: DataFrame, chosen: DataFrame) -> DataFrame:
    """The bytes of the chosen places."""
    chosen = materialise(chosen).drop("len", "fp")
    if chosen.limit(PLACES + 1).count() <= PLACES:
        chosen = F.broadcast(chosen)
    return occurrences.join(chosen, PLACE)


def with_row(occurrences: DataFrame) -> DataFrame:
    """Staged, with a number ``row`` that stays."""
    return staged(occurrences.withColumn("row", F.monotonically_increasing_id()))


def one_of_each(occurrences: DataFrame) -> DataFrame:
    """An occurrence of each fingerprint, of staged rows with their numbers; bytes stay where they are."""
    ids = occurrences.groupBy("fp").agg(F.min("row").alias("row"))
    box, bit = F.shiftright("row", 15), (F.col("row") % BITS).cast("int")
    ids = ids.select(box.alias("box"), bit.cast("long").alias("bit")).repartition("box")
    maps = materialise(ids.groupBy("box").agg(F.bitmap_construct_agg("bit").alias("bits")))
    if maps.limit(BITMAPS + 1).count() <= BITMAPS:
        maps = F.broadcast(maps)
    byte = F.conv(F.hex(F.substring("bits", F.floor(bit / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("long")
    return occurrences.join(maps, (box == F.col("box")) & (F.getbit(byte, bit % 8) == 1))


def dedup_chunks(occurrences: DataFrame, container: int | None = None, short: bool = False) -> DataFrame:
    """Chunk occurrences with ``fp`` -> ``chunks``, one row per fingerprint: the first writer's; the bytes of ``short`` ones travel with their places."""
    if not container and not short and "row" in occurrences.columns:
        none = F.lit(None)
        return one_of_each(occurrences).select("fp", "len", "data", none.cast("long").alias("container_id"), none.cast("int").alias("slot"), none.cast("long").alias("container_off"))
    first = first_writers(occurrences, "data") if short else first_writers(occurrences)
    if container:
        first = pack_containers(first, container)
    else:
        none = F.lit(None)
        first = first.select("*", none.cast("long").alias("container_id"), none.cast("int").alias("slot"), none.cast("long").alias("container_off"))
    rows = first if short else with_bytes(occurrences, first)
    return rows.select("fp", "len", "data", "container_id", "slot", "container_off")


def build_recipes(occurrences: DataFrame) -> DataFrame:
    """Occurrences (no bytes needed) -> recipe rows with neighbours, which the chunkers of this library know."""
    if "prev_fp" in occurrences.columns:
        return occurrences.select(*PLACE, "fp", "start", "len", "prev_fp", "next_fp")
    rows = occurrences.select(*PLACE, "fp", "start", "len")
    own = W.partitionBy("backup_id", "file_id").orderBy("seq")
    return rows.withColumn("prev_fp", F.lag("fp").over(own)).withColumn("next_fp", F.lead("fp").over(own))


def ingest(files: DataFrame, chunker, store: DedupStore | None = None, container: int | None = None) -> DedupStore:
    """Deduplicate files into a store, or into an existing one.

    ``chunker(files)`` cuts, once.  Chunks that the store has are dropped by an
    anti join of fingerprints; only what is new of a version is read again.
    """
    cut = chunker(files)
    parts = "part_start" in files.columns
    listed = files.where("part_start = 0").drop("data", *PART_COLUMNS) if parts else files.drop("data")
    if store is None and getattr(chunker, "inline", False) and "fp" in cut.columns and not parts:
        return DedupStore(dedup_chunks(cut, container, short=True), build_recipes(cut), listed, files.select("backup_id", "file_id", "data"), chunker)
    cut = with_row(cut if "fp" in cut.columns else cut.withColumn("fp", fingerprint(F.col("data"))))
    new = cut if store is None else cut.join(store.chunks.select("fp"), "fp", "left_anti")
    if store is None:
        return DedupStore(dedup_chunks(cut, container), build_recipes(cut), listed)
    first = first_writers(new)
    if container:
        last = store.chunks.agg(F.max("container_id")).first()[0]
        first = pack_containers(first, container).withColumn("container_id", F.col("container_id") + F.lit(-1 if last is None else last) + 1)
    else:
        none = F.lit(None)
        first = first.select("*", none.cast("long").alias("container_id"), none.cast("int").alias("slot"), none.cast("long").alias("container_off"))
    chunks = with_bytes(cut, first).select("fp", "len", "data", "container_id", "slot", "container_off")
    return DedupStore(store.chunks.unionByName(chunks), store.recipes.unionByName(build_recipes(cut)), store.files.unionByName(listed))


def restore(store: DedupStore, recipes: DataFrame | None = None) -> DataFrame:
    """``(backup_id, file_id, data)`` put together from the chunks."""
    rows = (recipes if recipes is not None else store.recipes).select("backup_id", "file_id", "seq", "fp")
    rows = rows.join(store.chunks.select("fp", "data"), "fp")
    whole = rows.groupBy("backup_id", "file_id").agg(F.sort_array(F.collect_list(F.struct("seq", "data"))).alias("r"))
    text = F.array_join(F.transform("r", lambda x: F.decode(x["data"], "ISO-8859-1")), "")
    return whole.select("backup_id", "file_id", F.encode(text, "ISO-8859-1").alias("data"))


def restore_files(store: DedupStore, files: DataFrame) -> DataFrame:
    """``(backup_id, file_id, data)`` of the files that ``files(backup_id, file_id)`` names; inline chunks lie end to end already."""
    own = ["backup_id", "file_id"]
    if store.inline is None:
        return restore(store, store.recipes.join(files, own, "left_semi"))
    files = materialise(files)
    few = files.limit(PLACES + 1).count() <= PLACES
    return store.inline.join(F.broadcast(files) if few else files, own, "left_semi")


def write_store(store: DedupStore, path: str, codec: str = "zstd", buckets: int | None = None, name: str | None = None) -> None:
    """Chunks in container order, recipes and files by backup.

    With ``buckets`` and ``name`` the recipes are a table ``<name>_recipes``, bucketed
    and sorted by fingerprint like the record tables they are joined with.
    """
    out = lambda df: df.write.option("compression", codec)
    out(store.chunks.repartitionByRange("container_id", "slot").sortWithinPartitions("container_id", "slot")).option("parquet.block.size", CONTAINER_BYTES).parquet(f"{path}/chunks")
    if buckets:
        out(store.recipes).mode("overwrite").option("path", f"{path}/recipes").bucketBy(buckets, "fp").sortBy("fp").saveAsTable(f"{name}_recipes")
    else:
        out(store.recipes).partitionBy("backup_id").parquet(f"{path}/recipes")
    out(store.files).partitionBy("backup_id").parquet(f"{path}/files")


def open_store(spark: SparkSession, path: str, name: str | None = None) -> DedupStore:
    long = lambda df: df.withColumn("backup_id", F.col("backup_id").cast("long"))
    recipes = spark.table(f"{name}_recipes") if name else long(spark.read.parquet(f"{path}/recipes"))
    return DedupStore(spark.read.parquet(f"{path}/chunks"), recipes, long(spark.read.parquet(f"{path}/files")))
