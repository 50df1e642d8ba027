"""The searches that the two passes are compared with; all of them exact within their limits."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import native
from ..functions.automaton import matcher
from ..functions.batches import by_bytes
from ..functions.dictionary import Dictionary
from ..sources.store import DedupStore
from .attribution import FILE
from .scan import choose

PIECES = "backup_id long, file_id long, start long, carry int, data binary"
FOUND = "backup_id long, file_id long, kw_id int, offset long"


def _scan_pieces(pieces: DataFrame, dictionary: Dictionary, engine: str) -> DataFrame:
    """``(backup_id, file_id, start, carry, data)``: data begins ``carry`` bytes before ``start``; hits end behind the carry."""
    engine = choose(engine, dictionary)
    if engine == "find":

        def tagged(i: int, k: bytes):
            return F.transform(native.offsets(F.col("data"), k), lambda o: F.struct(F.lit(i).alias("kw_id"), o.alias("off"), F.lit(len(k)).alias("n")))

        each = [tagged(i, k) for i, k in enumerate(dictionary.keywords)]
        found = pieces.select("backup_id", "file_id", "start", "carry", F.explode(F.concat(*each)).alias("h")).where("h.off + h.n > carry")
        return found.select("backup_id", "file_id", "h.kw_id", (F.col("start") - F.col("carry") + F.col("h.off")).cast("long").alias("offset"))
    sizes = [len(k) for k in dictionary.keywords]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = matcher(dictionary, engine == "lockstep")
        for b in by_bytes(batches, 4):
            backup, file, start, carry, data = (c.to_pylist() for c in b.columns)
            who, what, where = (x.tolist() for x in m.exact(data))
            kept = [(backup[i], file[i], k, start[i] - carry[i] + at) for i, k, at in zip(who, what, where) if at + sizes[k] > carry[i]]
            cols = list(zip(*kept)) or [(), (), (), ()]
            types = (pa.int64(), pa.int64(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types)], ["backup_id", "file_id", "kw_id", "offset"])

    return pieces.select("backup_id", "file_id", "start", "carry", "data").mapInArrow(run, FOUND)


def file_scan_search(files: DataFrame, dictionary: Dictionary, engine: str = "auto") -> DataFrame:
    """Scan each file as it is, without deduplication."""
    rows = files.select("backup_id", "file_id", F.lit(0).cast("long").alias("start"), F.lit(0).alias("carry"), "data")
    return _scan_pieces(rows, dictionary, engine)


def _inline_pieces(store: DedupStore, n: int, carry: str) -> DataFrame:
    """What the walk scans, where the chunks of a file lie end to end: each with the bytes before it, in order, nothing joined or shuffled."""
    cut = store.cut

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in by_bytes(batches, 2):
            for backup, file, data in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                raw = data.as_py()
                if not raw:
                    continue
                ends = cut.ends(raw)
                starts = np.concatenate(([0], ends[:-1]))
                reach = starts if carry == "full" else np.diff(starts, prepend=0)
                back = np.minimum(n - 1, reach)
                for s in range(0, len(ends), 1 << 17):
                    own = slice(s, s + (1 << 17))
                    pieces = [raw[i:j] for i, j in zip((starts[own] - back[own]).tolist(), ends[own].tolist())]
                    same = lambda v: pa.array(np.full(len(pieces), v, np.int64))  # noqa: E731, B023
                    yield pa.RecordBatch.from_arrays([same(backup), same(file), pa.array(starts[own]), pa.array(back[own].astype(np.int32)), pa.array(pieces, pa.binary())], ["backup_id", "file_id", "start", "carry", "data"])

    return store.inline.select(*FILE, "data").mapInArrow(run, PIECES)


def recipe_walk_search(store: DedupStore, dictionary: Dictionary, *, engine: str = "auto", carry: str = "previous", recipes: DataFrame | None = None) -> DataFrame:
    """Fetch and scan every reference's chunk in recipe order, the end of the previous one put in front.

    ``previous`` carries the last n - 1 bytes of one chunk; ``full`` gathers them
    over as many chunks as they lie in, which finds keywords over several short ones.
    """
    n = dictionary.longest
    if carry not in ("previous", "full"):
        raise ValueError("carry is previous or full")
    if store.inline is not None and recipes is None:
        return _scan_pieces(_inline_pieces(store, n, carry), dictionary, engine)
    rows = (store.recipes if recipes is None else recipes).select("backup_id", "file_id", "seq", "start", "fp").join(store.chunks.select("fp", "data"), "fp")
    own = W.partitionBy("backup_id", "file_id").orderBy("seq")
    tail = F.when(F.octet_length("data") > n - 1, F.substring("data", -(n - 1), n - 1)).otherwise(F.col("data")) if n > 1 else F.lit(bytearray())
    rows = rows.withColumn("tail", tail)
    if carry == "previous":
        before = F.coalesce(F.lag("tail").over(own), F.lit(bytearray()))
    else:
        # the last n - 1 bytes at a chunk's end lie in the chunks that end at most n - 2 bytes before
        rows = rows.withColumn("end", F.col("start") + F.octet_length("data"))
        near = W.partitionBy("backup_id", "file_id").orderBy("end").rangeBetween(-max(0, n - 2), 0)
        whole = F.aggregate(F.collect_list("tail").over(near), F.lit(bytearray()), lambda acc, x: F.concat(acc, x))
        last = F.when(F.octet_length(whole) > n - 1, F.substring(whole, -(n - 1), n - 1)).otherwise(whole) if n > 1 else F.lit(bytearray())
        before = F.coalesce(F.lag("upto").over(own), F.lit(bytearray()))
        rows = rows.withColumn("upto", last)
    rows = rows.withColumn("before", before)
    return _scan_pieces(rows.select("backup_id", "file_id", "start", F.octet_length("before").alias("carry"), F.concat("before", "data").alias("data")), dictionary, engine)


def token_index(files: DataFrame, pattern: str = r"[^A-Za-z0-9_]+") -> DataFrame:
    """``(token, backup_id, file_id, n)``: an inverted index, which needs delimiters and grows with logical bytes."""
    words = files.select("backup_id", "file_id", F.explode(F.split(F.decode("data", "ISO-8859-1"), pattern)).alias("token"))
    return words.where("token <> ''").groupBy("token", "backup_id", "file_id").agg(F.count("*").alias("n"))


def index_search(index: DataFrame, dictionary: Dictionary) -> DataFrame:
    """``(backup_id, file_id, kw_id, n)``: whole tokens only, which is the index's limit."""
    words = dictionary.table(index.sparkSession).select("kw_id", F.decode("kw", "ISO-8859-1").alias("token"))
    return index.join(F.broadcast(words), "token").select("backup_id", "file_id", "kw_id", "n")


def brute_force(files: DataFrame, keywords: DataFrame, column: str = "kw") -> DataFrame:
    """``(backup_id, file_id, kw)``: which file holds which of few keywords, by a nested loop over both.

    The keywords are broadcast, so their bytes are bounded like a dictionary's;
    for tests and small tables.
    """
    words = Dictionary.from_df(keywords, column).table(files.sparkSession).select("kw")
    rows = files.select("backup_id", "file_id", "data")
    return rows.join(F.broadcast(words), F.contains("data", "kw")).select("backup_id", "file_id", "kw")
