"""The scan pass: every distinct chunk is read and matched exactly once.

A narrow projection over the chunk table, without any exchange.  What it finds
is routed to three record sets keyed by fingerprint:

``chunk_hits(fp, kw_id, n, lpre, lsuf, n_exact, first_off)``  regular records, ``n`` the keyword's bytes
``hit_lists(fp, kw_id, offs)``                                offsets where there are several
``edge_hits(fp, kw_id, lpre, lsuf)``                          nothing but partials of at most ``tiny`` bytes

Only the longest partial of a keyword is kept: shorter ones are borders of it.
Keywords of at most ``2 * tiny`` bytes have no edge records, since for them two
tiny halves could make a match.  ``infix(fp, kw_id, at)`` lists where a whole
chunk occurs strictly inside a keyword; only ``spanning`` searches make it.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import native
from ..functions.automaton import matcher
from ..functions.batches import by_bytes
from ..functions.dictionary import Dictionary
from ..plans.lineage import materialise

RAW = "fp binary, kw_id int, n int, lpre int, lsuf int, offs array<int>"
ENGINES = ("automaton", "lockstep", "find", "auto")
#: Records of at most this many bytes are broadcast to the recipes; beyond it both sides are shuffled.
BROADCAST_BYTES = 32 << 20


@dataclass
class Records:
    chunk_hits: DataFrame
    hit_lists: DataFrame
    edge_hits: DataFrame
    infix: DataFrame | None = None
    tiny: int = 1
    #: The records were counted and are few enough for a broadcast.
    small: bool = False
    #: Regular and edge records with all their offsets and which is an ``edge``; without it offsets are read from ``hit_lists``.
    raw: DataFrame | None = None

    def side(self, df: DataFrame) -> DataFrame:
        """A record set as the smaller side of a join."""
        return F.broadcast(df) if self.small else df


def choose(engine: str, dictionary: Dictionary) -> str:
    """``auto`` takes find for few keywords, the automaton from eight on."""
    if engine not in ENGINES:
        raise ValueError(f"engine is one of {ENGINES}")
    if engine != "auto":
        return engine
    small = sum(2 * len(k) for k in dictionary.keywords) <= native.MAX_COMPARISONS
    return "find" if small and len(dictionary) < native.AUTOMATON_FROM else "automaton"


def scan(chunks: DataFrame, dictionary: Dictionary, engine: str = "auto", key: str = "fp") -> DataFrame:
    """``(fp, kw_id, n, lpre, lsuf, offs)`` of all chunks with anything to record; ``n`` is the keyword's length."""
    engine = choose(engine, dictionary)
    if engine == "find":
        found = chunks.select(F.col(key).alias("fp"), F.explode(native.records(F.col("data"), dictionary)).alias("r"))
        return found.select("fp", "r.kw_id", "r.n", "r.lpre", "r.lsuf", "r.offs")

    sizes = [len(k) for k in dictionary.keywords]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = matcher(dictionary, engine == "lockstep")
        for b in by_bytes(batches, 1):
            rows = sorted(m.records(b.column(1).to_pylist()).items())
            fps = b.column(0).to_pylist()
            ints = lambda v: pa.array(v, pa.int32())
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array([fps[i] for (i, _), _ in rows], b.schema.field(0).type), ints([k for (_, k), _ in rows]), ints([sizes[k] for (_, k), _ in rows]),
                    ints([r[0] for _, r in rows]), ints([r[1] for _, r in rows]), pa.array([r[2] for _, r in rows], pa.list_(pa.int32())),
                ],
                ["fp", "kw_id", "n", "lpre", "lsuf", "offs"],
            )

    return chunks.select(F.col(key).alias("fp"), "data").mapInArrow(run, RAW)


def scan_all_partials(chunks: DataFrame, dictionary: Dictionary) -> DataFrame:
    """Ablation: ``(fp, kw_id, side, len)`` of every partial, not only the longest."""
    from ..functions.seams import borders, prefix_chain

    chains = [(borders(k), borders(k[::-1])) for k in dictionary.keywords]

    @F.pandas_udf("array<int>")
    def chain(kw, n, side):
        import pandas as pd

        return pd.Series([prefix_chain(chains[k][s], i) for k, i, s in zip(kw, n, side)])

    raw = scan(chunks, dictionary, "automaton")
    sides = raw.select("fp", "kw_id", F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("lpre").alias("n")), F.struct(F.lit(1).alias("side"), F.col("lsuf").alias("n")))).alias("x"))
    return sides.where("x.n > 0").select("fp", "kw_id", "x.side", F.explode(chain("kw_id", "x.n", "x.side")).alias("len"))


def inside(data: list[bytes], dictionary: Dictionary) -> Iterator[tuple[int, int, list[int]]]:
    """``(i, kw_id, offsets)`` where a whole string occurs strictly inside a keyword.

    Keywords are indexed by their pieces as long as a chunk is, one length at a
    time, so a chunk costs one look-up whatever the dictionary's size.
    """
    by_length: dict[int, list[int]] = {}
    for i, d in enumerate(data):
        by_length.setdefault(len(d), []).append(i)
    for size, rows in by_length.items():
        if size > dictionary.longest - 2:
            continue
        asked = {data[i]: [] for i in rows}  # only pieces that some chunk is are kept
        for k, word in enumerate(dictionary.keywords):
            for at in range(1, len(word) - size):
                found = asked.get(word[at : at + size])
                if found is not None:
                    found.append((k, at))
        for i in rows:
            each: dict[int, list[int]] = {}
            for k, at in asked[data[i]]:
                each.setdefault(k, []).append(at)
            for k, at in each.items():
                yield i, k, at


def infixes(chunks: DataFrame, dictionary: Dictionary) -> DataFrame:
    """``(fp, kw_id, at array<int>)``: offsets at which a whole chunk occurs strictly inside a keyword."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in by_bytes(batches, 1):
            names = b.column(0).to_pylist()
            rows = [(names[i], k, at) for i, k, at in inside(b.column(1).to_pylist(), dictionary)]
            fps, kws, ats = zip(*rows) if rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([pa.array(fps, pa.binary()), pa.array(kws, pa.int32()), pa.array(ats, pa.list_(pa.int32()))], ["fp", "kw_id", "at"])

    short = chunks.where(F.octet_length("data").between(1, dictionary.longest - 2))
    return short.select("fp", "data").mapInArrow(run, "fp binary, kw_id int, at array<int>")


def route(raw: DataFrame, tiny: int = 1) -> Records:
    """Split raw records; ``tiny = 0`` keeps all of them regular."""
    edge = (F.size("offs") == 0) & (F.col("lpre") <= tiny) & (F.col("lsuf") <= tiny) & (F.col("n") > 2 * tiny)
    raw = raw.withColumn("edge", edge)
    regular = raw.where("not edge")
    hits = regular.select("fp", "kw_id", "n", "lpre", "lsuf", F.size("offs").alias("n_exact"), F.get("offs", F.lit(0)).alias("first_off"))
    lists = regular.where(F.size("offs") > 1).select("fp", "kw_id", "offs")
    return Records(hits, lists, raw.where("edge").select("fp", "kw_id", "lpre", "lsuf"), None, tiny, raw=raw)


def is_small(raw: DataFrame) -> bool:
    """Whether records that are written out take at most ``BROADCAST_BYTES`` in memory."""
    row = raw.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.size("offs")), F.lit(0)).alias("offs")).first()
    return row.n * 96 + row.offs * 4 <= BROADCAST_BYTES  # 96: fingerprint, fields and hash entry of a row


def scan_pass(chunks: DataFrame, dictionary: Dictionary, *, engine: str = "auto", tiny: int = 1, spanning: bool = False, keep: bool = True) -> Records:
    """Scan and route; the raw records are written out and counted between the passes unless ``keep`` is false."""
    raw = scan(chunks.select("fp", "data"), dictionary, engine)
    if keep:
        raw = materialise(raw)
    records = route(raw, tiny)
    records.small = keep and is_small(raw)
    if spanning:
        found = infixes(chunks, dictionary)
        records.infix = materialise(found) if keep else found
    return records


def combined(records: Records) -> DataFrame:
    """One row per chunk: ``(fp, hits array<struct<kw_id, lpre, lsuf, n_exact, first_off>>)``."""
    pair = F.struct("kw_id", "lpre", "lsuf", "n_exact", "first_off")
    return records.chunk_hits.groupBy("fp").agg(F.sort_array(F.collect_list(pair)).alias("hits"))


STORES = ("chunk_hits", "hit_lists", "edge_hits")


def write_records(records: Records, path: str, partitions: int | None = None, buckets: int | None = None, name: str | None = None) -> None:
    """Three sinks, clustered by fingerprint: Parquet folders below ``path``.

    With ``buckets`` and ``name`` they are tables ``<name>_chunk_hits`` and so on,
    bucketed and sorted by fingerprint: joined with recipes of the same buckets
    (``sources.store.write_store``) neither side is shuffled.
    """
    for kind in STORES:
        df = getattr(records, kind)
        if buckets:
            df.write.mode("overwrite").option("path", f"{path}/{kind}").bucketBy(buckets, "fp").sortBy("fp").saveAsTable(f"{name}_{kind}")
            continue
        df = df.repartition(partitions, "fp") if partitions else df.repartition("fp")
        df.sortWithinPartitions("fp").write.parquet(f"{path}/{kind}")


def open_records(spark: SparkSession, path: str, tiny: int = 1, name: str | None = None) -> Records:
    """The stores that ``write_records`` made, none of them held in memory.

    Scans read the columns and row groups they need; ``attribution`` looks into
    the edge store for the few rows that can complete a match, whose side is the
    one that is broadcast.
    """
    got = [spark.table(f"{name}_{kind}") if name else spark.read.parquet(f"{path}/{kind}") for kind in STORES]
    return Records(*got, None, tiny)
