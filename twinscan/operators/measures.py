"""Costs and accuracy of searches, as DataFrames."""

from __future__ import annotations

import time
from collections import OrderedDict
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dictionary import Dictionary
from ..sources.store import DedupStore
from . import attribution
from .scan import Records, choose, scan

# Bytes of the record fields.
FP, LENGTH, COUNT, OFFSET, KEYWORD, FLAGS = 20, 1, 1, 2, 2, 1
#: Size given for the fixed record (its fields add up to one less).
RECORD = 26
MANY = 254


def dedup_stats(store: DedupStore) -> DataFrame:
    """``(n_files, n_refs, n_chunks, logical, physical, metadata, ratio)``: physical over logical bytes."""
    refs = store.recipes.agg(F.count("*").alias("n_refs"), F.coalesce(F.sum("len"), F.lit(0)).alias("logical"), F.count_distinct("backup_id", "file_id").alias("n_files"))
    own = store.chunks.agg(F.count("*").alias("n_chunks"), F.coalesce(F.sum("len"), F.lit(0)).alias("physical"))
    one = refs.crossJoin(own)  # one row each
    return one.select("n_files", "n_refs", "n_chunks", "logical", "physical", (F.col("n_refs") * (FP + 8)).alias("metadata"), F.round(F.col("physical") / F.col("logical"), 6).alias("ratio"))


def estimated_ratio(cut: DataFrame) -> DataFrame:
    """Ratio of distinct to all chunks before ingest, by a sketch: ``(n_refs, n_chunks, ratio)``."""
    from .chunking import fingerprint

    n = F.approx_count_distinct(fingerprint(F.col("data")), 0.01)
    return cut.agg(F.count("*").alias("n_refs"), n.alias("n_chunks")).withColumn("ratio", F.col("n_chunks") / F.col("n_refs"))


def bytes_read(store: DedupStore, containers: bool = False) -> DataFrame:
    """``(algorithm, bytes)``: two passes read each distinct chunk once, the walk one per reference.

    With ``containers`` the two passes read whole containers, and the walk a
    container for each reference (without a cache).
    """
    if not containers:
        two, walk = store.chunks.agg(F.sum("len").alias("bytes")), store.recipes.agg(F.sum("len").alias("bytes"))
    else:
        size = store.chunks.groupBy("container_id").agg(F.sum("len").alias("size"))
        two = size.agg(F.sum("size").alias("bytes"))
        walk = store.recipes.join(store.chunks.select("fp", "container_id"), "fp").join(size, "container_id").agg(F.sum("size").alias("bytes"))
    return two.select(F.lit("two_pass").alias("algorithm"), "bytes").unionByName(walk.select(F.lit("walk").alias("algorithm"), "bytes"))


def read_counts(store: DedupStore) -> DataFrame:
    """``(algorithm, chunks, containers)`` read; a walk counts a container each time it is not the one just read."""
    two = store.chunks.agg(F.count("*").alias("chunks"), F.count_distinct("container_id").alias("containers"))
    from pyspark.sql import Window as W

    own = W.partitionBy("backup_id", "file_id").orderBy("seq")
    rows = store.recipes.select("backup_id", "file_id", "seq", "fp").join(store.chunks.select("fp", "container_id"), "fp")
    rows = rows.withColumn("new", ~F.coalesce(F.lag("container_id").over(own) == F.col("container_id"), F.lit(False)))
    walk = rows.agg(F.count("*").alias("chunks"), F.count_if("new").alias("containers"))
    return two.select(F.lit("two_pass").alias("algorithm"), "*").unionByName(walk.select(F.lit("walk").alias("algorithm"), "*"))


def container_reads_with_cache(store: DedupStore, capacity: int) -> DataFrame:
    """``(backup_id, reads)``: container reads of a walk with a least-recently-used cache, one walk per backup.

    Sequential by nature: a backup's references are gone through in recipe order.
    """
    rows = store.recipes.select("backup_id", "file_id", "seq", "fp").join(store.chunks.select("fp", "container_id"), "fp")

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        cache: OrderedDict[int, None] = OrderedDict()
        reads = 0
        for c in pdf.sort_values(["file_id", "seq"])["container_id"]:
            if c in cache:
                cache.move_to_end(c)
                continue
            reads += 1
            cache[c] = None
            if len(cache) > capacity:
                cache.popitem(last=False)
        return pd.DataFrame({"backup_id": [pdf["backup_id"].iloc[0]], "reads": [reads]})

    return rows.groupBy("backup_id").applyInPandas(walk, "backup_id long, reads long")


def record_counts(records: Records) -> DataFrame:
    """``(kind, records, chunks)``"""
    out = None
    for kind in ("chunk_hits", "hit_lists", "edge_hits"):
        one = getattr(records, kind).agg(F.count("*").alias("records"), F.count_distinct("fp").alias("chunks")).select(F.lit(kind).alias("kind"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def record_fields(records: Records) -> DataFrame:
    """``(kind, fp, kw_id, bytes)``: the bytes of each record's own fields, without fingerprint and keyword id."""
    lists = F.size("offs") * OFFSET + F.when(F.size("offs") > MANY, OFFSET).otherwise(0)
    fields = {"chunk_hits": F.lit(RECORD - FP), "hit_lists": lists, "edge_hits": F.lit(FLAGS if records.tiny <= 1 else FLAGS + LENGTH)}
    out = None
    for kind, own in fields.items():
        one = getattr(records, kind).select(F.lit(kind).alias("kind"), "fp", "kw_id", own.cast("int").alias("bytes"))
        out = one if out is None else out.unionByName(one)
    return out


def record_bytes(records: Records, single: bool = True) -> DataFrame:
    """``(kind, bytes)`` by the record model: fixed 26 bytes; 20 + 2 per offset (2 more from 255 on); 20 + 1.

    With several keywords (``single`` false) a chunk has one fingerprint and a
    keyword id of two bytes in front of each keyword's fields.
    """
    kinds = records.chunk_hits.sparkSession.createDataFrame([(k,) for k in ("chunk_hits", "hit_lists", "edge_hits")], "kind string")
    keys = F.count("*") * FP if single else F.count_distinct("fp") * FP + F.count("*") * KEYWORD
    made = record_fields(records).groupBy("kind").agg((F.sum("bytes") + keys).cast("long").alias("bytes"))
    return kinds.join(F.broadcast(made), "kind", "left").na.fill(0)  # three rows


def store_shares(records: Records, single: bool = True) -> DataFrame:
    """``(kind, bytes, share)`` of all record bytes."""
    sizes = record_bytes(records, single)
    total = sizes.agg(F.sum("bytes").alias("total"))
    return sizes.crossJoin(total).select("kind", "bytes", F.round(F.col("bytes") / F.col("total"), 6).alias("share"))  # one row


def list_length(records: Records) -> DataFrame:
    """``(lists, offsets, mean)``: offsets per location list."""
    out = records.hit_lists.agg(F.count("*").alias("lists"), F.coalesce(F.sum(F.size("offs")), F.lit(0)).alias("offsets"))
    return out.withColumn("mean", F.round(F.col("offsets") / F.col("lists"), 6))


def count_matches(store: DedupStore, records: Records, dictionary: Dictionary) -> DataFrame:
    """``(kw_id, exact, split)`` without listing the exact ones."""
    hits = attribution.with_hits(store.recipes, records)
    inside = hits.groupBy("kw_id").agg(F.sum("n_exact").alias("exact"))
    own = records.chunk_hits.select("fp", "kw_id", "n", "lpre", "lsuf", F.array().cast("array<int>").alias("offs"))
    split = attribution.with_cells(attribution.attempts(store.recipes, records, own), dictionary).where(F.size("offs") > 0)
    split = split.groupBy("kw_id").agg(F.sum(F.size("offs")).cast("long").alias("split"))
    out = inside.join(split, "kw_id", "full").select("kw_id", F.coalesce("exact", F.lit(0)).alias("exact"), F.coalesce("split", F.lit(0)).alias("split"))
    return out.where("exact + split > 0")


def split_share(matches: DataFrame) -> DataFrame:
    """``(results, split, share)``"""
    out = matches.agg(F.count("*").alias("results"), F.count_if(F.col("via") != "exact").alias("split"))
    return out.withColumn("share", F.round(F.col("split") / F.col("results"), 6))


def best_effort_recall(matches: DataFrame) -> DataFrame:
    """``(results, found, recall)`` of a search that leaves out seams."""
    out = split_share(matches)
    return out.select("results", (F.col("results") - F.col("split")).alias("found"), F.round(1 - F.col("split") / F.col("results"), 6).alias("recall"))


def edge_accesses_by_word(store: DedupStore, records: Records) -> DataFrame:
    """``(kw_id, records, accesses, hits)`` of the edge store."""
    hits = attribution.with_hits(store.recipes, records)
    out = records.edge_hits.select("kw_id", F.lit(1).alias("record"), F.lit(0).alias("asked"), F.lit(None).cast("int").alias("hit"))
    for side, have in (("left", "lpre"), ("right", "lsuf")):
        own = attribution.edge_attempts(hits, records, side).select("fp", "kw_id")
        there = records.edge_hits.where(F.col(have) > 0).select("fp", "kw_id", F.lit(1).alias("hit"))
        one = own.join(records.side(there), ["fp", "kw_id"], "left")
        out = out.unionByName(one.select("kw_id", F.lit(0).alias("record"), F.lit(1).alias("asked"), "hit"))
    return out.groupBy("kw_id").agg(F.sum("record").alias("records"), F.sum("asked").alias("accesses"), F.count("hit").alias("hits"))


def edge_access_stats(store: DedupStore, records: Records) -> DataFrame:
    """``(records, accesses, hits, rate)`` of the edge store."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).alias(c)
    out = edge_accesses_by_word(store, records).agg(total("records"), total("accesses"), total("hits"))
    return out.withColumn("rate", F.round(F.col("hits") / F.nullif("accesses", F.lit(0)), 6))


def seam_attempts_by_word(store: DedupStore, records: Records, dictionary: Dictionary) -> DataFrame:
    """``(kw_id, attempts, successes)`` of joining neighbouring partials of regular records."""
    tried = attribution.seam_attempts(attribution.with_hits(store.recipes, records), records)
    tried = attribution.with_cells(tried.select("kw_id", "lpre", "lsuf", F.lit(None).cast("array<int>").alias("offs")), dictionary)
    return tried.groupBy("kw_id").agg(F.count("*").alias("attempts"), F.count_if(F.size("offs") > 0).alias("successes"))


def seam_success_rate(store: DedupStore, records: Records, dictionary: Dictionary) -> DataFrame:
    """``(attempts, successes, rate)``"""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).alias(c)
    out = seam_attempts_by_word(store, records, dictionary).agg(total("attempts"), total("successes"))
    return out.withColumn("rate", F.round(F.col("successes") / F.nullif("attempts", F.lit(0)), 6))


def dictionary_profile(raw: DataFrame, dictionary: Dictionary) -> DataFrame:
    """``(avg_partial, n_partials, avg_occurrences, avg_length)`` over the raw scan records."""
    k = len(dictionary)
    n = F.count_if(F.col("lpre") > 0) + F.count_if(F.col("lsuf") > 0)
    out = raw.agg((F.sum(F.col("lpre") + F.col("lsuf")) / n).alias("avg_partial"), n.alias("n_partials"), (F.sum(F.size("offs")) / k).alias("avg_occurrences"))
    size = sum(map(len, dictionary.keywords)) / k
    return out.select(F.round("avg_partial", 6).alias("avg_partial"), "n_partials", F.round("avg_occurrences", 6).alias("avg_occurrences"), F.lit(round(size, 6)).alias("avg_length"))


def same_matches(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that one search has and the other lacks; empty when both agree."""
    keys = ["backup_id", "file_id", "kw_id", "offset"]
    a, b = a.select(*keys), b.select(*keys)
    return a.exceptAll(b).withColumn("only", F.lit("left")).unionByName(b.exceptAll(a).withColumn("only", F.lit("right")))


def compared(a: DataFrame, b: DataFrame) -> DataFrame:
    """``(both, only_left, only_right)``: matches of two searches by a full join; repeated ones count as often."""
    keys = ["backup_id", "file_id", "kw_id", "offset"]
    rows = lambda df, n: df.groupBy(*keys).agg(F.count("*").alias(n))
    met = rows(a, "x").join(rows(b, "y"), keys, "full").na.fill(0, ["x", "y"])
    total = lambda c, n: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(n)
    return met.agg(total(F.least("x", "y"), "both"), total(F.greatest(F.col("x") - F.col("y"), F.lit(0)), "only_left"), total(F.greatest(F.col("y") - F.col("x"), F.lit(0)), "only_right"))


def offset_spread(matches: DataFrame) -> DataFrame:
    """``(kw_id, n, median, p90, deviation)`` of the offsets of each keyword's matches."""
    rows = matches.groupBy("kw_id").agg(F.count("*").alias("n"), F.percentile("offset", F.lit(0.5)).alias("median"), F.percentile("offset", F.lit(0.9)).alias("p90"), F.stddev_pop("offset").alias("deviation"))
    return rows.select("kw_id", "n", F.round("median", 4).alias("median"), F.round("p90", 4).alias("p90"), F.round("deviation", 4).alias("deviation"))


def timed(make: Callable[[], DataFrame], runs: int = 1) -> dict[str, float]:
    """Seconds of running a query to the end without keeping rows: mean and deviation of some runs."""
    took = []
    for _ in range(runs):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    s = pd.Series(took)
    return {"mean": float(s.mean()), "std": float(s.std(ddof=0)), "runs": runs}


def phase_breakdown(store: DedupStore, dictionary: Dictionary, engine: str = "auto", runs: int = 1) -> dict[str, float]:
    """Seconds of reading, of scanning on top of it, of attribution, and of the recipe walk: means of some runs."""
    from .baselines import recipe_walk_search
    from .scan import scan_pass

    engine = choose(engine, dictionary)
    read = timed(lambda: store.chunks.select("fp", F.xxhash64("data")), runs)["mean"]
    whole = timed(lambda: scan(store.chunks, dictionary, engine), runs)["mean"]
    records = scan_pass(store.chunks, dictionary, engine=engine)
    logical = timed(lambda: attribution.attribute(store, records, dictionary), runs)["mean"]
    walk = timed(lambda: recipe_walk_search(store, dictionary, engine=engine), runs)["mean"]
    return {"read": read, "search": max(0.0, whole - read), "physical": whole, "logical": logical, "two_pass": whole + logical, "walk": walk, "speedup": walk / (whole + logical)}


def processing_overhead(store: DedupStore, dictionary: Dictionary, engine: str = "automaton", samples: int = 5, size: int = 4 << 20, runs: int = 5) -> dict[str, float]:
    """Seconds of matching alone and of matching with partials: no input, one thread, chunks held in memory.

    Some container-sized samples of distinct chunks are matched in turn, plainly
    and with partials, after a run that doesn't count; the figures are medians
    over the runs of the sum over the samples.
    """
    from ..functions.automaton import Matcher

    m = Matcher(dictionary, engine == "lockstep")
    chunks, held = [], 0
    for r in store.chunks.select("data").toLocalIterator():
        chunks.append(bytes(r.data))
        held += len(r.data)
        if held >= samples * size:
            break
    took: dict[bool, list[float]] = {False: [], True: []}
    for run in range(runs + 1):
        for partials in (False, True) if run % 2 else (True, False):
            began = time.perf_counter()
            for s in range(0, len(chunks), max(1, len(chunks) // samples)):
                m.records(chunks[s : s + max(1, len(chunks) // samples)], partials)
            if run:
                took[partials].append(time.perf_counter() - began)
    plain, full = (float(pd.Series(took[k]).median()) for k in (False, True))
    return {"plain": plain, "with_partials": full, "overhead": full / plain - 1, "mb": held / 1e6}
