"""Whole searches over a store."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dictionary import MAX_BYTES, Dictionary
from ..operators import attribution, inline, scan
from ..sources.store import DedupStore


def two_pass_search(
    store: DedupStore,
    dictionary: Dictionary,
    *,
    engine: str = "auto",
    tiny: int = 1,
    strategy: str = "join",
    spanning: bool = False,
    where: Column | str | None = None,
    labels: DataFrame | None = None,
    prune_chunks: bool = False,
    mode: str = "matches",
    lists: str = "inline",
    keep: bool = True,
) -> DataFrame:
    """Exact search: each distinct chunk is scanned once, then recipes are attributed.

    ``where`` and ``labels`` restrict the files, ``prune_chunks`` then scans only
    the chunks they use.  ``mode``: ``matches``, ``files`` (which files hold which
    keyword, no offsets) or ``in_chunk`` (best effort: no matches over seams).
    ``lists``: offsets are read ``inline`` with the records or from the ``separate``
    location lists.

    Where the store's chunks are inline both passes go a step of files at a time
    (``operators.inline``), unless an option names another way.
    """
    if mode not in ("matches", "files", "in_chunk"):
        raise ValueError("mode is matches, files or in_chunk")
    if store.inline is not None and engine in ("auto", "automaton", "lockstep") and (strategy, lists) == ("join", "inline"):
        found = inline.search(attribution.select_inline(store, where, labels), store.cut, dictionary, engine=engine, tiny=tiny, spanning=spanning, mode=mode)
        return found.distinct() if mode == "files" else found
    recipes = attribution.select_recipes(store, where, labels)
    chunks = store.chunks.select("fp", "data")
    if prune_chunks:
        chunks = chunks.join(recipes.select("fp").distinct(), "fp", "left_semi")
    records = scan.scan_pass(chunks, dictionary, engine=engine, tiny=tiny, spanning=spanning, keep=keep)
    if mode == "in_chunk":
        return attribution.exact(recipes, records)
    if mode == "matches":
        return attribution.attribute(store, records, dictionary, recipes=recipes, strategy=strategy, spanning=spanning, lists=lists)
    return attribution.files_only(recipes, records, dictionary, spanning=spanning).distinct()


def search_in_passes(store: DedupStore, keywords: DataFrame, column: str, *, most: int = MAX_BYTES // 2, **options) -> DataFrame:
    """``(backup_id, file_id, kw, offset, via)`` for keywords of any number: dictionaries of about ``most`` bytes, one after the other.

    Each pass scans the distinct chunks once; a keyword is in one dictionary only.
    """
    words = keywords.select(F.col(column).cast("binary").alias("kw")).where("kw is not null and octet_length(kw) > 0").distinct()
    total = words.agg(F.sum(F.octet_length("kw"))).first()[0] or 0
    passes = max(1, -(-total // most))
    out = None
    for i in range(passes):
        part = words.where(F.pmod(F.xxhash64("kw"), F.lit(passes)) == i)
        if part.isEmpty():
            continue
        own = Dictionary.from_df(part, "kw")
        found = two_pass_search(store, own, **options).join(F.broadcast(own.table(part.sparkSession).select("kw_id", "kw")), "kw_id")
        found = found.select("backup_id", "file_id", "kw", "offset", "via")
        out = found if out is None else out.unionByName(found)
    if out is None:
        raise ValueError("a search needs a keyword")
    return out


def named(matches: DataFrame, dictionary: Dictionary) -> DataFrame:
    """Add the keyword's text as ``kw``; a dictionary's size is bounded."""
    words = dictionary.table(matches.sparkSession).select("kw_id", F.decode("kw", "UTF-8").alias("kw"))
    return matches.join(F.broadcast(words), "kw_id")
