"""Searches built on matches: patterns, boolean terms, context, folding of case."""

from __future__ import annotations

import re
import string
import warnings

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dictionary import Dictionary
from ..plans.search import two_pass_search
from ..sources.store import DedupStore, restore_files
from .classes import search_class  # noqa: F401

KEY = ["backup_id", "file_id"]


def search_glob(store: DedupStore, pattern: str | bytes, **options) -> DataFrame:
    """``(backup_id, file_id, offset)``: first place of the first part in files where all parts of ``a*b*c`` follow each other.

    The parts are searched as keywords at once; then each part in turn takes its
    first occurrence behind the one before, which finds an order if there is one.
    """
    raw = pattern.encode("utf-8") if isinstance(pattern, str) else pattern
    parts = [p for p in raw.split(b"*") if p]
    words = Dictionary(tuple(dict.fromkeys(parts)))
    found = two_pass_search(store, words, **options).select(*KEY, "kw_id", "offset")
    at = words.keywords.index(parts[0])
    state = found.where(F.col("kw_id") == at).groupBy(*KEY).agg(F.min("offset").alias("first"))
    state = state.withColumn("reach", F.col("first") + len(parts[0]))
    for p in parts[1:]:
        # only the smallest possible place of each file goes on, so a file is one row at every step
        later = found.where(F.col("kw_id") == words.keywords.index(p)).select(*KEY, "offset")
        state = state.join(later, KEY).where("offset >= reach").groupBy(*KEY, "first").agg(F.min("offset").alias("o"))
        state = state.select(*KEY, "first", (F.col("o") + len(p)).alias("reach"))
    return state.select(*KEY, F.col("first").alias("offset"))


def byte_pattern(pattern: str) -> str:
    """A regular expression over characters as one over UTF-8 bytes read as ISO-8859-1.

    A class may hold ASCII only, and no other class, which dialects read differently.
    """
    out, i, inside = [], 0, False
    while i < len(pattern):
        c = pattern[i]
        if c == "\\" and i + 1 < len(pattern) and ord(pattern[i + 1]) < 128:
            out.append(pattern[i : i + 2])
            i += 2
            continue
        if inside and c == "[":
            raise ValueError("a class within a class")
        inside = c == "[" or (inside and c != "]")
        if ord(c) > 127:
            if inside:
                raise ValueError("a class of a byte pattern holds ASCII only")
            c = "(?:" + c.encode("utf-8").decode("latin-1") + ")"
        out.append(c)
        i += 1
    return "".join(out)


def search_regex(store: DedupStore, pattern: str, literal: str | bytes | None = None, **options) -> DataFrame:
    """``(backup_id, file_id, n)``: matches of a regular expression in files that hold a literal it needs.

    The two passes find the candidates, however many chunks the literal runs
    through; only they are restored and matched.  Without ``literal`` it is
    ``needed_literal(pattern)``.
    """
    need = Dictionary.of(needed_literal(pattern) if literal is None else literal)
    files = two_pass_search(store, need, mode="files", **{"spanning": True} | options).select(*KEY).distinct()
    data = restore_files(store, files)
    n = F.regexp_count(F.decode("data", "ISO-8859-1"), F.lit(byte_pattern(pattern)))
    return data.select(*KEY, n.cast("long").alias("n")).where("n > 0")


def search_bool(store: DedupStore, *, all_of: list[str] = (), any_of: list[str] = (), none_of: list[str] = (), **options) -> DataFrame:
    """Files that hold all, any and none of the given keywords; without a positive term all files qualify first.

    Keywords over several chunks count too: a file that holds one must not pass ``none_of``.
    """
    words = Dictionary(tuple(dict.fromkeys(w.encode("utf-8") for w in (*all_of, *any_of, *none_of))))
    place = {k: i for i, k in enumerate(words.keywords)}
    found = two_pass_search(store, words, mode="files", **{"spanning": True} | options).select(*KEY, "kw_id")
    every = store.files.select(*KEY).join(found, KEY, "left") if not (all_of or any_of) else found
    has = lambda w: F.coalesce(F.bool_or(F.col("kw_id") == place[w.encode("utf-8")]), F.lit(False))
    test = F.lit(True)
    for w in all_of:
        test = test & has(w)
    if any_of:
        some = F.lit(False)
        for w in any_of:
            some = some | has(w)
        test = test & some
    for w in none_of:
        test = test & ~has(w)
    return every.groupBy(*KEY).agg(test.alias("ok")).where("ok").select(*KEY)


def with_context(matches: DataFrame, store: DedupStore, length: int, before: int = 20, after: int = 20) -> DataFrame:
    """Add ``snippet``: the bytes around a match, from the chunks that overlap them only (a range join)."""
    want = matches.select(*KEY, "offset", F.greatest(F.lit(0), F.col("offset") - before).alias("lo"), (F.col("offset") + length + after).alias("hi"))
    rows = store.recipes.select(*KEY, "start", "len", "fp")
    near = want.join(rows, KEY).where("start < hi and start + len > lo")
    near = near.join(store.chunks.select("fp", "data"), "fp")
    first = F.greatest(F.lit(0), F.col("lo") - F.col("start")).cast("int")
    last = F.least(F.col("len"), F.col("hi") - F.col("start")).cast("int")
    piece = F.struct("start", F.decode(F.substring("data", first + 1, last - first), "ISO-8859-1").alias("t"))
    whole = near.groupBy(*KEY, "offset").agg(F.sort_array(F.collect_set(piece)).alias("p"))
    text = F.array_join(F.transform("p", lambda x: x["t"]), "")
    return whole.select(*KEY, "offset", F.encode(text, "ISO-8859-1").alias("snippet"))


def folded(files: DataFrame) -> DataFrame:
    """Files with A-Z lower-cased byte by byte, for searches that ignore ASCII case; lengths stay."""
    text = F.translate(F.decode("data", "ISO-8859-1"), string.ascii_uppercase, string.ascii_lowercase)
    return files.withColumn("data", F.encode(text, "ISO-8859-1"))


def needed_literal(pattern: str) -> str:
    """The longest run of plain characters that every match of a pattern holds, as a prefilter for ``search_regex``.

    What may be absent (an option, a branch, a repetition from zero) gives none
    and ends a run, and so does whatever isn't a plain character.  A pattern that
    can't be read for certain is refused.
    """
    from re import _constants as c
    from re import _parser

    refuse = ValueError("name a literal that every match holds")
    byte_pattern(pattern)
    try:
        with warnings.catch_warnings():
            warnings.simplefilter("error")  # of sets that other dialects read in another way
            tree = _parser.parse(pattern)
    except (re.error, Warning, OverflowError):
        raise refuse from None
    if tree.state.flags & ~re.UNICODE:
        raise refuse
    runs = [""]

    def read(items) -> None:
        for kind, value in items:
            if kind is c.LITERAL:
                runs[-1] += chr(value)
            elif kind is c.SUBPATTERN and not value[1] and not value[2]:
                read(value[3])
            elif kind in (c.MAX_REPEAT, c.MIN_REPEAT, c.POSSESSIVE_REPEAT) and value[0] > 0:
                read(value[2])  # once for certain; what comes behind may follow another round
                runs.append("")
            else:
                runs.append("")

    read(tree)
    best = max(runs, key=len)
    if not best:
        raise refuse
    return best


def as_of(files: DataFrame, when) -> DataFrame:
    """Of each ``file_id`` the newest backup with an ``mtime`` not after ``when``."""
    rows = files.where(F.col("mtime") <= F.lit(when).cast("timestamp"))
    return rows.groupBy("file_id").agg(F.max_by("backup_id", F.struct("mtime", "backup_id")).alias("backup_id"))
