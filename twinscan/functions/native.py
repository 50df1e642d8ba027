"""The find engine: matching by column expressions only, one keyword after the other.

Bytes are read as ISO-8859-1, a bijection of bytes and characters.  Splitting
before each occurrence gives all offsets, overlapping ones too; the edges are
ladders of comparisons from the longest partial down.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .dictionary import Dictionary

#: Comparisons that a plan may hold; larger dictionaries take the automaton.
MAX_COMPARISONS = 4096
#: From this many keywords on the automaton is chosen by ``auto``.
AUTOMATON_FROM = 8


def quoted(word: bytes) -> str:
    """A regular expression for the bytes themselves."""
    return "".join(f"\\x{b:02x}" for b in word)


def offsets(data: Column, word: bytes) -> Column:
    """All offsets of ``word``, ascending."""
    text = F.decode(data, "ISO-8859-1")
    pieces = F.split(text, f"(?={quoted(word)})", -1)
    sums = F.aggregate(
        F.transform(F.slice(pieces, F.lit(1), F.size(pieces) - 1), F.length),
        F.array(F.lit(0)),
        lambda acc, n: F.concat(acc, F.array(F.element_at(acc, -1) + n)),
    )
    later = F.slice(sums, F.lit(2), F.size(sums))
    first = F.when(F.startswith(data, F.lit(bytearray(word))), F.array(F.lit(0))).otherwise(F.array().cast("array<int>"))
    return F.when(F.contains(data, F.lit(bytearray(word))), F.concat(first, later)).otherwise(F.array().cast("array<int>"))


def ladder(data: Column, word: bytes, at_end: bool) -> Column:
    """Length of the longest proper prefix at the end, or suffix at the start."""
    out = None
    for n in range(len(word) - 1, 0, -1):
        test = F.endswith(data, F.lit(bytearray(word[:n]))) if at_end else F.startswith(data, F.lit(bytearray(word[-n:])))
        out = F.when(test, n) if out is None else out.when(test, n)
    return F.lit(0) if out is None else out.otherwise(0)


def records(data: Column, dictionary: Dictionary) -> Column:
    """``array<struct<kw_id, n, lpre, lsuf, offs>>`` of the non-empty records."""
    if sum(2 * len(k) for k in dictionary.keywords) > MAX_COMPARISONS:
        raise ValueError("too many comparisons for the find engine; take the automaton")
    each = [
        F.struct(F.lit(i).alias("kw_id"), F.lit(len(k)).alias("n"), ladder(data, k, True).alias("lpre"), ladder(data, k, False).alias("lsuf"), offsets(data, k).alias("offs"))
        for i, k in enumerate(dictionary.keywords)
    ]
    return F.filter(F.array(*each), lambda r: (r["lpre"] > 0) | (r["lsuf"] > 0) | (F.size(r["offs"]) > 0))
