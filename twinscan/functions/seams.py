"""Where a keyword occurs in a prefix of itself followed by a suffix of itself.

A cell (i, j) of a keyword of length n lists the offsets of its occurrences in
``first i bytes + last j bytes``, counted from the start of the prefix.  An
occurrence at offset o uses the last ``i - o`` bytes of the prefix, which must be
a prefix of the keyword, so a border of the first i bytes or all of them; the
rest must be a suffix of length ``n - i + o`` at the start of the j bytes.  Both
are read off border tables, so that a keyword costs its non-empty cells only.

A keyword of one repeated byte has about n^3 / 6 offsets in its cells.  They are
counted first, in linear time; beyond ``SEAM_OFFSETS`` no table is made, and the
cells that neighbouring chunks ask for are computed one by one.
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .dictionary import Dictionary

#: Offsets that a table may hold; it is on the driver and broadcast.
SEAM_OFFSETS = 1 << 17


def borders(word: bytes) -> list[int]:
    """borders(w)[i]: the longest proper border of the first i bytes."""
    out = [0, 0]
    k = 0
    for i in range(1, len(word)):
        while k and word[i] != word[k]:
            k = out[k]
        k += word[i] == word[k]
        out.append(k)
    return out


def prefix_chain(border: list[int], i: int) -> list[int]:
    """Lengths of all keyword prefixes that end where a prefix of length i ends."""
    out = []
    while i:
        out.append(i)
        i = border[i]
    return out


def cells(word: bytes) -> dict[tuple[int, int], list[int]]:
    n = len(word)
    ahead, back = borders(word), borders(word[::-1])
    longer: dict[int, list[int]] = {}  # suffix length b: suffixes that begin with it
    for j in range(1, n):
        for b in prefix_chain(back, j):
            longer.setdefault(b, []).append(j)
    found: dict[tuple[int, int], list[int]] = {}
    for i in range(1, n):
        for a in prefix_chain(ahead, i):
            for j in longer.get(n - a, ()):
                found.setdefault((i, j), []).append(i - a)
    return {c: sorted(o) for c, o in found.items()}


def offsets_in_cells(word: bytes) -> int:
    """How many offsets the cells of a keyword hold, without listing them."""
    n = len(word)
    ahead, back = borders(word), borders(word[::-1])
    longer = [1] * n  # suffixes that begin with one of a length
    for j in range(n - 1, 0, -1):
        longer[back[j]] += longer[j]
    ending = [0] * n  # offsets over the prefixes that end with one of a length
    for i in range(1, n):
        ending[i] = longer[n - i] + ending[ahead[i]]
    return sum(ending)


def seam_size(dictionary: Dictionary, stop: int = SEAM_OFFSETS) -> int:
    """Offsets in all cells of a dictionary; counting ends beyond ``stop``."""
    total = 0
    for word in dictionary.keywords:
        total += offsets_in_cells(word)
        if total > stop:
            break
    return total


class Cells:
    """Single cells on demand; border tables of the keywords used last are kept."""

    KEPT = 1024

    def __init__(self, keywords: tuple[bytes, ...]):
        self.keywords = keywords
        self.chains: OrderedDict[int, tuple[list[int], list[int]]] = OrderedDict()

    def borders(self, kw: int) -> tuple[list[int], list[int]]:
        if kw in self.chains:
            self.chains.move_to_end(kw)
        else:
            word = self.keywords[kw]
            self.chains[kw] = (borders(word), borders(word[::-1]))
            if len(self.chains) > self.KEPT:
                self.chains.popitem(last=False)
        return self.chains[kw]

    def get(self, kw: int, i: int, j: int) -> list[int]:
        ahead, back = self.borders(kw)
        n = len(self.keywords[kw])
        suffixes = set(prefix_chain(back, j))
        return sorted(i - a for a in prefix_chain(ahead, i) if n - a in suffixes)


def seam_rows(dictionary: Dictionary) -> list[tuple[int, int, int, list[int]]]:
    if seam_size(dictionary) > SEAM_OFFSETS:
        raise ValueError(f"the cells hold more than {SEAM_OFFSETS} offsets; a search computes them as they are asked for")
    return [(k, i, j, o) for k, w in enumerate(dictionary.keywords) for (i, j), o in sorted(cells(w).items())]


def as_table(spark: SparkSession, rows: list[tuple[int, int, int, list[int]]]) -> DataFrame:
    columns = list(zip(*rows)) or [(), (), (), ()]
    types = (pa.int32(), pa.int32(), pa.int32(), pa.list_(pa.int32()))
    return spark.createDataFrame(pa.table([pa.array(c, t) for c, t in zip(columns, types)], ["kw_id", "lpre", "lsuf", "offs"]), "kw_id int, lpre int, lsuf int, offs array<int>")


def seam_table(spark: SparkSession, dictionary: Dictionary) -> DataFrame:
    """``(kw_id, lpre, lsuf, offs array<int>)``, non-empty cells only."""
    return as_table(spark, seam_rows(dictionary))


def seams_of(keywords: DataFrame, column: str) -> DataFrame:
    """``(kw binary, lpre, lsuf, offs array<int>)``: the non-empty cells of the distinct values of a column, each made where the keyword lies."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for s in range(0, b.num_rows, 1024):
                rows = [(w, i, j, o) for w in b.column(0).slice(s, 1024).to_pylist() for (i, j), o in cells(w).items()]
                columns = list(zip(*rows)) or [(), (), (), ()]
                types = (pa.binary(), pa.int32(), pa.int32(), pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], ["kw", "lpre", "lsuf", "offs"])

    words = keywords.select(F.col(column).cast("binary").alias("kw")).where("kw is not null and octet_length(kw) > 0").distinct()
    return words.mapInArrow(run, "kw binary, lpre int, lsuf int, offs array<int>")
