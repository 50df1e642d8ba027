"""Patterns with character classes, matched as they are: a place of a pattern is a set of bytes.

The keywords that a pattern stands for are never listed.  What ends a chunk is
the set of all prefix lengths that match there, and likewise for suffixes: with
classes a shorter one needn't follow from the longest.  A match over a border is
a prefix length that a suffix length completes; over several chunks it is carried
through the chunks that match inside the pattern as a whole.
"""

from __future__ import annotations

import re
import string
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.batches import by_bytes
from ..plans.lineage import materialise
from ..sources.store import DedupStore
from . import attribution

#: Symbols of a pattern and the bytes they stand for; a doubled backslash is one, anything else is itself.
CLASSES = {"\\d": string.digits, "\\a": string.ascii_letters, "\\p": string.punctuation, "\\s": " \t\n\r\f\v", "\\\\": "\\"}
RECORD = "fp binary, pre array<int>, suf array<int>, through array<int>, offs array<int>"


def places(pattern: str) -> list[bytes]:
    """The bytes that may stand at each place of a pattern."""
    out, i = [], 0
    while i < len(pattern):
        symbol = pattern[i : i + 2]
        if symbol in CLASSES:
            out.append(CLASSES[symbol].encode())
        else:
            out += [bytes([b]) for b in pattern[i].encode("utf-8")]
        i += 2 if symbol in CLASSES else 1
    if not out:
        raise ValueError("a pattern can't be empty")
    return out


class Places:
    """Many byte strings at once against the places of a pattern: a bit of a string's state is a place."""

    def __init__(self, sets: list[bytes]):
        self.size, self.words = len(sets), -(-len(sets) // 64)
        self.allowed = np.zeros((256, self.words), np.uint64)
        for p, each in enumerate(sets):
            self.allowed[list(each), p // 64] |= np.uint64(1 << (p % 64))

    def after(self, strings: list[bytes], through: bool = False) -> list[list[int]]:
        """Lengths of the prefixes that end with each string; ``through``: that a shorter prefix and the whole string make."""
        sizes = np.array([len(s) for s in strings], np.int64)
        width = int(sizes.max()) if len(sizes) else 0
        code = np.frombuffer(b"".join(s.rjust(width, b"\0") for s in strings), np.uint8).reshape(len(strings), width)
        state = np.full((len(strings), self.words), np.uint64(2**64 - 1) if through else np.uint64(0))
        for t in range(width):
            live = sizes >= width - t
            carry = state[live] >> np.uint64(63)
            new = state[live] << np.uint64(1)
            new[:, 1:] |= carry[:, :-1]
            if not through:
                new[:, 0] |= np.uint64(1)
            state[live] = new & self.allowed[code[live, t]]
        bits = np.unpackbits(state.view(np.uint8), axis=1, bitorder="little")[:, : self.size]
        return [(np.flatnonzero(b) + 1).tolist() for b in bits]


def scan(chunks: DataFrame, pattern: str, spanning: bool = True) -> DataFrame:
    """``(fp, pre, suf, through, offs)``: prefix lengths at the end, suffix lengths at the start, prefix lengths that
    a whole chunk goes on from, and offsets of matches; chunks without any are left out."""
    sets = places(pattern)
    n = len(sets)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole = re.compile(b"(?=" + b"".join(b"[" + b"".join(b"\\x%02x" % c for c in s) + b"]" for s in sets) + b")", re.DOTALL)
        ahead, back = Places(sets), Places(sets[::-1])
        for b in by_bytes(batches, 1):
            fps, data = b.column(0).to_pylist(), b.column(1).to_pylist()
            proper = lambda lengths: [[x for x in each if x < n] for each in lengths]
            cut = max(0, n - 1)
            pre = proper(ahead.after([d[-cut:] if cut else b"" for d in data]))
            suf = proper(back.after([d[:cut][::-1] for d in data]))
            offs = [[m.start() for m in whole.finditer(d)] for d in data]
            through = [[] for _ in data]
            short = [i for i, d in enumerate(data) if 0 < len(d) <= n - 2] if spanning else []
            for i, ends in zip(short, ahead.after([data[i] for i in short], True) if short else ()):
                through[i] = [e - len(data[i]) for e in ends if e < n and e > len(data[i])]
            kept = [i for i in range(len(data)) if pre[i] or suf[i] or through[i] or offs[i]]
            ints = lambda v: pa.array([v[i] for i in kept], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array([fps[i] for i in kept], pa.binary()), ints(pre), ints(suf), ints(through), ints(offs)], ["fp", "pre", "suf", "through", "offs"])

    return chunks.select("fp", "data").mapInArrow(run, RECORD)


def search_class(store: DedupStore, pattern: str, *, spanning: bool = True, where: Column | str | None = None, labels: DataFrame | None = None) -> DataFrame:
    """``(backup_id, file_id, offset)`` of a pattern with character classes."""
    n = len(places(pattern))
    records = materialise(scan(store.chunks, pattern, spanning))
    recipes = attribution.select_recipes(store, where, labels)
    key = ["backup_id", "file_id"]
    rows = recipes.select(*key, "start", "fp", "prev_fp").join(records.select("fp", "suf", "offs").where("size(suf) > 0 or size(offs) > 0"), "fp")
    inside = rows.select(*key, F.explode(F.transform("offs", lambda o: F.col("start") + o)).alias("offset"))
    before = records.where("size(pre) > 0").select(F.col("fp").alias("prev_fp"), "pre")
    met = rows.where("size(suf) > 0").join(before, "prev_fp")
    both = F.filter("pre", lambda a: F.array_contains("suf", F.lit(n) - a))
    out = inside.unionByName(met.select(*key, F.explode(F.transform(both, lambda a: F.col("start") - a)).alias("offset")))
    if not spanning:
        return out
    rows = recipes.select(*key, "seq", "start", "len", "fp").join(records, "fp")
    rows = rows.select(*key, F.lit(0).alias("kw_id"), "seq", "start", "len", F.col("pre").alias("lpre"), F.col("suf").alias("lsuf"), F.col("through").alias("at"))
    found = attribution.walk_spans(rows, lambda _: (n, set, set))
    return out.unionByName(found.select(*key, "offset"))
