"""Token counts by a map-side two-tier lookup, without any pre-token shuffle.

Tier one is a broadcast table of frequent pre-tokens with their lengths in
tokens: what the tokenizer's own vocabulary says is frequent (merges are learnt
by frequency), plus the most frequent words of all documents.  These are counted
map-side: a task keeps a summary of bounded size, in which a frequent word can't
be lost, and gives its ``SUMMARY`` most frequent words; only those are added up.
The tier only saves work; counts never depend on it.  Tier two is a cache in each
worker: pre-tokens missing from tier one are encoded once by the tokenizers
library and kept.  Documents are only mapped.

Defined cases: null is the empty text (0 bytes, 0 tokens); texts of any length
are counted whole; special strings in a
text count as their one token, as the library has it by default; texts with
characters newer than this Python's tables are counted by the library as a
whole; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import os
import re
from collections import Counter
from collections.abc import Callable, Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table
from .wordbpe import SETTLED, byte_letters, tokenizer_path

# Fixed value: the pre-token pattern of the published byte-level BPE files.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
LIMIT = 1024
#: Words that a task's summary holds, that it gives, and that tier one takes from the documents.
HELD, SUMMARY, TIER_ENTRIES = 40_000, 4096, 20_000
CACHE_ENTRIES = 100_000
CACHE_LENGTH = 64


class Counting:
    """Counts tokens of texts; one per worker process."""

    def __init__(self, path: str, frequent: dict[str, int]):
        # a task has one core; a pool of threads would only hold memory
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.special = sorted((t.content for t in self.library.get_added_tokens_decoder().values()), key=len, reverse=True)
        self.at_special = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        self.pattern = regex.compile(PRE_TOKEN)
        self.frequent = frequent
        self.cache: dict[str, int] = {}
        self.older: dict[str, int] = {}

    def missing(self, words: set[str]) -> dict[str, int]:
        """Lengths of pre-tokens that tier one lacks."""
        found, ask = {}, []
        for w in words:
            n = self.cache.get(w) or self.older.get(w)
            if n:
                found[w] = n
            else:
                ask.append(w)
        if ask:
            # each is one pre-token as it stands, so encoding it alone gives its share of the text
            for i in range(0, len(ask), 1000):
                part = ask[i : i + 1000]
                for w, e in zip(part, self.library.encode_batch(part, add_special_tokens=False)):
                    found[w] = len(e.ids)
        for w, n in found.items():
            if len(w) <= CACHE_LENGTH and w not in self.cache:
                if len(self.cache) >= CACHE_ENTRIES:
                    self.older, self.cache = self.cache, {}
                self.cache[w] = n
        return found

    def pre_tokens(self, text: str) -> tuple[int, list[str]]:
        """(special strings, pre-tokens of the rest)"""
        if not self.at_special:
            return 0, self.pattern.findall(text)
        pieces = self.at_special.split(text)
        return len(pieces) // 2, [w for p in pieces[::2] for w in self.pattern.findall(p)]

    def counts(self, texts: list[str]) -> list[int]:
        out, rest = [0] * len(texts), []
        lookup = self.frequent.get
        for i, text in enumerate(texts):
            if not SETTLED.fullmatch(text):
                out[i] = len(self.library.encode(text, add_special_tokens=False).ids)
                continue
            special, words = self.pre_tokens(text)
            known = list(map(lookup, words))
            out[i] = special + sum(filter(None, known))
            rest.append((i, [w for w, n in zip(words, known) if n is None]))
        found = self.missing({w for _, words in rest for w in words})
        for i, words in rest:
            out[i] += sum(map(found.__getitem__, words))
        return out


def vocabulary_tier(path: str) -> dict[str, int]:
    """The vocabulary's strings that are one pre-token, with their lengths in tokens."""
    from tokenizers import Tokenizer

    library, pattern = Tokenizer.from_file(path), regex.compile(PRE_TOKEN)
    back = {c: b for b, c in enumerate(byte_letters())}
    words = []
    for token in library.get_vocab(with_added_tokens=False):
        try:
            word = bytes(back[c] for c in token).decode("utf-8")
        except (UnicodeDecodeError, KeyError):
            continue
        if SETTLED.fullmatch(word) and pattern.findall(word) == [word]:
            words.append(word)
    return {w: len(e.ids) for w, e in zip(words, library.encode_batch(words, add_special_tokens=False))}


def _summaries(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The most frequent words of a task's documents with their counts.

    When the summary is full the rarer half goes, and what is counted of a word
    that comes again starts anew: a word can lose at most the counts that words in
    the rarer half had.
    """
    seen: Counter = Counter()
    for b in batches:
        for i in range(0, b.num_rows, 256):
            for t in b.column(0).slice(i, 256):
                seen.update((t.as_py() or "").split(" "))
            if len(seen) > 2 * HELD:
                seen = Counter(dict(seen.most_common(HELD)))
    top = [(w, n) for w, n in seen.most_common(SUMMARY) if n > 1 and 0 < len(w) < CACHE_LENGTH]
    yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], ["word", "n"])


def frequent_words(docs: DataFrame, text: str = "text", entries: int = TIER_ENTRIES) -> list[str]:
    """The most frequent words between spaces, over all documents; at most ``entries``."""
    body = docs.select(F.col(text).cast("string").alias("t"))
    counts = body.mapInArrow(_summaries, "word string, n long").groupBy("word").agg(F.sum("n").alias("n"))
    return [r.word for r in counts.orderBy(F.desc("n"), "word").limit(entries).collect()]


def frequent_tier(docs: DataFrame, path: str, text: str = "text") -> dict[str, int]:
    """Tier one: the vocabulary, and the documents' frequent words that are one pre-token, with a space in front too."""
    tier = vocabulary_tier(path)
    pattern = regex.compile(PRE_TOKEN)
    words = {w for word in frequent_words(docs, text) for w in (word, " " + word) if w not in tier and pattern.findall(w) == [w]}
    return tier | Counting(path, tier).missing(words)


_LOADED: dict[str, Counting] = {}


def _mapper(path: str, shared) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counting = _LOADED.get(path) or _LOADED.setdefault(path, Counting(path, shared.value))
        for b in batches:
            for i in range(0, b.num_rows, 256):
                part = b.slice(i, 256)
                n = counting.counts([t or "" for t in part.column(1).to_pylist()])
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(n, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    return run


def count_tokens(docs: DataFrame, path: str | None = None, *, doc_id: str = "doc_id", text: str = "text", limit: int = LIMIT) -> DataFrame:
    """``(doc_id, n_bytes, n_tokens, over_limit)``, one row per input row."""
    path = path or tokenizer_path("byte_bpe_50k.json")
    # at most the vocabulary and TIER_ENTRIES words of CACHE_LENGTH characters, twice each
    shared = docs.sparkSession.sparkContext.broadcast(frequent_tier(docs, path, text))
    size = F.coalesce(F.octet_length(F.col(text).cast("string")), F.lit(0)).cast("long")
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"), size.alias("n_bytes"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    out = rows.mapInArrow(_mapper(path, shared), f"doc_id {kind}, n_bytes long, n_tokens long")
    return out.withColumn("over_limit", F.col("n_tokens") > limit)


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"))
