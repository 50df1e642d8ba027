"""BPE encoding and decoding with a segment tree over adjacent pair ranks.

Each pair of adjacent symbols has the rank of its merge; a leaf of the tree holds
the lowest rank of a block of 16 pairs, and each inner node the lower of its
children.  The root is thus the lowest rank, and walking down to the left where
children tie finds its leftmost place.  A merge changes three pairs at most, so
three leaves, each with a logarithmic update, until no mergeable pair is left.

Texts are normalised and cut into pre-tokens as the tokenizer file says: special
strings first, then NFC, white space, lower case, then the word pattern.  Texts
with characters newer than this Python's tables are normalised and cut by the
tokenizers library itself; the merges are always done here.

Defined cases: null is the empty text (no ids, empty decoded text); texts of any
length are encoded whole; repeated rows give repeated results; an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

import hashlib
import json
import re
import unicodedata
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

NO_RANK = 1 << 40
#: Pairs in a leaf of the tree.
BLOCK = 16
#: Words in each of the two generations of a worker's cache.
CACHE_ENTRIES = 150_000
CACHE_LENGTH = 64
#: Outside these ranges Unicode tables of different versions may disagree.
SETTLED = re.compile("[\x00-ԯ؀-ۿऀ-ॿḀ-⁯₠-⯿　-ヿ一-龥가-힣！-￮]*")


def tokenizer_path(name: str) -> str:
    from twinscan import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> list[str]:
    """The printable letter that byte-level BPE writes for each byte."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters = {b: chr(b) for b in plain}
    for b in range(256):
        if b not in letters:
            letters[b] = chr(256 + len(letters) - len(plain))
    return [letters[b] for b in range(256)]


class Merger:
    """Merges the symbols of a pre-token, as ids, by rank."""

    def __init__(self, merges: list[tuple[str, str]], vocab: dict[str, int]):
        self.rank = {vocab[a] << 32 | vocab[b]: i for i, (a, b) in enumerate(merges)}
        self.made = [vocab[a + b] for a, b in merges]

    def merge(self, ids: list[int]) -> list[int]:
        n = len(ids)
        if n < 2:
            return ids
        rank, made, none = self.rank.get, self.made, NO_RANK
        ids, ahead, back = list(ids), list(range(1, n + 1)), list(range(-1, n - 1))
        pairs = [rank(a << 32 | b, none) for a, b in zip(ids, ids[1:])] + [none]
        # node[size + k] is the lowest rank of the k-th block of pairs; node[i] the lower of its two children
        size = 1 << ((n - 1) // BLOCK).bit_length()
        node = [none] * size + [min(pairs[k : k + BLOCK]) for k in range(0, n, BLOCK)]
        node += [none] * (2 * size - len(node))
        for k in range(size - 1, 0, -1):
            node[k] = min(node[2 * k], node[2 * k + 1])
        while (best := node[1]) < none:
            k = 1
            while k < size:
                k += k
                if node[k] != best:
                    k += 1
            i = pairs.index(best, (k - size) * BLOCK)
            j = ahead[i]
            after = ahead[i] = ahead[j]
            own = ids[i] = made[best]
            ids[j] = -1
            pairs[j] = none
            if after < n:
                back[after] = i
                pairs[i] = rank(own << 32 | ids[after], none)
            else:
                pairs[i] = none
            before = back[i]
            if before >= 0:
                pairs[before] = rank(ids[before] << 32 | own, none)
            if size == 1:
                node[1] = min(pairs)
                continue
            for k in {i // BLOCK, j // BLOCK, max(before, 0) // BLOCK}:
                low = min(pairs[k * BLOCK : k * BLOCK + BLOCK])
                k += size
                while k and node[k] != low:
                    node[k] = low
                    low = min(low, node[k ^ 1])
                    k >>= 1
        return [x for x in ids if x >= 0]


class WordBpe:
    """Encoder and decoder for a byte-level BPE file with word ends."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model["end_of_word_suffix"] or ""
        self.merger = Merger([tuple(m.split(" ", 1)) if isinstance(m, str) else tuple(m) for m in model["merges"]], self.vocab)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.name = {i: t for t, i in (self.vocab | self.special).items()}
        self.at_special = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")")
        self.words = regex.compile(spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"])
        self.letters = byte_letters()
        self.inner = [self.vocab[c] for c in self.letters]
        self.last = [self.vocab[c + self.suffix] for c in self.letters]
        self.library = Tokenizer.from_file(path)
        self.cache: dict[str, tuple[bytes, str]] = {}
        self.older: dict[str, tuple[bytes, str]] = {}

    def _cut(self, text: str) -> list[str]:
        """Normalised pre-tokens, as characters."""
        if SETTLED.fullmatch(text):
            # no word holds white space, so making one space of each run can be left out
            text = unicodedata.normalize("NFC", text)
            return self.words.findall(text.replace("Σ", "σ").replace("İ", "i̇").lower())
        back = {c: b for b, c in enumerate(self.letters)}
        cut = self.library.pre_tokenizer.pre_tokenize_str(self.library.normalizer.normalize_str(text))
        return [bytes(back[c] for c in word).decode("utf-8") for word, _ in cut]

    def _word(self, word: str) -> tuple[bytes, str]:
        """Ids as little-endian 32-bit integers, and their tokens joined by spaces."""
        if got := self.older.get(word):
            return self._kept(word, got)
        raw = word.encode("utf-8")
        ids = self.merger.merge([*map(self.inner.__getitem__, raw[:-1]), self.last[raw[-1]]])
        got = np.array(ids, "<u4").tobytes(), " ".join(map(self.name.__getitem__, ids))
        return self._kept(word, got)

    def _kept(self, word: str, got: tuple[bytes, str]) -> tuple[bytes, str]:
        if len(word) <= CACHE_LENGTH:
            if len(self.cache) >= CACHE_ENTRIES:
                self.older, self.cache = self.cache, {}
            self.cache[word] = got
        return got

    def encode(self, text: str | None) -> tuple[bytes, str]:
        """(ids as little-endian 32-bit integers, decoded text)."""
        got: list[tuple[bytes, str]] = []
        for i, piece in enumerate(self.at_special.split(text or "")):
            if i % 2:
                got.append((self.special[piece].to_bytes(4, "little"), piece))
            elif piece:
                got += [self.cache.get(word) or self._word(word) for word in self._cut(piece)]
        return b"".join([x for x, _ in got]), " ".join([x for _, x in got])

    def decode(self, ids) -> str:
        return " ".join(self.name[int(i)] for i in ids if int(i) in self.name)


_LOADED: dict[str, WordBpe] = {}


def loaded(path: str) -> WordBpe:
    """One encoder, with its cache, for each worker process."""
    if path not in _LOADED:
        _LOADED[path] = WordBpe(path)
    return _LOADED[path]


def _mapper(path: str, ids_too: bool) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = loaded(path)
        for b in batches:
            for i in range(0, b.num_rows, 1000):  # so that ids never pile up
                part = b.slice(i, 1000)
                sizes, a, c, kept = [], [], [], []
                for text in part.column(1):
                    ids, said = bpe.encode(text.as_py())
                    sizes.append(len(ids) // 4)
                    a.append(hashlib.sha256(ids).hexdigest())
                    c.append(hashlib.sha256(said.encode("utf-8")).hexdigest())
                    if ids_too:
                        kept.append((np.frombuffer(ids, "<i4"), said))
                cols = [part.column(0), pa.array(sizes, pa.int64()), pa.array(a), pa.array(c)]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if ids_too:
                    cols += [pa.array([k for k, _ in kept], pa.list_(pa.int32())), pa.array([s for _, s in kept], pa.string())]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(cols, names)

    return run


def encode(docs: DataFrame, path: str | None = None, *, doc_id: str = "doc_id", text: str = "text", keep_ids: bool = False) -> DataFrame:
    """``(doc_id, n_tokens, ids_sha256, decoded_sha256)``, with ``keep_ids`` also ids and decoded text."""
    path = path or tokenizer_path("word_bpe_49k.json")
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"))
    kind = rows.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string"
    return rows.mapInArrow(_mapper(path, keep_ids), schema + (", ids array<int>, decoded string" if keep_ids else ""))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"))
