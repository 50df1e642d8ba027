"""Quality classifier: histogram gradient-boosted trees over document statistics.

Statistics are computed from whole texts; the trees are fitted on the driver on
at most ``TRAIN_ROWS`` labelled rows (a bound that does not grow with the data)
and flattened into arrays, which score a batch of documents by numpy traversal.
Labels, language, source and id are never inputs of a score.

Defined cases: null and empty texts have all-zero statistics and a score like
any other; texts of any length are read whole; ids may have any type; rows
without a label, or with a null one, are scored but not learnt from; of several
labels of one document the largest counts, of several texts of one id the one
with the smallest statistics; without any label every score is 0.5; an empty table gives an empty result; other columns are
ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator
from itertools import groupby
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: Most labelled rows that a model is fitted on, taken by a hash of the id.
TRAIN_ROWS = 20_000
THRESHOLD = 0.3
HELD_OUT_OF = 5

_CLASSES = np.zeros((256, 9), np.float64)
for _c in range(256):
    _ch = chr(_c)
    _CLASSES[_c] = [
        _c < 128 and _ch.islower(), _c < 128 and _ch.isupper(), _c < 128 and _ch.isdigit(), _ch in " \t\r\x0b\x0c", _ch == "\n",
        _ch in ".,;:?'\"-()", _ch in "!", 33 <= _c < 127 and not _ch.isalnum() and _ch not in ".,;:?'\"-()!", _c >= 128,
    ]
N_FEATURES = 26
_BLANK = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])
#: Last bytes of a word that are neither letters, digits nor common punctuation.
_SYMBOL = np.array([33 <= c < 127 and not chr(c).isalnum() and chr(c) not in ".,?;:" for c in range(256)])


def features(text: str | None) -> list[float]:
    """Statistics of one text; all zero for a text without words."""
    b = (text or "").encode("utf-8", "surrogatepass")
    words = b.split()
    if not words:
        return [0.0] * N_FEATURES
    n, count = len(b), len(words)
    code = np.frombuffer(b, np.uint8)
    hist = np.bincount(code, minlength=256)
    kinds = hist @ _CLASSES / n
    p = hist[hist > 0] / n
    blank = np.concatenate(([True], _BLANK[code], [True]))
    edges = np.flatnonzero(blank[1:] != blank[:-1])
    sizes = edges[1::2] - edges[::2]
    ends = np.bincount(code[edges[1::2] - 1], minlength=256)
    lower = b.lower().split()
    often = Counter(lower)
    top = often.most_common(2) if len(often) > 1 else [*often.items()]
    doubled = sum(map(eq, lower, lower[1:]))
    longest = max(sum(1 for _ in g) for _, g in groupby(lower)) if doubled else 1
    pairs = len(set(zip(lower, lower[1:])))
    lines = [x for x in b.split(b"\n") if x.strip()]
    return [
        *kinds.tolist(), float(-(p * np.log(p)).sum()), float(np.log1p(count)), n / count, len(often) / count, top[0][1] / count,
        sum(c for _, c in top) / count, doubled / count, longest / count, pairs / max(1, count - 1),
        sum(map(bytes.isupper, words)) / count, float(ends[_SYMBOL].sum()) / count, len(set(lines)) / max(1, len(lines)),
        count / max(1, len(lines)), float(np.log1p(len(lines))), float((sizes == 1).sum()) / count, float(ends[46]) / count,
        float(sizes.max() > 40),
    ]


class Forest:
    """Complete binary trees in heap order: node i has children 2i+1 and 2i+2."""

    def __init__(self, feature: np.ndarray, cut: np.ndarray, leaf: np.ndarray, base: float):
        self.feature, self.cut, self.leaf, self.base = feature, cut, leaf, base
        self.depth = int(np.log2(leaf.shape[1])) if leaf.size else 0

    def score(self, x: np.ndarray) -> np.ndarray:
        trees = np.arange(len(self.feature))
        out = np.empty(len(x))
        for i in range(0, len(x), 4096):
            part = x[i : i + 4096]
            rows = np.arange(len(part))[:, None]
            at = np.zeros((len(part), len(trees)), np.int64)
            for _ in range(self.depth):
                at = 2 * at + 1 + (part[rows, self.feature[trees, at]] > self.cut[trees, at])
            raw = self.leaf[trees, at - (2**self.depth - 1)].sum(axis=1) if self.depth else 0.0
            out[i : i + 4096] = 1 / (1 + np.exp(-(self.base + raw)))
        return out


def fit(x: np.ndarray, y: np.ndarray, *, trees: int = 80, depth: int = 4, rate: float = 0.2, bins: int = 64, least: float = 5.0, ridge: float = 1.0) -> Forest:
    """Logistic-loss boosting on histograms; deterministic."""
    if not len(y) or y.min() == y.max():
        base = 0.0 if not len(y) else float(np.log((y.mean() + 0.01) / (1.01 - y.mean())))
        return Forest(np.zeros((0, 0), int), np.zeros((0, 0)), np.zeros((0, 0)), base)
    n, k = x.shape
    cuts = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1], method="lower")) for j in range(k)]
    code = np.stack([np.searchsorted(c, x[:, j], side="left") for j, c in enumerate(cuts)], 1) + np.arange(k) * bins
    base = float(np.log(y.mean() / (1 - y.mean())))
    raw = np.full(n, base)
    inner, out_f, out_c, out_l = 2**depth - 1, [], [], []
    for _ in range(trees):
        p = 1 / (1 + np.exp(-raw))
        g, h = y - p, p * (1 - p)
        at, feat, cut = np.zeros(n, np.int64), np.zeros(inner, np.int64), np.full(inner, np.inf)
        for level in range(depth):
            first, width = 2**level - 1, 2**level
            cell = ((at - first)[:, None] * (k * bins) + code).ravel()
            size = width * k * bins
            sums = [np.bincount(cell, np.repeat(v, k), size).reshape(width, k, bins).cumsum(2) for v in (g, h)]
            (gl, hl), (gt, ht) = sums, [s[:, :, -1:] for s in sums]
            gain = gl**2 / (hl + ridge) + (gt - gl) ** 2 / (ht - hl + ridge) - gt**2 / (ht + ridge)
            gain[(hl < least / 4) | (ht - hl < least / 4)] = -1.0
            best = gain.reshape(width, -1).argmax(1)
            for node in range(width):
                j, b = divmod(int(best[node]), bins)
                if gain[node, j, b] > 1e-9 and b < len(cuts[j]):
                    feat[first + node], cut[first + node] = j, cuts[j][b]
            at = 2 * at + 1 + (x[np.arange(n), feat[at]] > cut[at])
        at -= inner
        leaf = rate * np.bincount(at, g, inner + 1) / (np.bincount(at, h, inner + 1) + ridge)
        raw += leaf[at]
        out_f.append(feat), out_c.append(cut), out_l.append(leaf)
    return Forest(np.stack(out_f), np.stack(out_c), np.stack(out_l), base)


def matrix_of(texts: list[str | None]) -> np.ndarray:
    return np.array([features(t) for t in texts], np.float64).reshape(len(texts), N_FEATURES)


def matrix(texts: pa.Array) -> np.ndarray:
    return matrix_of([t.as_py() for t in texts])


def held_out(doc_id):
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(HELD_OUT_OF)) == 0


def train(docs: DataFrame, labels: DataFrame, *, rows: int = TRAIN_ROWS, **options) -> Forest:
    """Fit on at most about ``rows`` labelled documents outside the held-out fifth."""
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    known = known.groupBy("doc_id").agg(F.max("quality").alias("quality"))
    total = known.count()
    buckets = 1 << 40
    share = max(1, min(buckets, int(buckets * rows * 0.97 / max(total, 1))))
    picked = known.where(F.pmod(F.xxhash64("doc_id", F.lit("train")), F.lit(buckets)) < share) if total > rows else known
    # at most `rows` ids, so their size is bounded
    picked = picked.select(F.col("doc_id").alias("__id"), F.col("quality").cast("double").alias("__y"))
    met = docs.select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(picked), F.col("doc_id") == F.col("__id"))

    def stats(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            flat = matrix(b.column(2)).ravel()
            x = pa.ListArray.from_arrays(np.arange(0, len(flat) + 1, N_FEATURES, dtype=np.int32), pa.array(flat))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), x], ["id", "y", "x"])

    kind = met.schema["doc_id"].dataType.simpleString()
    got = met.select("doc_id", "__y", "text").mapInArrow(stats, f"id {kind}, y double, x array<double>").toPandas()
    # the same rows in the same order on every run, one of each id
    got["x"] = got["x"].map(tuple)
    got = got.sort_values(["id", "x"]).drop_duplicates("id")
    x = np.array(got["x"].tolist(), np.float64).reshape(len(got), N_FEATURES)
    return fit(x, got["y"].to_numpy(float), **options)


def _scorer(forest: Forest, with_text: bool) -> Callable:
    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = pa.array(forest.score(matrix(b.column("__text"))))
            kept = [n for n in b.schema.names if n != "__text"]
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in kept), found], [*kept, "score"])

    return score


def scores(docs: DataFrame, forest: Forest, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``(doc_id, score)``, one row per input row."""
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("__text"))
    return rows.mapInArrow(_scorer(forest, False), f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, score double")


def keep_good(docs: DataFrame, forest: Forest, *, text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The documents with a score of at least ``threshold``; columns unchanged."""
    names = docs.columns

    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array(forest.score(matrix(b.column(text))) >= threshold))

    return docs.select(*names).mapInArrow(keep, docs.schema)


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    forest = train(docs, table(spark, sf_dir, "labels"))
    found = scores(docs, forest).withColumn("held_out", held_out(F.col("doc_id")))
    return found.select("doc_id", "held_out", "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
