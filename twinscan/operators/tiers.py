"""Keyword dictionaries of a corpus: words of like frequency, tiered by how often they are cut.

Words are counted in the corpus and in a band of like occurrence counts; of each
word the chunks that end with a proper prefix of it, or start with a proper
suffix, are estimated from one-byte edges.  Tiers are equal parts by that number.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dictionary import Dictionary
from ..plans.lineage import ONE_TASK, materialise, running_totals

TIERS = ("low", "med", "high")


def word_counts(text: DataFrame, column: str, pattern: str = r"[^A-Za-z]+") -> DataFrame:
    """``(word, n)``"""
    words = text.select(F.explode(F.split(F.lower(F.col(column)), pattern)).alias("word"))
    return words.where("word <> ''").groupBy("word").agg(F.count("*").alias("n"))


def edge_letters(chunks: DataFrame) -> DataFrame:
    """``(letter, ends, starts)``: chunks that end and that start with a byte."""
    last, first = F.substring("data", -1, 1), F.substring("data", 1, 1)
    sides = chunks.select(F.explode(F.array(F.struct(F.lower(F.decode(last, "ISO-8859-1")).alias("letter"), F.lit(1).alias("e"), F.lit(0).alias("s")), F.struct(F.lower(F.decode(first, "ISO-8859-1")).alias("letter"), F.lit(0).alias("e"), F.lit(1).alias("s")))).alias("x"))
    return sides.groupBy("x.letter").agg(F.sum("x.e").alias("ends"), F.sum("x.s").alias("starts"))


def ranked_words(counts: DataFrame, letters: DataFrame, least: int, most: int, shortest: int = 4, one_task: int = ONE_TASK) -> DataFrame:
    """``(word, n, partials, tier)``: words in a band of occurrences by their estimated partials."""
    band = counts.where(F.col("n").between(least, most) & (F.length("word") >= shortest))
    table = F.broadcast(letters)  # 256 rows at most
    a = band.join(table.select(F.col("letter").alias("a"), "ends"), F.substring("word", 1, 1) == F.col("a"), "left")
    b = a.join(table.select(F.col("letter").alias("b"), "starts"), F.substring("word", -1, 1) == F.col("b"), "left")
    rows = materialise(b.select("word", "n", (F.coalesce("ends", F.lit(0)) + F.coalesce("starts", F.lit(0))).alias("partials")))
    total, k = rows.count(), len(TIERS)
    each, more = max(1, total // k), total % k if total >= k else 0  # the first `more` tiers have one word more
    rows = running_totals(rows, ["partials", "word"], {"__at": F.lit(1)}, one_task)
    at = F.col("__at")
    tier = F.when(at < more * (each + 1), F.floor(at / (each + 1))).otherwise(more + F.floor((at - more * (each + 1)) / each))
    return rows.withColumn("tier", F.get(F.array(*map(F.lit, TIERS)), tier.cast("int"))).drop("__at")


def build_tiers(counts: DataFrame, letters: DataFrame, size: int, least: int, most: int, shortest: int = 4) -> dict[str, Dictionary]:
    """Up to ``size`` words of each tier: the low tier from its lower end, the high one from its upper."""
    rows = ranked_words(counts, letters, least, most, shortest)
    order = {"low": (F.col("partials"), F.col("word")), "med": (F.md5("word"), F.col("word")), "high": (F.desc("partials"), F.col("word"))}
    out = {}
    for tier in TIERS:
        words = [r.word for r in rows.where(F.col("tier") == tier).orderBy(*order[tier]).limit(size).collect()]
        if words:
            out[tier] = Dictionary.of(*words)
    return out


def line_keywords(text: DataFrame, column: str, shortest: int = 15, longest: int = 40) -> DataFrame:
    """``(kw)``: distinct whole lines of a length."""
    lines = text.select(F.explode(F.split(F.col(column), "\n")).alias("kw"))
    return lines.where(F.octet_length("kw").between(shortest, longest)).distinct()


def byte_slices(files: DataFrame, size: int, seed: int = 1) -> DataFrame:
    """``(kw)``: a slice of ``size`` bytes at a seeded place of each file that is long enough."""
    digest = F.md5(F.concat_ws(":", "backup_id", "file_id", F.lit(seed)).cast("binary"))
    place: Column = F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") % (F.octet_length("data") - size + 1)
    return files.where(F.octet_length("data") >= size).select(F.substring("data", place.cast("int") + 1, F.lit(size)).alias("kw")).distinct()
