"""Mixing sources to target weights (native DataFrame expressions only).

Each source gets a target number of words; a source's documents are first taken
whole as often as they fit (complete epochs), and the rest of the target is
filled in Efraimidis-Spirakis order: every document draws an exponential key
``-ln(u) / quality weight`` and documents are taken by ascending key until the
budget is full.  The document on the border gives just the words still missing.

A source may hold most of the rows, so no window runs over a source: the
logarithm of a key is cut into digits of 4096 bins each, which a weight only
shifts, so that no bin is crowded by texts of a low weight.  Sums per bin tell
which bins are wholly in or out; the bin that holds the border of a source is
cut by the next digit while it has many rows, and only what is left is ordered
row by row, equal rows as one.

Defined cases: null or empty text has size 0 and takes nothing; a null source
is a source of its own (last); a null doc_id draws its key from the empty
string; equal keys are ordered by doc_id, then size, and fully equal rows are
interchangeable; a weight that is null or not above zero comes last; texts of
any length are counted whole; an empty table gives an empty result; other
columns of the input are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans.lineage import ONE_TASK, materialise, running_totals
from .common import WORD, attach, table

#: Bins of a digit of a key's logarithm, digits, and rows of a border bin that are ordered without the next digit.
BINS, DIGITS = 4096, 3
EDGE_ROWS = 100_000
MAX_EPOCHS = 3
CYCLE = 3
SEED = "mix"


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def quality_weight(text: Column) -> Column:
    """Share of letters among the characters, scaled into [0.05, 1]."""
    letters = F.length(F.regexp_replace(text, r"[^\p{L}]+", ""))
    return F.lit(0.05) + F.lit(0.95) * F.coalesce(letters / F.nullif(F.length(text), F.lit(0)), F.lit(0.0))


def uniform(doc_id: Column, seed: str = SEED) -> Column:
    """A number in (0, 1) fixed by the document: 52 bits of an MD5."""
    digest = F.md5(F.concat(F.lit(seed + ":"), F.coalesce(doc_id.cast("string"), F.lit(""))).cast("binary"))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))


def source_targets(sizes: DataFrame, max_epochs: int = MAX_EPOCHS, weights: DataFrame | None = None, one_task: int = ONE_TASK) -> DataFrame:
    """``sizes(source, source_size)`` -> the same with ``target double``.

    ``weights(source, weight)`` gives the shares; without it sources weigh 1, 2,
    3, 1, 2, 3... by code point.  The target is ``min(cap, weight * level)`` with
    the one level at which all targets add up to all words: the fixed point of
    handing the excess over ``max_epochs`` times a source's size to the others.
    More than ``one_task`` sources are ordered by range partitions.
    """
    if weights is None:
        t = running_totals(sizes, [F.col("source").asc_nulls_last()], {"__at": F.lit(1)}, one_task)
        t = t.withColumn("weight", (F.col("__at") % CYCLE + 1).cast("double")).drop("__at")
    else:
        t = sizes.join(weights.withColumnRenamed("source", "__s"), F.col("source").eqNullSafe(F.col("__s")), "left")
        t = t.withColumn("weight", F.coalesce(F.col("weight").cast("double"), F.lit(0.0))).drop("__s")
    t = t.withColumn("cap", (F.lit(max_epochs) * F.col("source_size")).cast("double"))
    t = t.withColumn("ratio", F.coalesce(F.col("cap") / F.nullif("weight", F.lit(0.0)), F.lit(float("inf"))))
    t = materialise(t)
    words, weighs = t.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(0.0))).first()
    t = running_totals(t, [F.col("ratio"), F.col("source").asc_nulls_last()], {"__full": "cap", "__gone": "weight"}, one_task)
    # the level if all sources before are at their caps
    level = (F.lit(float(words)) - F.col("__full")) / F.nullif(F.lit(float(weighs)) - F.col("__gone"), F.lit(0.0))
    top = t.select(level.alias("level"), "ratio").where("level <= ratio").agg(F.max("level")).first()[0]
    target = F.least("cap", F.col("weight") * F.lit(float("inf") if top is None else top))
    return t.select("source", "source_size", F.when(F.col("weight") > 0, target).otherwise(0.0).alias("target"))


def keyed(docs: DataFrame, doc_id: str, text: str, source: str, weight: Column | None, seed: str) -> DataFrame:
    """``(doc_id, source, size, key, bin1, bin2, ...)``, one row per input row."""
    weight = quality_weight(F.col(text)) if weight is None else weight
    rows = docs.select(
        F.col(doc_id).alias("doc_id"),
        F.col(source).alias("source"),
        word_count(F.col(text)).alias("size"),
        F.when(weight > 0, -F.log(uniform(F.col(doc_id), seed)) / weight).otherwise(F.lit(float("inf"))).alias("key"),
    )
    # log2 of a key, from -64 up to 64, as a place in [0, BINS)
    place = F.least(F.greatest(F.log2("key"), F.lit(-64.0)), F.lit(63.999999)) + 64
    rows = rows.withColumn("__place", place / 128 * BINS)
    for d in range(1, DIGITS + 1):
        rows = rows.withColumn(f"bin{d}", F.floor("__place").cast("int"))
        rows = rows.withColumn("__place", (F.col("__place") - F.col(f"bin{d}")) * BINS)
    return rows.drop("__place")


def borders(rows: DataFrame, plan: DataFrame, edge_rows: int = EDGE_ROWS) -> tuple[DataFrame, int]:
    """Where each source's budget ends: ``(source, spent, at1, at2, ...)`` and the number of digits.

    ``at1, at2...`` are the bins of the border and ``spent`` the words in front of
    it; a source that is wholly in has no row.
    """
    found = plan.select("source", "budget", F.lit(0).cast("long").alias("spent"))
    inside = rows
    for d in range(1, DIGITS + 1):
        sums = inside.groupBy("source", f"bin{d}").agg(F.sum("size").alias("n"), F.count("*").alias("rows"))
        sums = attach(sums, found, "source")
        before = F.sum("n").over(W.partitionBy("source").orderBy(f"bin{d}").rowsBetween(W.unboundedPreceding, -1))  # BINS rows at most
        sums = sums.withColumn("spent", F.col("spent") + F.coalesce(before, F.lit(0)))
        first = F.min(F.struct(F.col(f"bin{d}").alias(f"at{d}"), "spent", "rows")).alias("first")
        known = ["budget", *(f"at{i}" for i in range(1, d))]
        at = sums.where("spent + n > budget").groupBy("source").agg(*(F.first(c).alias(c) for c in known), first)
        found = materialise(at.select("source", *known, f"first.at{d}", "first.spent", "first.rows"))
        most = found.agg(F.max("rows")).first()[0] or 0
        found = found.drop("rows")
        if most <= edge_rows or d == DIGITS:
            return found.drop("budget"), d
        inside = attach(inside, found.select("source", f"at{d}"), "source").where(f"bin{d} = at{d}").drop(f"at{d}")


def mix(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", source: str = "source", weight: Column | None = None, shares: DataFrame | None = None, max_epochs: int = MAX_EPOCHS, seed: str = SEED) -> DataFrame:
    """One row per input row: doc_id, source, size, source_size, target, epochs, part, taken.

    ``epochs`` is how often the whole document is taken, ``part`` the words that
    the fractional selection takes of it, ``taken = epochs * size + part``.
    ``weight`` is a quality-weight expression over the input (larger: likelier).
    """
    rows = materialise(keyed(docs, doc_id, text, source, weight, seed))
    plan = source_targets(rows.groupBy("source").agg(F.sum("size").alias("source_size")), max_epochs, shares)
    plan = plan.withColumn("epochs", F.coalesce(F.floor(F.col("target") / F.nullif("source_size", F.lit(0))), F.lit(0)).cast("long"))
    plan = materialise(plan.withColumn("budget", F.floor(F.col("target") - F.col("epochs") * F.col("source_size")).cast("long")))
    border, digits = borders(rows, plan, EDGE_ROWS)
    full = attach(attach(rows, plan, "source"), border, "source")
    # 1: before the border, wholly in; -1: behind it; 0: in its bin
    side = F.when(F.col("at1").isNull(), 1)
    for d in range(1, digits + 1):
        side = side.when(F.col(f"bin{d}") < F.col(f"at{d}"), 1).when(F.col(f"bin{d}") > F.col(f"at{d}"), -1)
    full = full.withColumn("side", side.otherwise(0))
    kept = ["doc_id", "source", "size", "source_size", "target", "epochs"]
    sure = full.where("side <> 0").select(*kept, F.when(F.col("side") == 1, F.col("size")).otherwise(F.lit(0)).cast("long").alias("part"))
    # equal rows are one row with a count until their parts are told
    edge = full.where("side = 0").groupBy(*kept, "key", "budget", "spent").agg(F.count("*").alias("copies"))
    run = W.partitionBy("source").orderBy("key", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    left = F.col("budget") - F.col("spent") - F.coalesce(F.sum(F.col("size") * F.col("copies")).over(run), F.lit(0))
    edge = edge.withColumn("left", left).withColumn("copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)))
    part = F.greatest(F.lit(0), F.least("size", F.col("left") - F.col("copy") * F.col("size"))).cast("long")
    out = sure.unionByName(edge.select(*kept, part.alias("part")))
    return out.select(*kept, "part", (F.col("epochs") * F.col("size") + F.col("part")).alias("taken"))


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mixture itself: each document as often as it is taken, columns unchanged.

    A document of which the fractional selection takes any word is given whole,
    so that no text is cut; a document without words follows its source's epochs.
    Rows that share a doc_id are taken equally often, as often as the one taken most.
    """
    doc_id = options.get("doc_id", "doc_id")
    copies = mix(docs, **options).groupBy(F.col("doc_id").alias(doc_id)).agg(
        F.max(F.col("epochs") + F.when(F.col("part") > 0, 1).otherwise(0)).alias("__copies")
    )
    out = attach(docs, copies, doc_id).where("__copies > 0").withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies").cast("int"))))
    return out.select(*[docs[c] for c in docs.columns])


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


ORACLE_SQL = r"""
WITH d AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
         -ln((CAST(('0x' || substr(md5('mix:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 13)) AS BIGINT) + 0.5::DOUBLE) / 4503599627370496::DOUBLE)
           / (0.05::DOUBLE + 0.95::DOUBLE * coalesce(length(regexp_replace(text, '[^\p{L}]+', '', 'g'))::DOUBLE / nullif(length(text), 0), 0)) AS k
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS DOUBLE) AS weight,
             CAST(3 * source_size AS DOUBLE) AS cap FROM s),
r AS (SELECT *, cap / weight AS ratio FROM w),
l AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
             / sum(weight) OVER (ORDER BY ratio, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM r),
m AS (SELECT *, max(CASE WHEN level <= ratio THEN level END) OVER () AS lv FROM l),
t AS (SELECT source, source_size, least(cap, weight * lv) AS target FROM m),
b AS (SELECT *, CAST(coalesce(floor(target / nullif(source_size, 0)), 0) AS BIGINT) AS epochs FROM t),
c AS (SELECT *, CAST(floor(target - epochs * source_size) AS BIGINT) AS budget FROM b),
p AS (SELECT d.doc_id, d.size, c.source_size, c.target, c.epochs, c.budget,
             coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.k, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before
      FROM d JOIN c ON d.source IS NOT DISTINCT FROM c.source)
SELECT doc_id, size, source_size, target, CAST(epochs * size + greatest(0, least(size, budget - before)) AS BIGINT) AS taken FROM p
"""
