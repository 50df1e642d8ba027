"""The SQL face: functions, a table function and views of a store and its records."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .automaton import matcher
from .dictionary import Dictionary

MATCH = "array<struct<kw_id:int,offset:int>>"


def kw_scan(dictionary: Dictionary):
    """A column function: bytes -> ``array<struct<kw_id, offset>>`` of all occurrences."""

    @F.pandas_udf(MATCH)
    def run(data: Iterator[pd.Series]) -> Iterator[pd.Series]:
        m = matcher(dictionary)
        for part in data:
            strings = [bytes(d) if d is not None else b"" for d in part]
            out: list[list[dict]] = [[] for _ in strings]
            for i, k, at in zip(*(x.tolist() for x in m.exact(strings))):
                out[i].append({"kw_id": k, "offset": at})
            yield pd.Series([sorted(r, key=lambda x: (x["kw_id"], x["offset"])) for r in out])

    return run


@F.udtf(returnType="keyword string, at int")
class KeywordMatches:
    """``keyword_matches(data, array('a', 'b'))``: one row per occurrence, for LATERAL joins."""

    def eval(self, data: bytes, keywords: list):
        words = tuple(dict.fromkeys(k.encode("utf-8") for k in keywords or () if k))
        if data is None or not words:
            return
        for _, k, at in zip(*(x.tolist() for x in matcher(Dictionary(words)).exact([bytes(data)]))):
            yield words[k].decode("utf-8"), at


def keyword_bitmaps(matches: DataFrame) -> DataFrame:
    """``(backup_id, file_id, bucket, keywords)``: bitmaps of the keyword ids of each file."""
    rows = matches.groupBy("backup_id", "file_id", F.bitmap_bucket_number("kw_id").alias("bucket"))
    return rows.agg(F.bitmap_construct_agg(F.bitmap_bit_position("kw_id")).alias("keywords"))


def register(spark: SparkSession, store, records, dictionary: Dictionary) -> None:
    """Temporary views, none of which holds data: recipes, files, chunk_hits, hit_lists, edge_hits, seams, keywords."""
    from .seams import seam_table

    views = {
        "recipes": store.recipes, "stored_files": store.files, "chunk_hits": records.chunk_hits, "hit_lists": records.hit_lists, "edge_hits": records.edge_hits,
        "seams": seam_table(spark, dictionary), "keywords": dictionary.table(spark),
    }
    for name, df in views.items():
        df.createOrReplaceTempView(name)
    spark.udtf.register("keyword_matches", KeywordMatches)


#: Attribution over the views of ``register``.
MATCHES_SQL = """
WITH h AS (SELECT * FROM recipes JOIN chunk_hits USING (fp))
SELECT backup_id, file_id, kw_id, start + first_off AS offset, 'exact' AS via FROM h WHERE n_exact = 1
UNION ALL
SELECT backup_id, file_id, kw_id, start + o, 'exact' FROM (SELECT backup_id, file_id, start, fp, kw_id FROM h WHERE n_exact > 1) JOIN hit_lists USING (fp, kw_id) LATERAL VIEW explode(offs) AS o
UNION ALL
SELECT a.backup_id, a.file_id, a.kw_id, a.start - b.lpre + o, 'seam' FROM h a
  JOIN chunk_hits b ON a.prev_fp = b.fp AND a.kw_id = b.kw_id
  JOIN seams s ON s.kw_id = a.kw_id AND s.lpre = b.lpre AND s.lsuf = a.lsuf LATERAL VIEW explode(s.offs) AS o
UNION ALL
SELECT a.backup_id, a.file_id, a.kw_id, a.start - e.lpre + o, 'edge' FROM h a JOIN keywords k ON a.kw_id = k.kw_id AND a.lsuf >= k.n - 1
  JOIN edge_hits e ON a.prev_fp = e.fp AND a.kw_id = e.kw_id
  JOIN seams s ON s.kw_id = a.kw_id AND s.lpre = e.lpre AND s.lsuf = a.lsuf LATERAL VIEW explode(s.offs) AS o
UNION ALL
SELECT a.backup_id, a.file_id, a.kw_id, a.start + a.len - a.lpre + o, 'edge' FROM h a JOIN keywords k ON a.kw_id = k.kw_id AND a.lpre >= k.n - 1
  JOIN edge_hits e ON a.next_fp = e.fp AND a.kw_id = e.kw_id
  JOIN seams s ON s.kw_id = a.kw_id AND s.lpre = a.lpre AND s.lsuf = e.lsuf LATERAL VIEW explode(s.offs) AS o
"""
