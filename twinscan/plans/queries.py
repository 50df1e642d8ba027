"""The driver queries of the keyword search, with the SQL that must give the same rows.

The SQL never sees a chunk where matches are asked for: it splits the plain text
at the keyword.  Store and record queries are rebuilt from byte slices.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.dictionary import Dictionary
from ..functions.seams import seams_of
from ..operators import attribution, baselines, chunking, measures, options, scan, wordtable
from ..sources import corpus, sinks
from ..sources.store import DedupStore, ingest, restore
from ..streaming import incremental
from .lineage import shared_folder
from .search import named, two_pass_search

WORDS = ("thatin", "ononst", "que", "ciónas", "thanedble", "estion")
#: High, medium and low terms of the legal and licence examples.
TERMS = ("license", "License", "Apache", "MIT")
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def document_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus.from_table(read(spark, sf_dir, "documents"), "doc_id", "text", kind="lang", owner="source")


def fixed(size: int):
    return chunking.Fixed(size)


def document_store(spark: SparkSession, sf_dir: str, size: int = 1024, container: int | None = None) -> DedupStore:
    return ingest(document_files(spark, sf_dir), fixed(size), container=container)


def series_store(spark: SparkSession, sf_dir: str, versions: int = 4, period: int = 8, size: int = 1024, mode: str = "insert") -> DedupStore:
    files = corpus.series_files(read(spark, sf_dir, "documents"), "text", "doc_id", versions, period, mode)
    return ingest(files, fixed(size))


def shown(matches: DataFrame, dictionary: Dictionary, *extra: str) -> DataFrame:
    return named(matches, dictionary).select(*extra, "file_id", "kw", "offset")


# --- pieces of SQL

DOCS = "f AS (SELECT doc_id AS file_id, text FROM documents)"
PAGES = "f AS (SELECT page_id AS file_id, html AS text FROM pages)"


def sql_series(versions: int, period: int = 8) -> str:
    return f"""f AS (SELECT g AS backup_id, doc_id AS file_id, CASE WHEN e > 0 THEN substr(text, 1, length(text) // 2) || ' [rev ' || lpad(CAST(e AS VARCHAR), 4, '0') || '] ' || substr(text, length(text) // 2 + 1) ELSE text END AS text
  FROM (SELECT g, doc_id, text, (doc_id + g) // {period} - doc_id // {period} AS e FROM documents, range({versions}) t(g)))"""


SERIES = sql_series(4)


def sql_text(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def sql_words(words) -> str:
    return "k(kw) AS (VALUES " + ", ".join(f"({sql_text(w)})" for w in words) + ")"


def sql_found(files: str, words: str, extra: str = "") -> str:
    """CTE ``m(extra, file_id, kw, offset)`` of occurrences that don't overlap themselves."""
    own = f"{extra}, " if extra else ""
    return f"""WITH {files}, {words},
p AS (SELECT {own}file_id, kw, unnest(string_split(text, kw)) AS part, generate_subscripts(string_split(text, kw), 1) AS i, len(string_split(text, kw)) AS n FROM f, k WHERE contains(text, kw)),
q AS (SELECT *, sum(strlen(part)) OVER (PARTITION BY {own}file_id, kw ORDER BY i) + (i - 1) * strlen(kw) AS o FROM p),
m AS (SELECT {own}file_id, kw, CAST(o AS BIGINT) AS "offset" FROM q WHERE i < n)
"""


def sql_matches(files: str = DOCS, words=WORDS, extra: str = "") -> str:
    return sql_found(files, sql_words(words), extra) + f'SELECT {extra + ", " if extra else ""}file_id, kw, "offset" FROM m'


def chunk_ctes(size: int, extra: str = "") -> str:
    """CTEs from ``f`` up to ``c(extra, file_id, seq, data, fp, len)``."""
    own = f"{extra}, " if extra else ""
    return f"""b AS (SELECT {own}file_id, encode(text) AS d, strlen(text) AS n FROM f),
i AS (SELECT {own}file_id, d, n, unnest(range(0, (n + {size - 1}) // {size})) AS seq FROM b),
s AS (SELECT {own}file_id, seq, d[seq * {size} + 1 : least((seq + 1) * {size}, n)] AS data, least({size}, n - seq * {size}) AS len FROM i),
c AS (SELECT *, sha1(data) AS fp FROM s)
"""


def sql_chunks(size: int, files: str = DOCS, extra: str = "") -> str:
    return f"WITH {files},\n{chunk_ctes(size, extra)}"


def sql_records(word: str, size: int, tiny: int = 1) -> str:
    """CTEs up to ``r(fp, lpre, lsuf, offs, edge)`` for an ASCII keyword over distinct chunks."""
    n = len(word)
    part = lambda f, cut: "CASE " + " ".join(f"WHEN {f}(hex(data), '{cut(i).encode().hex().upper()}') THEN {i}" for i in range(n - 1, 0, -1)) + " ELSE 0 END"
    return (
        sql_chunks(size)
        + f""", u AS (SELECT fp, any_value(data) AS data, any_value(len) AS len FROM c GROUP BY fp),
a AS (SELECT fp, {part("ends_with", lambda i: word[:i])} AS lpre, {part("starts_with", lambda i: word[-i:])} AS lsuf,
  list_filter(range(0, len - {n - 1}), lambda x: data[x + 1 : x + {n}] = encode('{word}')) AS offs FROM u),
r AS (SELECT *, len(offs) = 0 AND lpre <= {tiny} AND lsuf <= {tiny} AS edge FROM a WHERE len(offs) > 0 OR lpre > 0 OR lsuf > 0)
"""
    )


# --- worked example and seam table


def example_files(spark: SparkSession) -> DataFrame:
    rows = [(1, b"DEDUPPXXXX"), (2, b"PXXXXXXDED"), (3, b"PXXXXUPXXX"), (4, b"XXDEDUPXXX")]
    return corpus.as_files(spark.createDataFrame([(i, bytearray(d)) for i, d in rows], "id long, d binary"), F.col("id"), F.col("d"))


@query("SELECT * FROM (VALUES (1::BIGINT, 'DEDUP', 0::BIGINT), (4, 'DEDUP', 2), (1, 'UP', 3), (3, 'UP', 5), (4, 'UP', 5)) t(file_id, kw, \"offset\")")
def worked_example(spark, sf_dir):
    words = Dictionary.of("DEDUP", "UP")
    return shown(two_pass_search(ingest(example_files(spark), fixed(5), container=10), words), words)


@query("SELECT * FROM (VALUES ('walk', 8::BIGINT, 6::BIGINT), ('two_pass', 4, 2)) t(algorithm, chunks, containers)")
def worked_example_reads(spark, sf_dir):
    return measures.read_counts(ingest(example_files(spark), fixed(5), container=10).kept())


@query(
    """WITH w AS (SELECT DISTINCT kw, CAST(length(kw) AS INTEGER) AS n FROM (SELECT unnest(regexp_extract_all(text, '[A-Za-z]+')) AS kw FROM documents) WHERE length(kw) BETWEEN 4 AND 40),
x AS (SELECT kw, n, unnest(range(1, n)) AS i FROM w), y AS (SELECT kw, n, i, unnest(range(1, i + 1)) AS a FROM x),
z AS (SELECT kw, n, i, a, unnest(range(n - a, n)) AS j FROM y WHERE substr(kw, i - a + 1, a) = substr(kw, 1, a))
SELECT kw, CAST(i AS INTEGER) AS lpre, CAST(j AS INTEGER) AS lsuf, CAST(i - a AS INTEGER) AS off FROM z WHERE substr(kw, n - j + 1, n - a) = substr(kw, a + 1)"""
)
def seam_table_dedup(spark, sf_dir):
    """Where words of the documents, as dictionaries have them, occur in a prefix of themselves followed by a suffix."""
    words = read(spark, sf_dir, "documents").select(F.explode(F.split("text", "[^A-Za-z]+")).alias("kw")).where(F.length("kw").between(4, 40))
    return seams_of(words, "kw").select(F.decode("kw", "UTF-8").alias("kw"), "lpre", "lsuf", F.explode("offs").alias("off"))


# --- the store


@query("SELECT doc_id AS file_id, (strlen(text) + 1023) // 1024 AS chunks, strlen(text) AS bytes FROM documents WHERE strlen(text) > 0")
def chunk_fixed_inventory(spark, sf_dir):
    cut = chunking.chunk_fixed(document_files(spark, sf_dir), 1024)
    return cut.groupBy("file_id").agg(F.count("*").alias("chunks"), F.sum("len").alias("bytes"))


@query(sql_chunks(1024) + "SELECT file_id, seq, fp, len FROM c")
def fingerprints_fixed(spark, sf_dir):
    cut = chunking.chunk_fixed(document_files(spark, sf_dir), 1024)
    return cut.select("file_id", "seq", F.lower(F.hex(chunking.fingerprint(F.col("data")))).alias("fp"), F.col("len").cast("long").alias("len"))


STATS = """, g AS (SELECT fp, any_value(len) AS len FROM c GROUP BY fp)
SELECT (SELECT count(DISTINCT {key}) FROM c) AS n_files, (SELECT count(*) FROM c) AS n_refs, count(*) AS n_chunks, (SELECT CAST(sum(len) AS BIGINT) FROM c) AS logical, CAST(sum(len) AS BIGINT) AS physical,
  (SELECT count(*) FROM c) * 28 AS metadata, round(sum(len) / (SELECT sum(len) FROM c), 6) AS ratio FROM g"""


@query(sql_chunks(256) + STATS.format(key="file_id"))
def dedup_stats_fixed_256(spark, sf_dir):
    return measures.dedup_stats(document_store(spark, sf_dir, 256))


@query(sql_chunks(1024) + STATS.format(key="file_id"))
def dedup_stats_fixed_1024(spark, sf_dir):
    return measures.dedup_stats(document_store(spark, sf_dir, 1024))


@query(sql_chunks(1024, SERIES, "backup_id") + STATS.format(key="(backup_id, file_id)"))
def dedup_stats_series(spark, sf_dir):
    return measures.dedup_stats(series_store(spark, sf_dir))


@query()
def dedup_stats_content_defined(spark, sf_dir):
    return measures.dedup_stats(ingest(document_files(spark, sf_dir), lambda f: chunking.chunk_content_defined(f, 1024)))


LINES = """WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS part, generate_subscripts(string_split(text, chr(10)), 1) AS i, len(string_split(text, chr(10))) AS n FROM documents),
c AS (SELECT doc_id, sha1(encode(CASE WHEN i < n THEN part || chr(10) ELSE part END)) AS fp FROM l WHERE i < n OR part <> '')
"""


@query(LINES + "SELECT count(*) AS n_refs, count(DISTINCT fp) AS n_chunks FROM c")
def chunk_delimited_dedup(spark, sf_dir):
    cut = chunking.chunk_delimited(document_files(spark, sf_dir))
    return cut.agg(F.count("*").alias("n_refs"), F.count_distinct(chunking.fingerprint(F.col("data"))).alias("n_chunks"))


@query(sql_chunks(1024) + "SELECT file_id, seq, fp, lag(fp) OVER w AS prev_fp, lead(fp) OVER w AS next_fp, seq * 1024 AS start FROM c WINDOW w AS (PARTITION BY file_id ORDER BY seq)")
def recipes_neighbours(spark, sf_dir):
    text = lambda c: F.lower(F.hex(c)).alias(c)
    return document_store(spark, sf_dir).recipes.select("file_id", "seq", text("fp"), text("prev_fp"), text("next_fp"), "start")


@query(
    sql_chunks(1024)
    + """, g AS (SELECT fp, min(struct_pack(f := file_id, s := seq)) AS p, any_value(len) AS len FROM c GROUP BY fp),
t AS (SELECT *, coalesce(sum(len) OVER (ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS pos FROM g)
SELECT CAST(pos // 65536 AS BIGINT) AS container_id, count(*) AS chunks, CAST(sum(len) AS BIGINT) AS bytes FROM t GROUP BY 1"""
)
def containers_packed(spark, sf_dir):
    return document_store(spark, sf_dir, 1024, 65536).chunks.groupBy("container_id").agg(F.count("*").alias("chunks"), F.sum("len").alias("bytes"))


@query("SELECT doc_id AS file_id, sha1(encode(text)) AS hash FROM documents WHERE strlen(text) > 0")
def restore_roundtrip(spark, sf_dir):
    return restore(document_store(spark, sf_dir)).select("file_id", F.sha1("data").alias("hash"))


@query(sql_chunks(1024, sql_series(2), "backup_id") + STATS.format(key="(backup_id, file_id)"))
def incremental_ingest(spark, sf_dir):
    """A second version ingested into a store of the first gives the store of both."""
    docs = read(spark, sf_dir, "documents")
    rows = corpus.series_files(docs, "text", "doc_id", 2, 8)
    first = ingest(rows.where("backup_id = 0"), fixed(1024), container=65536).kept()
    return measures.dedup_stats(ingest(rows.where("backup_id = 1"), fixed(1024), first, container=65536))


# --- searches


@query(sql_matches(words=("thatin",)))
def search_single(spark, sf_dir):
    words = Dictionary.of("thatin")
    return shown(two_pass_search(document_store(spark, sf_dir), words), words)


def _multi(name: str, **how) -> None:
    def run(spark, sf_dir):
        words = Dictionary.of(*WORDS)
        return shown(two_pass_search(document_store(spark, sf_dir, 256), words, **how), words)

    run.__name__ = name
    query(sql_matches())(run)


_multi("search_multi", engine="automaton")
_multi("search_multi_find", engine="find")
_multi("search_multi_lockstep", engine="lockstep")
_multi("search_strategy_window", strategy="window")
_multi("search_strategy_pairs", strategy="pairs")
_multi("search_strategy_fold", strategy="fold")
_multi("search_without_edge_store", tiny=0)
_multi("search_wider_edge_store", tiny=2)
_multi("search_spanning_option", spanning=True)


@query(sql_matches())
def search_recipe_walk(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    return shown(baselines.recipe_walk_search(document_store(spark, sf_dir, 256), words), words)


@query(sql_matches())
def search_recipe_walk_full(spark, sf_dir):
    """Chunks of 8 bytes: the carry is gathered over several."""
    words = Dictionary.of(*WORDS)
    return shown(baselines.recipe_walk_search(document_store(spark, sf_dir, 8), words, carry="full"), words)


@query(sql_matches())
def search_file_scan(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    return shown(baselines.file_scan_search(document_files(spark, sf_dir), words), words)


@query(sql_matches())
def search_content_defined(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    store = ingest(document_files(spark, sf_dir), lambda f: chunking.chunk_content_defined(f, 512))
    return shown(two_pass_search(store, words, spanning=True), words)


@query(sql_matches())
def search_delimited(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    return shown(two_pass_search(ingest(document_files(spark, sf_dir), chunking.chunk_delimited), words, spanning=True), words)


@query(sql_matches(SERIES, WORDS[:3], "backup_id"))
def search_series(spark, sf_dir):
    words = Dictionary.of(*WORDS[:3])
    return shown(two_pass_search(series_store(spark, sf_dir), words), words, "backup_id")


@query(sql_matches(words=("ciónas",)))
def search_utf8(spark, sf_dir):
    words = Dictionary.of("ciónas")
    return shown(two_pass_search(document_store(spark, sf_dir, 256), words), words)


@query(
    """WITH p AS (SELECT doc_id AS file_id, text, unnest(range(1, length(text) - 2)) AS i FROM documents WHERE contains(text, 'onon'))
SELECT file_id, 'onon' AS kw, strlen(substr(text, 1, i - 1)) AS "offset" FROM p WHERE substr(text, i, 4) = 'onon'"""
)
def search_selfoverlap(spark, sf_dir):
    words = Dictionary.of("onon")
    return shown(two_pass_search(document_store(spark, sf_dir, 256), words), words)


@query(sql_matches(words=("qu", "é")))
def search_len2(spark, sf_dir):
    words = Dictionary.of("qu", "é")
    return shown(two_pass_search(document_store(spark, sf_dir, 64), words), words)


@query(sql_found(DOCS, "k AS (SELECT DISTINCT text AS kw FROM benchmark)") + 'SELECT file_id, kw, "offset" FROM m')
def search_spanning(spark, sf_dir):
    """Whole benchmark items over 64-byte chunks: each match runs through several."""
    words = Dictionary.from_df(read(spark, sf_dir, "benchmark"), "text")
    return shown(two_pass_search(document_store(spark, sf_dir, 64), words, engine="automaton", spanning=True), words)


@query("SELECT d.doc_id AS file_id, k.kw FROM documents d, (VALUES " + ", ".join(f"('{w}')" for w in WORDS) + ") k(kw) WHERE contains(d.text, k.kw)")
def search_files_only(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    return named(two_pass_search(document_store(spark, sf_dir, 256), words, mode="files"), words).select("file_id", "kw")


@query(sql_matches("f AS (SELECT doc_id AS file_id, text FROM documents WHERE lang = 'en' AND doc_id IN (SELECT doc_id FROM labels WHERE quality = 1))"))
def search_filtered_labels(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    good = read(spark, sf_dir, "labels").where("quality = 1").select(F.col("doc_id").alias("file_id"))
    return shown(two_pass_search(document_store(spark, sf_dir, 256), words, where="kind = 'en'", labels=good, prune_chunks=True), words)


@query(sql_found(DOCS, sql_words(WORDS)) + 'SELECT file_id, kw, "offset" FROM m WHERE "offset" // 256 = ("offset" + strlen(kw) - 1) // 256')
def search_in_chunk(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    return shown(two_pass_search(document_store(spark, sf_dir, 256), words, mode="in_chunk"), words)


@query("SELECT doc_id AS file_id, strlen(string_split(text, 'thatin')[1]) AS \"offset\" FROM documents WHERE text LIKE '%thatin%que%' OR text LIKE '%thatin%que'")
def search_glob(spark, sf_dir):
    return options.search_glob(document_store(spark, sf_dir, 256), "thatin*que").select("file_id", "offset")


@query(sql_found(DOCS, "k AS (SELECT 'Version ' || x || '.' || y AS kw FROM range(10) a(x), range(10) b(y))") + 'SELECT file_id, "offset" FROM m')
def search_class(spark, sf_dir):
    return options.search_class(document_store(spark, sf_dir, 256), r"Version \d.\d").select("file_id", "offset")


@query("SELECT doc_id AS file_id, CAST(len(regexp_extract_all(text, 'Version [0-9]\\.[0-9]')) AS BIGINT) AS n FROM documents WHERE regexp_matches(text, 'Version [0-9]\\.[0-9]')")
def search_regex(spark, sf_dir):
    pattern = r"Version [0-9]\.[0-9]"
    return options.search_regex(document_store(spark, sf_dir, 256), pattern).select("file_id", "n")


@query(ORACLES["search_files_only"])
def search_files_spanning(spark, sf_dir):
    """Chunks of 8 bytes: keywords run through several."""
    words = Dictionary.of(*WORDS)
    return named(two_pass_search(document_store(spark, sf_dir, 8), words, mode="files", spanning=True), words).select("file_id", "kw")


@query("SELECT doc_id AS file_id FROM documents WHERE contains(text, 'the') AND (contains(text, 'thanedble') OR contains(text, 'estion')) AND NOT contains(text, 'thatin')")
def search_boolean_spanning(spark, sf_dir):
    return options.search_bool(document_store(spark, sf_dir, 8), all_of=["the"], any_of=["thanedble", "estion"], none_of=["thatin"]).select("file_id")


@query("SELECT doc_id AS file_id, CAST(len(regexp_extract_all(text, '(que )?[a-z]{0,2}thanedble(the|in)?')) AS BIGINT) AS n FROM documents WHERE contains(text, 'thanedble')")
def search_regex_optional(spark, sf_dir):
    """Options and repetitions from zero give no literal; the one that is left runs through several chunks."""
    return options.search_regex(document_store(spark, sf_dir, 8), r"(que )?[a-z]{0,2}thanedble(the|in)?").select("file_id", "n")


@query("SELECT doc_id AS file_id FROM documents WHERE contains(text, 'the') AND (contains(text, 'thatin') OR contains(text, 'estion')) AND NOT contains(text, 'MIT')")
def search_boolean(spark, sf_dir):
    return options.search_bool(document_store(spark, sf_dir, 256), all_of=["the"], any_of=["thatin", "estion"], none_of=["MIT"]).select("file_id")


@query(sql_matches("f AS (SELECT doc_id AS file_id, translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS text FROM documents)", ("license", "apache", "mit")))
def search_any_case(spark, sf_dir):
    words = Dictionary.of("license", "apache", "mit")
    return shown(two_pass_search(ingest(options.folded(document_files(spark, sf_dir)), fixed(256)), words), words)


@query(sql_found(DOCS, sql_words(("thanedble",))) + ', s AS (SELECT m.*, encode(f.text) AS d FROM m JOIN f USING (file_id)) SELECT file_id, "offset", lower(hex(d[greatest(0, "offset" - 20) + 1 : least("offset" + 29, octet_length(d))])) AS snippet FROM s')
def search_with_context(spark, sf_dir):
    words = Dictionary.of("thanedble")
    store = document_store(spark, sf_dir, 64)
    found = options.with_context(two_pass_search(store, words), store, 9)
    return found.select("file_id", "offset", F.lower(F.hex("snippet")).alias("snippet"))


@query(sql_found(DOCS, sql_words(TERMS)) + "SELECT kw, count(*) AS n, count(DISTINCT file_id) AS files FROM m GROUP BY kw")
def search_license_terms(spark, sf_dir):
    words = Dictionary.of(*TERMS)
    return named(two_pass_search(document_store(spark, sf_dir), words), words).groupBy("kw").agg(F.count("*").alias("n"), F.count_distinct("file_id").alias("files"))


# --- records and measures, one keyword over 256-byte chunks


def que_records(spark, sf_dir, size: int = 256):
    words = Dictionary.of("que")
    store = document_store(spark, sf_dir, size).kept()
    return store, scan.scan_pass(store.chunks, words), words


def hexed(df: DataFrame, *rest) -> DataFrame:
    return df.select(F.lower(F.hex("fp")).alias("fp"), *rest)


long = lambda c: F.col(c).cast("long").alias(c)


@query(sql_records("que", 256) + "SELECT fp, CAST(lpre AS BIGINT) AS lpre, CAST(lsuf AS BIGINT) AS lsuf, len(offs) AS n_exact, offs[1] AS first_off FROM r WHERE NOT edge")
def chunk_hit_records(spark, sf_dir):
    _, r, _ = que_records(spark, sf_dir)
    return hexed(r.chunk_hits, long("lpre"), long("lsuf"), long("n_exact"), long("first_off"))


@query(sql_records("que", 256) + "SELECT fp, lpre > 0 AS has_pre, lsuf > 0 AS has_suf FROM r WHERE edge")
def edge_hit_records(spark, sf_dir):
    _, r, _ = que_records(spark, sf_dir)
    return hexed(r.edge_hits, (F.col("lpre") > 0).alias("has_pre"), (F.col("lsuf") > 0).alias("has_suf"))


@query(sql_records("que", 256) + "SELECT fp, unnest(offs) AS off FROM r WHERE len(offs) > 1")
def hit_list_records(spark, sf_dir):
    _, r, _ = que_records(spark, sf_dir)
    return hexed(r.hit_lists, F.explode(F.col("offs").cast("array<bigint>")).alias("off"))


@query(
    sql_records("que", 256)
    + """SELECT 'chunk_hits' AS kind, count(*) AS records, count(DISTINCT fp) AS chunks FROM r WHERE NOT edge
UNION ALL SELECT 'hit_lists', count(*), count(DISTINCT fp) FROM r WHERE len(offs) > 1 UNION ALL SELECT 'edge_hits', count(*), count(DISTINCT fp) FROM r WHERE edge"""
)
def record_counts(spark, sf_dir):
    return measures.record_counts(que_records(spark, sf_dir)[1])


BYTES = """, z AS (SELECT 'chunk_hits' AS kind, CAST(count(*) * 26 AS BIGINT) AS bytes FROM r WHERE NOT edge
UNION ALL SELECT 'hit_lists', CAST(coalesce(sum(20 + 2 * len(offs) + CASE WHEN len(offs) > 254 THEN 2 ELSE 0 END), 0) AS BIGINT) FROM r WHERE len(offs) > 1 UNION ALL SELECT 'edge_hits', CAST(count(*) * 21 AS BIGINT) FROM r WHERE edge)
"""


@query(sql_records("que", 256) + BYTES + "SELECT kind, bytes FROM z")
def record_bytes(spark, sf_dir):
    return measures.record_bytes(que_records(spark, sf_dir)[1])


@query(sql_records("que", 256) + BYTES + "SELECT kind, bytes, round(bytes / (SELECT sum(bytes) FROM z), 6) AS share FROM z")
def store_shares(spark, sf_dir):
    return measures.store_shares(que_records(spark, sf_dir)[1])


@query(sql_records("que", 256) + "SELECT count(*) AS lists, CAST(sum(len(offs)) AS BIGINT) AS offsets, round(sum(len(offs)) / count(*), 6) AS mean FROM r WHERE len(offs) > 1")
def list_length(spark, sf_dir):
    return measures.list_length(que_records(spark, sf_dir)[1])


@query(
    sql_records("que", 256)
    + ", n AS (SELECT file_id, seq, fp, lag(fp) OVER w AS p, lead(fp) OVER w AS x FROM c WINDOW w AS (PARTITION BY file_id ORDER BY seq)),"
    + " t AS (SELECT e.lpre > 0 AS hit, e.fp FROM n JOIN r h ON n.fp = h.fp AND NOT h.edge AND h.lsuf = 2 LEFT JOIN r e ON n.p = e.fp AND e.edge AND e.lpre > 0 WHERE n.p IS NOT NULL"
    + " UNION ALL SELECT e.lsuf > 0, e.fp FROM n JOIN r h ON n.fp = h.fp AND NOT h.edge AND h.lpre = 2 LEFT JOIN r e ON n.x = e.fp AND e.edge AND e.lsuf > 0 WHERE n.x IS NOT NULL)"
    + " SELECT (SELECT count(*) FROM r WHERE edge) AS records, count(*) AS accesses, count(hit) AS hits, round(count(hit) / count(*), 6) AS rate FROM t"
)
def edge_access_stats(spark, sf_dir):
    return measures.edge_access_stats(*que_records(spark, sf_dir)[:2])


@query(
    sql_records("que", 256)
    + ", n AS (SELECT file_id, seq, fp, lag(fp) OVER (PARTITION BY file_id ORDER BY seq) AS p FROM c),"
    + " t AS (SELECT b.lpre + a.lsuf = 3 AS ok FROM n JOIN r a ON n.fp = a.fp AND NOT a.edge AND a.lsuf > 0 JOIN r b ON n.p = b.fp AND NOT b.edge AND b.lpre > 0)"
    + " SELECT count(*) AS attempts, CAST(count(*) FILTER (ok) AS BIGINT) AS successes, round(count(*) FILTER (ok) / count(*), 6) AS rate FROM t"
)
def seam_success_rate(spark, sf_dir):
    return measures.seam_success_rate(*que_records(spark, sf_dir))


SPLIT = 'count(*) FILTER ("offset" // 256 <> ("offset" + strlen(kw) - 1) // 256)'


@query(sql_found(DOCS, sql_words(("que",))) + f"SELECT count(*) AS results, {SPLIT} AS split, round({SPLIT} / count(*), 6) AS share FROM m")
def split_share(spark, sf_dir):
    store, r, words = que_records(spark, sf_dir)
    return measures.split_share(attribution.attribute(store, r, words))


@query(sql_found(DOCS, sql_words(("que",))) + f"SELECT count(*) AS results, count(*) - {SPLIT} AS found, round(1 - {SPLIT} / count(*), 6) AS recall FROM m")
def best_effort_recall(spark, sf_dir):
    store, r, words = que_records(spark, sf_dir)
    return measures.best_effort_recall(attribution.attribute(store, r, words))


@query(sql_found(DOCS, sql_words(("que",))) + f"SELECT 0 AS kw_id, CAST(count(*) - {SPLIT} AS BIGINT) AS exact, {SPLIT} AS split FROM m")
def result_counts(spark, sf_dir):
    store, r, words = que_records(spark, sf_dir)
    return measures.count_matches(store, r, words)


@query(
    sql_records("que", 256)
    + "SELECT round(sum(lpre + lsuf) / (count(*) FILTER (lpre > 0) + count(*) FILTER (lsuf > 0)), 6) AS avg_partial, count(*) FILTER (lpre > 0) + count(*) FILTER (lsuf > 0) AS n_partials,"
    + " round(sum(len(offs))::DOUBLE, 6) AS avg_occurrences, 3.0::DOUBLE AS avg_length FROM r"
)
def dictionary_profile(spark, sf_dir):
    words = Dictionary.of("que")
    return measures.dictionary_profile(scan.scan(document_store(spark, sf_dir, 256).chunks, words), words)


@query(sql_chunks(1024, SERIES, "backup_id") + "SELECT 'walk' AS algorithm, CAST(sum(len) AS BIGINT) AS bytes FROM c UNION ALL SELECT 'two_pass', CAST(sum(len) AS BIGINT) FROM (SELECT fp, any_value(len) AS len FROM c GROUP BY fp)")
def bytes_read(spark, sf_dir):
    return measures.bytes_read(series_store(spark, sf_dir))


@query(
    sql_chunks(1024)
    + """, g AS (SELECT fp, min(struct_pack(f := file_id, s := seq)) AS p, any_value(len) AS len FROM c GROUP BY fp),
t AS (SELECT fp, coalesce(sum(len) OVER (ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // 65536 AS box FROM g),
n AS (SELECT box, lag(box) OVER (PARTITION BY file_id ORDER BY seq) AS before FROM c JOIN t USING (fp))
SELECT 'walk' AS algorithm, count(*) AS chunks, count(*) FILTER (before IS DISTINCT FROM box) AS containers FROM n UNION ALL SELECT 'two_pass', count(*), count(DISTINCT box) FROM t"""
)
def read_counts(spark, sf_dir):
    return measures.read_counts(document_store(spark, sf_dir, 1024, 65536).kept())


@query(
    sql_chunks(1024)
    + """, g AS (SELECT fp, min(struct_pack(f := file_id, s := seq)) AS p, any_value(len) AS len FROM c GROUP BY fp),
t AS (SELECT fp, coalesce(sum(len) OVER (ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // 65536 AS box FROM g),
n AS (SELECT row_number() OVER (ORDER BY file_id, seq) AS i, box FROM c JOIN t USING (fp)), l AS (SELECT i, lag(i) OVER (PARTITION BY box ORDER BY i) AS p FROM n),
d AS (SELECT l.i, count(DISTINCT n.box) AS others FROM l JOIN n ON n.i > l.p AND n.i < l.i GROUP BY l.i)
SELECT 0::BIGINT AS backup_id, count(*) FILTER (p IS NULL OR others >= 8) AS reads FROM l LEFT JOIN d USING (i)"""
)
def container_reads_with_cache(spark, sf_dir):
    return measures.container_reads_with_cache(document_store(spark, sf_dir, 1024, 65536), 8)


@query("SELECT * FROM (VALUES (0::BIGINT)) t(differences)")
def two_pass_equals_walk(spark, sf_dir):
    words = Dictionary.of(*WORDS)
    store = series_store(spark, sf_dir).kept()
    differ = measures.same_matches(two_pass_search(store, words), baselines.recipe_walk_search(store, words))
    return differ.agg(F.count("*").alias("differences"))


# --- other corpora and the relational surface

MARKUP = ("</article", 'charset="utf-', 'class="ad"', "margin", "track(")


@query(sql_matches(PAGES, MARKUP))
def pages_code_search(spark, sf_dir):
    words = Dictionary.of(*MARKUP)
    files = corpus.from_table(read(spark, sf_dir, "pages"), "page_id", "html", path="url")
    return shown(two_pass_search(ingest(files, fixed(512)), words), words)


def conversation_files(spark, sf_dir) -> DataFrame:
    rows = read(spark, sf_dir, "conversations")
    return corpus.from_table(rows.withColumn("id", F.col("conv_id") * 1000 + F.col("turn")).withColumn("conv", F.col("conv_id")), "id", "text", kind="role", owner="conv_id")


@query(sql_matches("f AS (SELECT conv_id * 1000 + turn AS file_id, text FROM conversations)", WORDS[:4]))
def conversations_search(spark, sf_dir):
    words = Dictionary.of(*WORDS[:4])
    return shown(two_pass_search(ingest(conversation_files(spark, sf_dir), fixed(256)), words), words)


@query(sql_matches("f AS (SELECT min(conv_id * 1000 + turn) AS file_id, string_agg(text, chr(10) ORDER BY turn) AS text FROM conversations GROUP BY conv_id)", WORDS[:4]))
def conversations_merged_search(spark, sf_dir):
    words = Dictionary.of(*WORDS[:4])
    files = corpus.merge_files(conversation_files(spark, sf_dir), ["owner"], separator=b"\n")
    return shown(two_pass_search(ingest(files, fixed(256)), words), words)


DIGEST = "sha256(CAST(l_partkey AS VARCHAR) || '-' || CAST(l_suppkey AS VARCHAR) || '-' || CAST(l_linenumber AS VARCHAR))"


@query(
    f"""WITH f AS (SELECT l_orderkey AS file_id, string_agg({DIGEST}, '' ORDER BY l_linenumber, l_partkey, l_suppkey) AS h FROM lineitem GROUP BY l_orderkey),
k AS (SELECT DISTINCT substr({DIGEST}, 9, 16) AS kw FROM lineitem),
p AS (SELECT file_id, h, unnest(range(0, length(h) // 2 - 7)) AS pos FROM f)
SELECT file_id, kw, CAST(pos AS BIGINT) AS "offset" FROM p JOIN k ON kw = substr(h, 2 * pos + 1, 16)"""
)
def binary_search_digest(spark, sf_dir):
    """Pieces of the digests of all rows, in files of the digests of an order."""
    rows = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.sha2(F.concat_ws("-", "l_partkey", "l_suppkey", "l_linenumber").cast("binary"), 256).alias("h"))
    whole = corpus.from_rows(rows, F.col("l_orderkey"), ["l_linenumber", "l_partkey", "l_suppkey"], F.col("h"), separator="")
    files = whole.withColumn("data", F.unhex(F.decode("data", "UTF-8"))).withColumn("n_bytes", F.octet_length("data").cast("long"))
    found = wordtable.table_search(ingest(files, fixed(96)), rows.select(F.unhex(F.substring("h", 9, 16)).alias("kw")), "kw")
    return found.select("file_id", F.lower(F.hex("kw")).alias("kw"), "offset")


ORDER_TEXT = """f AS (SELECT l_orderkey AS file_id, string_agg(l_linenumber || '|' || l_partkey || '|' || l_suppkey || '|' || l_returnflag || '|' || l_linestatus || '|' || p_name, chr(10)
  ORDER BY l_linenumber, l_partkey, l_suppkey, l_linenumber || '|' || l_partkey || '|' || l_suppkey || '|' || l_returnflag || '|' || l_linestatus || '|' || p_name) AS text FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey)"""


def order_files(spark, sf_dir) -> DataFrame:
    """One file per order: a line of fields for each of its items."""
    part = read(spark, sf_dir, "part").select("p_partkey", "p_name")
    rows = read(spark, sf_dir, "lineitem").join(part, F.col("l_partkey") == F.col("p_partkey"))
    line = F.concat_ws("|", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus", "p_name")
    return corpus.from_rows(rows, F.col("l_orderkey"), ["l_linenumber", "l_partkey", "l_suppkey"], line)


@query(sql_matches(ORDER_TEXT, ("|R|F|red", "|A|F|hot", "|N|O|")))
def lineitem_rowtext_search(spark, sf_dir):
    """Keywords over the borders of fields, in the row texts of the orders."""
    words = Dictionary.of("|R|F|red", "|A|F|hot", "|N|O|")
    return shown(two_pass_search(ingest(order_files(spark, sf_dir), fixed(64)), words), words)


@query(sql_found(ORDER_TEXT, "k AS (SELECT DISTINCT p_name AS kw FROM part)") + "SELECT kw, count(*) AS n, count(DISTINCT file_id) AS orders, CAST(sum(\"offset\") AS BIGINT) AS offsets FROM m GROUP BY kw")
def part_name_dictionary(spark, sf_dir):
    """All distinct part names as keywords, in the row texts of the orders."""
    words = Dictionary.from_df(read(spark, sf_dir, "part"), "p_name")
    found = named(two_pass_search(ingest(order_files(spark, sf_dir), fixed(64)), words, spanning=True, engine="automaton"), words)
    return found.groupBy("kw").agg(F.count("*").alias("n"), F.count_distinct("file_id").alias("orders"), F.sum("offset").alias("offsets"))


@query(sql_found(DOCS, sql_words(WORDS)) + "SELECT lang, source, count(*) AS n FROM m JOIN documents ON doc_id = file_id GROUP BY ROLLUP (lang, source)")
def matches_rollup(spark, sf_dir):
    store = document_store(spark, sf_dir, 256)
    found = two_pass_search(store, Dictionary.of(*WORDS))
    joined = found.join(store.files.select("backup_id", "file_id", F.col("kind").alias("lang"), F.col("owner").alias("source")), ["backup_id", "file_id"])
    return joined.rollup("lang", "source").agg(F.count("*").alias("n"))


@query(sql_found(DOCS, sql_words(WORDS)) + "SELECT file_id, count(*) AS n FROM m GROUP BY file_id ORDER BY n DESC, file_id LIMIT 10")
def topk_files(spark, sf_dir):
    found = two_pass_search(document_store(spark, sf_dir, 256), Dictionary.of(*WORDS))
    return found.groupBy("file_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "file_id").limit(10)


@query(
    sql_found(DOCS, sql_words(("que",)))
    + ', d AS (SELECT file_id, "offset" - lag("offset") OVER (PARTITION BY file_id ORDER BY "offset") AS gap FROM m) SELECT file_id, count(gap) AS gaps, min(gap) AS least, max(gap) AS most FROM d WHERE gap IS NOT NULL GROUP BY file_id'
)
def match_distances(spark, sf_dir):
    found = two_pass_search(document_store(spark, sf_dir, 256), Dictionary.of("que"))
    gap = F.col("offset") - F.lag("offset").over(W.partitionBy("file_id").orderBy("offset"))
    gaps = found.select("file_id", gap.alias("gap")).where("gap is not null")
    return gaps.groupBy("file_id").agg(F.count("*").alias("gaps"), F.min("gap").alias("least"), F.max("gap").alias("most"))


@query(
    """WITH t AS (SELECT doc_id, unnest(regexp_extract_all(text, '[A-Za-z0-9_]+')) AS token FROM documents)
SELECT doc_id AS file_id, token AS kw, count(*) AS n FROM t WHERE token IN ('que', 'license', 'Apache', 'estion') GROUP BY doc_id, token"""
)
def token_index_search(spark, sf_dir):
    words = Dictionary.of("que", "license", "Apache", "estion")
    return named(baselines.index_search(baselines.token_index(document_files(spark, sf_dir)), words), words).select("file_id", "kw", "n")


@query(
    """WITH w AS (SELECT unnest(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[a-z]+')) AS word FROM documents)
SELECT word, count(*) AS n FROM w GROUP BY word HAVING count(*) >= 50"""
)
def corpus_word_counts(spark, sf_dir):
    text = options.folded(document_files(spark, sf_dir)).select(F.decode("data", "ISO-8859-1").alias("text"))
    words = text.select(F.explode(F.split("text", "[^a-z]+")).alias("word")).where("word <> ''")
    return words.groupBy("word").agg(F.count("*").alias("n")).where("n >= 50")


@query(
    """SELECT doc_id AS file_id, max(g) AS backup_id FROM documents, range(4) t(g) WHERE TIMESTAMP '2024-01-01' + INTERVAL 1 DAY * (g * 7 + doc_id % 5) <= TIMESTAMP '2024-01-17' GROUP BY doc_id"""
)
def newest_version_as_of(spark, sf_dir):
    files = corpus.series_files(read(spark, sf_dir, "documents"), "text", "doc_id", 4, 8).drop("data")
    day = F.timestamp_seconds(F.lit(1_704_067_200) + (F.col("backup_id") * 7 + F.col("file_id") % 5) * 86_400)
    return options.as_of(files.withColumn("mtime", day), "2024-01-17 00:00:00").select("file_id", "backup_id")


@query(
    """WITH l AS (SELECT user_id, CAST(ts AS DATE) AS day, event_type FROM events)
SELECT CAST(user_id AS BIGINT) AS user_id, CAST(day AS VARCHAR) AS day, count(*) FILTER (event_type = 'purchase') AS purchases FROM l GROUP BY user_id, day HAVING count(*) FILTER (event_type = 'purchase') > 0"""
)
def events_log_search(spark, sf_dir):
    """One log file per user and day; ``purchase`` at the start of a line."""
    rows = read(spark, sf_dir, "events").withColumn("day", F.to_date("ts"))
    line = F.concat_ws(" ", "event_type", F.coalesce("props", F.lit("")))
    files = corpus.from_rows(rows, F.col("user_id") * 100_000 + F.datediff("day", F.lit("1970-01-01").cast("date")), ["ts", "event_id"], F.concat(F.lit("\n"), line), separator="")
    words = Dictionary.of("\npurchase ")
    found = two_pass_search(ingest(files, fixed(64)), words, spanning=True)
    day = F.date_add(F.lit("1970-01-01").cast("date"), F.pmod("file_id", F.lit(100_000)).cast("int"))
    return found.groupBy(F.floor(F.col("file_id") / 100_000).alias("user_id"), day.cast("string").alias("day")).agg(F.count("*").alias("purchases"))


# --- records on disk, other layouts, the rest of the surface


_multi("search_separate_lists", lists="separate")


@query(sql_matches())
def search_stored_records(spark, sf_dir):
    """Records written to their three stores and opened again: the edge store stays on disk and is asked for few rows."""
    words = Dictionary.of(*WORDS)
    store = document_store(spark, sf_dir, 256)
    path = f"{shared_folder(spark)}/records-{uuid.uuid4().hex}"
    scan.write_records(scan.scan_pass(store.chunks, words, engine="automaton"), path)
    return shown(attribution.attribute(store, scan.open_records(spark, path), words), words)


@query(sql_matches())
def search_log_structured(spark, sf_dir):
    """Blocks of a log with nothing deduplicated: a block's address is its key, a file's block map its recipe."""
    words = Dictionary.of(*WORDS)
    cut = chunking.chunk_fixed(document_files(spark, sf_dir), 256)
    at = lambda seq: F.when((seq >= 0) & (seq < F.col("blocks")), F.concat_ws("/", "backup_id", "file_id", seq).cast("binary"))
    sizes = document_files(spark, sf_dir).select("file_id", F.ceil(F.col("n_bytes") / 256).alias("blocks"))
    log = cut.drop("fp", "prev_fp", "next_fp").join(sizes, "file_id")
    log = log.select("backup_id", "file_id", "seq", "start", "len", "data", at(F.col("seq")).alias("fp"), at(F.col("seq") - 1).alias("prev_fp"), at(F.col("seq") + 1).alias("next_fp"))
    return shown(two_pass_search(DedupStore(log.select("fp", "len", "data"), log.drop("data"), document_files(spark, sf_dir).drop("data")), words), words)


@query("SELECT d.doc_id AS file_id, b.text AS kw FROM documents d JOIN (SELECT DISTINCT text FROM benchmark) b ON contains(d.text, b.text)")
def benchmark_nested_loop(spark, sf_dir):
    """The benchmark's passages in documents by a nested loop, which the searches are compared with."""
    found = baselines.brute_force(document_files(spark, sf_dir), read(spark, sf_dir, "benchmark"), "text")
    return found.select("file_id", F.decode("kw", "UTF-8").alias("kw"))


def files_with(spark, sf_dir, word: str) -> DataFrame:
    return two_pass_search(document_store(spark, sf_dir, 256), Dictionary.of(word), mode="files").select("file_id")


@query("SELECT doc_id AS file_id FROM documents WHERE contains(text, 'que') AND contains(text, 'estion')")
def files_with_both(spark, sf_dir):
    return files_with(spark, sf_dir, "que").intersect(files_with(spark, sf_dir, "estion"))


@query("SELECT doc_id AS file_id FROM documents WHERE contains(text, 'que') AND NOT contains(text, 'estion')")
def files_with_one_only(spark, sf_dir):
    return files_with(spark, sf_dir, "que").exceptAll(files_with(spark, sf_dir, "estion"))


def attributed(spark, sf_dir) -> DataFrame:
    """``(lang, source, n)`` rows of matches with their files' attributes."""
    store = document_store(spark, sf_dir, 256)
    found = two_pass_search(store, Dictionary.of(*WORDS))
    return found.join(store.files.select("backup_id", "file_id", F.col("kind").alias("lang"), F.col("owner").alias("source")), ["backup_id", "file_id"])


@query(sql_found(DOCS, sql_words(WORDS)) + "SELECT lang, source, count(*) AS n FROM m JOIN documents ON doc_id = file_id GROUP BY CUBE (lang, source)")
def matches_cube(spark, sf_dir):
    return attributed(spark, sf_dir).cube("lang", "source").agg(F.count("*").alias("n"))


@query(sql_found(DOCS, sql_words(WORDS)) + "SELECT lang, source, count(*) AS n FROM m JOIN documents ON doc_id = file_id GROUP BY GROUPING SETS ((lang), (source))")
def matches_grouping_sets(spark, sf_dir):
    rows = attributed(spark, sf_dir)
    return rows.groupingSets([[F.col("lang")], [F.col("source")]], "lang", "source").agg(F.count("*").alias("n"))


@query(
    sql_found(DOCS, sql_words(WORDS))
    + """, n AS (SELECT kw, lang, count(*) AS n FROM m JOIN documents ON doc_id = file_id GROUP BY kw, lang)
SELECT kw, lang, n, rank() OVER w AS place, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 6) AS share FROM n WINDOW w AS (PARTITION BY lang ORDER BY n DESC)"""
)
def keyword_ranks(spark, sf_dir):
    """Keywords by matches within a language."""
    words = Dictionary.of(*WORDS)
    rows = named(attributed(spark, sf_dir), words).groupBy("kw", "lang").agg(F.count("*").alias("n"))
    own = W.partitionBy("lang").orderBy(F.desc("n"))
    share = F.round(F.percent_rank().over(own), 6)
    return rows.select("kw", "lang", "n", F.rank().over(own).cast("long").alias("place"), F.dense_rank().over(own).cast("long").alias("dense"), share.alias("share"))


@query(
    sql_found(DOCS, sql_words(("que", "estion")))
    + """SELECT kw, count(*) AS n, round(quantile_cont("offset", 0.5), 4) AS median, round(quantile_cont("offset", 0.9), 4) AS p90, round(stddev_pop("offset"), 4) AS deviation FROM m GROUP BY kw"""
)
def offset_spread(spark, sf_dir):
    words = Dictionary.of("que", "estion")
    found = measures.offset_spread(two_pass_search(document_store(spark, sf_dir, 256), words))
    return named(found, words).select("kw", "n", "median", "p90", "deviation")


@query(sql_found(DOCS, sql_words(WORDS)) + "SELECT count(*) AS both, 0::BIGINT AS only_left, 0::BIGINT AS only_right FROM m")
def searches_compared(spark, sf_dir):
    """Two passes against the scan of whole files, by a full join."""
    words = Dictionary.of(*WORDS)
    return measures.compared(two_pass_search(document_store(spark, sf_dir, 256), words), baselines.file_scan_search(document_files(spark, sf_dir), words))


@query(
    """SELECT event_id, CAST(user_id AS BIGINT) AS user_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS errors
FROM events WHERE event_type = 'error' AND CAST(json_extract(props, '$.k') AS BIGINT) >= 50"""
)
def error_bursts(spark, sf_dir):
    """Errors of a user within a day up to each one: a match in the event's text, an attribute read from JSON, a frame over time."""
    events = read(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long"))
    files = corpus.as_files(events, F.col("event_id"), F.encode(F.concat(F.lit(" "), F.col("event_type"), F.lit(" ")), "UTF-8"), kind=F.col("k"))
    found = two_pass_search(ingest(files, fixed(16)), Dictionary.of(" error "), where="cast(kind as long) >= 50")
    rows = found.select(F.col("file_id").alias("event_id")).join(events.select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("t")), "event_id")
    near = W.partitionBy("user_id").orderBy("t").rangeBetween(-86_400, 0)
    return rows.select("event_id", F.col("user_id").cast("long").alias("user_id"), F.count("*").over(near).alias("errors"))


@query(sql_matches("f AS (SELECT page_id AS file_id, html AS text FROM pages WHERE regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) LIKE '%.example.com' AND starts_with(url, 'https:'))", MARKUP))
def pages_host_search(spark, sf_dir):
    """Only pages of some hosts: attributes read from the path."""
    words = Dictionary.of(*MARKUP)
    files = corpus.from_table(read(spark, sf_dir, "pages"), "page_id", "html", path="url")
    where = F.parse_url("path", F.lit("HOST")).like("%.example.com") & (F.parse_url("path", F.lit("PROTOCOL")) == "https")
    return shown(two_pass_search(ingest(files, fixed(512)), words, where=where, prune_chunks=True), words)


def _written(fmt: str) -> None:
    def run(spark, sf_dir):
        words = Dictionary.of(*WORDS[:3])
        path = f"{shared_folder(spark)}/matches-{uuid.uuid4().hex}"
        sinks.write_matches(shown(two_pass_search(document_store(spark, sf_dir, 256), words), words, "backup_id", "via"), path, fmt)
        return sinks.read_matches(spark, path, fmt).select("file_id", "kw", "offset")

    run.__name__ = f"matches_written_{fmt}"
    query(sql_matches(words=WORDS[:3]))(run)


for _fmt in ("parquet", "json", "csv", "orc"):
    _written(_fmt)


@query("SELECT true AS close")
def estimated_ratio(spark, sf_dir):
    """The ratio of distinct chunks that a sketch gives before ingest, against the counted one."""
    guess = measures.estimated_ratio(chunking.chunk_fixed(document_files(spark, sf_dir), 1024))
    known = measures.dedup_stats(document_store(spark, sf_dir)).select((F.col("n_chunks") / F.col("n_refs")).alias("known"))
    return guess.crossJoin(known).select((F.abs(F.col("ratio") - F.col("known")) < 0.05).alias("close"))  # one row each


# --- streams


@query(sql_matches())
def stream_incremental_search(spark, sf_dir):
    """Chunks that arrive in two batches, some twice; recipes attributed with the records of both."""
    words = Dictionary.of(*WORDS)
    store = document_store(spark, sf_dir, 256)
    at = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    late = F.crc32("fp") % 2 == 0
    store.chunks.select("fp", "data").where(~late).write.parquet(f"{at}/chunks")
    for again in (False, True):
        if again:
            store.chunks.select("fp", "data").where(late | (F.crc32("fp") % 5 == 0)).write.mode("append").parquet(f"{at}/chunks")
        incremental.scan_stream(spark, f"{at}/chunks", f"{at}/out", words, checkpoint=f"{at}/state", engine="automaton").awaitTermination()
    return shown(incremental.attribute_new(store, incremental.stream_records(spark, f"{at}/out"), words, store.recipes), words)


@query(
    """SELECT CAST(epoch_us(time_bucket(INTERVAL 1 DAY, ts)) // 1000000 AS BIGINT) AS start, event_type AS kw, count(*) AS n FROM events WHERE event_type IN ('error', 'purchase') GROUP BY 1, 2"""
)
def stream_alert_counts(spark, sf_dir):
    """Events with a keyword per day, counted by a stream."""
    events = read(spark, sf_dir, "events")
    stream = spark.readStream.schema(events.schema).parquet(incremental.landed(events, "ts"))
    found = incremental.alert_counts(stream, Dictionary.of("error", "purchase"), F.col("event_type"), window="1 day")
    return incremental.run_to_table(found, "complete").select(F.unix_seconds("start").alias("start"), "kw", "n")


@query(
    """WITH e AS (SELECT user_id, epoch_us(ts) // 1000000 AS t FROM events WHERE event_type = 'error'),
g AS (SELECT *, CASE WHEN t - lag(t) OVER (PARTITION BY user_id ORDER BY t) < 21600 THEN 0 ELSE 1 END AS new FROM e),
s AS (SELECT user_id, t, sum(new) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS burst FROM g)
SELECT CAST(user_id AS BIGINT) AS user_id, CAST(min(t) AS BIGINT) AS start, count(*) AS n FROM s GROUP BY user_id, burst"""
)
def stream_alert_sessions(spark, sf_dir):
    """Bursts of a user's errors, less than six hours apart."""
    events = read(spark, sf_dir, "events").withColumn("ts", F.date_trunc("second", F.col("ts").cast("timestamp")))
    stream = spark.readStream.schema(events.schema).parquet(incremental.landed(events, "ts"))
    found = incremental.alert_sessions(stream, "error", F.col("event_type"), "user_id", gap="6 hours")
    return incremental.run_to_table(found, "complete").select(F.col("user_id").cast("long").alias("user_id"), F.unix_seconds("start").alias("start"), "n")
