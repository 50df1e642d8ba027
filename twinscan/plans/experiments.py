"""The experiments of the method on the given tables: one table of measures each.

What moves with a parameter is a row per value.  Where values are nested (the
first N versions of a series, the first K words of a dictionary) all rows come
from one search: a version's or a word's own figures are summed up to N or K.
Seconds are for ``bench.py``; everything here is the same in each run.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dictionary import Dictionary
from ..operators import attribution, chunking, measures, scan, tiers, wordtable
from ..sources import corpus
from ..sources.store import DedupStore, ingest
from . import queries as q
from .lineage import materialise, scratch
from .search import named, two_pass_search

VERSIONS = (1, 4, 8, 16)
CHUNK_SIZES = (256, 512, 1024, 2048)
WORD_COUNTS = (1, 2, 4, 8, 16, 32, 64, 128)
#: Occurrences of a dictionary's words in the corpus: plain documents, four versions of them, pages, turns of conversations.
BANDS = {"documents": (50, 400), "series": (200, 1600), "pages": (20, 400), "turns": (20, 400)}
BAND = BANDS["documents"]
#: Bytes of a container in the experiments on what is read.
CONTAINER = 65_536


def split() -> Column:
    """Matches over a chunk border."""
    return F.count_if(F.col("via") != "exact").alias("split")


def up_to(rows: DataFrame, index: str | Column, counts: tuple[int, ...], name: str, sums: list[str]) -> DataFrame:
    """Sums over the rows whose index is below each of ``counts``."""
    index = F.col(index) if isinstance(index, str) else index
    spread = rows.withColumn(name, F.explode(F.filter(F.array(*(F.lit(n).cast("long") for n in counts)), lambda n: n > index)))
    return spread.groupBy(name).agg(*(F.sum(c).cast("long").alias(c) for c in sums))


def by_versions(store: DedupStore, dictionary: Dictionary, counts: tuple[int, ...] = VERSIONS) -> DataFrame:
    """Effect of duplication: ``(versions, refs, logical, chunks, physical, ratio, results, split)`` of the first N versions.

    The walk reads ``refs`` chunks and ``logical`` bytes, the two passes ``chunks`` and ``physical``.
    """
    refs = store.recipes.groupBy("backup_id").agg(F.count("*").alias("refs"), F.sum("len").alias("logical"))
    new = store.recipes.groupBy("fp").agg(F.min("backup_id").alias("backup_id"), F.first("len").alias("len"))
    new = new.groupBy("backup_id").agg(F.count("*").alias("chunks"), F.sum("len").alias("physical"))
    found = two_pass_search(store, dictionary).groupBy("backup_id").agg(F.count("*").alias("results"), split())
    rows = refs.join(new, "backup_id", "full").join(found, "backup_id", "full")  # a row per version
    sums = ["refs", "logical", "chunks", "physical", "results", "split"]
    return up_to(rows.na.fill(0), "backup_id", counts, "versions", sums).withColumn("ratio", F.round(F.col("physical") / F.col("logical"), 6))


def by_chunk_sizes(files: DataFrame, dictionary: Dictionary, sizes: tuple[int, ...] = CHUNK_SIZES) -> DataFrame:
    """Effect of the chunk size: ``(size, refs, logical, chunks, physical, ratio, chunk_hits, edge_hits, results, split)``."""
    out = None
    for size in sizes:
        store = ingest(files, q.fixed(size)).kept()
        records = scan.scan_pass(store.chunks, dictionary)
        found = attribution.attribute(store, records, dictionary).agg(F.count("*").alias("results"), split())
        stats = measures.dedup_stats(store).select(F.col("n_refs").alias("refs"), "logical", F.col("n_chunks").alias("chunks"), "physical", "ratio")
        hits = records.chunk_hits.agg(F.count("*").alias("chunk_hits"))
        edges = records.edge_hits.agg(F.count("*").alias("edge_hits"))
        one = stats.crossJoin(hits).crossJoin(edges).crossJoin(found).withColumn("size", F.lit(size).cast("long"))  # one row each
        out = one if out is None else out.unionByName(one)
    return out


def corpus_files(spark, sf_dir: str, name: str) -> DataFrame:
    """The files of a corpus; a version of a document has its own id in the series."""
    if name == "series":
        files = corpus.series_files(q.read(spark, sf_dir, "documents"), "text", "doc_id", 4, 8)
        return files.withColumn("file_id", F.col("file_id") * 100 + F.col("backup_id"))
    if name == "pages":
        return corpus.from_table(q.read(spark, sf_dir, "pages"), "page_id", "html", path="url")
    return q.conversation_files(spark, sf_dir) if name == "turns" else q.document_files(spark, sf_dir)


def dictionaries(spark, sf_dir: str, size: int = 1024, most: int = max(WORD_COUNTS), name: str = "documents") -> tuple[DedupStore, dict[str, Dictionary]]:
    """A corpus' store and its dictionaries of words that are cut rarely, now and then, and often."""
    files = corpus_files(spark, sf_dir, name)
    store = ingest(files, q.fixed(size)).kept()
    counts = tiers.word_counts(files.select(F.decode("data", "UTF-8").alias("text")), "text")
    return store, tiers.build_tiers(counts, tiers.edge_letters(store.chunks), most, *BANDS[name])


def records_by_word(records: scan.Records) -> DataFrame:
    """``(kw_id, chunk_hits, hit_lists, edge_hits)``"""
    out = None
    for kind in ("chunk_hits", "hit_lists", "edge_hits"):
        one = getattr(records, kind).select("kw_id", *(F.lit(int(k == kind)).alias(k) for k in ("chunk_hits", "hit_lists", "edge_hits")))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("kw_id").agg(*(F.sum(k).alias(k) for k in ("chunk_hits", "hit_lists", "edge_hits")))


def by_word_counts(store: DedupStore, dictionary: Dictionary, counts: tuple[int, ...] = WORD_COUNTS, engine: str = "auto") -> DataFrame:
    """Effect of a dictionary's size: ``(keywords, chunk_hits, hit_lists, edge_hits, results, split)`` of its first K words."""
    records = scan.scan_pass(store.chunks, dictionary, engine=engine)
    found = attribution.attribute(store, records, dictionary).groupBy("kw_id").agg(F.count("*").alias("results"), split())
    rows = records_by_word(records).join(found, "kw_id", "full").na.fill(0)  # a row per word
    return up_to(rows, "kw_id", counts, "keywords", ["chunk_hits", "hit_lists", "edge_hits", "results", "split"])


def by_dictionary_types(store: DedupStore, kinds: dict[str, Dictionary]) -> DataFrame:
    """Effect of a dictionary's type: ``(tier, words, chunk_hits, hit_lists, edge_hits, results, split)``."""
    out = None
    for tier, words in kinds.items():
        one = by_word_counts(store, words, (len(words),), "automaton").withColumn("tier", F.lit(tier)).withColumnRenamed("keywords", "words")
        out = one if out is None else out.unionByName(one)
    return out


def by_types_and_counts(store: DedupStore, kinds: dict[str, Dictionary]) -> DataFrame:
    """Records of one word and of all words of each dictionary.

    ``(tier, keywords, chunk_hits, hit_lists, edge_hits, chunk_bytes, list_bytes,
    edge_bytes, results, split)``; bytes by the record model, where records of
    several words share a chunk's fingerprint.
    """
    out = None
    for tier, words in kinds.items():
        counts = tuple(sorted({1, len(words)}))
        records = scan.scan_pass(store.chunks, words, engine="automaton")
        rows = measures.record_fields(records)
        spread = rows.withColumn("keywords", F.explode(F.filter(F.array(*(F.lit(n).cast("long") for n in counts)), lambda n: n > F.col("kw_id"))))
        sums = []
        for kind, short in (("chunk_hits", "chunk"), ("hit_lists", "list"), ("edge_hits", "edge")):
            own = F.col("kind") == kind
            number, chunks = F.count_if(own), F.count_distinct(F.when(own, F.col("fp")))
            size = chunks * measures.FP + F.coalesce(F.sum(F.when(own, F.col("bytes"))), F.lit(0)) + F.when(F.first("keywords") > 1, number * measures.KEYWORD).otherwise(0)
            sums += [number.alias(kind), size.cast("long").alias(f"{short}_bytes")]
        made = spread.groupBy("keywords").agg(*sums)
        found = attribution.attribute(store, records, words).groupBy("kw_id").agg(F.count("*").alias("results"), split())
        found = up_to(found, "kw_id", counts, "keywords", ["results", "split"])
        base = store.files.sparkSession.createDataFrame([(tier, n) for n in counts], "tier string, keywords long")
        one = base.join(F.broadcast(made), "keywords", "left").join(F.broadcast(found), "keywords", "left").na.fill(0)  # two rows
        out = one if out is None else out.unionByName(one)
    return out


def edge_accesses(store: DedupStore, dictionary: Dictionary, counts: tuple[int, ...] = (1, max(WORD_COUNTS))) -> DataFrame:
    """Use of the records by the first K words.

    ``(keywords, results, split, records, accesses, hits, rate, attempts, successes)``:
    matches and those over a border, edge records, look-ups of them and hits, and
    attempts to join neighbouring partials.
    """
    records = scan.scan_pass(store.chunks, dictionary, engine="automaton")
    found = attribution.attribute(store, records, dictionary).groupBy("kw_id").agg(F.count("*").alias("results"), split())
    rows = found.join(measures.edge_accesses_by_word(store, records), "kw_id", "full").join(measures.seam_attempts_by_word(store, records, dictionary), "kw_id", "full")
    sums = ["results", "split", "records", "accesses", "hits", "attempts", "successes"]
    out = up_to(rows.na.fill(0), "kw_id", counts, "keywords", sums)
    return out.withColumn("rate", F.round(F.col("hits") / F.nullif("accesses", F.lit(0)), 6))


def by_bytes_read(files: DataFrame, dictionary: Dictionary, sizes: tuple[int, ...] = CHUNK_SIZES, chunker=None) -> DataFrame:
    """What is read of a series by chunk size, in chunks and in containers.

    ``(size, refs, logical, chunks, physical, ratio, boxes, walk_boxes, walk_box_bytes,
    results, split)``: the walk reads ``refs`` chunks of ``logical`` bytes, or
    ``walk_boxes`` containers when only the last one is held and ``walk_box_bytes``
    when none is; two passes read ``chunks`` of ``physical`` bytes, in ``boxes``.
    """
    out = None
    for size in sizes:
        store = ingest(files, (chunker or q.fixed)(size), container=CONTAINER).kept()
        found = two_pass_search(store, dictionary, spanning=chunker is not None).agg(F.count("*").alias("results"), split())
        stats = measures.dedup_stats(store).select(F.col("n_refs").alias("refs"), "logical", F.col("n_chunks").alias("chunks"), "physical", "ratio")
        reads = measures.read_counts(store).agg(F.max(F.when(F.col("algorithm") == "two_pass", F.col("containers"))).alias("boxes"), F.max(F.when(F.col("algorithm") == "walk", F.col("containers"))).alias("walk_boxes"))
        whole = measures.bytes_read(store, containers=True).where("algorithm = 'walk'").select(F.col("bytes").alias("walk_box_bytes"))
        one = stats.crossJoin(reads).crossJoin(whole).crossJoin(found).withColumn("size", F.lit(size).cast("long"))  # one row each
        out = one if out is None else out.unionByName(one)
    return out


def layout_row(name: str, files: DataFrame, dictionary: Dictionary, size: int) -> DataFrame:
    store = ingest(files, q.fixed(size))
    found = two_pass_search(store, dictionary).agg(F.count("*").alias("results"), split())
    stats = measures.dedup_stats(store).select(F.col("n_files").alias("files"), F.col("n_refs").alias("refs"), "logical", "physical", "ratio")
    return materialise(stats.crossJoin(found).withColumn("layout", F.lit(name)))  # one row each


def by_layouts(spark, layouts: dict[str, Callable[[], DataFrame]], dictionary: Dictionary, size: int = 256) -> DataFrame:
    """Few or many files, little duplication: ``(layout, files, refs, logical, physical, ratio, results, split)``.

    One layout after the other, so that the tables of one lie on disk at a time.
    """
    out = None
    for name, files in layouts.items():
        with scratch(spark):
            one = layout_row(name, files(), dictionary, size)
        out = one if out is None else out.unionByName(one)
    return out


def by_slice_lengths(files: DataFrame, lengths: tuple[int, ...] = (16, 64, 256, 1024), size: int = 1024) -> DataFrame:
    """Binary keywords: ``(bytes, keywords, results, split)`` of one slice of each file for each length."""
    store = ingest(files, q.fixed(size)).kept()
    out = None
    for n in lengths:
        words = Dictionary.from_df(materialise(tiers.byte_slices(files, n)), "kw")
        found = two_pass_search(store, words, engine="automaton", spanning=True)
        one = found.agg(F.count("*").alias("results"), split()).select(F.lit(n).cast("long").alias("bytes"), F.lit(len(words)).cast("long").alias("keywords"), "results", "split")
        out = one if out is None else out.unionByName(one)
    return out


# --- the driver queries and their SQL

MANY = q.sql_series(max(VERSIONS))


def sql_cut(size: int) -> str:
    return f'count(*) FILTER ("offset" // {size} <> ("offset" + strlen(kw) - 1) // {size})'


@q.query(
    q.sql_found(MANY, q.sql_words(("thatin",)), "backup_id")
    + f""", {q.chunk_ctes(1024, "backup_id")}, v(versions) AS (VALUES {", ".join(f"({n}::BIGINT)" for n in VERSIONS)}),
g AS (SELECT fp, min(backup_id) AS backup_id, any_value(len) AS len FROM c GROUP BY fp),
x AS (SELECT versions, count(*) AS refs, CAST(sum(len) AS BIGINT) AS logical FROM v JOIN c ON backup_id < versions GROUP BY versions),
y AS (SELECT versions, count(*) AS chunks, CAST(sum(len) AS BIGINT) AS physical FROM v JOIN g ON backup_id < versions GROUP BY versions),
z AS (SELECT versions, count(*) AS results, {sql_cut(1024)} AS split FROM v JOIN m ON backup_id < versions GROUP BY versions)
SELECT versions, refs, logical, chunks, physical, round(physical / logical, 6) AS ratio, coalesce(results, 0) AS results, coalesce(split, 0) AS split FROM x JOIN y USING (versions) LEFT JOIN z USING (versions)"""
)
def experiment_versions(spark, sf_dir):
    return by_versions(q.series_store(spark, sf_dir, max(VERSIONS)).kept(), Dictionary.of("thatin"))


def _sql_chunk_size(size: int) -> str:
    return f"""SELECT {size}::BIGINT AS size, * FROM ({q.sql_records("que", size)}, k(kw) AS (VALUES ('que')),
p AS (SELECT file_id, kw, unnest(string_split(text, kw)) AS part, generate_subscripts(string_split(text, kw), 1) AS i, len(string_split(text, kw)) AS n FROM f, k),
q AS (SELECT *, sum(strlen(part)) OVER (PARTITION BY file_id ORDER BY i) + (i - 1) * strlen(kw) AS "offset" FROM p)
SELECT (SELECT count(*) FROM c) AS refs, (SELECT CAST(sum(len) AS BIGINT) FROM c) AS logical, (SELECT count(*) FROM u) AS chunks, (SELECT CAST(sum(len) AS BIGINT) FROM u) AS physical,
  round((SELECT sum(len) FROM u) / (SELECT sum(len) FROM c), 6) AS ratio, (SELECT count(*) FROM r WHERE NOT edge) AS chunk_hits, (SELECT count(*) FROM r WHERE edge) AS edge_hits,
  count(*) AS results, {sql_cut(size)} AS split FROM q WHERE i < n)"""


@q.query(" UNION ALL ".join(map(_sql_chunk_size, CHUNK_SIZES)))
def experiment_chunk_sizes(spark, sf_dir):
    return by_chunk_sizes(q.document_files(spark, sf_dir), Dictionary.of("que"))


SQL_CORPORA = {
    "documents": q.DOCS,
    "series": "o AS (" + q.SERIES.split("AS (", 1)[1] + ", f AS (SELECT file_id * 100 + backup_id AS file_id, text FROM o)",
    "pages": q.PAGES,
    "turns": "f AS (SELECT conv_id * 1000 + turn AS file_id, text FROM conversations)",
}


def tier_sql(name: str = "documents", size: int = 1024) -> str:
    """CTEs up to ``t(tier, kw, id)``: the dictionaries of a corpus in fixed chunks."""
    return f"""{q.sql_chunks(size, SQL_CORPORA[name])}, u AS (SELECT fp, any_value(data) AS data, any_value(len) AS len FROM c GROUP BY fp),
e AS (SELECT hex(data[len : len]) AS h, 1 AS e, 0 AS s FROM u UNION ALL SELECT hex(data[1:1]), 0, 1 FROM u),
letters AS (SELECT lower(chr(CAST('0x' || h AS INTEGER))) AS letter, sum(e) AS ends, sum(s) AS starts FROM e WHERE h BETWEEN '41' AND '5A' OR h BETWEEN '61' AND '7A' GROUP BY 1),
w AS (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS word FROM f),
band AS (SELECT word, count(*) AS n FROM w WHERE length(word) >= 4 GROUP BY word HAVING count(*) BETWEEN {BANDS[name][0]} AND {BANDS[name][1]}),
ranked AS (SELECT word, n, coalesce(a.ends, 0) + coalesce(b.starts, 0) AS partials FROM band LEFT JOIN letters a ON a.letter = word[1:1] LEFT JOIN letters b ON b.letter = word[-1:]),
tiered AS (SELECT *, ntile(3) OVER (ORDER BY partials, word) AS nt FROM ranked),
t AS (SELECT ['low', 'med', 'high'][nt] AS tier, word AS kw, row_number() OVER (PARTITION BY nt ORDER BY CASE nt WHEN 1 THEN partials WHEN 3 THEN -partials ELSE 0 END, CASE WHEN nt = 2 THEN md5(word) ELSE word END, word) - 1 AS id FROM tiered
  QUALIFY id < {max(WORD_COUNTS)})
"""


TIER_SQL = tier_sql()


@q.query(TIER_SQL + "SELECT word, n, CAST(partials AS BIGINT) AS partials, ['low', 'med', 'high'][nt] AS tier FROM tiered")
def dictionary_tiers(spark, sf_dir):
    counts = tiers.word_counts(q.read(spark, sf_dir, "documents"), "text")
    return tiers.ranked_words(counts, tiers.edge_letters(q.document_store(spark, sf_dir).chunks), *BAND)


def sql_dictionary_records(size: int = 1024) -> str:
    """CTEs up to ``m(tier, kw, id, file_id, offset)`` and ``r(tier, kw, id, fp, lpre, lsuf, n_exact, edge)`` for the words of ``t``."""
    # splitting finds the leftmost occurrences that don't overlap; any other one overlaps one of them, shifted by a period
    return f""", p AS (SELECT tier, kw, id, file_id, unnest(string_split(text, kw)) AS part, generate_subscripts(string_split(text, kw), 1) AS i, len(string_split(text, kw)) AS n FROM f, t WHERE contains(text, kw)),
q AS (SELECT tier, kw, id, file_id, i < n AS there, CAST(sum(strlen(part)) OVER (PARTITION BY tier, kw, file_id ORDER BY i) + (i - 1) * strlen(kw) AS BIGINT) AS "offset" FROM p),
lapping AS (SELECT DISTINCT kw, shift FROM (SELECT kw, unnest(range(1, strlen(kw))) AS shift FROM t) WHERE kw[shift + 1 :] = kw[1 : strlen(kw) - shift]),
m AS (SELECT tier, kw, id, file_id, "offset" FROM q WHERE there
  UNION ALL SELECT tier, kw, id, file_id, "offset" + shift FROM q JOIN lapping USING (kw) JOIN f USING (file_id) WHERE there AND encode(text)["offset" + shift + 1 : "offset" + shift + strlen(kw)] = encode(kw)),
inside AS (SELECT tier, kw, id, fp, count(DISTINCT "offset" - seq * {size}) AS n_exact FROM m JOIN c ON c.file_id = m.file_id AND c.seq = "offset" // {size} AND ("offset" + strlen(kw) - 1) // {size} = c.seq GROUP BY ALL),
cut AS (SELECT tier, kw, id, unnest(range(1, strlen(kw))) AS i FROM t),
tail AS (SELECT fp, i, hex(data[len - i + 1 : len]) AS piece FROM u, range(1, 40) x(i) WHERE i <= len),
head AS (SELECT fp, i, hex(data[1:i]) AS piece FROM u, range(1, 40) x(i) WHERE i <= len),
pre AS (SELECT tier, kw, id, fp, max(i) AS lpre FROM cut JOIN tail USING (i) WHERE hex(encode(kw[1:i])) = piece GROUP BY ALL),
suf AS (SELECT tier, kw, id, fp, max(i) AS lsuf FROM cut JOIN head USING (i) WHERE hex(encode(kw[-i:])) = piece GROUP BY ALL),
r AS (SELECT tier, kw, id, fp, coalesce(lpre, 0) AS lpre, coalesce(lsuf, 0) AS lsuf, coalesce(n_exact, 0) AS n_exact, coalesce(n_exact, 0) = 0 AND coalesce(lpre, 0) <= 1 AND coalesce(lsuf, 0) <= 1 AS edge
  FROM pre FULL JOIN suf USING (tier, kw, id, fp) FULL JOIN inside USING (tier, kw, id, fp))
"""


COUNTED = "count(*) FILTER (NOT edge) AS chunk_hits, count(*) FILTER (n_exact > 1) AS hit_lists, count(*) FILTER (edge) AS edge_hits"


@q.query(
    TIER_SQL
    + sql_dictionary_records()
    + f""", v(keywords) AS (VALUES {", ".join(f"({n}::BIGINT)" for n in WORD_COUNTS)}),
x AS (SELECT keywords, {COUNTED} FROM v JOIN r ON id < keywords WHERE tier = 'med' GROUP BY keywords),
y AS (SELECT keywords, count(*) AS results, {sql_cut(1024)} AS split FROM v JOIN m ON id < keywords WHERE tier = 'med' GROUP BY keywords)
SELECT * FROM x JOIN y USING (keywords)"""
)
def experiment_dictionary_sizes(spark, sf_dir):
    store, kinds = dictionaries(spark, sf_dir)
    return by_word_counts(store, kinds["med"], engine="automaton")


@q.query(
    TIER_SQL
    + sql_dictionary_records()
    + f""", x AS (SELECT tier, {COUNTED} FROM r GROUP BY tier), y AS (SELECT tier, count(*) AS results, {sql_cut(1024)} AS split FROM m GROUP BY tier)
SELECT tier, (SELECT count(*) FROM t WHERE t.tier = x.tier) AS words, chunk_hits, hit_lists, edge_hits, results, split FROM x JOIN y USING (tier)"""
)
def experiment_dictionary_types(spark, sf_dir):
    return by_dictionary_types(*dictionaries(spark, sf_dir))


def sql_types_and_counts(name: str, size: int) -> str:
    """SQL of ``by_types_and_counts``."""
    return (
        tier_sql(name, size)
        + sql_dictionary_records(size)
        + f""", k AS (SELECT DISTINCT tier, unnest([1, count(*)]) AS keywords FROM t GROUP BY tier),
x AS (SELECT tier, keywords, {COUNTED}, count(DISTINCT fp) FILTER (NOT edge) AS cf, count(DISTINCT fp) FILTER (n_exact > 1) AS lf, count(DISTINCT fp) FILTER (edge) AS ef,
  coalesce(sum(2 * n_exact + CASE WHEN n_exact > 254 THEN 2 ELSE 0 END) FILTER (n_exact > 1), 0) AS lb FROM k JOIN r USING (tier) WHERE id < keywords GROUP BY tier, keywords),
y AS (SELECT tier, keywords, count(*) AS results, {sql_cut(size)} AS split FROM k JOIN m USING (tier) WHERE id < keywords GROUP BY tier, keywords)
SELECT k.tier, k.keywords, coalesce(chunk_hits, 0) AS chunk_hits, coalesce(hit_lists, 0) AS hit_lists, coalesce(edge_hits, 0) AS edge_hits,
  CAST(coalesce(cf * 20 + chunk_hits * (6 + CASE WHEN k.keywords > 1 THEN 2 ELSE 0 END), 0) AS BIGINT) AS chunk_bytes, CAST(coalesce(lf * 20 + lb + hit_lists * CASE WHEN k.keywords > 1 THEN 2 ELSE 0 END, 0) AS BIGINT) AS list_bytes,
  CAST(coalesce(ef * 20 + edge_hits * (1 + CASE WHEN k.keywords > 1 THEN 2 ELSE 0 END), 0) AS BIGINT) AS edge_bytes, coalesce(results, 0) AS results, coalesce(split, 0) AS split
FROM k LEFT JOIN x ON k.tier = x.tier AND k.keywords = x.keywords LEFT JOIN y ON k.tier = y.tier AND k.keywords = y.keywords"""
    )


def _corpus_query(name: str) -> None:
    def run(spark, sf_dir):
        return by_types_and_counts(*dictionaries(spark, sf_dir, name=name))

    run.__name__ = f"experiment_corpus_{name}"
    run.__doc__ = f"Records and results of one word and of whole dictionaries of each type, over {name}."
    q.query(sql_types_and_counts(name, 1024))(run)


for _name in BANDS:
    _corpus_query(_name)


GRID = (512, 2048)


@q.query(" UNION ALL ".join(f"SELECT {size}::BIGINT AS size, * FROM ({sql_types_and_counts('documents', size)})" for size in GRID))
def experiment_chunk_sizes_and_types(spark, sf_dir):
    """Chunk size by dictionary type, one word and whole dictionaries, with bytes."""
    out = None
    for size in GRID:
        one = by_types_and_counts(*dictionaries(spark, sf_dir, size)).withColumn("size", F.lit(size).cast("long"))
        out = one if out is None else out.unionByName(one)
    return out


def sql_accesses(name: str, tier: str = "med") -> str:
    """SQL of ``edge_accesses`` for one and all words of a tier."""
    return (
        tier_sql(name)
        + sql_dictionary_records()
        + f""", nb AS (SELECT fp, lag(fp) OVER o AS p, lead(fp) OVER o AS x FROM c WINDOW o AS (PARTITION BY file_id ORDER BY seq)), v(keywords) AS (VALUES (1::BIGINT), ({max(WORD_COUNTS)})),
d AS (SELECT * FROM r WHERE tier = '{tier}'),
l AS (SELECT h.id, e.fp AS hit FROM nb JOIN d h ON nb.fp = h.fp AND NOT h.edge AND h.lsuf = strlen(h.kw) - 1 LEFT JOIN d e ON e.fp = nb.p AND e.id = h.id AND e.edge AND e.lpre > 0 WHERE nb.p IS NOT NULL
  UNION ALL SELECT h.id, e.fp FROM nb JOIN d h ON nb.fp = h.fp AND NOT h.edge AND h.lpre = strlen(h.kw) - 1 LEFT JOIN d e ON e.fp = nb.x AND e.id = h.id AND e.edge AND e.lsuf > 0 WHERE nb.x IS NOT NULL),
a AS (SELECT h.id, contains(h.kw[1:e.lpre] || h.kw[-h.lsuf:], h.kw) AS ok FROM nb JOIN d h ON nb.fp = h.fp AND NOT h.edge AND h.lsuf > 0 JOIN d e ON e.fp = nb.p AND e.id = h.id AND NOT e.edge AND e.lpre > 0),
s1 AS (SELECT keywords, count(id) AS accesses, count(hit) AS hits FROM v LEFT JOIN l ON id < keywords GROUP BY keywords),
s2 AS (SELECT keywords, count(id) AS attempts, count(id) FILTER (ok) AS successes FROM v LEFT JOIN a ON id < keywords GROUP BY keywords),
s3 AS (SELECT keywords, count(id) FILTER (edge) AS records FROM v LEFT JOIN d ON id < keywords GROUP BY keywords),
s4 AS (SELECT keywords, count(id) AS results, {sql_cut(1024)} AS split FROM v LEFT JOIN (SELECT * FROM m WHERE tier = '{tier}') m ON id < keywords GROUP BY keywords)
SELECT keywords, results, split, records, accesses, hits, attempts, successes, CASE WHEN accesses > 0 THEN round(hits / accesses, 6) END AS rate FROM s1 JOIN s2 USING (keywords) JOIN s3 USING (keywords) JOIN s4 USING (keywords)"""
    )


ACCESSED = ("documents", "series", "pages")


@q.query(" UNION ALL ".join(f"SELECT '{name}' AS corpus, * FROM ({sql_accesses(name)})" for name in ACCESSED))
def experiment_edge_accesses(spark, sf_dir):
    """One word and the entire dictionary of words cut now and then, on three corpora."""
    out = None
    for name in ACCESSED:
        store, kinds = dictionaries(spark, sf_dir, name=name)
        one = edge_accesses(store, kinds["med"]).withColumn("corpus", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


#: CTEs up to ``f(file_id, h)``: packed vectors as hexadecimal text, 64 vectors in a file.
VECTOR_SQL = """x AS (SELECT vec_id, i, printf('%08x', CAST(CAST(CAST(embedding[i] AS FLOAT) AS BIT) AS UINTEGER)) AS z FROM (SELECT vec_id, embedding, unnest(generate_series(1, len(embedding))) AS i FROM embeddings)),
f AS (SELECT vec_id // 64 AS file_id, string_agg(z[7:8] || z[5:6] || z[3:4] || z[1:2], '' ORDER BY vec_id, i) AS h FROM x GROUP BY 1)"""


def sql_slices(size: int, seed: int = 1) -> str:
    """Distinct slices of ``size`` bytes, one of each file, in hexadecimal."""
    place = f"CAST('0x' || substr(md5('0:' || file_id || ':{seed}'), 1, 8) AS BIGINT) % (length(h) // 2 - {size} + 1)"
    return f"SELECT DISTINCT substr(h, 2 * ({place}) + 1, {2 * size}) AS kw, {size} AS n FROM f WHERE length(h) >= {2 * size}"


def sql_slices_found(slices: dict[int, int], chunk: int = 1024) -> str:
    """CTEs up to ``m(file_id, kw, n, offset, split)``: all places of slices of ``{size: seed}``."""
    words = " UNION ".join(sql_slices(n, seed) for n, seed in slices.items())
    pieces = " UNION ALL ".join(f"SELECT file_id, pos, {n} AS n, substr(h, 2 * pos + 1, {2 * n}) AS piece FROM spots WHERE 2 * (pos + {n}) <= length(h)" for n in slices)
    return f"""WITH {VECTOR_SQL}, k AS ({words}), spots AS (SELECT file_id, h, unnest(range(0, length(h) // 2)) AS pos FROM f), g AS ({pieces}),
m AS (SELECT file_id, kw, k.n, CAST(pos AS BIGINT) AS "offset", pos // {chunk} <> (pos + k.n - 1) // {chunk} AS split FROM g JOIN k ON g.n = k.n AND g.piece = k.kw)
"""


def vector_files(spark, sf_dir: str) -> DataFrame:
    return corpus.from_vectors(q.read(spark, sf_dir, "embeddings"), "vec_id", "embedding")


@q.query(sql_slices_found({16: 1, 64: 2}) + 'SELECT file_id, kw, "offset" FROM m')
def binary_search_vectors(spark, sf_dir):
    """Slices of packed vectors, 16 and 64 bytes long."""
    files = vector_files(spark, sf_dir)
    words = Dictionary.from_df(materialise(tiers.byte_slices(files, 16).unionByName(tiers.byte_slices(files, 64, 2))), "kw")
    found = two_pass_search(ingest(files, q.fixed(1024)), words, engine="automaton")
    names = words.table(spark).select("kw_id", F.lower(F.hex("kw")).alias("kw"))  # a dictionary's size is bounded
    return found.join(F.broadcast(names), "kw_id").select("file_id", "kw", "offset")


@q.query()
def experiment_edge_accesses_binary(spark, sf_dir):
    """One and all of the 64-byte slices of packed vectors; tests compare the matches and look-ups with a plain loop."""
    files = vector_files(spark, sf_dir)
    words = Dictionary.from_df(materialise(tiers.byte_slices(files, 64)), "kw")
    return edge_accesses(ingest(files, q.fixed(1024)).kept(), words, (1, len(words)))


SERIES_SIZES = (512, 1024, 2048)


def _sql_bytes_read(size: int) -> str:
    found = q.sql_found(q.SERIES, q.sql_words(("que",)), "backup_id")
    return f"""SELECT {size}::BIGINT AS size, * FROM ({found}, {q.chunk_ctes(size, "backup_id")}, g AS (SELECT fp, min(struct_pack(b := backup_id, f := file_id, s := seq)) AS p, any_value(len) AS len FROM c GROUP BY fp),
t AS (SELECT fp, len, coalesce(sum(len) OVER (ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) // {CONTAINER} AS box FROM g), z AS (SELECT box, sum(len) AS size FROM t GROUP BY box),
n AS (SELECT box, lag(box) OVER (PARTITION BY backup_id, file_id ORDER BY seq) AS before FROM c JOIN t USING (fp))
SELECT (SELECT count(*) FROM c) AS refs, (SELECT CAST(sum(len) AS BIGINT) FROM c) AS logical, (SELECT count(*) FROM g) AS chunks, (SELECT CAST(sum(len) AS BIGINT) FROM g) AS physical,
  round((SELECT sum(len) FROM g) / (SELECT sum(len) FROM c), 6) AS ratio, (SELECT count(*) FROM z) AS boxes, (SELECT count(*) FROM n WHERE before IS DISTINCT FROM box) AS walk_boxes,
  (SELECT CAST(sum(z.size) AS BIGINT) FROM n JOIN z USING (box)) AS walk_box_bytes, count(*) AS results, {sql_cut(size)} AS split FROM m)"""


@q.query(" UNION ALL ".join(map(_sql_bytes_read, SERIES_SIZES)))
def experiment_bytes_read(spark, sf_dir):
    """Chunk sizes over a series of four versions: what both searches read, in chunks and in containers."""
    return by_bytes_read(corpus.series_files(q.read(spark, sf_dir, "documents"), "text", "doc_id", 4, 8), Dictionary.of("que"), SERIES_SIZES)


@q.query()
def experiment_bytes_read_content_defined(spark, sf_dir):
    """The same over content-defined chunks, whose cuts are beyond SQL."""
    files = corpus.series_files(q.read(spark, sf_dir, "documents"), "text", "doc_id", 4, 8)
    return by_bytes_read(files, Dictionary.of("que"), SERIES_SIZES, lambda size: lambda f: chunking.chunk_content_defined(f, size))


#: A series of versions of the pages: ``o(g, page_id, text)``.
PAGE_SERIES = """o AS (SELECT g, page_id, CASE WHEN e > 0 THEN substr(html, 1, length(html) // 2) || ' [rev ' || lpad(CAST(e AS VARCHAR), 4, '0') || '] ' || substr(html, length(html) // 2 + 1) ELSE html END AS text
  FROM (SELECT g, page_id, html, (page_id + g) // 8 - page_id // 8 AS e FROM pages, range(4) t(g))), """


def _sql_layout(name: str, files: str, key: str = "file_id") -> str:
    found = q.sql_found(files, q.sql_words(("que", "estion"))) + f", {q.chunk_ctes(256)}, u AS (SELECT fp, any_value(len) AS len FROM c GROUP BY fp)"
    return f"""SELECT '{name}' AS layout, * FROM ({found} SELECT (SELECT count(DISTINCT {key}) FROM c) AS files, (SELECT count(*) FROM c) AS refs, (SELECT CAST(sum(len) AS BIGINT) FROM c) AS logical,
  (SELECT CAST(sum(len) AS BIGINT) FROM u) AS physical, round((SELECT sum(len) FROM u) / (SELECT sum(len) FROM c), 6) AS ratio, count(*) AS results, {sql_cut(256)} AS split FROM m)"""


@q.query(
    " UNION ALL ".join(
        [
            _sql_layout("documents", q.DOCS),
            _sql_layout("turns", "f AS (SELECT conv_id * 1000 + turn AS file_id, text FROM conversations)"),
            _sql_layout("conversations", "f AS (SELECT min(conv_id * 1000 + turn) AS file_id, string_agg(text, chr(10) ORDER BY turn) AS text FROM conversations GROUP BY conv_id)"),
            _sql_layout("versions of pages", PAGE_SERIES + "f AS (SELECT page_id * 100 + g AS file_id, text FROM o)"),
            _sql_layout("merged versions", PAGE_SERIES + "f AS (SELECT g AS file_id, string_agg(text, '' ORDER BY page_id) AS text FROM o GROUP BY g)"),
        ]
    )
)
def experiment_file_layouts(spark, sf_dir):
    """Many or few files: plain corpora, turns merged by conversation, and a series of versions merged into one file each."""
    turns = q.conversation_files(spark, sf_dir)
    series = corpus.series_files(q.read(spark, sf_dir, "pages"), "html", "page_id", 4, 8)
    layouts = {
        "documents": lambda: q.document_files(spark, sf_dir), "turns": lambda: turns, "conversations": lambda: corpus.merge_files(turns, ["owner"], separator=b"\n", chunk=256),
        "versions of pages": lambda: series, "merged versions": lambda: corpus.merge_files(series, ["backup_id"], chunk=256),
    }
    return by_layouts(spark, layouts, Dictionary.of("que", "estion"))


@q.query(
    " UNION ALL ".join(
        f"SELECT {n}::BIGINT AS bytes, * FROM ({sql_slices_found({n: 1})} SELECT (SELECT count(*) FROM k) AS keywords, count(*) AS results, count(*) FILTER (split) AS split FROM m)" for n in (16, 64, 256, 1024)
    )
)
def experiment_binary_lengths(spark, sf_dir):
    return by_slice_lengths(vector_files(spark, sf_dir))


LINE_WORDS = "k AS (SELECT DISTINCT kw FROM (SELECT unnest(string_split(text, chr(10))) AS kw FROM documents) WHERE strlen(kw) BETWEEN 15 AND 40)"


@q.query(q.sql_found(q.DOCS, LINE_WORDS) + "SELECT kw, count(*) AS n, count(DISTINCT file_id) AS files FROM m GROUP BY kw")
def experiment_line_keywords(spark, sf_dir):
    """Whole lines as keywords."""
    words = tiers.line_keywords(q.read(spark, sf_dir, "documents"), "text")
    found = wordtable.table_search(q.document_store(spark, sf_dir, 256), words, "kw").withColumn("kw", F.decode("kw", "UTF-8"))
    return found.groupBy("kw").agg(F.count("*").alias("n"), F.count_distinct("file_id").alias("files"))
