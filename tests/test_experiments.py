"""How the measures move with the parameters of the experiments."""

import os
import random

import pytest
from pyspark.sql import functions as F

from tests.oracle import same
from twinscan.functions.dictionary import Dictionary
from twinscan.operators import baselines, chunking, tiers
from twinscan.plans import experiments as e
from twinscan.plans import lineage
from twinscan.plans import queries as q
from twinscan.sources import corpus
from twinscan.sources import store as sources
from twinscan.sources.store import ingest


def test_versions(spark, sf_dir):
    """What the walk reads grows with the versions; what two passes read hardly does."""
    rows = {r.versions: r for r in q.QUERIES["experiment_versions"](spark, sf_dir).collect()}
    first, last = rows[1], rows[max(rows)]
    assert last.logical > 15 * first.logical
    assert last.physical < 5 * first.physical
    ratios = [rows[n].ratio for n in sorted(rows)]
    assert ratios == sorted(ratios, reverse=True)


def test_chunk_sizes(spark, sf_dir):
    """Smaller chunks: more records and more matches that are cut; the same results."""
    rows = q.QUERIES["experiment_chunk_sizes"](spark, sf_dir).orderBy("size").collect()
    assert len({r.results for r in rows}) == 1
    for name in ("chunks", "chunk_hits", "split"):
        values = [r[name] for r in rows]
        assert values == sorted(values, reverse=True), name


def test_dictionary_types(spark, sf_dir):
    """Words that begin and end like many chunks make more edge records."""
    rows = {r.tier: r for r in q.QUERIES["experiment_dictionary_types"](spark, sf_dir).collect()}
    low, med, high = (rows[t].edge_hits / rows[t].words for t in ("low", "med", "high"))
    assert low < med < high


@pytest.mark.parametrize("engine", ["find", "lockstep"])
def test_engines_give_one_table(spark, sf_dir, engine):
    store, kinds = e.dictionaries(spark, sf_dir, most=8)
    table = lambda how: sorted(map(tuple, e.by_word_counts(store, kinds["med"], (1, 8), how).collect()))
    assert table("automaton") == table(engine)


def test_binary_slices_by_force(spark, sf_dir):
    files = corpus.from_vectors(q.read(spark, sf_dir, "embeddings"), "vec_id", "embedding", per_file=8)
    for row in e.by_slice_lengths(files, (16, 256), 128).collect():
        words = Dictionary.from_df(tiers.byte_slices(files, row.bytes), "kw")
        assert row.results == baselines.file_scan_search(files, words, "automaton").agg(F.count("*")).first()[0] >= row.keywords


def test_binary_accesses_by_force(spark, sf_dir):
    """Matches, edge records and look-ups of all 64-byte slices against a plain loop over the packed vectors."""
    files = e.vector_files(spark, sf_dir)
    words = Dictionary.from_df(tiers.byte_slices(files, 64), "kw").keywords
    got = {r.keywords: r for r in q.QUERIES["experiment_edge_accesses_binary"](spark, sf_dir).collect()}
    size, recipes = 1024, {}
    for r in files.collect():
        data = bytes(r.data)
        recipes[r.file_id] = [data[i : i + size] for i in range(0, len(data), size)]
    for k, row in got.items():
        results = split = records = asked = hit = 0
        for w in words[:k]:
            partial = lambda c: (max([0, *(n for n in range(1, 64) if c.endswith(w[:n]))]), max([0, *(n for n in range(1, 64) if c.startswith(w[-n:]))]))  # noqa: B023, E731
            of = {c: (*partial(c), c.count(w)) for chunks in recipes.values() for c in chunks}
            edge = {c for c, (a, b, n) in of.items() if not n and a <= 1 and b <= 1 and (a or b)}
            records += len(edge)
            for chunks in recipes.values():
                whole, at = b"".join(chunks), -1
                while (at := whole.find(w, at + 1)) >= 0:
                    results += 1
                    split += at // size != (at + 63) // size
                for i, c in enumerate(chunks):
                    a, b, n = of[c]
                    if c not in edge and (a or b or n):
                        if b == 63 and i:
                            asked, hit = asked + 1, hit + (chunks[i - 1] in edge and of[chunks[i - 1]][0] > 0)
                        if a == 63 and i + 1 < len(chunks):
                            asked, hit = asked + 1, hit + (chunks[i + 1] in edge and of[chunks[i + 1]][1] > 0)
        assert (row.results, row.split, row.records, row.accesses, row.hits) == (results, split, records, asked, hit)
    assert set(got) == {1, len(words)}


def test_bytes_read(spark, sf_dir):
    """Two passes read what is stored, the walk what is referenced; the walk switches containers far more often."""
    for name in ("experiment_bytes_read", "experiment_bytes_read_content_defined"):
        rows = q.QUERIES[name](spark, sf_dir).orderBy("size").collect()
        assert len({r.results for r in rows}) == 1 and len({r.logical for r in rows}) == 1
        for r in rows:
            assert r.physical < 0.5 * r.logical and r.chunks < r.refs and r.boxes < r.walk_boxes <= r.refs and r.walk_box_bytes > r.logical


def test_records_of_corpora(spark, sf_dir):
    """More keywords, more records of every kind; most of one keyword's records are edges."""
    for name in e.BANDS:
        rows = q.QUERIES[f"experiment_corpus_{name}"](spark, sf_dir).collect()
        by = {(r.tier, r.keywords > 1): r for r in rows}
        for tier in {r.tier for r in rows}:
            if (tier, True) in by and (tier, False) in by:
                assert by[tier, True].edge_hits >= by[tier, False].edge_hits and by[tier, True].edge_bytes >= by[tier, False].edge_bytes


def test_merged_versions(spark, sf_dir):
    """Merging changes results at joined ends only; it has a file for each version and hardly more bytes."""
    rows = {r.layout: r for r in q.QUERIES["experiment_file_layouts"](spark, sf_dir).collect()}
    many, few = rows["versions of pages"], rows["merged versions"]
    assert few.files == 4 and many.files > 100 and few.logical == many.logical and few.refs < many.refs


def test_merged_files_come_in_parts(spark, sf_dir, monkeypatch):
    """No row of a merged layout is longer than a part; the rows are the SQL's, and no layout's tables are left."""
    longest, made = [], e.ingest

    def ingest(files, chunker):
        longest.append(files.agg(F.max(F.octet_length("data"))).first()[0])
        return made(files, chunker)

    monkeypatch.setattr(corpus, "PART", 4096, raising=False)
    monkeypatch.setattr(e, "ingest", ingest)
    staged = lambda: {n for n in os.listdir(lineage.shared_folder(spark).removeprefix("file:")) if n.startswith("staged-")}
    before = staged()
    same(q.QUERIES["experiment_file_layouts"](spark, sf_dir), q.ORACLES["experiment_file_layouts"], sf_dir)
    assert len(longest) == 5 and longest[4] == 4096 + 512 and longest[2] <= 4096 + 512
    assert staged() == before


@pytest.mark.parametrize("starts", [0, 1000])
def test_parts_are_cut_as_whole_files(spark, monkeypatch, starts):
    """Chunks, places and neighbours of merged files in parts and in one row are the same: empty and long files, separators, null groups, ties."""
    monkeypatch.setattr(corpus, "PART", 13)
    monkeypatch.setattr(corpus, "STARTS", starts)
    rng = random.Random(3)
    rows = [(i // 2 if i < 8 else i, rng.choice(["a", "b", None]), bytearray(rng.randbytes(rng.choice([0, 1, 2, 5, 40, 100])))) for i in range(60)]
    rows += [(100, "empty", bytearray()), (101, "part", bytearray(b"x" * 12)), (102, "part", bytearray()), (103, "chunk", bytearray(b"0123"))]
    df = spark.createDataFrame(rows, "id long, o string, d binary")
    files = corpus.as_files(df, F.col("id"), F.col("d"), owner=F.col("o"))
    for separator, size in ((b"", 4), (b"\n", 20), (b"\xff--", 5)):
        whole = corpus.merge_files(files, ["owner"], separator=separator)
        parts = corpus.merge_files(files, ["owner"], separator=separator, chunk=size)
        cuts = [sorted(map(tuple, q.fixed(size)(f).collect()), key=lambda r: r[:3]) for f in (whole, parts)]
        assert cuts[0] == cuts[1] and cuts[0]
        listed = [sorted(map(tuple, ingest(f, q.fixed(size)).files.select("backup_id", "file_id", "n_bytes").collect())) for f in (whole, parts)]
        assert listed[0] == listed[1] and len(listed[0]) == 6
    with pytest.raises(ValueError):
        chunking.chunk_delimited(parts)


@pytest.mark.parametrize("maps", [0, 1000])
def test_stored_chunks_are_read_in_place(spark, monkeypatch, maps):
    """One row of each fingerprint; however many are chosen, their bytes are not shuffled while bitmaps are few."""
    monkeypatch.setattr(sources, "PLACES", 0)
    monkeypatch.setattr(sources, "BITMAPS", maps, raising=False)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        text = F.concat_ws(" ", *(F.md5(((F.col("id") + i) % 7000).cast("string")) for i in range(4)))
        store = ingest(corpus.as_files(spark.range(0, 20_000, 1, 3), F.col("id"), text.cast("binary")), q.fixed(33))
        got = store.chunks.agg(F.count("*"), F.count_distinct("fp"), F.count_if(chunking.fingerprint(F.col("data")) != F.col("fp"))).first()
        want = store.recipes.agg(F.count_distinct("fp")).first()[0]
        assert tuple(got) == (want, want, 0) and want < 20_000 < store.recipes.count()
        plan = store.chunks._jdf.queryExecution().executedPlan().toString()
        assert ("hashpartitioning" in plan) == (maps == 0)
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
