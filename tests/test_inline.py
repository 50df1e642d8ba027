"""Stores whose chunks are inline: every search against a plain loop, and nothing staged or shuffled."""

import os
import random

import pyarrow as pa
import pytest

from tests.test_search import files_of, occurrences, rows_of
from twinscan.functions.automaton import Matcher
from twinscan.functions.dictionary import Dictionary
from twinscan.functions.seams import Cells
from twinscan.operators import baselines, chunking, inline, options
from twinscan.plans import lineage
from twinscan.plans.queries import QUERIES
from twinscan.plans.search import two_pass_search
from twinscan.sources import store as sources
from twinscan.sources.store import ingest, restore

WORD = b"abcdefghijklmnopqrstuvwxyz"


def datas(seed=9):
    rng = random.Random(seed)
    texts = [b"xx" + WORD + b"yy", WORD[:20], WORD * 2, b"", b"..." + WORD[3:9] + b"..", b"aaaaaaaa", "ciónas ciónas".encode()]
    return texts + [bytes(rng.choice(b"abc") for _ in range(rng.randrange(200))) for _ in range(12)]


def all_of(texts, words):
    return sorted((f, k, o) for f, d in enumerate(texts) for k, w in enumerate(words.keywords) for o in occurrences(d, w))


def staged_folders(spark):
    return {x for x in os.listdir(lineage.shared_folder(spark).removeprefix("file:")) if x.startswith("staged-")}


def exchanges(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange")


def stores(spark, texts, sizes=(1, 3, 8, 20)):
    for size in sizes:
        yield size, ingest(files_of(spark, texts), chunking.Fixed(size))


def test_walk(spark):
    """The walk carries over chunks of any size without staging, joining or shuffling the references."""
    texts = datas()
    words = Dictionary.of(WORD, "defghi", "bca", "a", "aba", "ciónas")
    before = staged_folders(spark)
    for size, store in stores(spark, texts):
        assert store.inline is not None, size
        for engine in ("automaton", "find"):
            found = baselines.recipe_walk_search(store, words, carry="full", engine=engine)
            assert rows_of(found) == all_of(texts, words)
            assert exchanges(found) == 0
        # carrying one chunk finds what the walk over the recipes themselves finds
        plain = ingest(files_of(spark, texts), lambda f: chunking.chunk_fixed(f, size))  # noqa: B023
        before |= staged_folders(spark)
        assert rows_of(baselines.recipe_walk_search(store, words)) == rows_of(baselines.recipe_walk_search(plain, words))
        assert staged_folders(spark) == before
    with pytest.raises(ValueError):
        baselines.recipe_walk_search(store, words, carry="none")


def test_same_store(spark):
    """Chunks, recipes and restored files are those of a store that was staged; longer chunks aren't inline."""
    texts = datas()
    a, b = ingest(files_of(spark, texts), chunking.Fixed(6), container=32), ingest(files_of(spark, texts), lambda f: chunking.chunk_fixed(f, 6), container=32)
    for x, y in ((a.chunks, b.chunks), (a.recipes, b.recipes), (restore(a), restore(b))):
        assert x.columns == y.columns
        assert x.count() == y.count() and x.exceptAll(y).isEmpty()
    assert ingest(files_of(spark, texts), chunking.Fixed(21)).inline is None
    assert chunking.Fixed(4).ends(b"123456789").tolist() == [4, 8, 9] and chunking.Fixed(4).ends(b"1234").tolist() == [4]


def test_two_passes(spark):
    """Every mode of the two passes, and what is built on them, as a plain loop has it; nothing is staged, only names of files are shuffled."""
    texts = datas()
    words = Dictionary.of(WORD, "defghi", "bca", "a", "aba", "ciónas")
    want = all_of(texts, words)
    before = staged_folders(spark)
    for size, store in stores(spark, texts, (1, 3, 8)):
        found = two_pass_search(store, words, spanning=True)
        assert rows_of(found) == want
        assert exchanges(found) == 0
        files = two_pass_search(store, words, mode="files", spanning=True).collect()
        assert sorted((r.file_id, r.kw_id) for r in files) == sorted({(f, k) for f, k, _ in want})
        inside = two_pass_search(store, words, mode="in_chunk", where="file_id <> 7")
        assert rows_of(inside) == [(f, k, o) for f, k, o in want if f != 7 and o // size == (o + len(words.keywords[k]) - 1) // size]
    assert staged_folders(spark) == before
    # each match is told apart as the joins over recipes do
    plain = ingest(files_of(spark, texts), lambda f: chunking.chunk_fixed(f, 8)).kept()
    for tiny in (0, 1, 2):
        a, b = (two_pass_search(s, words, spanning=True, tiny=tiny).select("file_id", "kw_id", "offset", "via") for s in (store, plain))
        assert sorted(a.collect()) == sorted(b.collect())


def test_parts_of_long_files():
    """Files that are longer than a step go in parts; matches over their borders are found once."""
    for seed in range(40):
        rng = random.Random(seed)
        texts = [bytes(rng.choice(b"ab" + b"c" * (seed % 2)) for _ in range(rng.randrange(120))) for _ in range(8)]
        words = Dictionary.of(*{bytes(rng.choice(b"abc"[: 2 + seed % 2]) for _ in range(rng.randrange(1, 14))) for _ in range(6)})
        batch = pa.RecordBatch.from_arrays([pa.array([0] * 8), pa.array(range(8)), pa.array(texts, pa.binary())], ["backup_id", "file_id", "data"])
        for size in (1, 3, 8):
            for most in (20, 60):
                got = []
                for step in inline.steps(iter([batch]), chunking.Fixed(size), words.longest, most):
                    part, kw, offset, _ = inline.found_in(step, Matcher(words), Cells(words.keywords), tiny=seed % 3, spanning=True, mode="matches")
                    got += [(step[p][1], k, o) for p, k, o in zip(part.tolist(), kw.tolist(), offset.tolist())]
                assert sorted(got) == all_of(texts, words), (seed, size, most)


def test_regex(spark, monkeypatch):
    """Candidates of a regular expression are restored from their inline chunks, few or many, and nothing is staged."""
    texts = datas() + [WORD + b"wxyzabc" + WORD]
    before = staged_folders(spark)
    for size, store in stores(spark, texts, (1, 8)):
        for places in (300_000, 0):
            monkeypatch.setattr(sources, "PLACES", places)
            found = options.search_regex(store, r"(zz)?wxyz(abc)?")
            assert sorted((r.file_id, r.n) for r in found.collect()) == [(0, 1), (2, 2), (len(texts) - 1, 3)]
            assert "sha1" not in found._jdf.queryExecution().executedPlan().toString()
    assert staged_folders(spark) == before


def test_boolean(spark):
    """Boolean terms over inline chunks, against a plain loop; nothing is staged and no reference is shuffled."""
    texts = datas()
    before = staged_folders(spark)
    for size, store in stores(spark, texts, (3, 8)):
        found = options.search_bool(store, all_of=["a"], any_of=["ab", "defghi"], none_of=["bca", "xx" + WORD.decode()])
        want = [f for f, d in enumerate(texts) if b"a" in d and (b"ab" in d or b"defghi" in d) and b"bca" not in d and b"xx" + WORD not in d]
        assert want and sorted(r.file_id for r in found.collect()) == want, size
        assert "posexplode" not in found._jdf.queryExecution().executedPlan().toString()
    assert staged_folders(spark) == before


def shuffled(node):
    """The columns of each exchange below a node of a plan."""
    kids = node.children()
    own = [{c.split("#")[0] for c in node.output().mkString(" ").split()}] if node.nodeName() == "Exchange" else []
    return own + [x for i in range(kids.length()) for x in shuffled(kids.apply(i))]


def test_boolean_query(spark, sf_dir):
    """The query writes none of its 8-byte chunks: nothing is staged, and what is shuffled are names of files and terms found, a row per file."""
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").collect()}
    want = sorted(i for i, t in texts.items() if "the" in t and ("thanedble" in t or "estion" in t) and "thatin" not in t)
    before = staged_folders(spark)
    found = QUERIES["search_boolean_spanning"](spark, sf_dir)
    assert staged_folders(spark) == before
    columns = shuffled(found._jdf.queryExecution().executedPlan().initialPlan())
    assert columns and all({"backup_id", "file_id"} <= c and not c & {"data", "fp", "seq", "start", "offset"} for c in columns), columns
    assert want and sorted(r.file_id for r in found.collect()) == want
    assert staged_folders(spark) == before
