"""The two passes against a plain loop over the bytes, on worked examples, edge cases and random data."""

import random

import pytest
from pyspark.sql import functions as F

from twinscan.functions.automaton import Automaton, Matcher
from twinscan.functions.dictionary import Dictionary
from twinscan.functions.seams import cells, seams_of
from twinscan.operators import attribution, baselines, chunking, measures, options, scan, tiers, wordtable
from twinscan.plans.lineage import running_totals
from twinscan.plans.queries import QUERIES, example_files
from twinscan.plans.search import two_pass_search
from twinscan.sources import corpus
from twinscan.sources.store import DedupStore, build_recipes, dedup_chunks, ingest, open_store, restore, write_store


def occurrences(data: bytes, word: bytes):
    return [i for i in range(len(data) - len(word) + 1) if data[i : i + len(word)] == word]


def files_of(spark, datas):
    return corpus.as_files(spark.createDataFrame([(i, bytearray(d)) for i, d in enumerate(datas)], "id long, d binary"), F.col("id"), F.col("d"))


def store_of(spark, pieces):
    """A store whose files have the given chunks."""
    rows = [(0, f, s, sum(map(len, p[:s])), len(c), bytearray(c)) for f, p in enumerate(pieces) for s, c in enumerate(p)]
    cut = spark.createDataFrame(rows, chunking.SCHEMA).withColumn("fp", chunking.fingerprint(F.col("data")))
    chunks = dedup_chunks(cut).select("fp", "len", "data", F.lit(0).alias("container_id"), F.lit(0).alias("slot"), F.lit(0).alias("container_off"))
    return DedupStore(chunks, build_recipes(cut), files_of(spark, [b"".join(p) for p in pieces]).drop("data"))


def rows_of(matches):
    return sorted((r.file_id, r.kw_id, r.offset) for r in matches.collect())


CASES = [
    ([b"xxAA", b"AAxx"], "AAA", [2, 3]),
    ([b"AAA", b"Axxx"], "AAA", [0, 1]),
    ([b"xABAB", b"ABxx"], "ABAB", [1, 3]),
    ([b"xDED", b"EDUPx"], "DEDUP", [3]),
    ([b"xxxD", b"EDUP"], "DEDUP", [3]),
    ([b"DEDU", b"Pxxx"], "DEDUP", [0]),
    ([b"DEDU", b"PDEDUP"], "DEDUP", [0, 5]),
    ([b"xU", b"Px"], "UP", [1]),
    ([b"U", b"U"], "U", [0, 1]),
    ([b"AB", b"AB", b"AB"], "BA", [1, 3]),
    ([b"\x00\xff", b"\xfe\x00"], b"\xff\xfe", [1]),
    ([b"a" * 300], "a", list(range(300))),
]


def test_edge_cases(spark):
    """Each case is a file and a keyword; all keywords are searched at once and file by file compared."""
    words = Dictionary(tuple(dict.fromkeys(w.encode() if isinstance(w, str) else w for _, w, _ in CASES)))
    store = store_of(spark, [p for p, _, _ in CASES] + [[b"DED"], [b"UP"], [b""], [b"xD", b"EDU", b"Px"]]).kept()
    for engine, tiny, strategy in (("automaton", 1, "join"), ("lockstep", 0, "window"), ("find", 2, "pairs")):
        got = rows_of(two_pass_search(store, words, engine=engine, tiny=tiny, strategy=strategy))
        for f, (_, w, want) in enumerate(CASES):
            k = words.keywords.index(w.encode() if isinstance(w, str) else w)
            assert [o for i, j, o in got if i == f and j == k] == want, (w, engine)
        assert not [r for r in got if r[0] >= len(CASES) and words.keywords[r[1]] == b"DEDUP"]  # over file borders, or three chunks
    spanning = rows_of(two_pass_search(store, words, spanning=True))
    assert (len(CASES) + 3, words.keywords.index(b"DEDUP"), 1) in spanning


def test_random_chunkings(spark):
    """Two-pass = walk = file scan, whatever the chunks; spanning covers short ones."""
    rng = random.Random(5)
    pieces = [[bytes(rng.choice(b"ab") for _ in range(rng.randrange(1, 6))) for _ in range(rng.randrange(1, 9))] for _ in range(120)]
    words = Dictionary.of("ab", "aba", "abab", "bba", "aabba", "babab")
    want = sorted((f, k, o) for f, p in enumerate(pieces) for k, w in enumerate(words.keywords) for o in occurrences(b"".join(p), w))
    store = store_of(spark, pieces).kept()
    assert rows_of(two_pass_search(store, words, spanning=True)) == want
    assert rows_of(baselines.recipe_walk_search(store, words, carry="full")) == want
    assert rows_of(baselines.recipe_walk_search(store, words, carry="full", engine="find")) == want
    assert rows_of(baselines.file_scan_search(files_of(spark, [b"".join(p) for p in pieces]), words)) == want
    # without spanning: what lies in two chunks at most
    bounds = [[sum(map(len, p[:i])) for i in range(len(p) + 1)] for p in pieces]
    two = [(f, k, o) for f, k, o in want if sum(o < b < o + len(words.keywords[k]) for b in bounds[f]) <= 1]
    for tiny in (0, 1, 2):
        assert rows_of(two_pass_search(store, words, tiny=tiny)) == two


def test_worked_example(spark):
    store = ingest(example_files(spark), lambda f: chunking.chunk_fixed(f, 5), container=10).kept()
    one = Dictionary.of("DEDUP")
    assert rows_of(two_pass_search(store, one)) == [(1, 0, 0), (4, 0, 2)]
    text = {bytes(r.fp): bytes(r.data) for r in store.chunks.collect()}
    r = scan.scan_pass(store.chunks, one)
    hits = {text[bytes(h.fp)]: (h.lpre, h.lsuf, h.n_exact, h.first_off) for h in r.chunk_hits.collect()}
    assert hits == {b"DEDUP": (0, 0, 1, 0), b"XXDED": (3, 0, 0, None), b"UPXXX": (0, 2, 0, None)}
    assert [(text[bytes(e.fp)], e.lpre, e.lsuf) for e in r.edge_hits.collect()] == [(b"PXXXX", 0, 1)]
    assert r.hit_lists.count() == 0
    both = scan.combined(scan.scan_pass(store.chunks, Dictionary.of("DEDUP", "UP")))
    hits = {text[bytes(h.fp)]: [tuple(x) for x in h.hits] for h in both.collect()}
    assert hits[b"UPXXX"] == [(0, 0, 2, 0, None), (1, 0, 0, 1, 0)]
    reads = {r.algorithm: (r.chunks, r.containers) for r in measures.read_counts(store).collect()}
    assert reads["walk"][0] == 8 and reads["two_pass"] == (4, 2)
    assert cells(b"DEDUP") == {(1, 4): [0], (2, 3): [0], (3, 2): [0], (4, 1): [0], (3, 4): [2]}


def test_automaton():
    a = Automaton((b"DEDUP", b"UP"))
    name = {0: b""}
    for s in range(len(a.goto)):
        for b in range(256):
            t = int(a.goto[s, a.column[b]])
            if a.depth[t] == a.depth[s] + 1:
                name[t] = name[s] + bytes([b])
    state = {v: k for k, v in name.items()}
    assert a.goto[state[b"DED"], a.column[ord("E")]] == state[b"DE"]
    assert sorted(a.ending(state[b"DEDUP"])) == [0, 1]
    assert dict(a.partials(state[b"DEDU"])) == {0: 4, 1: 1}
    assert dict(Automaton((b"PUDED", b"PU")).partials(2)) == {0: 2}


def test_matchers_agree_with_a_loop():
    rng = random.Random(2)
    for _ in range(150):
        words = Dictionary(tuple({bytes(rng.choice(b"ab") for _ in range(rng.randrange(1, 5))) for _ in range(3)}))
        strings = [bytes(rng.choice(b"abc") for _ in range(rng.randrange(0, 14))) for _ in range(5)]
        a, b = Matcher(words, True).records(strings), Matcher(words).records(strings)
        assert a == b
        for i, s in enumerate(strings):
            for k, w in enumerate(words.keywords):
                pre = max([0, *(n for n in range(1, len(w)) if s.endswith(w[:n]))])
                suf = max([0, *(n for n in range(1, len(w)) if s.startswith(w[-n:]))])
                assert a.get((i, k), [0, 0, []]) == [pre, suf, occurrences(s, w)]


def test_large_dictionaries_are_matched_by_tables(monkeypatch):
    """Beyond the bound on an automaton's arrays the same records come from tables of pieces."""
    from twinscan.functions import automaton

    rng = random.Random(22)
    words = Dictionary(tuple({bytes(rng.choice(b"abc") for _ in range(rng.randrange(1, 7))) for _ in range(40)}))
    strings = [bytes(rng.choice(b"abcd") for _ in range(rng.randrange(0, 40))) for _ in range(60)]
    want = Matcher(words).records(strings)
    monkeypatch.setattr(automaton, "DENSE", 10)
    for lockstep in (False, True):
        m = Matcher(words, lockstep)
        assert m.large and not hasattr(m, "forward") and m.records(strings) == want


def test_seam_cells_by_force():
    rng = random.Random(3)
    for _ in range(300):
        w = bytes(rng.choice(b"ab") for _ in range(rng.randrange(2, 8)))
        table = cells(w)
        for i in range(1, len(w)):
            for j in range(1, len(w)):
                assert table.get((i, j), []) == occurrences(w[:i] + w[-j:], w)


def test_chunkers_cover_files(spark):
    rng = random.Random(4)
    datas = [b"", b"x", b"line\n\nline two\nend", bytes(rng.randrange(256) for _ in range(20_000)), b"\n" * 50, b"a" * 70_000]
    files = files_of(spark, datas)
    for cut in (chunking.chunk_fixed(files, 7), chunking.chunk_content_defined(files, 512), chunking.chunk_delimited(files)):
        rows = sorted((r.file_id, r.seq, r.start, r.len, bytes(r.data)) for r in cut.collect())
        for f, d in enumerate(datas):
            own = [r for r in rows if r[0] == f]
            assert b"".join(r[4] for r in own) == d and [r[1] for r in own] == list(range(len(own)))
            assert all(d[r[2] : r[2] + r[3]] == r[4] and 0 < r[3] <= chunking.LONGEST_CHUNK for r in own)


def test_content_defined_cuts_survive_an_insertion(spark):
    rng = random.Random(6)
    data = bytes(rng.randrange(256) for _ in range(60_000))
    files = files_of(spark, [data, data[:30_000] + b"inserted" + data[30_000:]])
    stats = lambda c: measures.dedup_stats(ingest(files, c)).first().ratio
    assert stats(lambda f: chunking.chunk_content_defined(f, 512)) < 0.6 < 0.7 < stats(lambda f: chunking.chunk_fixed(f, 512))


def test_store_round_trip(spark, tmp_path):
    datas = [b"hello world, hello", b"", b"hello world, bye", bytes(range(256)) * 3]
    files = files_of(spark, datas)
    store = ingest(files, lambda f: chunking.chunk_fixed(f, 6), container=32).kept()
    write_store(store, str(tmp_path / "s"))
    back = open_store(spark, str(tmp_path / "s"))
    assert {r.file_id: bytes(r.data) for r in restore(back).collect()} == {i: d for i, d in enumerate(datas) if d}
    assert rows_of(two_pass_search(back, Dictionary.of("world"))) == [(0, 0, 6), (2, 0, 6)]
    records = scan.scan_pass(back.chunks, Dictionary.of("world"))
    scan.write_records(records, str(tmp_path / "r"), 2)
    assert spark.read.parquet(str(tmp_path / "r/chunk_hits")).count() == records.chunk_hits.count()
    boxes = store.chunks.groupBy("container_id").agg(F.sum("len").alias("n"), F.max("slot").alias("s"), F.count("*").alias("c")).collect()
    assert all(b.s + 1 == b.c for b in boxes) and all(b.n <= 32 + 6 for b in boxes)


def test_second_version(spark):
    first, second = [b"aaaaaabbbbbb", b"cccccc"], [b"aaaaaaDDDDDD", b"cccccc"]
    cut = lambda f: chunking.chunk_fixed(f, 6)
    one = ingest(files_of(spark, first), cut, container=12).kept()
    later = files_of(spark, second).withColumn("backup_id", F.lit(1).cast("long"))
    two = ingest(later, cut, one, container=12).kept()
    stats = measures.dedup_stats(two).first()
    assert (stats.n_refs, stats.n_chunks, stats.logical, stats.physical) == (6, 4, 36, 24)
    assert rows_of(two_pass_search(two, Dictionary.of("aD"))) == [(0, 0, 5)]


def test_records_do_not_grow_with_references(spark):
    data = b"the quick brown fox thatin the end "
    once, often = (ingest(files_of(spark, [data] * n), lambda f: chunking.chunk_fixed(f, 8)).kept() for n in (1, 20))
    words = Dictionary.of("thatin", "the")
    a, b = (measures.record_counts(scan.scan_pass(s.chunks, words)).orderBy("kind").collect() for s in (once, often))
    assert a == b
    assert len(rows_of(two_pass_search(often, words))) == 20 * len(rows_of(two_pass_search(once, words)))
    read = {r.algorithm: r.bytes for r in measures.bytes_read(often).collect()}
    assert read["walk"] == 20 * read["two_pass"]


def test_only_longest_partials_lose_nothing(spark):
    store = store_of(spark, [[b"xxABAB", b"ABxx"]]).kept()
    words = Dictionary.of("ABAB")
    every = scan.scan_all_partials(store.chunks, words)
    kept = scan.scan(store.chunks, words)
    assert every.count() > kept.where("lpre > 0").count() + kept.where("lsuf > 0").count() - 1
    assert rows_of(two_pass_search(store, words)) == [(0, 0, 2), (0, 0, 4)]


def test_needed_literals():
    """Only what every match holds: checked against the matches of each pattern in all short strings."""
    import itertools
    import re

    for pattern, want in [("abc{0,2}d", "ab"), ("(ab)?c", "c"), ("x{1000}y", "x"), (r"Version [0-9]\.[0-9]", "Version "), ("(?:ab)+c", "ab"), ("a(bc)d", "abcd"), ("ab*", "a"), ("^abc$", "abc")]:
        assert options.needed_literal(pattern) == want, pattern
    for pattern in ("a|b", "(ab)?", "[ab]", "(?i)abc", "a{0,3}", "(", r"\p{L}x", "[a[bc]]d"):
        with pytest.raises(ValueError):
            options.needed_literal(pattern)
    texts = ["".join(t) for n in range(7) for t in itertools.product("abc", repeat=n)]
    for pattern in ("ab?c", "a(b|c)+c", "(ab){2}c?", "b+a", "(a|)bc", "c(?:ab)*a", "a(?=b)bc", "(?:a?b){2,3}"):
        literal = options.needed_literal(pattern)
        assert all(literal in m[0] for t in texts for m in re.finditer(pattern, t)), pattern
    assert options.byte_pattern("é+[a-z]") == "(?:Ã©)+[a-z]"


def test_short_chunks(spark):
    """Keywords over many chunks of a byte or a few, in every mode and search."""
    rng = random.Random(9)
    word = b"abcdefghijklmnopqrstuvwxyz"
    texts = [b"xx" + word + b"yy", word[:20], word * 2, b"..." + word[3:9] + b"..", bytes(rng.choice(b"abc") for _ in range(60))]
    words = Dictionary.of(word, "defghi", "bca")
    want = sorted((f, k, o) for f, d in enumerate(texts) for k, w in enumerate(words.keywords) for o in occurrences(d, w))
    files = sorted({(f, k) for f, k, _ in want})
    for size in (1, 3):
        store = ingest(files_of(spark, texts), lambda f: chunking.chunk_fixed(f, size)).kept()  # noqa: B023
        assert rows_of(baselines.recipe_walk_search(store, words, carry="full")) == want
        assert rows_of(two_pass_search(store, words, spanning=True)) == want
        got = two_pass_search(store, words, mode="files", spanning=True).collect()
        assert sorted((r.file_id, r.kw_id) for r in got) == files
        assert [r.file_id for r in options.search_bool(store, all_of=["defghi"], none_of=["xx" + word.decode()]).orderBy("file_id").collect()] == [1, 2, 3]
        found = options.search_regex(store, r"(zz)?wxyz(abc)?").orderBy("file_id").collect()
        assert [(r.file_id, r.n) for r in found] == [(0, 1), (2, 2)]


def test_class_patterns(spark):
    """Places that stand for sets of bytes, over chunks of any size, against a regular expression."""
    import re

    rng = random.Random(10)
    texts = [bytes(rng.choice(b"a1b22.x") for _ in range(rng.randrange(0, 90))) for _ in range(25)]
    for size in (1, 2, 5, 40):
        store = ingest(files_of(spark, texts), lambda f: chunking.chunk_fixed(f, size)).kept()  # noqa: B023
        for pattern, plain in ((r"\a\d", rb"[a-zA-Z][0-9]"), (r"\d\d.\a\d", rb"[0-9][0-9]\.[a-zA-Z][0-9]"), (r"\a" + r"\d" * 70, rb"[a-zA-Z]" + rb"[0-9]" * 70), (r"2\p", rb"2[!-/:-@\[-`{-~]")):
            want = sorted((f, m.start()) for f, d in enumerate(texts) for m in re.finditer(b"(?=" + plain + b")", d))
            assert sorted((r.file_id, r.offset) for r in options.search_class(store, pattern).collect()) == want, (size, pattern)
    long = ingest(files_of(spark, [b"a" + b"12" * 35 + b"b"]), lambda f: chunking.chunk_fixed(f, 7)).kept()
    assert [(r.file_id, r.offset) for r in options.search_class(long, r"\a" + r"\d" * 70).collect()] == [(0, 0)]


def test_plans(spark):
    """The scan pass has no exchange, and data is in no plan behind it."""
    store = ingest(example_files(spark), lambda f: chunking.chunk_fixed(f, 5)).kept()
    words = Dictionary.of("DEDUP", "UP")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    for engine in ("automaton", "find"):
        assert "Exchange" not in plan(scan.scan(store.chunks, words, engine))
    records = scan.scan_pass(store.chunks, words)
    logical = plan(attribution.attribute(store, records, words))
    assert "data#" not in logical and "BroadcastHashJoin" in logical


def test_dictionaries(spark):
    for bad in ((), (b"",), (b"a", b"a")):
        with pytest.raises(ValueError):
            Dictionary(bad)
    df = spark.createDataFrame([("b",), ("a",), (None,), ("",), ("a",)], "w string")
    assert Dictionary.from_df(df, "w").keywords == (b"a", b"b")
    assert scan.choose("auto", Dictionary.of("a")) == "find" and scan.choose("auto", Dictionary.of(*"abcdefgh")) == "automaton"


def test_options(spark):
    store = ingest(files_of(spark, [b"alpha beta gamma", b"gamma beta alpha", b"Version 1.2 alpha", b"beta"]), lambda f: chunking.chunk_fixed(f, 4)).kept()
    assert [(r.file_id, r.offset) for r in options.search_glob(store, "alpha*gamma", spanning=True).collect()] == [(0, 0)]
    assert [(r.file_id, r.offset) for r in options.search_class(store, r"n \d.\d").collect()] == [(2, 6)]
    assert [r.file_id for r in options.search_bool(store, all_of=["beta"], none_of=["lpha"]).collect()] == [3]
    found = two_pass_search(store, Dictionary.of("beta"), spanning=True)
    snippets = {r.file_id: bytes(r.snippet) for r in options.with_context(found, store, 4, 3, 2).collect()}
    assert snippets == {0: b"ha beta g", 1: b"ma beta a", 3: b"beta"}


def test_corpora(spark, tmp_path):
    (tmp_path / "d").mkdir()
    (tmp_path / "a.txt").write_bytes(b"needle here")
    (tmp_path / "d" / "b.txt").write_bytes(b"no")
    (tmp_path / "d" / "c.bin").write_bytes(b"needle")
    files = corpus.from_files(spark, str(tmp_path), glob="*.txt")
    assert files.count() == 2
    store = ingest(files, lambda f: chunking.chunk_fixed(f, 4))
    assert two_pass_search(store, Dictionary.of("needle")).count() == 1
    merged = corpus.merge_files(files_of(spark, [b"DED", b"UP"]), ["backup_id"])
    assert rows_of(two_pass_search(ingest(merged, lambda f: chunking.chunk_fixed(f, 3)), Dictionary.of("DEDUP"))) == [(0, 0, 0)]


def test_tiers(spark):
    counts = spark.createDataFrame([(w, 10) for w in ("eaten", "tower", "quiz", "zebra", "apple", "extra")], "word string, n long")
    letters = spark.createDataFrame([("e", 50, 60), ("t", 40, 30), ("a", 20, 20), ("z", 1, 1), ("q", 0, 0)], "letter string, ends long, starts long")
    made = tiers.build_tiers(counts, letters, 2, 5, 20)
    assert set(made) == {"low", "med", "high"} and b"quiz" in made["low"].keywords and b"eaten" not in made["low"].keywords
    lines = tiers.line_keywords(spark.createDataFrame([("short\na line of some length\n",)], "t string"), "t")
    assert [r.kw for r in lines.collect()] == ["a line of some length"]


def test_lru(spark):
    store = ingest(example_files(spark), lambda f: chunking.chunk_fixed(f, 5), container=10).kept()
    assert measures.container_reads_with_cache(store, 2).first().reads == 2
    assert measures.container_reads_with_cache(store, 1).first().reads >= 4


def test_sql_face(spark):
    from twinscan.functions import sql

    datas = [b"xxDEDUP UP DEDUPDEDUP", b"DEDEDUP", b"UUPP"]
    store = ingest(files_of(spark, datas), lambda f: chunking.chunk_fixed(f, 5)).kept()
    words = Dictionary.of("DEDUP", "UP P")
    records = scan.scan_pass(store.chunks, words)
    sql.register(spark, store, records, words)
    want = rows_of(two_pass_search(store, words))
    assert rows_of(spark.sql(sql.MATCHES_SQL)) == want and want
    files_of(spark, datas).createOrReplaceTempView("raw_files")
    rows = spark.sql("SELECT file_id, m.* FROM raw_files, LATERAL keyword_matches(data, array('UP', 'DEDUP')) m").collect()
    assert sorted((r.file_id, r.keyword, r.at) for r in rows) == sorted((f, w, o) for f, d in enumerate(datas) for w in ("UP", "DEDUP") for o in occurrences(d, w.encode()))
    found = files_of(spark, datas).select("file_id", sql.kw_scan(words)("data").alias("m")).collect()
    assert sorted((r.file_id, x.kw_id, x.offset) for r in found for x in r.m) == sorted((f, k, o) for f, d in enumerate(datas) for k, w in enumerate(words.keywords) for o in occurrences(d, w))
    maps = sql.keyword_bitmaps(two_pass_search(store, words)).select("file_id", F.bitmap_count("keywords").alias("n")).collect()
    assert {r.file_id: r.n for r in maps} == {f: len({k for i, k, _ in want if i == f}) for f in {r[0] for r in want}}


def plan_of(df):
    df.collect()
    return df._jdf.queryExecution().executedPlan().toString()


def test_shuffled_and_broadcast_records_agree(spark, sf_dir, monkeypatch):
    """Records beyond the broadcast bound are shuffled; the matches stay the same."""
    from twinscan.operators import scan
    from twinscan.plans import queries as q

    words = Dictionary.of(*q.WORDS)
    store = q.document_store(spark, sf_dir, 256).kept()
    near = two_pass_search(store, words)
    plan = plan_of(near)
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.autoBroadcastJoinThreshold", "-1")
    monkeypatch.setattr(scan, "BROADCAST_BYTES", 0)
    monkeypatch.setattr(attribution, "ATTEMPTS", 0)
    try:
        for spanning in (False, True):
            far = two_pass_search(store, words, spanning=spanning)
            records = scan.scan_pass(store.chunks, words)
            rows = store.recipes.join(records.side(records.chunk_hits), "fp")
            assert not records.small and "SortMergeJoin" in plan_of(rows) and "BroadcastHashJoin" not in plan_of(rows)
            assert rows_of(near) == rows_of(far)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        spark.conf.unset("spark.sql.adaptive.autoBroadcastJoinThreshold")


def test_one_pass_over_the_recipes(spark, sf_dir):
    """Attribution reads recipes once and shuffles nothing while records are few; ingest cuts once and sorts no bytes."""
    from twinscan.plans import queries as q

    words = Dictionary.of("que")
    store = q.document_store(spark, sf_dir, 256)
    plan = plan_of(two_pass_search(store, words))
    assert plan[: plan.find("Initial Plan")].count("prev_fp#") and plan[: plan.find("== Initial Plan")].count("FileScan parquet") == 1
    assert "Exchange hashpartitioning" not in plan
    chunks = plan_of(store.chunks)
    assert "SortAggregate" not in chunks and "Exchange hashpartitioning" not in chunks and "MapInArrow" not in chunks


def test_stores_that_are_bucketed(spark, sf_dir, tmp_path):
    """Recipes and records in equal buckets are joined without a shuffle; the edge store is read from disk."""
    from twinscan.plans import queries as q

    words = Dictionary.of(*q.WORDS)
    store = q.document_store(spark, sf_dir, 256)
    want = rows_of(two_pass_search(store, words))
    write_store(store, str(tmp_path / "s"), buckets=4, name="bucketed")
    scan.write_records(scan.scan_pass(store.chunks, words), str(tmp_path / "r"), buckets=4, name="bucketed")
    back, records = open_store(spark, str(tmp_path / "s"), "bucketed"), scan.open_records(spark, "", name="bucketed")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        rows = back.recipes.join(records.chunk_hits, "fp")
        plan = plan_of(rows)
        assert "SortMergeJoin" in plan and "Exchange" not in plan
        assert rows_of(attribution.attribute(back, records, words)) == want
        ask = plan_of(attribution.edges(attribution.with_hits(back.recipes, records), records, "left"))
        assert "edge_hits" in ask and "BroadcastExchange" in ask  # the few attempts are broadcast, not the store
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        for kind in ("recipes", *scan.STORES):
            spark.sql(f"DROP TABLE IF EXISTS bucketed_{kind}")


def test_seam_tables_are_bounded(spark):
    """1,024 equal bytes have about 1.8e8 offsets in their cells: they are counted, never listed."""
    from twinscan.functions import seams

    for word in (b"abab", b"aaaa", b"abcab", b"x"):
        assert seams.offsets_in_cells(word) == sum(map(len, cells(word).values()))
        one = seams.Cells((word,))
        assert all(one.get(0, i, j) == o for (i, j), o in cells(word).items())
    same = Dictionary.of(b"a" * 1024)
    assert seams.seam_size(same) > 10**8
    with pytest.raises(ValueError):
        seams.seam_rows(same)
    store = ingest(files_of(spark, [b"b" + b"a" * 3000 + b"b"]), lambda f: chunking.chunk_fixed(f, 1100)).kept()
    assert rows_of(two_pass_search(store, same)) == [(0, 0, o) for o in range(1, 3001 - 1023)]
    assert rows_of(two_pass_search(store, same, strategy="fold")) == rows_of(two_pass_search(store, same))


def test_many_keywords(spark):
    """5,000 keywords: no literal per keyword in a plan."""
    rng = random.Random(12)
    letters = "abcdefghij"
    words = Dictionary(tuple(dict.fromkeys("".join(rng.choices(letters, k=rng.randrange(4, 9))).encode() for _ in range(5200)))[:5000])
    texts = ["".join(rng.choices(letters, k=400)).encode() + b"".join(rng.sample(words.keywords, 20)) for _ in range(20)]
    store = ingest(files_of(spark, texts), lambda f: chunking.chunk_fixed(f, 64)).kept()
    found = two_pass_search(store, words)
    want = sorted((f, k, o) for f, d in enumerate(texts) for k, w in enumerate(words.keywords) if w in d for o in occurrences(d, w))
    assert rows_of(found) == want
    assert len(found._jdf.queryExecution().optimizedPlan().toString()) < 100_000


def test_a_large_file(spark):
    """200 MB in one file: hashed and cut a segment at a time, and found again."""
    line = F.sha2(F.col("id").cast("string"), 512)
    data = F.encode(F.concat(F.repeat(F.concat(line, F.lit("\n")), 1_600_000), F.lit("needle here")), "UTF-8")
    files = corpus.as_files(spark.range(1), F.col("id"), data)
    store = ingest(files, lambda f: chunking.chunk_content_defined(f, 8192))
    stats = measures.dedup_stats(store).first()
    assert stats.logical == 1_600_000 * 129 + 11 and stats.ratio < 0.05
    assert rows_of(two_pass_search(store, Dictionary.of("\nneedle h"))) == [(0, 0, 1_600_000 * 129 - 1)]


def test_segments_change_no_cut(spark, monkeypatch):
    rng = random.Random(13)
    data = bytes(rng.randrange(256) for _ in range(30_000))
    whole = chunking.segments(data, lambda code: (chunking.gear(code) < 1 << 23).nonzero()[0], 31).tolist()
    monkeypatch.setattr(chunking, "SEGMENT", 997)
    assert chunking.segments(data, lambda code: (chunking.gear(code) < 1 << 23).nonzero()[0], 31).tolist() == whole and len(whole) > 20


def test_batches_of_bytes():
    import pyarrow as pa

    from twinscan.functions.batches import by_bytes

    rows = [b"x" * n for n in (5, 0, 7, 30, 2, 2, 2, 11)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(8)), pa.array(rows)], ["i", "d"])
    parts = list(by_bytes([batch.slice(1), batch.slice(0, 0)], 1, 10))
    assert [b.column(1).to_pylist() for b in parts] == [rows[1:3], rows[3:4], rows[4:7], rows[7:]]


def test_sinks(spark, tmp_path):
    from twinscan.sources import sinks

    rows = spark.createDataFrame([(0, 1, 'a "quoted", word', 5, "exact"), (1, 2, "line\nend", 7, "seam")], "backup_id long, file_id long, kw string, offset long, via string")
    for fmt in ("parquet", "orc", "json"):
        sinks.write_matches(rows, str(tmp_path / fmt), fmt)
        assert sorted(map(tuple, sinks.read_matches(spark, str(tmp_path / fmt), fmt).select(*rows.columns).collect())) == sorted(map(tuple, rows.collect()))
    sinks.write_matches(rows, None, "noop")
    with pytest.raises(ValueError):
        sinks.write_matches(rows, str(tmp_path / "x"), "docx")


def test_overhead_is_measured_without_input(spark, sf_dir):
    from twinscan.plans import queries as q

    got = measures.processing_overhead(q.document_store(spark, sf_dir, 1024), Dictionary.of("thatin", "que"), samples=2, size=100_000, runs=3)
    assert got["plain"] > 0 and got["with_partials"] > 0 and got["mb"] > 0.19


def test_shared_folder(spark):
    """Outside a local session a checkpoint folder has to be named; what a session wrote can be deleted."""
    from twinscan.plans import lineage

    class Far:
        class sparkContext:  # noqa: N801
            master = "spark://host:7077"

            class _jsc:  # noqa: N801
                @staticmethod
                def sc():
                    return type("C", (), {"getCheckpointDir": staticmethod(lambda: type("D", (), {"isEmpty": staticmethod(lambda: True)}))})

            @staticmethod
            def getConf():
                return {}

    with pytest.raises(RuntimeError):
        lineage.shared_folder(Far)
    assert lineage.staged(spark.range(3)).count() == 3


def test_running_totals(spark):
    rows = spark.createDataFrame([(i * 7 % 101, i % 5) for i in range(101)], "k long, v long")
    want = sorted(map(tuple, running_totals(rows, ["k"], {"a": "v", "n": F.lit(1)}, 1000).collect()))
    got = sorted(map(tuple, running_totals(rows, ["k"], {"a": "v", "n": F.lit(1)}).collect()))
    assert got == want and [r[3] for r in got] == list(range(101))


def test_keyword_files_and_passes(spark, tmp_path):
    """Keywords read from files of several formats; more of them than one dictionary may hold."""
    words = ["alpha", "beta", "gam", "mma", "delta x"]
    rows = spark.createDataFrame([(w, i) for i, w in enumerate(words)], "kw string, n int")
    rows.select("kw").coalesce(1).write.text(str(tmp_path / "text"))
    for fmt in ("csv", "json", "parquet"):
        rows.coalesce(1).write.format(fmt).option("header", "true").save(str(tmp_path / fmt))
        assert Dictionary.from_files(spark, str(tmp_path / fmt), fmt, "kw").keywords == tuple(sorted(w.encode() for w in words))
    assert Dictionary.from_files(spark, str(tmp_path / "text")).keywords == tuple(sorted(w.encode() for w in words))
    from twinscan.plans.search import search_in_passes

    datas = [b"alpha beta gamma delta x", b"nothing", b"gammamma"]
    store = ingest(files_of(spark, datas), lambda f: chunking.chunk_fixed(f, 6)).kept()
    want = sorted((f, w.encode(), o) for f, d in enumerate(datas) for w in words for o in occurrences(d, w.encode()))
    for most in (6, 10_000):
        got = search_in_passes(store, rows, "kw", most=most, spanning=True).collect()
        assert sorted((r.file_id, bytes(r.kw), r.offset) for r in got) == want
    with pytest.raises(ValueError):
        search_in_passes(store, rows.limit(0), "kw")


def test_timings(spark, sf_dir):
    """Every phase is timed; two passes are their sum."""
    from twinscan.plans import queries as q

    got = measures.phase_breakdown(q.document_store(spark, sf_dir, 1024).kept(), Dictionary.of("que"), runs=2)
    assert set(got) == {"read", "search", "physical", "logical", "two_pass", "walk", "speedup"} and min(got["read"], got["logical"], got["walk"]) > 0
    assert got["two_pass"] == pytest.approx(got["physical"] + got["logical"]) and got["speedup"] == pytest.approx(got["walk"] / got["two_pass"])
    assert measures.timed(lambda: spark.range(10), 3)["runs"] == 3


def test_spans_of_files_that_lie_in_many_partitions(spark):
    """A join by the files' key that turns into a broadcast while it runs must not scatter a file's rows."""
    knobs = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.autoBroadcastJoinThreshold": "10m"}
    for k, v in knobs.items():
        spark.conf.set(k, v)
    try:
        rows = spark.range(0, 8000, 1, 8).selectExpr(
            "0L backup_id", "id % 200 as file_id", "cast(id % 2 as int) kw_id", "id div 200 as seq", "id div 200 as start", "1 len", "if(id < 7800, 1, 0) lpre", "if(id >= 200, 1, 0) lsuf",
            "if(id % 200 < 100 and id div 200 between 1 and 38, array(cast(id div 200 as int)), array()) at",
        )
        found = attribution.walk_spans(rows, lambda k: (40, lambda i: {i}, lambda j: {j}))
        assert sorted((r.file_id, r.kw_id, r.offset) for r in found.collect()) == [(f, f % 2, 0) for f in range(100)]
        # read by mapper instead of by key, files are in one piece only if they were so before
        assert "AQEShuffleRead local" not in found._jdf.queryExecution().executedPlan().toString()
    finally:
        for k in knobs:
            spark.conf.unset(k)


def test_keywords_in_a_table(spark):
    """Any lengths and bytes, keywords over borders, a repeated chunk and an empty keyword; no plan or task holds the keywords."""
    rng = random.Random(7)
    make = lambda n: bytes(rng.choice(b"ab\x00\xff") for _ in range(n))
    datas = [make(rng.randrange(0, 90)) for _ in range(60)] + [b"a" * 64, b"", b"ab" * 40]
    for least in (1, 3, 8):
        words = sorted({make(rng.randrange(least, 12)) for _ in range(80)} | {b"a" * least, b"ab" * 5})
        rows = spark.createDataFrame([(bytearray(w),) for w in [*words, words[0], b""]] + [(None,)], "kw binary")
        store = ingest(files_of(spark, datas), lambda f: chunking.chunk_fixed(f, 16)).kept()
        got = sorted((r.file_id, bytes(r.kw), r.offset) for r in wordtable.table_search(store, rows, "kw").collect())
        assert got == sorted((f, w, o) for f, d in enumerate(datas) for w in words for o in occurrences(d, w))


def test_edges_of_many_keywords_are_no_records(spark, monkeypatch):
    """300 chunks whose ends begin each of 4,000 keywords: no record per keyword is made."""
    words = [b"x%07d" % i for i in range(4000)]
    datas = [b"%015dx" % i + words[i][1:] + b"........x" for i in range(300)]
    made = []
    monkeypatch.setattr(wordtable, "staged", lambda df: made.append(df.cache()) or made[-1])
    store = ingest(files_of(spark, datas), lambda f: chunking.chunk_fixed(f, 16)).kept()
    got = wordtable.table_search(store, spark.createDataFrame([(bytearray(w),) for w in words], "kw binary"), "kw").collect()
    assert sorted((r.file_id, bytes(r.kw), r.offset, r.via) for r in got) == [(i, words[i], 15, "seam") for i in range(300)]
    assert max(df.count() for df in made) == len(words)


def test_seams_of_a_table_of_keywords(spark, sf_dir):
    words = [b"DEDUP", b"aaaa", b"abab", b"x"]
    rows = spark.createDataFrame([(bytearray(w),) for w in [*words, words[0]]], "kw binary")
    got = sorted((bytes(r.kw), r.lpre, r.lsuf, tuple(r.offs)) for r in seams_of(rows, "kw").collect())
    assert got == sorted((w, i, j, tuple(o)) for w in words for i in range(1, len(w)) for j in range(1, len(w)) if (o := occurrences(w[:i] + w[-j:], w)))
    assert [(i, j, o) for w, i, j, o in got if w == b"DEDUP"] == [(1, 4, (0,)), (2, 3, (0,)), (3, 2, (0,)), (3, 4, (2,)), (4, 1, (0,))]
    assert any("documents" in f for f in QUERIES["seam_table_dedup"](spark, sf_dir).inputFiles())


def test_a_long_file_is_not_copied_for_each_chunk(spark):
    """262,144 chunks of one file of 16 MB, in seconds; copied for each one it would be 4 TB."""
    import time

    began = time.time()
    files = corpus.as_files(spark.range(1), F.col("id"), F.repeat(F.lit("0123456789abcdef"), 1 << 20).cast("binary"))
    cut = chunking.chunk_fixed(files, 64)
    row = cut.agg(F.count("*"), F.sum("len"), F.max("start"), F.count_distinct("data")).first()
    assert tuple(row) == (1 << 18, 1 << 24, (1 << 24) - 64, 1) and time.time() - began < 60
