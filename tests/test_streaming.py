from pyspark.sql import functions as F

from tests.test_search import files_of, occurrences, rows_of
from twinscan.functions.dictionary import Dictionary
from twinscan.operators import chunking
from twinscan.sources.store import ingest
from twinscan.streaming import incremental


def test_incremental_scan(spark, tmp_path):
    words = Dictionary.of("needle", "hay")
    datas = [b"hay needle hay hay", b"hay hay needle", b"nothing", b"needleneedle"]
    store = ingest(files_of(spark, datas), lambda f: chunking.chunk_fixed(f, 5)).kept()
    chunks, out = str(tmp_path / "chunks"), str(tmp_path / "out")
    first = store.chunks.select("fp", "data").where("substring(hex(fp), 1, 1) < '8'")
    first.write.parquet(chunks)
    run = lambda: incremental.scan_stream(spark, chunks, out, words, checkpoint=str(tmp_path / "cp")).awaitTermination()
    run()
    store.chunks.select("fp", "data").write.mode("append").parquet(chunks)  # half of them again
    run()
    records = incremental.stream_records(spark, out)
    want = sorted((f, k, o) for f, d in enumerate(datas) for k, w in enumerate(words.keywords) for o in occurrences(d, w))
    assert rows_of(incremental.attribute_new(store, records, words, store.recipes)) == want


def test_alerts(spark, sf_dir, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = str(tmp_path / "events")
    events.orderBy("ts").coalesce(1).write.parquet(path)
    stream = spark.readStream.schema(events.schema).parquet(path)
    counts = incremental.alert_counts(stream, Dictionary.of("error", "click"), F.col("event_type"), window="1 day")
    counts.writeStream.format("memory").queryName("alerts").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    got = {r.kw: r.n for r in spark.table("alerts").groupBy("kw").agg(F.sum("n").alias("n")).collect()}
    want = {r.event_type: r["count"] for r in events.where("event_type in ('error', 'click')").groupBy("event_type").count().collect()}
    assert got == want


def test_stateful_matches(spark, tmp_path):
    words = Dictionary.of("DEDUP", "UP")
    path = str(tmp_path / "pieces")
    schema = "key string, seq long, data binary"
    write = lambda rows: spark.createDataFrame([(k, s, bytearray(d)) for k, s, d in rows], schema).coalesce(1).write.mode("append").parquet(path)
    write([("a", 0, b"xxDE"), ("b", 0, b"UP"), ("a", 1, b"D")])
    stream = spark.readStream.schema(schema).parquet(path)
    found = incremental.stateful_matches(stream, words)
    cp = str(tmp_path / "cp")
    out = str(tmp_path / "found")
    run = lambda: found.writeStream.format("parquet").option("path", out).option("checkpointLocation", cp).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    run()
    write([("a", 2, b"UPx"), ("b", 1, b"U"), ("b", 2, b"P")])
    run()
    got = sorted(tuple(r) for r in spark.read.parquet(out).collect())
    assert got == [("a", 0, 2), ("a", 1, 5), ("b", 1, 0), ("b", 1, 2)]


def test_chunks_are_deduplicated_on_arrival(spark, tmp_path):
    """Of a stream's chunks each comes through once, and none that the store has."""
    import datetime as dt

    store = ingest(files_of(spark, [b"AAAABBBB"]), lambda f: chunking.chunk_fixed(f, 4)).kept()
    have = bytes(store.chunks.orderBy("data").first().fp)
    at = lambda m: dt.datetime(2024, 1, 1, 0, m)
    schema = "fp binary, data binary, seen timestamp"
    path = str(tmp_path / "in")
    for rows in ([(bytearray(have), bytearray(b"AAAA"), at(0)), (bytearray(b"n1"), bytearray(b"x"), at(1)), (bytearray(b"n1"), bytearray(b"x"), at(2))], [(bytearray(b"n1"), bytearray(b"x"), at(3)), (bytearray(b"n2"), bytearray(b"y"), at(4))]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    got = incremental.run_to_table(incremental.new_chunks(stream, store, "seen", "10 minutes"), "append")
    assert sorted(bytes(r.fp) for r in got.collect()) == [b"n1", b"n2"]


def test_late_rows_are_counted(spark, tmp_path):
    """Rows behind the watermark are dropped and counted; the update mode gives each change."""
    import datetime as dt

    schema = "ts timestamp, text string"
    path = str(tmp_path / "in")
    for hours in ([0, 1, 1], [30, 31], [33], [2, 2, 34]):  # the last file has two rows a day late
        rows = [(dt.datetime(2024, 1, 1) + dt.timedelta(hours=h), "an error") for h in hours]
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)
    counts = incremental.alert_counts(stream, Dictionary.of("error"), F.col("text"), window="1 hour", delay="2 hours")
    rows = []
    query = counts.writeStream.foreachBatch(lambda df, n: rows.extend(df.collect())).outputMode("update").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted(r.n for r in rows) == [1, 1, 1, 1, 1, 2] and incremental.late_rows(query) > 0


def test_bursts_exactly_a_gap_apart_are_two(spark, tmp_path):
    import datetime as dt

    at = lambda s: dt.datetime(2024, 1, 1) + dt.timedelta(seconds=s)
    rows = [(1, at(0), "error"), (1, at(21_600), "error"), (2, at(0), "error"), (2, at(21_599), "error")]
    spark.createDataFrame(rows, "user_id long, ts timestamp, text string").write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("user_id long, ts timestamp, text string").parquet(str(tmp_path / "in"))
    got = incremental.run_to_table(incremental.alert_sessions(stream, "error", F.col("text"), "user_id", gap="6 hours"), "complete")
    assert sorted(tuple(r) for r in got.collect()) == [(1, at(0), at(21_600), 1), (1, at(21_600), at(43_200), 1), (2, at(0), at(43_199), 2)]
