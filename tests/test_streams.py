"""Streams against their batch twins."""

import time

from pyspark.sql import functions as F

from graphalign.streaming import windows


def _parts(spark, smallest, folder):
    e = spark.read.parquet(f"{smallest}/events.parquet")
    for k in range(3):
        e.where((F.col("event_id") >= 350 * k) & (F.col("event_id") < 350 * (k + 1))).coalesce(1).write.mode("append").parquet(folder)
        time.sleep(0.02)
    return e


def _drained(spark, df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).start()
    q.processAllAvailable()
    q.stop()
    return spark.table(name)


def test_windows_dedup_and_state(spark, smallest, tmp_path):
    e = _parts(spark, smallest, str(tmp_path / "e"))
    batch = e.withColumn("ts", F.col("ts").cast("timestamp"))
    stream = windows.read_events(spark, str(tmp_path / "e"), e.schema)
    got = {(r.start, r.event_type): r.n for r in _drained(spark, windows.tumbling(stream), "w1", "complete").collect()}
    assert got == {(r.start, r.event_type): r.n for r in windows.tumbling(batch).collect()}
    got = {(r.start): r.n for r in _drained(spark, windows.sliding(stream), "w2", "complete").collect()}
    assert got == {(r.start): r.n for r in windows.sliding(batch).collect()}
    twice = windows.read_events(spark, str(tmp_path / "e"), e.schema)
    assert _drained(spark, windows.deduplicated(twice.union(twice), "100 days"), "w3").count() == e.count()
    gaps = _drained(spark, windows.user_gaps(stream), "w4").collect()
    assert len(gaps) == e.count() and sum(r.gap_s is None for r in gaps) == batch.select("user_id").distinct().count()


def test_live_edges_and_realignment(spark, tmp_path):
    edges = spark.createDataFrame([(0, 1), (1, 2)], "src long, dst long")
    edges.write.parquet(str(tmp_path / "g"))
    m = spark.createDataFrame([(0, 5), (1, 6), (2, 7)], "u long, v long")
    b = spark.createDataFrame([(5, 6)], "src long, dst long")
    stream = spark.readStream.schema(edges.schema).parquet(str(tmp_path / "g"))
    assert {(r.src, r.kept) for r in _drained(spark, windows.live_conserved(stream, m, b), "w5").collect()} == {(0, True), (1, False)}
    seen = []
    q = windows.realigned(stream, lambda df, k: seen.append(df.count()), str(tmp_path / "c"))
    q.awaitTermination(60)
    assert sum(seen) == 2


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    days = [(1, "2024-01-01 10:00:00"), (2, "2024-01-10 10:00:00"), (3, "2024-01-10 11:00:00"), (4, "2024-01-01 11:00:00"), (5, "2024-01-11 10:00:00")]  # a watermark holds for late rows one batch on
    for k, t in days:
        spark.createDataFrame([(k, t, 1, "view", 1.0)], "event_id long, ts string, user_id long, event_type string, value double").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(str(tmp_path / "e"))
        time.sleep(1.1)
    schema = spark.read.parquet(str(tmp_path / "e")).schema
    stream = windows.tumbling(windows.read_events(spark, str(tmp_path / "e"), schema, files=1), late="1 hour")
    q = stream.writeStream.format("memory").queryName("late").outputMode("append").start()
    q.processAllAvailable()
    late = windows.late_rows(q)
    q.stop()
    assert late == 1
    assert {(r.start.day, r.n) for r in spark.table("late").collect()} == {(1, 1), (10, 2)}


def test_sessions_as_a_stream(spark, smallest, tmp_path):
    e = _parts(spark, smallest, str(tmp_path / "e"))
    batch = {tuple(r) for r in windows.sessions(e.withColumn("ts", F.col("ts").cast("timestamp"))).collect()}
    stream = windows.sessions(windows.read_events(spark, str(tmp_path / "e"), e.schema), late="100 days")
    got = {tuple(r) for r in _drained(spark, stream, "w6", "complete").collect()}
    assert got == batch


def test_micro_batches_are_aligned_with_the_one_before(spark, tmp_path):
    from graphalign.plans.alignment import AlignConfig
    from graphalign.sources import tables as S

    a = S.attachment(spark, 60, 3)
    for edges in (a, a, S.thinned(a, 5)):
        edges.coalesce(1).write.mode("append").parquet(str(tmp_path / "g"))
        time.sleep(1.1)
    stream = spark.readStream.schema(a.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "g"))
    step = windows.realignment(str(tmp_path / "out"), AlignConfig(embedding="propagated", iterations=5))
    windows.realigned(stream, step, str(tmp_path / "c")).awaitTermination(300)
    first, second = (spark.read.parquet(str(tmp_path / "out" / "mapping" / str(k))).collect() for k in (1, 2))
    assert sum(r.u == r.v for r in first) >= 50 and sum(r.u == r.v for r in second) >= 40
