import datetime as dt

from pyspark.sql import functions as F

from weightveil import assign, sssp, streaming


def at(minute):
    return dt.datetime(2024, 1, 1, 12, 0) + dt.timedelta(minutes=minute)


EVENTS = "event_id long, user_id long, ts timestamp, event_type string"


def test_windows_close_and_late_rows_are_dropped(spark, tmp_path):
    first = [(1, 1, at(1), "view"), (2, 1, at(2), "view"), (3, 2, at(3), "buy"), (4, 1, at(70), "view")]
    source = str(tmp_path / "in")
    spark.createDataFrame(first, EVENTS).coalesce(1).write.parquet(source)
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(source)
    out, marks = str(tmp_path / "out"), str(tmp_path / "marks")
    run = lambda: streaming.window_edges(stream, "1 hour").writeStream.outputMode("append").format("parquet").option("checkpointLocation", marks).trigger(availableNow=True).start(out).awaitTermination()
    run()
    late = [(5, 2, at(4), "buy"), (6, 3, at(200), "view")]
    spark.createDataFrame(late, EVENTS).coalesce(1).write.mode("append").parquet(source)
    run()
    got = sorted((r.opens.hour, r.src, r.kind, r.n) for r in spark.read.parquet(out).collect())
    assert got == [(12, 1, "view", 2), (12, 2, "buy", 1), (13, 1, "view", 1)]
    batch = streaming.window_edges(spark.createDataFrame(first, EVENTS), "1 hour")
    assert sorted((r.opens.hour, r.src, r.kind, r.n) for r in batch.collect()) == got
    assert streaming.window_edges(spark.createDataFrame(first, EVENTS), "1 hour", session_gap="5 minutes").count() == 3
    assert streaming.window_edges(spark.createDataFrame(first, EVENTS), "1 hour", "30 minutes").count() == 6


def test_audit_and_release_of_batches(spark, tmp_path):
    edges = spark.createDataFrame([(0, 1, 5), (1, 2, 5)], "src long, dst long, w long")
    order = sssp.settle_order(sssp.distances(edges))
    new = spark.createDataFrame([(0, 2, 9), (0, 2, 11), (2, 7, 1), (8, 1, 1)], "src long, dst long, w long")
    assert {(r.src, r.dst, r.w): r.breaks for r in streaming.audit(new, order).collect()} == {(0, 2, 9): True, (0, 2, 11): False, (2, 7, 1): True, (8, 1, 1): False}
    source, out = str(tmp_path / "arcs"), str(tmp_path / "released")
    edges.coalesce(1).write.parquet(source)
    stream = spark.readStream.schema("src long, dst long, w long").parquet(source)
    streaming.anonymize_windows(stream, out, checkpoint=str(tmp_path / "marks")).trigger(availableNow=True).start().awaitTermination()
    got = spark.read.parquet(f"{out}/batch=0")
    want = assign.reduced(edges)
    assert sorted(map(tuple, got.select("src", "dst", "w_anon").collect())) == sorted(map(tuple, want.collect()))


def test_successions_in_shards(spark, tmp_path):
    rows = [(k, u, at(k), "view") for k, u in enumerate([1, 2, 2, 3, 1, 3])]
    source = str(tmp_path / "in")
    spark.createDataFrame(rows, EVENTS).coalesce(1).write.parquet(source)
    stream = streaming.shard_successions(spark.readStream.schema(EVENTS).parquet(source), 1)
    stream.writeStream.outputMode("append").format("parquet").option("checkpointLocation", str(tmp_path / "m")).trigger(availableNow=True).start(str(tmp_path / "o")).awaitTermination()
    assert sorted((r.src, r.dst) for r in spark.read.parquet(str(tmp_path / "o")).select(F.col("src"), F.col("dst")).collect()) == [(1, 2), (1, 3), (2, 3), (3, 1)]
