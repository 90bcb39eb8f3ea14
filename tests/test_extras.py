"""Text sources, grouped systems, aggregates, counters, and undirected models."""

import datetime as dt

import numpy as np
import pytest
from pyspark.sql import functions as F
from test_engine import drawn, frame

from weightveil import graph, io, lp, lptext, measures, models, sssp, streaming, trace


def test_model_text_source_and_table_function(spark, tmp_path):
    lptext.register(spark)
    edges = frame(spark, drawn(3))
    rows = models.linear(edges).rows.unionByName(models.reduced(edges, floor="explicit").rows.filter("category = 'FLOOR'")).persist()
    path = str(tmp_path / "text")
    rows.write.format("lpmodel").mode("overwrite").save(path)
    rows.write.format("lpmodel").mode("overwrite").save(path)
    back = spark.read.format("lpmodel").load(path)
    of = lambda df: sorted(map(tuple, df.select(*models.base.COLUMNS).filter("NOT vacuous").collect()), key=str)
    assert of(back) == of(rows) and back.count() == rows.count()
    rows.write.format("lpmodel").mode("append").save(path)
    assert spark.read.format("lpmodel").load(path).count() == 2 * rows.count()
    rows.createOrReplaceTempView("lp_rows")
    lines = spark.sql("SELECT value FROM lp_rows, LATERAL lp_lines(category, row_id, lhs_label, rhs_label, base_label, margin, vacuous)")
    assert sorted(r.value for r in lines.collect()) == sorted(r.value for r in io.lp_lines(rows).collect())
    assert lptext.parsed("max: x;") is None


def test_systems_by_group(spark):
    cells = [(g, 1, 1, -1.0) for g in (1, 2, 3)] + [(g, 2, 1, 1.0) for g in (1, 2, 3)] + [(g, 2, 2, -1.0) for g in (1, 2, 3)]
    rows = [(1, 1, -3.0), (1, 2, -1.0), (2, 1, -5.0), (2, 2, 0.0), (3, 1, -50.0), (3, 2, 0.0)]
    got = lp.solve_groups(spark.createDataFrame(cells, "grp long, row_id long, var_id long, coef double"), spark.createDataFrame(rows, "grp long, row_id long, b double"), lp.Bounds(1, 10))
    assert sorted(map(tuple, got.collect()), key=str) == sorted([(1, 1, 3.0, True), (1, 2, 4.0, True), (2, 1, 5.0, True), (2, 2, 5.0, True), (3, 1, None, False), (3, 2, None, False)], key=str)


def test_rank_correlation(spark):
    rows = [(1, 1.0, 2.0), (1, 2.0, 9.0), (1, 3.0, 11.0), (2, 1.0, 5.0), (2, 2.0, 5.0), (3, 1.0, 3.0), (3, 2.0, 1.0), (3, None, 7.0), (4, 1.0, 1.0)]
    got = spark.createDataFrame(rows, "g long, a double, b double").groupBy("g").agg(measures.rank_corr("a", "b").alias("r"))
    assert {r.g: r.r and round(r.r, 9) for r in got.collect()} == {1: 1.0, 2: None, 3: -1.0, 4: None}


def test_run_statistics_and_bytes(spark, tmp_path):
    df = spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count()
    n, stats = measures.run_stats(spark, lambda: df.count())
    assert n == 7 and stats["stages"] >= 2 and stats["tasks"] >= 2 and stats["shuffled"] > 0 and stats["spilled"] == 0 and stats["most_rows"] >= 1
    spark.range(9).write.parquet(str(tmp_path / "t"))
    assert measures.stored_bytes(spark, str(tmp_path / "t")) > 100


def test_stretches_by_default_beyond_their_length(spark, monkeypatch):
    n = 300
    arcs = [(0, k, 1 + k % 7) for k in range(1, n)] + [(k, n, 500 - k) for k in range(1, n)]
    edges = frame(spark, arcs)
    order = sssp.settle_order(sssp.distances(edges)).persist()
    plain = sorted(map(tuple, trace.relaxations(edges, order).collect()), key=str)
    monkeypatch.setattr(trace, "STRETCH", 16)
    assert sorted(map(tuple, trace.relaxations(edges, order).collect()), key=str) == plain
    assert len(plain) == len(arcs)


def test_large_frontiers_shuffle_and_logs_merge(spark, monkeypatch):
    edges = frame(spark, [(k, k + 1, 1) for k in range(14)] + [(0, k, 40) for k in range(2, 14)])
    want = {k: k for k in range(15)}
    monkeypatch.setattr(sssp, "BROADCAST_ROWS", 0)
    monkeypatch.setattr(sssp, "MERGE_AFTER", 2)
    for strategy in ("frontier", "delta"):
        assert {r.v: r.d for r in sssp.distances(edges, 0, strategy, 3).collect()} == want


@pytest.mark.parametrize("kind", ["linear", "reduced"])
def test_undirected_models_hold_for_their_own_weights(spark, kind):
    arcs = {(min(a, b), max(a, b)): w for a, b, w in drawn(5, 9, 30, 9)}
    both = graph.both_ways(graph.as_undirected(frame(spark, [(a, b, w) for (a, b), w in arcs.items()]))).select("src", "dst", "w").persist()
    model = models.linear(both, undirected=True, strict="asprinted", margin=0) if kind == "linear" else models.reduced(both, margin=0, undirected=True)
    cells = model.to_edge_space().collect()
    value = {a * (1 << 32) + b: w for (a, b), w in arcs.items()}
    sums: dict = {}
    for r in cells:
        sums[r.row_id] = sums.get(r.row_id, 0) + r.coef * value[r.var_id]  # one variable an edge: no other id occurs
    assert sums and max(sums.values()) <= 0
    other = {r.row_id for r in models.LinearModel(model.rows, both, model.tree).to_edge_space().collect()}
    assert set(sums) <= other
    assert np.isfinite(list(sums.values())).all()


def test_late_rows_are_counted(spark, tmp_path):
    schema = "event_id long, user_id long, ts timestamp, event_type string"
    at = lambda m: dt.datetime(2024, 1, 1, 12, 0) + dt.timedelta(minutes=m)
    source, marks = str(tmp_path / "in"), str(tmp_path / "marks")
    late = 0
    for rows in ([(1, 1, at(1), "view"), (2, 1, at(200), "view")], [(3, 2, at(2), "buy"), (4, 3, at(300), "view")]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(source)
        stream = streaming.window_edges(spark.readStream.schema(schema).parquet(source), "1 hour")
        run = stream.writeStream.outputMode("append").format("parquet").option("checkpointLocation", marks).trigger(availableNow=True).start(str(tmp_path / "out"))
        run.awaitTermination()
        late += streaming.late_rows(run)
    assert late == 1


def test_state_of_quiet_shards_expires(spark, tmp_path):
    schema = "event_id long, user_id long, ts timestamp, event_type string"
    at = lambda m: dt.datetime(2024, 1, 1, 12, 0) + dt.timedelta(minutes=m)
    source, marks, out = (str(tmp_path / n) for n in ("in", "marks", "out"))
    # Shard 0 is quiet for days while shard 1 goes on; its next user has no one before.
    for rows in ([(0, 1, at(0), "view"), (2, 2, at(1), "view")], [(1, 5, at(5000), "view")], [(3, 6, at(5001), "view")], [(4, 3, at(5002), "view"), (6, 4, at(5003), "view")]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(source)
        kept = streaming.shard_successions(spark.readStream.schema(schema).parquet(source), 2, ttl_ms=3_600_000)
        kept.writeStream.outputMode("append").format("parquet").option("checkpointLocation", marks).trigger(availableNow=True).start(out).awaitTermination(60)
    assert {(r.shard, r.src, r.dst) for r in spark.read.parquet(out).collect()} == {(0, 1, 2), (1, 5, 6), (0, 3, 4)}
