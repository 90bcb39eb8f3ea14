import duckdb
import pytest

from weightveil import graphs, measures, oracles, workloads

TABLES = "lineitem orders customer supplier events embeddings pages".split()
QUICK = ["graph_summary_part", "ball_part_k2", "weights_pareto_user", "linear_rows_user", "linear_counts_user", "reduction_user", "reduced_rows_user", "anon_linear_user", "anon_strided_user", "baseline_noise_user", "mst_rows_user", "knn_rows_user_k5", "knn_set_rows_user_k5", "anon_knn_user", "vecnn_graph_k8", "page_link_summary", "window_arcs_user", "linear_counts_nation", "tree_paths_nation", "matrix_cells_nation"]


@pytest.fixture(scope="module")
def sql(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def test_every_oracle_has_its_query():
    assert set(workloads.ORACLES) <= set(workloads.QUERIES)


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_its_sql(spark, sql, sf_dir, name):
    got = workloads.QUERIES[name](spark, sf_dir)
    want = sql.execute(workloads.ORACLES[name])
    names = [c[0] for c in want.description]
    assert sorted(got.columns) == sorted(names)
    assert sorted(str(tuple(r)) for r in got.select(*names).collect()) == sorted(map(str, want.fetchall()))


def test_published_stand_in_counts(spark, sf_dir):
    """Rows of both models on the small graphs, as fixed when the fixtures were made."""
    r = workloads.QUERIES["linear_counts_user"](spark, sf_dir).first()
    assert (r.cat_i, r.first_reach, r.cat_ii, r.cat_iii, r.total) == (28, 14, 179, 14, 221)
    r = workloads.QUERIES["linear_counts_nation"](spark, sf_dir).first()
    assert (r.cat_i, r.first_reach, r.cat_ii, r.cat_iii, r.total) == (19, 10, 81, 10, 110)


def test_plans_have_no_python_and_no_one_task_sorts(spark, sf_dir):
    s = workloads.substrate(spark, sf_dir, "user")
    for df in (workloads._linear(s), s.trace):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "Python" not in plan and "SinglePartition" not in plan


def test_nearest_vectors_of_many_blocks(spark, sf_dir, monkeypatch):
    """No number of vectors is refused, and blocks do not change the lists."""
    whole = sorted(graphs.vector_nn(spark, sf_dir).collect())
    monkeypatch.setattr(graphs, "MAX_VECTORS", 10, raising=False)
    monkeypatch.setattr(graphs, "VECTORS", 100, raising=False)
    assert whole and sorted(graphs.vector_nn(spark, sf_dir).collect()) == whole


def test_gaps_round_like_sql(spark, tmp_path):
    """Times with parts of a millisecond, halves and times before 1970 among them."""
    con = duckdb.connect()
    times = ["1969-12-31 23:59:59.9975", "1969-12-31 23:59:59.998499", "1969-12-31 23:59:59.9995", "1970-01-01 00:00:00", "1970-01-01 00:00:00.0005", "2024-01-01 00:00:11.172425", "2024-01-01 00:00:54.840621", "2024-01-01 00:00:54.840999", "2024-01-01 00:00:54.842499"]
    rows = ", ".join(f"({k}, {k}, TIMESTAMP '{t}')" for k, t in enumerate(times))
    con.execute(f"COPY (SELECT k::BIGINT AS event_id, u::BIGINT AS user_id, ts FROM (VALUES {rows}) x(k, u, ts)) TO '{tmp_path}/events.parquet'")
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    want = con.sql(oracles.ARCS["user"]).fetchall()
    assert len(want) == 8 and sorted(map(tuple, graphs.succession(spark, str(tmp_path)).collect())) == sorted(want)


@pytest.fixture(scope="module")
def searched_before(spark, sf_dir):
    workloads.substrate(spark, sf_dir, "nation").trace.count()


@pytest.mark.parametrize("name", ["linear_rows_nation", "matrix_cells_nation", "matrix_stats_nation", "reduction_nation", "sql_hops_nation", "sssp_dist_nation", "tree_paths_nation"])
def test_queries_read_their_tables_whatever_ran_before(spark, sf_dir, searched_before, name):
    _, done = measures.run_stats(spark, lambda: workloads.QUERIES[name](spark, sf_dir).collect())
    assert done["most_rows"] >= spark.read.parquet(f"{sf_dir}/lineitem.parquet").count() > 0
