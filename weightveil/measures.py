"""How large a model is, how long it takes, and how much a release discloses."""

from __future__ import annotations

import time
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from .graph import vertices
from .models import LinearModel


def graph_summary(edges: DataFrame) -> DataFrame:
    """One row: n_vertices, n_edges, avg_degree (edges for each vertex, two decimals)."""
    n = vertices(edges).agg(F.count("*").alias("n_vertices"))
    m = edges.agg(F.count("*").alias("n_edges"))
    return n.join(F.broadcast(m)).withColumn("avg_degree", F.round(F.col("n_edges") / F.col("n_vertices"), 2))


def complexity(model: LinearModel) -> DataFrame:
    """category, n_rows; a null category is the total."""
    return model.rows.rollup("category").agg(F.count("*").alias("n_rows"))


def category_table(rows: DataFrame) -> DataFrame:
    """One row for each value of column graph: cat_i, first_reach, cat_ii, cat_iii, total."""
    of = lambda c: F.count_if(F.col("category") == c).cast("long")
    return rows.groupBy("graph").agg(of("I").alias("cat_i"), F.count_if("vacuous").cast("long").alias("first_reach"), of("II").alias("cat_ii"), of("III").alias("cat_iii"), F.count("*").alias("total"))


def reduction(linear_rows: int, reduced_rows: int) -> float:
    """How many times fewer rows."""
    return round(linear_rows / max(reduced_rows, 1), 2)


def time_reduction(linear_s: float, reduced_s: float) -> float:
    """Per cent of the time that is saved."""
    return round(100 * (1 - reduced_s / linear_s), 2)


def timed_build(build: Callable[[], LinearModel], path: str | None = None) -> tuple[LinearModel, float]:
    """The model and the seconds to make and write it; without a path the rows are made and thrown away."""
    began = time.perf_counter()
    model = build()
    if path:
        model.write(path)
    else:
        model.rows.write.format("noop").mode("overwrite").save()
    return model, time.perf_counter() - began


def timed_solve(path: str, model: LinearModel, solver: Callable[[LinearModel], DataFrame]) -> tuple[DataFrame, float]:
    """The solution and the seconds to read the model from disk, solve it and write out all values."""
    began = time.perf_counter()
    back = LinearModel.read(model.edges.sparkSession, path, model.edges, model.tree)
    solution = solver(back)
    solution.write.format("noop").mode("overwrite").save()
    return solution, time.perf_counter() - began


def run_stats(spark: SparkSession, run: Callable[[], object]) -> tuple[object, dict[str, int]]:
    """What run returns, and what Spark did for it: stages, tasks, bytes shuffled and spilled, the most rows that one
    task read, milliseconds of executors. Stages that other threads start at the same time count too."""
    store = spark.sparkContext._jsc.sc().statusStore()
    none = spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0)

    def stages() -> list:
        seq = store.stageList(None, False, False, none, None)
        return [seq.apply(k) for k in range(seq.size())]

    known = {(s.stageId(), s.attemptId()) for s in stages()}
    out = run()
    new = [s for s in stages() if (s.stageId(), s.attemptId()) not in known and s.numCompleteTasks()]
    most = 0
    for s in new:
        tasks = store.taskList(s.stageId(), s.attemptId(), s.numTasks())
        for k in range(tasks.size()):
            m = tasks.apply(k).taskMetrics()
            if m.isDefined():
                most = max(most, m.get().inputMetrics().recordsRead() + m.get().shuffleReadMetrics().recordsRead())
    total = {"stages": len(new), "tasks": sum(s.numCompleteTasks() for s in new), "most_rows": most}
    for name, of in (("shuffled", "shuffleWriteBytes"), ("spilled", "diskBytesSpilled"), ("executor_ms", "executorRunTime")):
        total[name] = sum(getattr(s, of)() for s in new)
    return out, total


def stored_bytes(spark: SparkSession, path: str) -> int:
    """Bytes of all files below path."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


@F.pandas_udf(DoubleType())
def rank_corr(a: pd.Series, b: pd.Series) -> float:
    """An aggregate: the correlation of the ranks of two columns, ties sharing their mean rank; null where a side does not
    vary or fewer than two rows have both. A group must fit a task: disclosure() ranks whole tables."""
    kept = a.notna() & b.notna()
    x, y = a[kept].rank(), b[kept].rank()
    if len(x) < 2 or x.nunique() < 2 or y.nunique() < 2:
        return None
    return float(x.corr(y))


def matrix_stats(model: LinearModel, edge_space: bool = False) -> DataFrame:
    """One row: n_rows, n_vars (arcs), nnz, density."""
    cells = model.to_edge_space() if edge_space else model.to_matrix()
    nnz = cells.agg(F.count("*").alias("nnz"))
    rows = model.rows.agg(F.count("*").alias("n_rows"))
    arcs = model.edges.agg(F.count("*").alias("n_vars"))
    return rows.join(F.broadcast(arcs)).join(F.broadcast(nnz)).withColumn("density", F.col("nnz") / (F.col("n_rows") * F.col("n_vars")))


def disclosure(edges: DataFrame, anon: DataFrame) -> DataFrame:
    """One row: share of unchanged weights, mean relative change, correlation of the ranks of old and new weights."""
    from . import order

    both = edges.select("src", "dst", "w").join(anon.select("src", "dst", "w_anon"), ["src", "dst"])
    both = order.global_rank(order.global_rank(both, ["w", "src", "dst"], "old_rank"), ["w_anon", "src", "dst"], "new_rank")
    return both.agg(
        F.round(F.avg((F.col("w") == F.col("w_anon")).cast("double")), 6).alias("unchanged"),
        F.round(F.avg(F.abs(F.col("w_anon") - F.col("w")) / F.col("w")), 6).alias("mean_change"),
        F.round(F.corr("old_rank", "new_rank"), 6).alias("rank_correlation"),
    )
