"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
os.environ["PYTHONPATH"] = f"{sys.path[0]}:{os.environ.get('PYTHONPATH', '')}"


def main() -> None:
    from pyspark.sql import SparkSession

    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from pyspark.sql import functions as F

    from weightveil import assign, lp, measures, models, sssp, trace, verify
    from weightveil.storage import stored
    from weightveil.workloads import ROOT, substrate

    times: dict[str, float] = {}
    counts: dict[str, dict] = {}

    def timed(name, make):
        began = time.perf_counter()
        out = make()
        times[name] = round(time.perf_counter() - began, 3)
        return out

    with tempfile.TemporaryDirectory() as tmp:
        def build(name, make, path):
            """As the published figures are taken: the search, the rows and their writing."""
            model, times[name] = measures.timed_build(make, path)
            times[name] = round(times[name], 3)
            return model

        for g in ("part", "trade", "user"):
            s = timed(f"graph_{g}", lambda g=g: substrate(spark, sf, g))
            s.edges.count()
            build(f"bench_linear_{g}", lambda s=s: models.linear(s.edges, ROOT, order=stored(sssp.settle_order(sssp.distances(s.edges, ROOT)), "order")), f"{tmp}/linear_{g}")
            least = build(f"bench_reduced_{g}", lambda s=s: models.reduced(s.edges, ROOT, order=stored(sssp.settle_order(sssp.distances(s.edges, ROOT)), "order")), f"{tmp}/reduced_{g}")
            # The share of it that both models have in common, and what each adds to a search that is at hand.
            timed(f"search_{g}", lambda s=s: (s.order, s.tree))
            build(f"rows_linear_{g}", lambda s=s: models.LinearModel(trace.relaxation_rows(trace.relaxations(s.edges, s.order)).unionByName(trace.extractions(s.tree)), s.edges, s.tree), f"{tmp}/rows_linear_{g}")
            build(f"rows_reduced_{g}", lambda s=s: models.LinearModel(trace.extractions(s.tree), s.edges, s.tree), f"{tmp}/rows_reduced_{g}")
            n, m = (models.LinearModel.read(spark, f"{tmp}/{k}_{g}", s.edges).rows.count() for k in ("linear", "reduced"))
            counts[g] = {"linear_rows": n, "reduced_rows": m, "times": measures.reduction(n, m), "time_saved_percent": measures.time_reduction(times[f"bench_linear_{g}"], times[f"bench_reduced_{g}"]),
                         "time_saved_after_search_percent": measures.time_reduction(times[f"rows_linear_{g}"], times[f"rows_reduced_{g}"])}
            # Solving starts with reading the model from disk. The reduced model's values follow from its rows alone.
            chain = lambda back: lp.sample_chain(models.LinearModel(back.rows.withColumn("row_id", F.expr("(row_id - 1) div 2")), back.edges))
            times[f"solve_reduced_{g}"] = round(measures.timed_solve(f"{tmp}/reduced_{g}", least, chain)[1], 3)
            timed(f"read_linear_{g}", lambda g=g, s=s: models.LinearModel.read(spark, f"{tmp}/linear_{g}", s.edges).rows.write.format("noop").mode("overwrite").save())
            timed(f"solve_linear_{g}", lambda s=s: lp.sample_linear(s.trace, s.tree).write.format("noop").mode("overwrite").save())
            anon = timed(f"assign_reduced_{g}", lambda s=s: stored(assign.reduced(s.edges, ROOT, s.order), "anon"))
            report = timed(f"verify_reduced_{g}", lambda s=s, a=anon: verify.search_report(s.edges, assign.reweighted(a), ROOT, s.tree).first())
            counts[g]["wrong"] = sum(report)
        try:
            from weightveil.llm.queries import QUERIES
        except ImportError:
            QUERIES = {}
        for name, query in QUERIES.items():
            timed(name, lambda q=query: q(spark, sf).write.format("noop").mode("overwrite").save())
    print(json.dumps({"metric": "headline queries, wall clock", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "models": counts, "sf": sf}))
    spark.stop()


if __name__ == "__main__":
    main()
