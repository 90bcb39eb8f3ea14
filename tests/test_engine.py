import random

import numpy as np
import pytest
from pyspark.sql import functions as F
from reference import heap_trace, kruskal

from weightveil import assign, baselines, extract, graph, io, lp, measures, models, order, sssp, trace, verify, weights
from weightveil.models.linear import undirected_ties


def frame(spark, arcs):
    return spark.createDataFrame(arcs, "src long, dst long, w long")


def drawn(seed, n=14, m=60, most=6):
    rng = random.Random(seed)
    arcs = {(a, b): rng.randint(1, most) for a, b in ((rng.randrange(n), rng.randrange(n)) for _ in range(m)) if a != b}
    return [(a, b, w) for (a, b), w in sorted(arcs.items())]


def searched(edges, source=0):
    o = sssp.settle_order(sssp.distances(edges, source)).persist()
    return o, sssp.tree(edges, o).persist()


FIXED = {
    "tie": [(0, 2, 1), (0, 1, 2), (2, 3, 5), (1, 3, 5)],
    "chain": [(k, k + 1, 3) for k in range(9)],
    "complete": [(a, b, 4) for a in range(5) for b in range(5) if a != b],
    "back to the source": [(0, 1, 2), (1, 0, 1), (1, 2, 3), (2, 0, 9)],
    "unreachable": [(0, 1, 2), (5, 6, 1), (6, 1, 1)],
}
CASES = {**FIXED, "drawn 0": drawn(0)}


@pytest.mark.parametrize("name", ["tie", "back to the source", "unreachable", "drawn 0"])
def test_search_equals_the_heap(spark, name):
    arcs = CASES[name]
    edges = frame(spark, arcs)
    want_order, want_parent, want_trace = heap_trace(arcs)
    o, t = searched(edges)
    assert [(r.v, r.d) for r in o.orderBy("rk").collect()] == want_order
    assert {r.v: r.parent for r in t.filter("rk > 0").collect()} == want_parent
    found = trace.relaxations(edges, o)
    got = {(r.src, r.dst, r.category, r.prev_src, r.vacuous) for r in found.collect()}
    assert got == set(want_trace)
    stretched = trace.relaxations(edges, o, bucket=3)
    assert sorted(map(tuple, stretched.collect()), key=str) == sorted(map(tuple, found.collect()), key=str)
    n, m = len(want_order), len(want_trace)
    counts = {r.category: r.n_rows for r in measures.complexity(models.linear(edges, order=o)).collect()}
    assert counts.get("I", 0) + counts.get("II", 0) == m and counts.get("III", 0) == n - 1 and counts[None] == m + n - 1
    assert models.reduced(edges, order=o, floor="explicit").rows.count() == n - 1 + m - (n - 1)


@pytest.mark.parametrize("name", ["complete", "drawn 0"])
def test_releases_keep_tree_and_order(spark, name):
    edges = frame(spark, CASES[name])
    o, t = searched(edges)
    found = trace.relaxations(edges, o).persist()
    model = models.linear(edges, order=o)
    kept = {"reduced": assign.reduced(edges, 0, o), "least": assign.reduced(edges, 0, o, solver="least"), "linear": assign.linear(edges, 0, o), "strided": assign.linear(edges, 0, o, solver="strided"), "scale": baselines.scale(edges)}
    for kind, anon in kept.items():
        r = verify.search_report(edges, assign.reweighted(anon), 0, t).first()
        assert (r.wrong_parents, r.wrong_ranks, r.intruders) == (0, 0, 0), kind
    for kind in ("linear", "strided"):
        new = assign.reweighted(kept[kind])
        assert verify.violations(model, new).isEmpty(), kind
        o2, _ = searched(new)
        same = trace.relaxations(new, o2).select("src", "dst", "category", "prev_src")
        assert same.exceptAll(found.select("src", "dst", "category", "prev_src")).isEmpty()
    least = {r.label: r.t for r in lp.least_linear(model).collect()}
    sampled = {r.label: r.t for r in model.label_values(assign.reweighted(kept["linear"])).collect()}
    assert all(least[k] <= sampled[k] for k in least)


def test_floor_and_order_are_both_needed(spark):
    edges = frame(spark, drawn(5, 25, 200, 90))
    o, t = searched(edges)
    bare = verify.search_report(edges, assign.reweighted(baselines.no_floor(edges, 0, o)), 0, t).first()
    assert bare.wrong_parents > 0 and bare.intruders > 0
    floor = verify.search_report(edges, assign.reweighted(baselines.floor_only(edges, 0, o)), 0, t).first()
    assert floor.wrong_parents == 0 and floor.wrong_ranks > 0
    noisy = verify.violations(models.linear(edges, order=o), assign.reweighted(baselines.noise(edges)))
    assert noisy.count() > 0


def test_margins_as_printed_allow_ties(spark):
    edges = frame(spark, FIXED["tie"])
    loose, strict = models.linear(edges, strict="asprinted"), models.linear(edges)
    tied = edges.withColumn("w", F.when((F.col("src") == 0) & (F.col("dst") == 1), 1).otherwise(F.col("w")))
    assert verify.violations(loose, tied).isEmpty() and not verify.violations(strict, tied).isEmpty()
    assert verify.same_tree(edges, tied) == 1
    assert verify.violations(loose, edges).isEmpty()


def test_strategies_and_early_stop(spark):
    edges = frame(spark, drawn(3, 30, 150, 50))
    plain = {(r.v, r.d) for r in sssp.distances(edges).collect()}
    assert plain == {(r.v, r.d) for r in sssp.distances(edges, strategy="delta", delta=7).collect()}
    first = sssp.nearest_order(sssp.distances(edges, settle=5), 5)
    assert [(r.v, r.d) for r in first.orderBy("rk").collect()] == sorted(plain, key=lambda x: (x[1], x[0]))[:6]
    m = models.knn_path(edges, 0, 5)
    assert m.rows.count() == 5
    anon = assign.reweighted(assign.path_neighbours(edges, 0, 5))
    again = sssp.nearest_order(sssp.distances(anon, settle=5), 5)
    assert [r.v for r in again.orderBy("rk").collect()] == [r.v for r in first.orderBy("rk").collect()]


def test_labels_and_edge_weights_say_the_same(spark):
    edges = frame(spark, drawn(1))
    model = models.linear(edges)
    cells = model.to_edge_space()
    margins = model.rows.select("row_id", "margin")
    for k in range(2):
        x = edges.withColumn("w", 1 + F.pmod(F.xxhash64("src", "dst", F.lit(k)), F.lit(9)))
        value = cells.join(x.select(graph.label("src", "dst").alias("var_id"), "w"), "var_id").groupBy("row_id").agg(F.sum(F.col("coef") * F.col("w")).alias("v"))
        broken = value.join(margins, "row_id").filter("v > -margin").select("row_id")
        assert {r[0] for r in broken.collect()} == {r[0] for r in verify.violations(model, x).select("row_id").collect()}


def test_model_survives_disk(spark, tmp_path):
    edges = frame(spark, drawn(2))
    model = models.reduced(edges, floor="explicit").union(models.linear(edges, categories=("I", "II")))
    for kind in ("parquet", "lp"):
        model.write(str(tmp_path / kind), kind)
        back = models.LinearModel.read(spark, str(tmp_path / kind), edges, model.tree, kind)
        assert sorted(map(str, back.rows.select(*models.base.COLUMNS).collect())) == sorted(map(str, model.rows.select(*models.base.COLUMNS).collect())), kind
    for kind in ("parquet", "csv", "json", "orc", "text"):
        io.write_edges(edges, str(tmp_path / f"e_{kind}"), kind)
        assert sorted(map(tuple, io.read_edges(spark, str(tmp_path / f"e_{kind}"), kind).collect())) == sorted(map(tuple, edges.collect()))


def test_spanning_trees(spark):
    for seed in (0,):
        arcs = drawn(seed, 12, 40, 5)
        pairs = graph.as_undirected(frame(spark, arcs)).persist()
        plain = [(r.a, r.b, r.w) for r in pairs.collect()]
        assert sorted((r.a, r.b) for r in models.accepted(pairs).collect()) == kruskal(plain)
        assert models.mst(pairs).rows.count() == len(plain) - 1
        assert models.mst(pairs, "accepted").rows.count() == len(kruskal(plain)) - 1
        for scope in ("scanned", "accepted"):
            assert verify.same_mst(pairs, assign.spanning(pairs, scope)) == 0
    two = graph.as_undirected(frame(spark, [(0, 1, 3), (5, 6, 2), (6, 7, 2), (5, 7, 2)]))
    assert models.accepted(two).count() == 3
    assert models.accepted(two.limit(0)).count() == 0


def test_undirected_release(spark):
    pairs = graph.as_undirected(frame(spark, drawn(4, 15, 60, 9)))
    anon = assign.undirected(pairs).withColumnRenamed("w_anon", "w").persist()
    old, new = (graph.both_ways(x).select("src", "dst", "w") for x in (pairs, anon))
    r = verify.search_report(old, new).first()
    assert (r.wrong_parents, r.wrong_ranks) == (0, 0)
    ties = undirected_ties(searched(old)[1], pairs)
    values = models.linear(old).label_values(old)
    at = lambda c: values.select(F.col("label").alias(c), F.col("t").alias(f"{c}_t"))
    for c in ("there_label", "back_label", "there_base", "back_base"):
        ties = ties.join(at(c), c, "left")
    zero = lambda c: F.coalesce(c, F.lit(0))
    assert ties.filter(zero("there_label_t") - zero("there_base_t") != zero("back_label_t") - zero("back_base_t")).isEmpty()


def test_neighbour_lists(spark):
    edges = frame(spark, drawn(6, 10, 70, 4)).persist()
    degree = edges.groupBy("src").count().collect()
    assert models.knn(edges, 3).rows.count() == sum(r["count"] - 1 for r in degree)
    assert models.knn(edges, 3, ordered=False).rows.count() == edges.count()
    assert models.knn(edges, 3, ordered=False, floor="tracked").rows.count() == 0
    assert verify.same_knn(edges, assign.neighbours(edges, 3), 3) == 0
    assert verify.same_knn(edges, assign.neighbour_sets(edges, 3), 3, ordered=False) == 0
    assert verify.same_knn(edges, baselines.noise(edges, 90), 3) > 0


def test_order_primitives_equal_global_windows(spark):
    rng = random.Random(1)
    df = spark.createDataFrame([(k, rng.randint(0, 9), rng.randint(1, 50)) for k in range(500)], "id long, g long, x long").repartition(7)
    rows = sorted(((r.g, r.id, r.x) for r in df.collect()))
    ranked = {r.id: r.rk for r in order.global_rank(df, ["g", "id"]).collect()}
    assert all(ranked[i] == k for k, (_, i, _) in enumerate(rows))
    lagged = {r.id: r.prev_x for r in order.global_lag(df, ["g", "id"], ["x"]).collect()}
    assert all(lagged[i] == (rows[k - 1][2] if k else None) for k, (_, i, _) in enumerate(rows))
    summed = {r.id: r.total for r in order.global_cumsum(df, ["g", "id"], "x").collect()}
    total = 0
    for _, i, x in rows:
        total += x
        assert summed[i] == total
    assert order.global_rank(df.limit(0), ["g"]).count() == 0


def test_weights_move_the_split_and_not_the_total(spark):
    arcs = frame(spark, drawn(7, 40, 400)).select("src", "dst")
    totals, split = set(), set()
    for dist in ("uniform", "pareto", "normal"):
        e = weights.draw(arcs, dist).persist()
        assert e.agg(F.min("w")).first()[0] >= 100 and (dist != "uniform" or e.agg(F.max("w")).first()[0] <= 10000)
        counts = {r.category: r.n_rows for r in measures.complexity(models.linear(e)).collect()}
        totals.add(counts[None])
        split.add(counts["I"])
    assert len(totals) == 1 and len(split) > 1


def test_balls(spark):
    edges = frame(spark, [(0, 1, 1), (1, 2, 1), (2, 3, 1), (3, 4, 1), (2, 0, 1), (9, 0, 1)])
    assert sorted((r.src, r.dst) for r in extract.ball(edges, 0, 2).collect()) == [(0, 1), (1, 2), (2, 0)]
    assert {(r.v, r.hops) for r in extract.reached(edges, 0, 3).collect()} == {(0, 0), (1, 1), (2, 2), (3, 3)}


@pytest.mark.parametrize("bad", [[(0, 1, 0)], [(0, 1, -3)], [(0, None, 2)], [(0, 1, 2), (0, 1, 5)], [(0, 1, None)], [(0, 1 << 40, 1)]])
def test_bad_edges_are_refused(spark, bad):
    with pytest.raises(ValueError):
        graph.validate_edges(frame(spark, bad))


def test_edges_are_cleaned(spark):
    e = graph.validate_edges(frame(spark, [(0, 1, 5), (0, 1, 2), (3, 3, 1)]), parallel="min")
    assert [tuple(r) for r in e.collect()] == [(0, 1, 2)]
    coded, ids = graph.encode_vertices(spark.createDataFrame([("b", "a"), ("a", "c")], "src string, dst string"), "src", "dst")
    assert ids.count() == 3 and coded.count() == 2 and {r.id for r in ids.collect()} == {0, 1, 2}


def test_simplex_and_first_order_method():
    a, b, c = np.array([[1, 1], [-1, 2], [-1, -1]]), np.array([10, 4, -3]), np.array([2, 3])
    x, value = lp.simplex(a, b, c)
    assert abs(value - 6) < 1e-9 and (a @ x <= b + 1e-9).all()
    with pytest.raises(ValueError):
        lp.simplex(np.array([[1.0], [-1.0]]), np.array([1, -2]), np.array([1]))
    with pytest.raises(ValueError):
        lp.simplex(np.array([[-1.0]]), np.array([0]), np.array([-1]))


def test_solvers_on_a_model(spark):
    edges = frame(spark, drawn(8, 7, 20, 9))
    model = models.reduced(edges)
    exact = lp.solve(model, lp.Objective.min_sum(), lp.Bounds(1, 100), "simplex").persist()
    o, t = searched(edges)
    least = lp.least_reduced(t).agg(F.sum("w")).first()[0]
    assert abs(exact.agg(F.sum("w")).first()[0] - least) < 1e-6
    near = lp.solve(model, lp.Objective.min_sum(), lp.Bounds(1, 100), "pdhg", iters=6)
    assert near.count() == exact.count()
    with pytest.raises(ValueError):
        lp.solve(models.reduced(frame(spark, FIXED["complete"])), bounds=lp.Bounds(1, 1), method="simplex")
    both = models.combine(model, models.reduced(edges, 1))
    assert {r.model for r in both.select("model").distinct().collect()} == {0, 1}


def test_single_vertex_and_no_arcs(spark):
    edges = frame(spark, [])
    o, t = searched(edges)
    assert [(r.v, r.d, r.rk) for r in o.collect()] == [(0, 0, 0)] and t.first().parent is None
    assert models.linear(edges, order=o).rows.count() == 0
    assert assign.reduced(edges, 0, o).count() == 0


def test_measures():
    assert measures.reduction(6718179, 55802) == 120.39 and measures.time_reduction(98.81, 2.835) == 97.13
    # Published counts obey the identities that this engine's do.
    for one, two, three, total in ((204626, 6457751, 55802, 6718179), (39030, 345917, 15507, 400454), (72130, 827508, 26109, 925747), (417526, 2039680, 237468, 2694674)):
        assert one + two + three == total
