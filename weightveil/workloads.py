"""The experiments on the given tables, as queries by name, and DuckDB SQL that gives the same rows.

Shortest paths run in the ball of three hops around vertex 0, as published experiments of this kind do; a ball's
distances aren't those of the whole graph. Neighbour lists and spanning trees have no source and run on whole graphs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import assign, baselines, extract, graph, graphs, measures, models, oracles, reports, sql, sssp, streaming, trace, verify, weights
from .lp import Bounds, Objective, sample_reduced, solve
from .models.knn import lists
from .storage import stored

ROOT, HOPS = 0, 3
BUILDERS = {"part": graphs.copart, "trade": graphs.trade, "user": graphs.succession, "nation": graphs.nation_flow}
GRAPHS = tuple(BUILDERS)


class Substrate:
    """One graph's ball, settle order, tree and trace, each written once."""

    def __init__(self, edges: DataFrame, source: int = ROOT):
        self.edges, self.source = edges, source
        self._made: dict[str, DataFrame] = {}

    def _once(self, name: str, make) -> DataFrame:
        if name not in self._made:
            self._made[name] = stored(make(), name)
        return self._made[name]

    @property
    def order(self) -> DataFrame:
        return self._once("order", lambda: sssp.settle_order(sssp.distances(self.edges, self.source)))

    @property
    def tree(self) -> DataFrame:
        return self._once("tree", lambda: sssp.tree(self.edges, self.order))

    @property
    def trace(self) -> DataFrame:
        return self._once("trace", lambda: trace.relaxations(self.edges, self.order, self.source))


#: Graphs whose search queries share. That of nations takes seconds, so a query on it makes its own from the tables.
SHARED = ("part", "trade", "user")
_known: dict[tuple, Substrate] = {}


def whole(spark: SparkSession, sf_dir: str, g: str) -> DataFrame:
    return weights.uniform(BUILDERS[g](spark, sf_dir))


def substrate(spark: SparkSession, sf_dir: str, g: str, weigh: str = "uniform") -> Substrate:
    """Kept for the life of the session's application where g is in SHARED, so that queries on one graph share its search."""
    key = (spark.sparkContext.applicationId, sf_dir, g, weigh)
    if key in _known:
        return _known[key]
    arcs = BUILDERS[g](spark, sf_dir)
    if weigh == "cents":
        edges = weights.from_column(arcs, "cents", "sum")
    elif weigh == "gap":
        edges = weights.from_column(arcs, "gap_ms", "min")
    else:
        edges = weights.draw(arcs, weigh)
    if g not in SHARED:
        edges = stored(edges, "arcs")  # few rows of many: the ball's rounds don't read the tables again
    made = Substrate(stored(extract.ball(edges, ROOT, HOPS), g))
    if g in SHARED:
        _known[key] = made
    return made


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The reduced model's release of the part graph."""
    s = substrate(spark, sf_dir, "part")
    return assign.reduced(s.edges, ROOT, s.order)


def _pairs(spark: SparkSession, sf_dir: str, g: str) -> DataFrame:
    """Undirected edges of the whole graph, weighted by their own two ids."""
    e = BUILDERS[g](spark, sf_dir)
    arcs = e.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    return stored(graph.as_undirected(weights.uniform(arcs)), "pairs")


def _linear(s: Substrate) -> DataFrame:
    return trace.relaxation_rows(s.trace).unionByName(trace.extractions(s.tree))


def _counts(s: Substrate, name: str) -> DataFrame:
    return measures.category_table(_linear(s).withColumn("graph", F.lit(name)))


def _verified(kind: str, g: str):
    def query(spark, sf_dir):
        s = substrate(spark, sf_dir, g)
        make = {"reduced": lambda: assign.reduced(s.edges, ROOT, s.order), "linear": lambda: assign.linear(s.edges, ROOT, s.order), "strided": lambda: assign.linear(s.edges, ROOT, s.order, solver="strided"),
                "least": lambda: assign.reduced(s.edges, ROOT, s.order, solver="least"), "nofloor": lambda: baselines.no_floor(s.edges, ROOT, s.order), "flooronly": lambda: baselines.floor_only(s.edges, ROOT, s.order),
                "noise": lambda: baselines.noise(s.edges), "scale": lambda: baselines.scale(s.edges)}[kind]
        return verify.search_report(s.edges, assign.reweighted(stored(make(), "anon")), ROOT, s.tree)

    return query


def _reduction(g: str):
    def query(spark, sf_dir):
        s = substrate(spark, sf_dir, g)
        n, m = s.tree.agg((F.count("*") - 1).alias("reduced_rows")), _linear(s).agg(F.count("*").alias("linear_rows"))
        return m.join(F.broadcast(n)).withColumn("times", F.round(F.col("linear_rows") / F.col("reduced_rows"), 2))

    return query


def _report(spark, sf_dir):
    """Rows of both models for all graphs, with totals: n_rows by graph, model, category."""
    out = None
    for g in GRAPHS:
        s = substrate(spark, sf_dir, g)
        rows = _linear(s).select(F.lit(g).alias("graph"), F.lit("linear").alias("model"), "category")
        rows = rows.union(trace.extractions(s.tree).select(F.lit(g), F.lit("reduced"), "category"))
        out = rows if out is None else out.union(rows)
    return out.rollup("graph", "model", "category").agg(F.count("*").alias("n_rows"))


def _sweep(spark, sf_dir):
    out = None
    for dist in ("uniform", "exponential", "pareto", "jitter", "normal"):
        counts = _counts(substrate(spark, sf_dir, "user", dist), dist)
        out = counts if out is None else out.unionByName(counts)
    return out


def _explicit(spark, sf_dir):
    s = substrate(spark, sf_dir, "part")
    return models.reduced(s.edges, ROOT, "explicit", order=s.order).rows


def _knn_path(spark, sf_dir):
    s = substrate(spark, sf_dir, "part")
    order = sssp.nearest_order(sssp.distances(s.edges, ROOT, settle=20), 20)
    return order.select("v", "d", "rk")


def _solved(method: str):
    """The least total weight of the tree in the reduced model (rank gaps of one hundredth), and how many of its rows the
    solution breaks. pdhg: whether its total is at most that of the feasible sample."""

    def query(spark, sf_dir):
        s = substrate(spark, sf_dir, "nation")
        model = models.reduced(s.edges, ROOT, order=s.order)
        x = stored(solve(model, Objective.min_sum(), Bounds(1.0, 10000.0), method, iters=40), "solved")
        broken = verify.violations(models.LinearModel(model.rows.withColumn("margin", F.col("margin") - 1e-6), s.tree.select(F.col("parent").alias("src"), F.col("v").alias("dst")), s.tree), x).agg(F.count("*").alias("broken"))
        out = x.agg(F.count("*").alias("n_vars"), F.round(F.sum("w"), 3).alias("total")).join(F.broadcast(broken))
        if method == "simplex":
            return out
        sampled = sample_reduced(s.tree).agg(F.sum("w").alias("sampled"))
        return out.join(F.broadcast(sampled)).select("n_vars", "broken", (F.col("total") <= F.col("sampled")).alias("near"))

    return query


def _undirected(spark, sf_dir):
    pairs = _pairs(spark, sf_dir, "user")
    anon = stored(assign.undirected(pairs, ROOT), "anon")
    return verify.search_report(graph.both_ways(pairs).select("src", "dst", "w"), graph.both_ways(anon.withColumnRenamed("w_anon", "w")).select("src", "dst", "w"), ROOT)


def _knn_kept(spark, sf_dir):
    e = whole(spark, sf_dir, "user")
    wrong = (verify.same_knn(e, assign.neighbours(e, 5), 5), verify.same_knn(e, assign.neighbour_sets(e, 5), 5, ordered=False))
    return spark.range(1).select(*(F.lit(n).cast("long").alias(c) for n, c in zip(wrong, ("lists_differ", "sets_differ"), strict=True)))


def _named(counts: DataFrame) -> DataFrame:
    """Subtotals under the name any."""
    return counts.select(*(F.coalesce(F.col(c).cast("string"), F.lit("any")).alias(c) for c in ("category", "vacuous")), "n_rows")


def _as_of(spark, sf_dir):
    """Each purchase with the value of the user's latest view."""
    ev = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("user_id").alias("key"), F.col("ts").alias("at"), F.col("event_id").alias("id"), "value", "event_type")
    return reports.as_of(ev.filter("event_type = 'purchase'"), ev.filter("event_type = 'view'"))


def _carried_weights(spark, sf_dir):
    """Weights that events carry in their properties, on user successions: the mean of k, 1 at least."""
    from . import order

    ev = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "user_id", "ts", F.get_json_object("props", "$.k").cast("long").alias("k"))
    arcs = order.global_lag(ev, ["ts", "event_id"], ["user_id"]).filter("prev_user_id != user_id")
    return weights.from_column(arcs.select(F.col("prev_user_id").alias("src"), F.col("user_id").alias("dst"), "k"), "k", "max")


def _links(spark, sf_dir):
    coded, names = graph.encode_vertices(graphs.page_links(spark, sf_dir), "src", "dst")
    n = names.agg(F.count("*").alias("n_names"))
    return coded.agg(F.count("*").alias("n_arcs"), F.countDistinct("src").alias("n_hosts"), F.countDistinct("dst").alias("n_targets")).join(F.broadcast(n))


def _violations(spark, sf_dir):
    """Rows that each release breaks: its own model none, noise some."""
    s = substrate(spark, sf_dir, "user")
    model = models.LinearModel(_linear(s), s.edges, s.tree)
    out = None
    for name, anon in (("linear", assign.linear(s.edges, ROOT, s.order)), ("noise", baselines.noise(s.edges))):
        n = verify.violations(model, assign.reweighted(anon)).agg(F.lit(name).alias("release"), F.count("*").alias("broken"))
        out = n if out is None else out.union(n)
    return out


QUERIES = {}
for _g in GRAPHS:
    QUERIES[f"graph_summary_{_g}"] = lambda spark, d, g=_g: measures.graph_summary(whole(spark, d, g))
    QUERIES[f"sssp_dist_{_g}"] = lambda spark, d, g=_g: substrate(spark, d, g).order.select("v", "d")
    QUERIES[f"linear_rows_{_g}"] = lambda spark, d, g=_g: _linear(substrate(spark, d, g))
    QUERIES[f"linear_counts_{_g}"] = lambda spark, d, g=_g: _counts(substrate(spark, d, g), g)
    QUERIES[f"reduced_rows_{_g}"] = lambda spark, d, g=_g: trace.extractions(substrate(spark, d, g).tree)
    QUERIES[f"reduced_counts_{_g}"] = lambda spark, d, g=_g: trace.extractions(substrate(spark, d, g).tree).agg(F.count("*").alias("n_rows"))
    QUERIES[f"reduction_{_g}"] = _reduction(_g)
    QUERIES[f"verify_reduced_{_g}"] = _verified("reduced", _g)
    QUERIES[f"verify_linear_{_g}"] = _verified("linear", _g)
QUERIES |= {f"ball_part_k{k}": lambda spark, d, k=k: extract.ball(whole(spark, d, "part"), ROOT, k) for k in (1, 2, 3)}
QUERIES |= {
    "ball_trade_k3": lambda spark, d: extract.ball(whole(spark, d, "trade"), ROOT, 3),
    "weights_uniform_part": lambda spark, d: whole(spark, d, "part"),
    "weights_exponential_user": lambda spark, d: weights.draw(graphs.succession(spark, d), "exponential"),
    "weights_pareto_user": lambda spark, d: weights.draw(graphs.succession(spark, d), "pareto"),
    "weights_jitter_user": lambda spark, d: weights.draw(graphs.succession(spark, d), "jitter"),
    "weights_normal_user": lambda spark, d: weights.draw(graphs.succession(spark, d), "normal"),
    "weights_amount_nation": lambda spark, d: weights.from_column(graphs.nation_flow(spark, d), "cents", "sum"),
    "sssp_tree_part": lambda spark, d: substrate(spark, d, "part").tree,
    "sssp_delta_user": lambda spark, d: sssp.distances(substrate(spark, d, "user").edges, ROOT, "delta", 500),
    "settle_order_part": lambda spark, d: substrate(spark, d, "part").order,
    "trace_user": lambda spark, d: substrate(spark, d, "user").trace,
    "tree_paths_nation": lambda spark, d: sssp.paths(substrate(spark, d, "nation").tree).select("v", F.size("path").cast("long").alias("depth"), F.array_join("path", " ").alias("path")),
    "reduced_explicit_part": _explicit,
    "complexity_report": _report,
    "distribution_sweep_user": _sweep,
    "linear_counts_nation_amount": lambda spark, d: _counts(substrate(spark, d, "nation", "cents"), "nation"),
    "linear_counts_user_gap": lambda spark, d: _counts(substrate(spark, d, "user", "gap"), "user"),
    "anon_reduced_part": flagship,
    "anon_least_part": lambda spark, d: assign.reduced((s := substrate(spark, d, "part")).edges, ROOT, s.order, solver="least"),
    "anon_linear_part": lambda spark, d: assign.linear((s := substrate(spark, d, "part")).edges, ROOT, s.order),
    "anon_linear_user": lambda spark, d: assign.linear((s := substrate(spark, d, "user")).edges, ROOT, s.order),
    "anon_strided_user": lambda spark, d: assign.linear((s := substrate(spark, d, "user")).edges, ROOT, s.order, solver="strided"),
    "verify_strided_user": _verified("strided", "user"),
    "verify_least_part": _verified("least", "part"),
    "verify_undirected_user": _undirected,
    "ablate_nofloor_part": _verified("nofloor", "part"),
    "ablate_flooronly_user": _verified("flooronly", "user"),
    "baseline_noise_user": _verified("noise", "user"),
    "baseline_scale_user": _verified("scale", "user"),
    "violations_user": _violations,
    "matrix_cells_nation": lambda spark, d: models.linear((s := substrate(spark, d, "nation")).edges, ROOT, order=s.order).to_matrix(),
    "edge_space_nation": lambda spark, d: models.linear((s := substrate(spark, d, "nation")).edges, ROOT, order=s.order).to_edge_space(),
    "edge_space_undirected_nation": lambda spark, d: models.linear(stored(graph.both_ways(_pairs(spark, d, "nation")).select("src", "dst", "w"), "sides"), ROOT, undirected=True).to_edge_space(),
    "matrix_stats_nation": lambda spark, d: measures.matrix_stats(models.linear((s := substrate(spark, d, "nation")).edges, ROOT, order=s.order)),
    "combined_sources_nation": lambda spark, d: models.combine(*(models.reduced(e, v) for e in [substrate(spark, d, "nation").edges] for v in (0, 1))).groupBy("model", "category").agg(F.countDistinct("row_id").alias("n_rows"), F.count("*").alias("nnz")),
    "solve_simplex_nation": _solved("simplex"),
    "solve_pdhg_nation": _solved("pdhg"),
    "disclosure_user": lambda spark, d: measures.disclosure((s := substrate(spark, d, "user")).edges, assign.reduced(s.edges, ROOT, s.order)),
    "mst_rows_nation": lambda spark, d: models.mst(_pairs(spark, d, "nation")).rows,
    "mst_rows_user": lambda spark, d: models.mst(_pairs(spark, d, "user")).rows,
    "mst_accepted_rows_user": lambda spark, d: models.mst(_pairs(spark, d, "user"), "accepted").rows,
    "mst_edges_nation": lambda spark, d: models.accepted(_pairs(spark, d, "nation")),
    "mst_edges_user": lambda spark, d: models.accepted(_pairs(spark, d, "user")),
    "anon_mst_nation": lambda spark, d: assign.spanning(_pairs(spark, d, "nation")),
    "verify_mst_user": lambda spark, d: spark.range(1).select(F.lit(verify.same_mst(p := _pairs(spark, d, "user"), assign.spanning(p, "accepted"))).cast("long").alias("differs")),
    "knn_rows_user_k5": lambda spark, d: models.knn(whole(spark, d, "user"), 5).rows,
    "knn_set_rows_user_k5": lambda spark, d: models.knn(whole(spark, d, "user"), 5, ordered=False).rows,
    "knn_lists_part_k10": lambda spark, d: lists(whole(spark, d, "part"), 10).filter("place <= 10"),
    "knn_path_part_k20": _knn_path,
    "knn_path_rows_part_k20": lambda spark, d: models.knn_path(substrate(spark, d, "part").edges, ROOT, 20).rows,
    "anon_knn_path_part_k20": lambda spark, d: assign.path_neighbours(substrate(spark, d, "part").edges, ROOT, 20),
    "anon_knn_user": lambda spark, d: assign.neighbours(whole(spark, d, "user"), 5),
    "verify_knn_user": _knn_kept,
    "vecnn_graph_k8": graphs.vector_nn,
    "weights_carried_user": _carried_weights,
    "sql_linear_counts_user": lambda spark, d: _named(sql.linear_counts(spark, (s := substrate(spark, d, "user")).edges, s.order)),
    "sql_hops_nation": lambda spark, d: sql.hops(spark, substrate(spark, d, "nation").edges, 3),
    "cube_counts_user": lambda spark, d: _named(_linear(substrate(spark, d, "user")).cube("category", "vacuous").agg(F.count("*").alias("n_rows"))),
    "pivot_counts_user": lambda spark, d: _linear(substrate(spark, d, "user")).groupBy("vacuous").pivot("category", ["I", "II", "III"]).count(),
    "degrees_part": lambda spark, d: reports.degrees(whole(spark, d, "part")),
    "hubs_part": lambda spark, d: reports.hubs(whole(spark, d, "part")),
    "tree_overlap_user": lambda spark, d: reports.tree_overlap(substrate(spark, d, "user").tree, substrate(spark, d, "user", "exponential").tree),
    "close_costs_user": lambda spark, d: reports.close_costs(substrate(spark, d, "user").order, 100),
    "as_of_events": _as_of,
    "page_link_summary": _links,
    "window_arcs_user": lambda spark, d: streaming.window_edges(spark.read.parquet(f"{d}/events.parquet"), "1 hour"),
}

ORACLES = oracles.made(GRAPHS)
