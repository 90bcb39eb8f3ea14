"""From solutions to the graph that is released: same arcs, new weights."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import lp, sssp, trace
from .graph import both_ways, validate_edges
from .models import accepted, knn
from .models.knn import lists
from .models.mst import mst


def default_slack(src: str = "src", dst: str = "dst") -> Column:
    return (F.col(src) * 31 + F.col(dst) * 17) % 97


def apply(edges: DataFrame, solution: DataFrame) -> DataFrame:
    """src, dst, w_anon; arcs that the solution doesn't name keep their weight."""
    new = solution.select("src", "dst", F.col("w").alias("_new"))
    return edges.select("src", "dst", "w").join(new, ["src", "dst"], "left").select("src", "dst", F.coalesce("_new", "w").alias("w_anon"))


def with_floor(edges: DataFrame, tree_solution: DataFrame, ecc: int, slack: Column | None = None) -> DataFrame:
    """src, dst, w_anon: the solution's weight on tree arcs, more than ecc on all others."""
    slack = default_slack() if slack is None else slack
    new = tree_solution.select("src", "dst", F.col("w").alias("_new"))
    return edges.select("src", "dst").join(new, ["src", "dst"], "left").select("src", "dst", F.coalesce("_new", ecc + 1 + slack).cast("long").alias("w_anon"))


def reweighted(anon: DataFrame) -> DataFrame:
    """The released graph as edges again."""
    return anon.select("src", "dst", F.col("w_anon").alias("w"))


def _new_ecc(tree: DataFrame, solution: DataFrame) -> int:
    return sssp.eccentricity(sssp.tree_costs(tree, solution))


def reduced(edges: DataFrame, source: int = 0, order: DataFrame | None = None, solver: str = "sample", gap=lp.sample.default_gap, floor: bool = True, margin: int = 1) -> DataFrame:
    """Order and tree kept; floor=False leaves the other arcs' weights alone, which breaks the tree."""
    order = sssp.settle_order(sssp.distances(edges, source)) if order is None else order
    tree = sssp.tree(edges, order)
    solution = lp.sample_reduced(tree, gap) if solver == "sample" else lp.least_reduced(tree, margin)
    return with_floor(edges, solution, _new_ecc(tree, solution)) if floor else apply(edges, solution)


def linear(edges: DataFrame, source: int = 0, order: DataFrame | None = None, solver: str = "sample", gap=lp.sample.default_gap, bucket: int | None = None) -> DataFrame:
    """Every comparison of the search kept. Arcs that it never processes keep their weights."""
    order = sssp.settle_order(sssp.distances(edges, source)) if order is None else order
    tree = sssp.tree(edges, order)
    found = trace.relaxations(edges, order, source, bucket)
    return apply(edges, lp.sample_linear(found, tree, gap) if solver == "sample" else lp.strided_linear(found, tree))


def spanning(pairs: DataFrame, scope: str = "scanned", gap=lp.sample.default_gap) -> DataFrame:
    """a, b, eid, w_anon with the same spanning forest."""
    values = lp.sample_chain(mst(pairs, scope), gap)
    out = pairs.join(values.select(F.col("label").alias("eid"), F.col("w").alias("_new")), "eid", "left")
    if scope == "scanned":
        alone = F.lit(1)  # a graph of one edge has no row
        return out.select("a", "b", "eid", F.coalesce("_new", alone).cast("long").alias("w_anon"))
    top = values.agg(F.max("w")).first()[0] or 0
    own = accepted(pairs).select("eid", F.lit(True).alias("_own"))
    out = out.join(own, "eid", "left")
    other = F.when(F.col("_own"), F.lit(1)).otherwise(top + 1 + (F.col("a") * 31 + F.col("b") * 17) % 97)
    return out.select("a", "b", "eid", F.coalesce("_new", other).cast("long").alias("w_anon"))


def neighbours(edges: DataFrame, k: int, gap=lp.sample.default_gap) -> DataFrame:
    """src, dst, w_anon with the same list of k nearest for each vertex: prefix sums along each list; all others get more
    than the k-th and keep no order."""
    at = lists(edges, k)
    upto = Window.partitionBy("src").orderBy("place").rowsBetween(Window.unboundedPreceding, 0)
    at = at.withColumn("_t", F.sum(F.when(F.col("place") <= k, gap(F.col("src") + F.col("place"))).otherwise(0)).over(upto))
    top = F.max("_t").over(Window.partitionBy("src"))
    return at.select("src", "dst", F.when(F.col("place") <= k, F.col("_t")).otherwise(top + 1 + default_slack()).cast("long").alias("w_anon"))


def neighbour_sets(edges: DataFrame, k: int) -> DataFrame:
    """src, dst, w_anon with the same set of k nearest for each vertex, in no order kept."""
    at = lists(edges, k)
    inside = 1 + default_slack()
    top = F.max(F.when(F.col("place") <= k, inside)).over(Window.partitionBy("src"))
    return at.select("src", "dst", F.when(F.col("place") <= k, inside).otherwise(top + 1 + default_slack()).cast("long").alias("w_anon"))


def path_neighbours(edges: DataFrame, source: int, k: int) -> DataFrame:
    """src, dst, w_anon with the same k nearest by path from source."""
    from .models.knn import knn_path

    tree = knn_path(edges, source, k).tree
    solution = lp.sample_reduced(tree)
    return with_floor(edges, solution, _new_ecc(tree, solution))


def undirected(pairs: DataFrame, source: int = 0, gap=lp.sample.default_gap) -> DataFrame:
    """a, b, eid, w_anon: the reduced model with one weight for both ways of an edge."""
    edges = both_ways(pairs)
    order = sssp.settle_order(sssp.distances(edges, source))
    tree = sssp.tree(edges, order)
    solution = lp.sample_reduced(tree, gap)
    ecc = _new_ecc(tree, solution)
    own = solution.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), F.col("w").alias("_new"))
    slack = (F.col("a") * 31 + F.col("b") * 17) % 97
    return pairs.join(own, ["a", "b"], "left").select("a", "b", "eid", F.coalesce("_new", ecc + 1 + slack).cast("long").alias("w_anon"))


def anonymize(edges: DataFrame, source: int = 0, model: str = "reduced", solver: str = "sample", seed: int | None = None, **options) -> DataFrame:
    """The released graph: reduced, linear, mst (undirected edges a, b, eid, w) or knn (option k). With a seed the gaps are drawn.
    Edges that no model can take (see graph.validate_edges) raise ValueError; loops are dropped."""
    gap = lp.sample.default_gap if seed is None else lp.sample.hashed_gap(seed)
    if model == "mst":
        validate_edges(edges.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w"))
    else:
        edges = validate_edges(edges)
    if model == "reduced":
        return reduced(edges, source, solver=solver, gap=gap, **options)
    if model == "linear":
        return linear(edges, source, solver=solver, gap=gap, **options)
    if model == "mst":
        return spanning(edges, gap=gap, **options)
    if model == "knn":
        return neighbours(edges, gap=gap, **options)
    raise ValueError("model must be reduced, linear, mst or knn")


__all__ = ["anonymize", "apply", "knn", "linear", "neighbour_sets", "neighbours", "path_neighbours", "reduced", "reweighted", "spanning", "undirected", "with_floor"]
