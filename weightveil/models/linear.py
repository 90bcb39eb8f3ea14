"""The model with a row for each comparison of the search: about one for each arc."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import sssp, trace
from ..graph import label
from .base import LinearModel


def linear(edges: DataFrame, source: int = 0, categories: tuple[str, ...] = ("I", "II", "III"), margin: int = 1, strict: str = "all", order: DataFrame | None = None, bucket: int | None = None, undirected: bool = False) -> LinearModel:
    """undirected: edges has both arcs of each edge, and they are one variable. The edge form says so by the variable's
    id; over labels it takes equalities, t(u, v) - D(u) = t(v, u) - D(v), which undirected_ties() gives."""
    order = sssp.settle_order(sssp.distances(edges, source)) if order is None else order
    tree = sssp.tree(edges, order)
    rows = None
    if "I" in categories or "II" in categories:
        found = trace.relaxations(edges, order, source, bucket).filter(F.col("category").isin(*categories))
        rows = trace.relaxation_rows(found, strict, margin)
    if "III" in categories:
        steps = trace.extractions(tree, strict, margin)
        rows = steps if rows is None else rows.unionByName(steps)
    return LinearModel(rows, edges, tree, "undirected linear" if undirected else "linear", undirected)


def undirected_ties(tree: DataFrame, pairs: DataFrame) -> DataFrame:
    """there_label, back_label, there_base, back_base for each undirected edge (a, b): t(there) - t(there_base)
    equals t(back) - t(back_base)."""
    own = tree.select("v", sssp.tree_label().alias("label"))
    a, b = (own.select(F.col("v").alias(c), F.col("label").alias(f"{c}_label")) for c in "ab")
    met = pairs.join(a, "a").join(b, "b")
    return met.select(label("a", "b").alias("there_label"), label("b", "a").alias("back_label"), F.col("a_label").alias("there_base"), F.col("b_label").alias("back_base"))
