"""The model with a row for each vertex after the source: the order in which vertices settle, and a floor for all
arcs outside the tree. floor="tracked" (no rows: the floor is kept at assignment), "explicit" (a row for each
such arc) or "none" (wrong on purpose: shows why a floor is needed)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import sssp, trace
from ..graph import label
from .base import LinearModel


def non_tree(edges: DataFrame, tree: DataFrame, undirected: bool = False) -> DataFrame:
    """Processed arcs that are not in the tree; with undirected, without the way back along a tree edge either."""
    arcs = edges.join(tree.select(F.col("v").alias("src")), "src", "left_semi")
    own = tree.filter("parent IS NOT NULL").select(F.col("parent").alias("src"), F.col("v").alias("dst"))
    if undirected:
        own = own.union(own.select("dst", "src"))
    return arcs.join(own, ["src", "dst"], "left_anti").select("src", "dst", "w")


def reduced(edges: DataFrame, source: int = 0, floor: str = "tracked", margin: int = 1, strict: str = "all", order: DataFrame | None = None, undirected: bool = False) -> LinearModel:
    if floor not in ("tracked", "explicit", "none"):
        raise ValueError("floor must be tracked, explicit or none")
    order = sssp.settle_order(sssp.distances(edges, source)) if order is None else order
    tree = sssp.tree(edges, order)
    rows = trace.extractions(tree, strict, margin)
    if floor == "explicit":
        last = tree.orderBy(F.desc("rk")).limit(1).select(sssp.tree_label().alias("lhs_label"))
        base = tree.select(F.col("v").alias("src"), sssp.tree_label().alias("base_label"))
        arcs = non_tree(edges, tree, undirected).join(base, "src").join(F.broadcast(last))  # one row
        own = label("src", "dst")
        rows = rows.unionByName(arcs.select((own * 2).alias("row_id"), F.lit("FLOOR").alias("category"), "lhs_label", own.alias("rhs_label"), F.nullif("base_label", F.lit(-1)).alias("base_label"), F.lit(margin).cast("long").alias("margin"), F.lit(False).alias("vacuous")))
    return LinearModel(rows, edges, tree, f"reduced, {floor} floor", undirected)
