"""Models of nearest neighbours: of each vertex by arc weight, or of one source by path cost."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .. import sssp, trace
from ..graph import label
from .base import LinearModel


def lists(edges: DataFrame, k: int) -> DataFrame:
    """src, dst, w, place: place 1..k for the k lightest arcs of each vertex (ties by dst), more for the others."""
    return edges.select("src", "dst", "w", F.row_number().over(Window.partitionBy("src").orderBy("w", "dst")).cast("long").alias("place"))


def knn(edges: DataFrame, k: int, ordered: bool = True, floor: str = "rows", margin: int = 1) -> LinearModel:
    """ordered: each of the k is below the next, and the k-th below every other arc. Otherwise only the set is kept:
    each of the k is below a bound of their vertex, which is below every other arc (bound labels: -2 - src); with floor="tracked"
    there are no rows, and assignment gives the others more than the k."""
    if not ordered and floor == "tracked":
        rows = _rows(edges.limit(0), F.lit(None).cast("long"), F.lit(None).cast("long"), margin)
        return LinearModel(rows, edges, None, "knn set, tracked")
    at = lists(edges, k)
    if not ordered:
        bound = -2 - F.col("src")
        below = F.col("place") <= k
        return LinearModel(_rows(at, F.when(below, label("src", "dst")).otherwise(bound), F.when(below, bound).otherwise(label("src", "dst")), margin), edges, None, "knn set")
    last = Window.partitionBy("src").orderBy("w", "dst")
    before = F.lag("dst").over(last)
    kth = F.max(F.when(F.col("place") == k, F.col("dst"))).over(Window.partitionBy("src"))
    at = at.withColumn("_low", F.when(F.col("place") <= k, before).otherwise(kth)).filter("place > 1")
    return LinearModel(_rows(at, label("src", "_low"), label("src", "dst"), margin), edges, None, "knn")


def _rows(df: DataFrame, lhs, rhs, margin: int) -> DataFrame:
    return df.select(
        label("src", "dst").alias("row_id"), F.lit("KNN").alias("category"), lhs.alias("lhs_label"), rhs.alias("rhs_label"),
        F.lit(None).cast("long").alias("base_label"), F.lit(margin).cast("long").alias("margin"), F.lit(False).alias("vacuous"))


def knn_path(edges: DataFrame, source: int, k: int, margin: int = 1) -> LinearModel:
    """The k vertices nearest to source by path, in order: k rows. All arcs outside their tree need a floor above
    the k-th cost at assignment."""
    order = sssp.nearest_order(sssp.distances(edges, source, settle=k), k)
    tree = sssp.tree(edges, order).join(order.select("v"), "v", "left_semi")
    return LinearModel(trace.extractions(tree, "all", margin), edges, tree, "knn by path")
