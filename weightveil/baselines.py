"""What one might do instead: columns src, dst, w_anon each."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import assign, sssp
from .models.reduced import non_tree


def noise(edges: DataFrame, percent: int = 10) -> DataFrame:
    """Each weight times 1 +- percent, from its ids; keeps neither order nor tree in general."""
    k = (F.col("src") * 48271 + F.col("dst") * 69621 + 7) % (2 * percent + 1) - percent
    return edges.select("src", "dst", F.greatest(F.floor(F.col("w") * (100 + k) / 100), F.lit(1)).cast("long").alias("w_anon"))


def scale(edges: DataFrame, factor: int = 3) -> DataFrame:
    """All weights times one factor: keeps everything and hides no ratio."""
    return edges.select("src", "dst", (F.col("w") * factor).cast("long").alias("w_anon"))


def floor_only(edges: DataFrame, source: int = 0, order: DataFrame | None = None) -> DataFrame:
    """Any weights on the tree, a floor elsewhere: keeps the tree but not the order."""
    order = sssp.settle_order(sssp.distances(edges, source)) if order is None else order
    tree = sssp.tree(edges, order)
    any_weight = tree.filter("parent IS NOT NULL").select(F.col("parent").alias("src"), F.col("v").alias("dst"), (1 + (F.col("parent") * 131 + F.col("v") * 37) % 89).alias("w"))
    return assign.with_floor(edges, any_weight, sssp.eccentricity(sssp.tree_costs(tree, any_weight)))


def no_floor(edges: DataFrame, source: int = 0, order: DataFrame | None = None) -> DataFrame:
    """The order's rows alone: arcs outside the tree keep their weights and may become the shorter way."""
    return assign.reduced(edges, source, order, floor=False)


__all__ = ["floor_only", "no_floor", "noise", "non_tree", "scale"]
