"""Whether a released graph behaves as the original one: counts of what differs, 0 where all is kept."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import sssp
from .models import LinearModel, accepted
from .models.knn import lists


def _searched(edges: DataFrame, source: int) -> tuple[DataFrame, DataFrame]:
    order = sssp.settle_order(sssp.distances(edges, source))
    return order, sssp.tree(edges, order)


def _differs(a: DataFrame, b: DataFrame, key: str, value: str) -> DataFrame:
    """One row: n, how many keys have other values or are in one table only."""
    x, y = a.select(key, F.col(value).alias("_a"), F.lit(1).alias("_x")), b.select(key, F.col(value).alias("_b"), F.lit(1).alias("_y"))
    both = x.join(y, key, "full")
    return both.agg(F.count_if(F.col("_x").isNull() | F.col("_y").isNull() | ~F.col("_a").eqNullSafe(F.col("_b"))).cast("long").alias("n"))


def search_report(edges: DataFrame, anon: DataFrame, source: int = 0, tree: DataFrame | None = None) -> DataFrame:
    """One row: wrong_parents, wrong_ranks, intruders (new tree arcs that were none). anon: src, dst, w."""
    tree = _searched(edges, source)[1] if tree is None else tree
    _, new = _searched(anon, source)
    parents = _differs(tree, new, "v", "parent").withColumnRenamed("n", "wrong_parents")
    ranks = _differs(tree, new, "v", "rk").withColumnRenamed("n", "wrong_ranks")
    arcs = lambda t: t.filter("parent IS NOT NULL").select("parent", "v")
    odd = arcs(new).join(arcs(tree), ["parent", "v"], "left_anti").agg(F.count("*").alias("intruders"))
    return parents.join(F.broadcast(ranks)).join(F.broadcast(odd))  # one row each


def same_tree(edges: DataFrame, anon: DataFrame, source: int = 0) -> int:
    return search_report(edges, anon, source).first()["wrong_parents"]


def same_order(edges: DataFrame, anon: DataFrame, source: int = 0) -> int:
    return search_report(edges, anon, source).first()["wrong_ranks"]


def no_intruders(edges: DataFrame, anon: DataFrame, source: int = 0) -> int:
    return search_report(edges, anon, source).first()["intruders"]


def violations(model: LinearModel, weights: DataFrame) -> DataFrame:
    """The model's rows that weights (src, dst, w) break; vacuous rows can't be broken. A bound label (below -1) has the
    largest value that its rows place below it, so a row is broken if it isn't above all of those."""
    values = model.label_values(weights)
    zero = F.lit(0)
    rows = model.rows.filter("NOT vacuous AND rhs_label >= -1")
    own = model.rows.filter("rhs_label < -1").join(values.withColumnRenamed("label", "lhs_label"), "lhs_label")
    values = values.unionByName(own.groupBy(F.col("rhs_label").alias("label")).agg(F.max("t").alias("t")))
    for c in ("lhs", "rhs", "base"):
        rows = rows.join(values.select(F.col("label").alias(f"{c}_label"), F.col("t").alias(f"{c}_t")), f"{c}_label", "left")
    at = lambda c: F.coalesce(f"{c}_t", zero)
    return rows.filter(at("lhs") + F.col("margin") > at("rhs") - at("base"))


def same_mst(pairs: DataFrame, anon: DataFrame) -> int:
    """Edges in one forest only. anon: a, b, eid, w_anon."""
    a = accepted(pairs).select("eid")
    b = accepted(anon.select("a", "b", "eid", F.col("w_anon").alias("w"))).select("eid")
    return a.exceptAll(b).union(b.exceptAll(a)).count()


def same_knn(edges: DataFrame, anon: DataFrame, k: int, ordered: bool = True) -> int:
    """Entries of the lists that differ. anon: src, dst, w_anon."""
    kept = ["src", "dst", "place"] if ordered else ["src", "dst"]
    a = lists(edges, k).filter(F.col("place") <= k).select(*kept)
    b = lists(anon.select("src", "dst", F.col("w_anon").alias("w")), k).filter(F.col("place") <= k).select(*kept)
    return a.exceptAll(b).union(b.exceptAll(a)).count()
