"""What Dijkstra's search compares, without running it step by step.

Arcs into a vertex are processed in the order in which their sources settle. So the tentative cost that
an arc meets is the least cost by any earlier arc into the same vertex, and one running minimum gives every comparison."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import order as ordered
from .graph import SOURCE_LABEL, label
from .sssp import arrivals, tree_label


#: A window holds the arcs into one vertex from at most this many sources that settle one after the other.
STRETCH = 1 << 20


def relaxations(edges: DataFrame, order: DataFrame, source: int = 0, bucket: int | None = None) -> DataFrame:
    """src, dst, w, t, rk_src, prev_t, prev_src, category, vacuous: a row for each processed arc.

    Category I improves the tentative cost, II doesn't; vacuous: no cost was known. The source's cost is 0
    from the start. bucket: see order.running_min; by default STRETCH, where there are more ranks than that."""
    if bucket is None and order.count() > STRETCH:
        bucket = STRETCH
    arcs = arrivals(edges, order)
    met = ordered.running_min(arcs, "dst", "rk_src", F.struct("t", "rk_src", "src"), "_best", bucket)
    to_source = F.col("dst") == source
    prev_t = F.when(to_source, F.lit(0).cast("long")).otherwise(F.col("_best.t"))
    prev_src = F.when(~to_source, F.col("_best.src"))
    met = met.select("src", "dst", "w", "t", "rk_src", prev_t.alias("prev_t"), prev_src.alias("prev_src"))
    better = F.col("prev_t").isNull() | (F.col("t") < F.col("prev_t"))
    return met.withColumns({"category": F.when(better, "I").otherwise("II"), "vacuous": F.col("prev_t").isNull()})


def relaxation_rows(trace: DataFrame, strict: str = "all", margin: int = 1) -> DataFrame:
    """Rows lhs + margin <= rhs between labels. A vacuous row has its own label only."""
    own, first = label("src", "dst"), F.col("category") == "I"
    before = F.when(F.col("vacuous"), F.lit(None)).otherwise(F.coalesce(label("prev_src", "dst"), F.lit(SOURCE_LABEL))).cast("long")
    m = F.lit(margin) if strict == "all" else F.when(first, F.lit(margin)).otherwise(0)
    return trace.select(
        (own * 2).alias("row_id"), "category", F.when(first, own).otherwise(before).alias("lhs_label"), F.when(first, before).otherwise(own).alias("rhs_label"),
        F.lit(None).cast("long").alias("base_label"), F.when(F.col("vacuous"), 0).otherwise(m).cast("long").alias("margin"), "vacuous")


def extractions(tree: DataFrame, strict: str = "all", margin: int = 1) -> DataFrame:
    """A row for each pair of vertices settled one after the other, in label form."""
    at = tree.select("rk", tree_label().alias("label"))
    pairs = ordered.global_lag(at, ["rk"], ["label"]).filter("rk > 0")
    return pairs.select(
        (F.col("rk") * 2 + 1).alias("row_id"), F.lit("III").alias("category"), F.col("prev_label").alias("lhs_label"), F.col("label").alias("rhs_label"),
        F.lit(None).cast("long").alias("base_label"), F.lit(margin if strict == "all" else 0).cast("long").alias("margin"), F.lit(False).alias("vacuous"))
