"""Reports on graphs and releases that users ask for besides the models: degrees, overlaps, as-of pairs, costs close by."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def degrees(edges: DataFrame) -> DataFrame:
    """degree, n_vertices, quarter (1..4 of the vertices, by out-degree), share_below: from the histogram, whose rows
    are as many as there are different degrees."""
    per = edges.groupBy("src").agg(F.count("*").alias("degree")).groupBy("degree").agg(F.count("*").alias("n_vertices"))
    before = Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, -1)
    all_of = Window.orderBy("degree").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    below = F.coalesce(F.sum("n_vertices").over(before), F.lit(0)) / F.sum("n_vertices").over(all_of)
    return per.select("degree", "n_vertices", F.round(below, 6).alias("share_below")).withColumn("quarter", F.floor(F.col("share_below") * 4) + 1)


def hubs(edges: DataFrame, k: int = 20) -> DataFrame:
    """The k vertices with the most arcs in, ties by id."""
    return edges.groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("in_degree")).orderBy(F.desc("in_degree"), "v").limit(k)


def tree_overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: tree arcs in both, in a alone, in either."""
    x, y = (t.filter("parent IS NOT NULL").select("parent", "v") for t in (a, b))
    parts = x.intersect(y).withColumn("k", F.lit(1)).union(x.exceptAll(y).withColumn("k", F.lit(2))).union(x.union(y).distinct().withColumn("k", F.lit(3)))
    count = lambda k, name: F.count_if(F.col("k") == k).cast("long").alias(name)
    return parts.agg(count(1, "in_both"), count(2, "in_first"), count(3, "in_either"))


def close_costs(order: DataFrame, within: int) -> DataFrame:
    """Pairs of vertices a, b (a settled first) whose costs differ by at most `within`. Costs are cut into steps of that
    width, so a pair meets in a's step or the next one and no join is over all pairs."""
    step = F.floor(F.col("d") / within)
    a = order.select(F.col("v").alias("a"), F.col("d").alias("d_a"), F.col("rk").alias("rk_a"), F.explode(F.array(step, step + 1)).alias("step"))
    b = order.select(F.col("v").alias("b"), F.col("d").alias("d_b"), F.col("rk").alias("rk_b"), step.alias("step"))
    return a.join(b, "step").filter((F.col("rk_a") < F.col("rk_b")) & (F.col("d_b") - F.col("d_a") <= within)).select("a", "b", (F.col("d_b") - F.col("d_a")).alias("apart"))


def as_of(events: DataFrame, facts: DataFrame) -> DataFrame:
    """events (key, at, id) with the latest fact (key, at, value) at or before each, null if there is none."""
    none = F.lit(None)
    both = events.select("key", "at", "id", none.cast("double").alias("value"), F.lit(1).alias("side"))
    both = both.unionByName(facts.select("key", "at", none.cast("long").alias("id"), F.col("value").cast("double").alias("value"), F.lit(0).alias("side")))
    # Of facts at the same time the largest value counts.
    w = Window.partitionBy("key").orderBy("at", "side", "value").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("latest", F.last("value", ignorenulls=True).over(w)).filter("side = 1").select("key", "id", F.col("latest").alias("value"))
