"""Connected components of a table of links, without a driver-side graph."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def components(links: DataFrame) -> DataFrame:
    """node, root for every node that a row (a, b) of links names; root is the same for all that are linked.

    Each round every node points to its smallest neighbour or itself, pointers are followed twice, and links
    are rewritten between what they point to, until none is left. Node ids should be hashes: then the
    smallest-neighbour chains are short and the rounds few."""
    spark = links.sparkSession
    edges, at = common.stored(links.select("a", "b").filter("a != b"), "links")
    steps: list[DataFrame] = []
    while not edges.isEmpty():
        both = edges.union(edges.select("b", "a")).groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low"))
        point, point_at = common.stored(both.select("node", F.least("node", "low").alias("root")), "point")
        for _ in range(2):
            up = point.select(F.col("node").alias("root"), F.col("root").alias("top"))
            point = point.join(up, "root").select("node", F.col("top").alias("root"))
        step, _ = common.stored(point, "step")
        common.drop(spark, point_at)
        a, b = (step.select(F.col("node").alias(c), F.col("root").alias(f"{c}_root")) for c in "ab")
        fewer, fewer_at = common.stored(edges.join(a, "a").join(b, "b").select(F.least("a_root", "b_root").alias("a"), F.greatest("a_root", "b_root").alias("b")).filter("a != b").distinct(), "links")
        common.drop(spark, at)
        edges, at = fewer, fewer_at
        steps.append(step)
    if not steps:
        return edges.select(F.col("a").alias("node"), F.col("b").alias("root"))
    out = steps[0]
    for step in steps[1:]:
        up = step.select(F.col("node").alias("root"), F.col("root").alias("top"))
        out = out.join(up, "root", "left").select("node", F.coalesce("top", "root").alias("root"))
    return out
