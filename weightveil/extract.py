"""The graph around one vertex."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import stored


def reached(edges: DataFrame, root: int, k: int) -> DataFrame:
    """v, hops: the vertices within k hops of root along arcs, root included."""
    spark = edges.sparkSession
    seen = spark.range(1).select(F.lit(root).cast("long").alias("v"), F.lit(0).alias("hops"))
    frontier = seen
    arcs = edges.select("src", "dst")
    for hop in range(1, k + 1):
        new = frontier.join(arcs, F.col("v") == F.col("src")).select(F.col("dst").alias("v")).distinct().join(seen, "v", "left_anti").withColumn("hops", F.lit(hop))
        seen = stored(seen.unionByName(new), "hops")
        frontier = seen.filter(F.col("hops") == hop)
    return seen


def ball(edges: DataFrame, root: int = 0, k: int = 3) -> DataFrame:
    """The arcs between vertices within k hops of root."""
    inside = reached(edges, root, k).select("v")
    e = edges.join(inside.withColumnRenamed("v", "src"), "src", "left_semi")
    return e.join(inside.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst", "w")
