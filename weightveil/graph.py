"""Edge tables: (src, dst, w), weights in whole hundredths, no loops, one row for each arc."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import order

#: Arc labels pack two vertex ids, and row ids are twice a label, so ids lie below this.
ID_LIMIT = 1 << 30
SOURCE_LABEL = -1


def label(src: Column | str, dst: Column | str) -> Column:
    """The id of the variable of arc src -> dst."""
    src, dst = (F.col(c) if isinstance(c, str) else c for c in (src, dst))
    return src * F.lit(1 << 32) + dst


def validate_edges(edges: DataFrame, parallel: str = "error", loops: str = "drop") -> DataFrame:
    """Edges as the models need them. Raises ValueError for null ends, ids out of range, weights that are null or not
    positive, and, with parallel="error", arcs given twice; parallel="min" keeps the lightest."""
    e = edges.select(F.col("src").cast("long"), F.col("dst").cast("long"), F.col("w").cast("long"))
    bad = e.agg(
        F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("without both ends"),
        F.count_if((F.least("src", "dst") < 0) | (F.greatest("src", "dst") >= ID_LIMIT)).alias("with ids out of range"),
        F.count_if(F.col("w").isNull() | (F.col("w") <= 0)).alias("without a positive weight"),
    ).first()
    for what, n in bad.asDict().items():
        if n:
            raise ValueError(f"{n} arcs {what}")
    if loops == "drop":
        e = e.filter("src != dst")
    if parallel == "min":
        return e.groupBy("src", "dst").agg(F.min("w").alias("w"))
    if not e.groupBy("src", "dst").count().filter("count > 1").isEmpty():
        raise ValueError("arcs given more than once")
    return e


def as_directed(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "w")


def as_undirected(edges: DataFrame) -> DataFrame:
    """a < b, eid, w: one row for each pair of joined vertices; the lightest of parallel arcs."""
    a, b = F.least("src", "dst"), F.greatest("src", "dst")
    return edges.filter("src != dst").groupBy(a.alias("a"), b.alias("b")).agg(F.min("w").alias("w")).select("a", "b", label("a", "b").alias("eid"), "w")


def both_ways(pairs: DataFrame) -> DataFrame:
    """src, dst, w, eid: the two arcs of each undirected edge, one variable for both."""
    there = pairs.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w", "eid")
    return there.unionByName(pairs.select(F.col("b").alias("src"), F.col("a").alias("dst"), "w", "eid"))


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("v")).union(edges.select("dst")).distinct()


def encode_vertices(df: DataFrame, src: str, dst: str) -> tuple[DataFrame, DataFrame]:
    """df with dense ids in place of its columns src and dst, and the table (name, id)."""
    names = df.select(F.col(src).cast("string").alias("name")).union(df.select(F.col(dst).cast("string"))).filter("name IS NOT NULL").distinct()
    ids = order.global_rank(names, ["name"], "id")
    out = df
    for c in (src, dst):
        side = ids.select(F.col("name").alias("_name"), F.col("id").alias("_id"))
        out = out.join(side, out[c].cast("string") == side["_name"]).withColumn(c, F.col("_id")).drop("_name", "_id")
    return out, ids
