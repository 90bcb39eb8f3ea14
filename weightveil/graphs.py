"""Graphs that the given tables hold: arcs (src, dst), each once, no loops."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .io import read_table


def copart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts of one order, from the lower line number to the higher."""
    li = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber"])
    a = li.select("l_orderkey", F.col("l_partkey").alias("src"), F.col("l_linenumber").alias("i"))
    b = li.select("l_orderkey", F.col("l_partkey").alias("dst"), F.col("l_linenumber").alias("j"))
    return a.join(b, "l_orderkey").filter("i < j AND src != dst").select("src", "dst").distinct()


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers (even ids) and suppliers (odd ids) of one order line, both ways."""
    pair = (
        read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey"])
        .join(read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey"))
        .select((2 * F.col("o_custkey")).alias("src"), (2 * F.col("l_suppkey") + 1).alias("dst"))
        .distinct()
    )
    return pair.union(pair.select("dst", "src"))


def succession(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users of consecutive events; order by time, then id. With gap_ms, the shortest time between two."""
    from . import order

    ev = read_table(spark, sf_dir, "events", ["event_id", "user_id", "ts"])
    lagged = order.global_lag(ev, ["ts", "event_id"], ["user_id", "ts"])
    arcs = lagged.filter("prev_user_id != user_id")
    rounded = lambda c: F.round(F.unix_micros(F.col(c).cast("timestamp")), -3)  # noqa: E731 - as epoch_ms of SQL does, halves away from 1970
    gap = F.greatest(((rounded("ts") - rounded("prev_ts")) / 1000).cast("long"), F.lit(1).cast("long"))
    return arcs.groupBy(F.col("prev_user_id").alias("src"), F.col("user_id").alias("dst")).agg(F.min(gap).alias("gap_ms"))


def nation_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nations of customers to nations of their suppliers. With cents, what was sold."""
    li = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_extendedprice"])
    sold = (
        li.join(read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(read_table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]), F.col("o_custkey") == F.col("c_custkey"))
        .join(read_table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"]), F.col("l_suppkey") == F.col("s_suppkey"))
    )
    arcs = sold.select(F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst"), F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"))
    return arcs.filter("src != dst").groupBy("src", "dst").agg(F.sum("cents").alias("cents"))


#: Vectors of a block, about.
VECTORS = 2000


def vector_nn(spark: SparkSession, sf_dir: str, k: int = 8) -> DataFrame:
    """Each vector's k nearest by Euclidean distance, ties by id; w: rounded 10,000-fold distance.

    Vectors meet in blocks: a block of queries and a block of the others make one task's product, and the k nearest of
    each are merged. A task holds two blocks however many vectors there are; work and shuffle grow with their square."""
    emb = read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).filter("embedding IS NOT NULL")
    n = emb.count()
    blocks = max(1, -(-n // VECTORS))
    b = emb.withColumn("b", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    all_b = F.sequence(F.lit(0), F.lit(blocks - 1))
    left = b.select(F.col("vec_id").alias("src"), F.col("embedding").alias("x"), F.col("b").alias("i"), F.explode(all_b).alias("j"))
    right = b.select(F.col("vec_id").alias("dst"), F.col("embedding").alias("y"), F.col("b").alias("j"), F.explode(all_b).alias("i"))

    def nearest(key, a, c):
        import numpy as np
        import pandas as pd

        if a.empty or c.empty:
            return pd.DataFrame({"src": [], "dst": [], "dist": []}).astype({"src": "int64", "dst": "int64", "dist": "float64"})
        x, y = np.stack(a["x"]).astype(np.float64), np.stack(c["y"]).astype(np.float64)
        ids, out = c["dst"].to_numpy(), []
        for src, row in zip(a["src"], x, strict=True):
            d = np.sqrt(((y - row) ** 2).sum(1))
            w = np.floor(d * 10000 + 0.5)
            at = np.lexsort((ids, w))
            at = at[ids[at] != src][:k]
            out.append(pd.DataFrame({"src": src, "dst": ids[at], "dist": w[at]}))
        return pd.concat(out).astype({"src": "int64", "dst": "int64", "dist": "float64"})

    met = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(nearest, "src long, dst long, dist double")
    first = Window.partitionBy("src").orderBy("dist", "dst")
    return met.withColumn("_n", F.row_number().over(first)).filter(F.col("_n") <= k).select("src", "dst", F.col("dist").cast("long").alias("w"))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts of pages to the targets of their links, as text."""
    pages = read_table(spark, sf_dir, "pages", ["url", "html"])
    host = F.regexp_extract("url", r"^[a-z]+://([^/:?#]+)", 1)
    href = F.explode(F.regexp_extract_all("html", F.lit(r"""href=["']([^"']+)["']"""), F.lit(1)))
    return pages.select(host.alias("src"), href.alias("dst")).filter("src != '' AND src != dst").distinct()
