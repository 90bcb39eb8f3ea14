"""Shortest paths from one source, and the order and tree that Dijkstra's search gives.

Distances come from rounds in which all vertices improved last relax their arcs together. Order and tree follow
from the distances: vertices leave the queue by (distance, id), and a vertex's parent is the first in that order of
those that give it its distance."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F

from . import order as ordered
from .graph import label
from .storage import remove, written


#: A frontier of at most this many vertices (16 bytes each) is broadcast to the arcs; a larger one meets them by a shuffle.
BROADCAST_ROWS = 1 << 21
#: Rounds after which the improvements of all but the last are merged into one row a vertex.
MERGE_AFTER = 12


def distances(edges: DataFrame, source: int = 0, strategy: str = "frontier", delta: int = 2000, settle: int | None = None) -> DataFrame:
    """v, d for every vertex that source reaches.

    A round relaxes the arcs of the vertices improved last and writes its improvements alone; a vertex's distance so
    far is the least of its improvements. strategy "delta" relaxes only vertices nearer than a bound that grows in
    steps of delta: fewer wasted relaxations where paths are long. settle=k stops when the k + 1 nearest are final;
    then only final ones return."""
    if strategy not in ("frontier", "delta"):
        raise ValueError("strategy must be frontier or delta")
    spark = edges.sparkSession
    arcs = edges.select("src", "dst", "w").persist()
    start = spark.range(1).select(F.lit(source).cast("long").alias("v"), F.lit(0).cast("long").alias("d"))
    log = [written(start, "dist")[1]]
    bound = delta if strategy == "delta" else None

    def read(paths: list[str]) -> DataFrame:
        return spark.read.schema("v long, d long").parquet(*paths)

    def best(paths: list[str]) -> DataFrame:
        return read(paths).groupBy("v").agg(F.min("d").alias("d"))

    def merge(paths: list[str]) -> str:
        whole = written(best(paths), "dist")[1]
        for path in paths:
            remove(spark, path)
        return whole

    active, n, left = read(log), 1, 0
    while True:
        if not n:
            least = bound and best(log).filter(F.col("d") >= bound).agg(F.min("d")).first()[0]
            if least is None:
                left = None
                break
            low, bound, left = bound, (least // delta + 1) * delta, least
            active = best(log).filter((F.col("d") >= low) & (F.col("d") < bound))
            n = active.count()
        if settle is not None and best(log).filter(F.col("d") < left).limit(settle + 1).count() > settle:
            break
        front = active.select("v", "d")
        met = arcs.join(F.broadcast(front) if n <= BROADCAST_ROWS else front, F.col("v") == F.col("src"))
        none = F.lit(None).cast("long")
        offers = met.select(F.col("dst").alias("v"), (F.col("d") + F.col("w")).alias("c"), none.alias("d"))
        both = offers.union(read(log).select("v", none, "d")).groupBy("v").agg(F.min("c").alias("c"), F.min("d").alias("d"))
        better = both.filter(F.col("c") < F.coalesce("d", F.col("c") + 1)).select("v", F.col("c").alias("d"))
        seen, now = Observation(), F.col("d") < bound if bound else F.lit(True)
        log.append(written(better.observe(seen, F.count_if(now).alias("n"), F.min("d").alias("left")), "dist")[1])
        n, left = seen.get["n"], seen.get["left"]
        active = read(log[-1:]).filter(now)
        if len(log) > MERGE_AFTER:
            log = [merge(log[:-1]), log[-1]]
    arcs.unpersist()
    out = read([merge(log)])
    return out if left is None else out.filter(F.col("d") < left)


def settle_order(dist: DataFrame) -> DataFrame:
    """v, d, rk: rank 0..n-1 in which the search settles vertices."""
    return ordered.global_rank(dist.select("v", "d"), ["d", "v"])


def arrivals(edges: DataFrame, order: DataFrame) -> DataFrame:
    """src, dst, w, t, rk_src: every arc that the search processes, and the cost by it. Arcs out of reach are not in it."""
    return edges.join(order.select(F.col("v").alias("src"), "d", F.col("rk").alias("rk_src")), "src").select("src", "dst", "w", (F.col("d") + F.col("w")).alias("t"), "rk_src")


def tree(edges: DataFrame, order: DataFrame) -> DataFrame:
    """v, parent, d, rk, w; parent and w are null for the source."""
    best = arrivals(edges, order).groupBy(F.col("dst").alias("v")).agg(F.min(F.struct("t", "rk_src", "src", "w")).alias("b"))
    rooted = order.join(best, "v", "left")
    own = F.col("rk") > 0
    return rooted.select("v", F.when(own, F.col("b.src")).alias("parent"), "d", "rk", F.when(own, F.col("b.w")).alias("w"))


def tree_label(parent: str = "parent", v: str = "v"):
    """The label of a vertex's tree arc; -1, the label that is always 0, for the source."""
    return F.coalesce(label(parent, v), F.lit(-1).cast("long"))


def paths(tree: DataFrame, max_depth: int = 1 << 20) -> DataFrame:
    """v, path: the labels of the tree arcs from the source to v, in order. Pointers double, so the rounds are the
    logarithm of the depth; what they carry is as long as all paths together."""
    at = tree.select("v", "parent", F.when(F.col("parent").isNull(), F.array().cast("array<long>")).otherwise(F.array(label("parent", "v"))).alias("path"))
    spark, path, depth = tree.sparkSession, None, 1
    while True:
        at, new = written(at, "paths")
        if path:
            remove(spark, path)
        path = new
        if at.filter("parent IS NOT NULL").isEmpty():
            return at.select("v", "path")
        if depth > max_depth:
            raise ValueError(f"paths longer than {max_depth} arcs")
        up = at.select(F.col("v").alias("parent"), F.col("parent").alias("_parent"), F.col("path").alias("_path"))
        at = at.join(up, "parent", "left").select("v", F.col("_parent").alias("parent"), F.concat(F.coalesce("_path", F.array().cast("array<long>")), "path").alias("path"))
        depth *= 2


def tree_costs(tree: DataFrame, weights: DataFrame) -> DataFrame:
    """v, d: the cost of each vertex's tree path under other weights (src, dst, w), by doubling pointers."""
    own = weights.select(F.col("src").alias("parent"), F.col("dst").alias("v"), F.col("w").alias("_w"))
    at = tree.select("v", "parent").join(own, ["parent", "v"], "left").select("v", "parent", F.coalesce("_w", F.lit(0)).alias("d"))
    spark, path = tree.sparkSession, None
    while True:
        at, new = written(at, "costs")
        if path:
            remove(spark, path)
        path = new
        if at.filter("parent IS NOT NULL").isEmpty():
            return at.select("v", "d")
        up = at.select(F.col("v").alias("parent"), F.col("parent").alias("_parent"), F.col("d").alias("_d"))
        at = at.join(up, "parent", "left").select("v", F.col("_parent").alias("parent"), (F.col("d") + F.coalesce("_d", F.lit(0))).alias("d"))


def eccentricity(order: DataFrame) -> int:
    return order.agg(F.max("d")).first()[0] or 0


def outside(edges: DataFrame, order: DataFrame) -> DataFrame:
    """Arcs that the search never processes, marked so."""
    return edges.join(order.select(F.col("v").alias("src")), "src", "left_anti").withColumn("scope", F.lit("outside"))


def last_settled(order: DataFrame) -> DataFrame:
    """The one row of the vertex settled last."""
    return order.orderBy(F.desc("rk")).limit(1)


def top_of(order: DataFrame, k: int) -> DataFrame:
    """The source and the k vertices settled after it."""
    return order.filter(F.col("rk") <= k)


def nearest_order(dist: DataFrame, k: int) -> DataFrame:
    """Ranks of the k + 1 nearest alone; takes distances that stopped early."""
    first = dist.select("v", "d").orderBy("d", "v").limit(k + 1)
    return first.select("v", "d", (F.row_number().over(Window.orderBy("d", "v")) - 1).cast("long").alias("rk"))
