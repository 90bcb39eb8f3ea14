"""Models of Kruskal's algorithm: the order in which it takes edges. scope="scanned" orders all edges;
"accepted" only those of the tree, the others get more than its heaviest at assignment. Edges are a, b, eid, w; ties by (a, b)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import order as ordered
from ..storage import remove, stored, written
from .base import LinearModel


def accepted(pairs: DataFrame) -> DataFrame:
    """a, b, eid, w of the minimum spanning forest: each round every component takes its lightest edge out, and
    components joined so become one."""
    spark = pairs.sparkSession
    edges, path = written(pairs.select("a", "b", "eid", "w", F.col("a").alias("x"), F.col("b").alias("y")), "mst")
    taken = None
    while True:
        key = F.struct("w", "a", "b", "eid")
        ends = edges.select(F.col("x").alias("c"), F.col("y").alias("o"), key.alias("k")).union(edges.select(F.col("y"), F.col("x"), key))
        pick = ends.groupBy("c").agg(F.min(F.struct("k", "o")).alias("p")).select("c", "p.k", F.col("p.o").alias("to"))
        pick, pick_path = written(pick, "picks")
        if pick.isEmpty():
            break
        new = pick.select("k.a", "k.b", "k.eid", "k.w").distinct()
        taken = stored(new if taken is None else taken.unionByName(new), "taken")
        # Two components that pick each other form the only cycles; the smaller one becomes the root.
        back = pick.select(F.col("c").alias("to"), F.col("to").alias("back"))
        up, up_path = written(pick.join(back, "to", "left").select("c", F.when((F.col("back") == F.col("c")) & (F.col("c") < F.col("to")), F.col("c")).otherwise(F.col("to")).alias("up")), "up")
        while True:
            higher = up.join(up.select(F.col("c").alias("up"), F.col("up").alias("top")), "up").select("c", F.col("top").alias("up"), (F.col("top") != F.col("up")).alias("moved"))
            higher, new_path = written(higher, "up")
            remove(spark, up_path)
            up, up_path = higher.select("c", "up"), new_path
            if higher.filter("moved").isEmpty():
                break
        x, y = up.select(F.col("c").alias("x"), F.col("up").alias("x2")), up.select(F.col("c").alias("y"), F.col("up").alias("y2"))
        fewer = edges.join(x, "x").join(y, "y").filter("x2 != y2").select("a", "b", "eid", "w", F.col("x2").alias("x"), F.col("y2").alias("y"))
        edges, new_path = written(fewer, "mst")
        for old in (path, pick_path, up_path):
            remove(spark, old)
        path = new_path
    return pairs.select("a", "b", "eid", "w").limit(0) if taken is None else taken.distinct()


def mst(pairs: DataFrame, scope: str = "scanned", margin: int = 1, strict: str = "all") -> LinearModel:
    """Rows x(previous) + margin <= x(next); labels are the edges' eid."""
    if scope not in ("scanned", "accepted"):
        raise ValueError("scope must be scanned or accepted")
    chain = pairs if scope == "scanned" else accepted(pairs)
    ranked = ordered.global_rank(chain.select("a", "b", "eid", "w"), ["w", "a", "b"])
    steps = ordered.global_lag(ranked, ["rk"], ["eid"]).filter("rk > 0")
    rows = steps.select(
        F.col("rk").alias("row_id"), F.lit("MST").alias("category"), F.col("prev_eid").alias("lhs_label"), F.col("eid").alias("rhs_label"),
        F.lit(None).cast("long").alias("base_label"), F.lit(margin if strict == "all" else 0).cast("long").alias("margin"), F.lit(False).alias("vacuous"))
    return LinearModel(rows, pairs.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w"), None, f"mst, {scope}")
