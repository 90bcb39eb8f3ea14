"""New costs in the order of the old ones: prefix sums of positive gaps along a rank satisfy every row.

gap(rank) is a column made from the rank; the default is a fixed pattern of 1..97."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import order as ordered
from .. import sssp
from ..graph import label

#: least_linear() runs in one task.
MAX_SEQUENTIAL_ROWS = 200_000


def default_gap(rank: Column) -> Column:
    return 1 + (rank * 7919 + 17) % 97


def hashed_gap(seed: int, most: int = 97):
    """Gaps that differ with the seed."""
    return lambda rank: 1 + F.pmod(F.xxhash64(rank, F.lit(seed)), F.lit(most))


def _tree_weights(costs: DataFrame) -> DataFrame:
    """src, dst, w of tree arcs from v, parent, d."""
    up = costs.select(F.col("v").alias("parent"), F.col("d").alias("_d"))
    return costs.filter("parent IS NOT NULL").join(up, "parent").select(F.col("parent").alias("src"), F.col("v").alias("dst"), (F.col("d") - F.col("_d")).cast("long").alias("w"))


def sample_reduced(tree: DataFrame, gap=default_gap) -> DataFrame:
    """Weights src, dst, w of the tree arcs."""
    at = tree.select("v", "parent", "rk").withColumn("_gap", F.when(F.col("rk") > 0, gap(F.col("rk"))).otherwise(0).cast("long"))
    return _tree_weights(ordered.global_cumsum(at, ["rk"], "_gap", "d"))


def least_reduced(tree: DataFrame, margin: int = 1) -> DataFrame:
    """The least costs at all: rank times margin."""
    return _tree_weights(tree.select("v", "parent", (F.col("rk") * margin).alias("d")))


def _labelled(trace: DataFrame, tree: DataFrame) -> DataFrame:
    """The labels of processed arcs with what orders them: cost, tree arcs first, rank, ids. Ties in the
    original costs fall as the search breaks them, so every row of the model agrees with this order."""
    own = tree.filter("parent IS NOT NULL").select(F.col("parent").alias("src"), F.col("v").alias("dst"), F.col("rk").alias("_rk"))
    at = trace.select("src", "dst", "t", "rk_src").join(own, ["src", "dst"], "left")
    return at.select("src", "dst", "t", F.col("_rk").isNull().cast("int").alias("loose"), F.coalesce("_rk", "rk_src").alias("at"))


_KEYS = ["t", "loose", "at", "src", "dst"]


def _arc_weights(labels: DataFrame, tree: DataFrame) -> DataFrame:
    """src, dst, w from labels with new costs t_new: less the new cost of their start."""
    tops = labels.filter("loose = 0").select(F.col("dst").alias("src"), F.col("t_new").alias("_d"))
    return labels.join(tops, "src", "left").select("src", "dst", (F.col("t_new") - F.coalesce("_d", F.lit(0))).cast("long").alias("w"))


def sample_linear(trace: DataFrame, tree: DataFrame, gap=default_gap) -> DataFrame:
    """Weights of all processed arcs; even the category of every arc is kept."""
    ranked = ordered.global_rank(_labelled(trace, tree), _KEYS)
    ranked = ranked.withColumn("_gap", gap(F.col("rk") + 1).cast("long"))
    return _arc_weights(ordered.global_cumsum(ranked, ["rk"], "_gap", "t_new"), tree)


def strided_linear(trace: DataFrame, tree: DataFrame) -> DataFrame:
    """Tree costs are rank times a stride, and the labels between two of them are numbered. The stride exceeds
    the most labels between two tree labels; those after the last one have nothing above them and don't count."""
    ranked = ordered.global_rank(_labelled(trace, tree), _KEYS, "n")
    tops = ranked.filter("loose = 0").select("at", "n")
    ends = ordered.global_lag(tops.withColumnRenamed("at", "rk"), ["rk"], ["n"])
    stride = (ends.agg(F.max(F.col("n") - F.coalesce("prev_n", F.lit(-1)))).first()[0] or 1) + 1
    counted = ordered.global_cumsum(ranked, ["n"], (1 - F.col("loose")).cast("long"), "below")
    start = tops.select(F.col("at").alias("below"), F.col("n").alias("_start"))
    placed = counted.join(start, "below", "left").withColumn("t_new", F.col("below") * stride + F.when(F.col("loose") == 1, F.col("n") - F.coalesce("_start", F.lit(-1))).otherwise(0))
    return _arc_weights(placed, tree)


def least_linear(model, max_rows: int = MAX_SEQUENTIAL_ROWS) -> DataFrame:
    """label, t: the least value of each label. The order III makes is a chain as long as the graph is large, so
    this is one sequential pass on the driver, for models of at most max_rows rows."""
    rows = model.rows.filter("NOT vacuous").select("lhs_label", "rhs_label", "base_label", "margin").limit(max_rows + 1).collect()
    if len(rows) > max_rows:
        raise ValueError(f"more than {max_rows} rows; use strided_linear or sample_linear")
    if any(r.base_label is not None for r in rows):
        raise ValueError("rows with a base are not differences")
    # A new arc costs more than its start, so each label lies above the tree label of its start too.
    edges = [(r.lhs_label, r.rhs_label, r.margin) for r in rows]
    starts = model.edges.join(model.tree.select(F.col("v").alias("src"), sssp.tree_label().alias("start")), "src").select("start", label("src", "dst").alias("own")).limit(max_rows + 1).collect()
    if len(starts) > max_rows:
        raise ValueError(f"more than {max_rows} arcs; use strided_linear or sample_linear")
    edges += [(r.start, r.own, 1) for r in starts]
    out: dict[int, list] = {}
    waiting: dict[int, int] = {}
    for a, b, m in edges:
        out.setdefault(a, []).append((b, m))
        waiting[b] = waiting.get(b, 0) + 1
        waiting.setdefault(a, 0)
    value = dict.fromkeys(waiting, 0)
    ready = [x for x, n in waiting.items() if not n]
    done = 0
    while ready:
        a = ready.pop()
        done += 1
        for b, m in out.get(a, ()):
            value[b] = max(value[b], value[a] + m)
            waiting[b] -= 1
            if not waiting[b]:
                ready.append(b)
    if done < len(value):
        raise ValueError("the rows form a cycle")
    value.pop(-1, None)
    return model.edges.sparkSession.createDataFrame(list(value.items()), "label long, t long")


def sample_chain(model, gap=default_gap) -> DataFrame:
    """label, w along a chain of rows (spanning trees): prefix sums over row ids; the first label gets gap(0)."""
    rows = model.rows.select("row_id", "lhs_label", "rhs_label")
    first = rows.filter("row_id = 1").select(F.lit(0).cast("long").alias("row_id"), F.col("lhs_label").alias("label"))
    chain = rows.select("row_id", F.col("rhs_label").alias("label")).union(first)
    chain = chain.withColumn("_gap", gap(F.col("row_id")).cast("long"))
    return ordered.global_cumsum(chain, ["row_id"], "_gap", "w").select("label", F.col("w").cast("long").alias("w"))
