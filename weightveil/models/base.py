"""The abstract model: rows lhs + margin <= rhs - base over labels, and what labels stand for.

A label names the cost by an arc: cost of its start along the tree, plus the arc's weight. -1 is always 0. Where
a model's labels are plain edge weights (spanning trees, neighbour lists), tree is None. A row needs three labels at most,
however long paths are; the edge form is an expansion."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import io, sssp
from ..graph import label

COLUMNS = ["row_id", "category", "lhs_label", "rhs_label", "base_label", "margin", "vacuous"]


@dataclass
class LinearModel:
    rows: DataFrame
    edges: DataFrame
    tree: DataFrame | None = None
    name: str = "model"
    shared: bool = False  # undirected: the two arcs of an edge are one variable

    def add(self, rows: DataFrame) -> LinearModel:
        return LinearModel(self.rows.unionByName(rows.select(*COLUMNS)), self.edges, self.tree, self.name, self.shared)

    def union(self, other: LinearModel) -> LinearModel:
        """Rows of both; they must be about the same tree (combine() takes any)."""
        return self.add(other.rows)

    def label_values(self, weights: DataFrame) -> DataFrame:
        """label, t: the value of each label under weights (src, dst, w)."""
        own = weights.select(label("src", "dst").alias("label"), "src", "dst", "w")
        if self.tree is None:
            return own.select("label", F.col("w").alias("t"))
        cost = sssp.tree_costs(self.tree, weights).select(F.col("v").alias("src"), "d")
        return own.join(cost, "src").select("label", (F.col("d") + F.col("w")).alias("t"))

    def to_matrix(self) -> DataFrame:
        """row_id, category, var_id, coef with A x <= -margin: label form, one row for each non-zero."""
        signs = F.array(*(F.struct(F.col(c).alias("var_id"), F.lit(s).alias("coef")) for c, s in (("lhs_label", 1), ("rhs_label", -1), ("base_label", 1))))
        return self.rows.filter("NOT vacuous").select("row_id", "category", F.explode(signs).alias("x")).select("row_id", "category", "x.var_id", "x.coef").filter("var_id IS NOT NULL AND var_id >= 0")

    def to_edge_space(self, max_depth: int = 1 << 20) -> DataFrame:
        """row_id, category, var_id, coef over edge weights; shared beginnings of paths cancel. In a shared model both
        arcs of an edge go by the id of the one from the lower vertex, so what ties them is in no row."""
        cells = self.to_matrix()
        if self.tree is None:
            return cells
        start = (F.col("var_id") / (1 << 32)).cast("long")
        paths = sssp.paths(self.tree, max_depth).withColumnRenamed("v", "_v")
        wide = cells.withColumn("_v", start).join(paths, "_v").select("row_id", "category", "coef", F.explode(F.concat("path", F.array("var_id"))).alias("var_id"))
        if self.shared:
            end = F.col("var_id") - start * (1 << 32)
            wide = wide.withColumn("var_id", label(F.least(start, end), F.greatest(start, end)))
        return wide.groupBy("row_id", "category", "var_id").agg(F.sum("coef").cast("int").alias("coef")).filter("coef != 0")

    def write(self, path: str, format: str = "parquet") -> None:
        if format == "lp":
            io.write_lp(self.rows, path)
        else:
            io.write_rows(self.rows.select(*COLUMNS), path)

    @staticmethod
    def read(spark: SparkSession, path: str, edges: DataFrame, tree: DataFrame | None = None, format: str = "parquet") -> LinearModel:
        return LinearModel(io.read_lp(spark, path) if format == "lp" else io.read_rows(spark, path), edges, tree)


def combine(*models: LinearModel) -> DataFrame:
    """Several properties or sources at once: row_id, model, category, var_id, coef, margin over edge weights."""
    out = None
    for k, m in enumerate(models):
        part = m.to_edge_space().join(m.rows.select("row_id", "margin"), "row_id").select(F.lit(k).alias("model"), "row_id", "category", "var_id", "coef", "margin")
        out = part if out is None else out.unionByName(part)
    return out
