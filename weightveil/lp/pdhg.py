"""A first-order primal-dual method for systems of any size: each round is two products with the sparse matrix.

Minimise c x with A x <= b, lo <= x <= hi. Answers are near feasible; residual says how near."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import written, remove
from .objective import Bounds, Objective


def pdhg(cells: DataFrame, bounds_of_rows: DataFrame, objective: Objective, bounds: Bounds = Bounds(), start: DataFrame | None = None, iters: int = 200, check: int = 20, tol: float = 1e-3) -> tuple[DataFrame, float]:
    """x (var_id, x) and the largest violation. cells: row_id, var_id, coef; bounds_of_rows: row_id, b; start: var_id, x.

    Steps are scaled by row and column sums of |A|, which makes them safe for any matrix."""
    spark = cells.sparkSession
    cells = cells.select("row_id", "var_id", F.col("coef").cast("double").alias("coef")).persist()
    col_sum = cells.groupBy("var_id").agg(F.sum(F.abs("coef")).alias("s"))
    row_sum = cells.groupBy("row_id").agg(F.sum(F.abs("coef")).alias("s"))
    x = objective.of(col_sum.select("var_id", (1 / F.col("s")).alias("tau")))
    x = x.join(start.select("var_id", F.col("x").cast("double").alias("x")), "var_id", "left").fillna(float(bounds.lo), ["x"]) if start is not None else x.withColumn("x", F.lit(float(bounds.lo)))
    x, x_path = written(x, "x")
    y = row_sum.select("row_id", (1 / F.col("s")).alias("sigma")).join(bounds_of_rows.select("row_id", F.col("b").cast("double").alias("b")), "row_id").withColumn("y", F.lit(0.0))
    y, y_path = written(y, "y")
    residual = float("inf")
    for k in range(1, iters + 1):
        aty = cells.join(y.select("row_id", "y"), "row_id").groupBy("var_id").agg(F.sum(F.col("coef") * F.col("y")).alias("aty"))
        moved = x.join(aty, "var_id", "left").withColumn("new", F.col("x") - F.col("tau") * (F.col("c") + F.coalesce("aty", F.lit(0.0))))
        moved = moved.withColumn("new", F.greatest(F.lit(float(bounds.lo)), F.least(F.lit(float(bounds.hi)), F.col("new"))))
        new, new_path = written(moved.select("var_id", "tau", "c", F.col("new").alias("x"), (2 * F.col("new") - F.col("x")).alias("ahead")), "x")
        ax = cells.join(new.select("var_id", "ahead", "x"), "var_id").groupBy("row_id").agg(F.sum(F.col("coef") * F.col("ahead")).alias("ax"), F.sum(F.col("coef") * F.col("x")).alias("at_x"))
        next_y, next_path = written(y.drop("at_x").join(ax, "row_id").select("row_id", "sigma", "b", F.greatest(F.lit(0.0), F.col("y") + F.col("sigma") * (F.col("ax") - F.col("b"))).alias("y"), "at_x"), "y")
        for old in (x_path, y_path):
            remove(spark, old)
        x, x_path, y, y_path = new.drop("ahead"), new_path, next_y, next_path
        if k % check == 0 or k == iters:
            residual = y.agg(F.max(F.greatest(F.lit(0.0), F.col("at_x") - F.col("b")))).first()[0] or 0.0
            if residual <= tol and k >= iters // 2:
                break
    cells.unpersist()
    return x.select("var_id", "x"), float(residual)
