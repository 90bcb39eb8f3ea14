"""One door to the solvers, for models over edge weights."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import label
from .objective import Bounds, Objective
from .pdhg import pdhg
from .simplex import simplex

MAX_ROWS = 400


def repaired(x: DataFrame, tree: DataFrame, residual: float) -> DataFrame:
    """x (var_id, x), for a model whose rows all say that a vertex settles before the next: every cost grows by its rank times
    the largest violation, so all rows hold, and no weight shrinks."""
    up = tree.select(F.col("v").alias("parent"), F.col("rk").alias("_up"))
    more = tree.filter("parent IS NOT NULL").join(up, "parent").select(label("parent", "v").alias("var_id"), (F.col("rk") - F.col("_up")).alias("_steps"))
    return x.join(more, "var_id", "left").select("var_id", (F.col("x") + F.coalesce("_steps", F.lit(0)) * residual * (1 + 1e-9)).alias("x"))


def solve(model, objective: Objective | None = None, bounds: Bounds = Bounds(), method: str = "auto", max_rows: int = MAX_ROWS, iters: int = 200, tol: float = 1e-3) -> DataFrame:
    """src, dst, w (double) of every variable in the model's edge form. simplex: exact, for at most max_rows rows;
    pdhg: feasible and near optimal, of any size; auto: simplex where it fits. Infeasible systems raise ValueError. So does pdhg where a
    row is still broken by more than tol after iters rounds, unless all rows are of category III: these are repaired, within the bounds."""
    objective = objective or Objective.min_sum()
    cells = model.to_edge_space()
    b = model.rows.filter("NOT vacuous").select("row_id", (-F.col("margin")).alias("b"))
    if method == "auto":
        method = "simplex" if b.limit(max_rows + 1).count() <= max_rows else "pdhg"
    if method == "pdhg":
        x, residual = pdhg(cells, b, objective, bounds, iters=iters, tol=tol)
        if residual > 0 and model.tree is not None and model.rows.filter("category != 'III'").isEmpty():
            x = repaired(x, model.tree, residual)
            if not x.filter(F.col("x") > bounds.hi).isEmpty():
                raise ValueError(f"rows are broken by up to {residual}, and the bounds leave no room to repair them; allow more rounds")
        elif residual > tol:
            raise ValueError(f"rows are broken by up to {residual} after {iters} rounds; allow more")
    else:
        rows = b.limit(max_rows + 1).toPandas()
        if len(rows) > max_rows:
            raise ValueError(f"more than {max_rows} rows; use pdhg")
        got = cells.toPandas()  # of max_rows rows
        variables = objective.of(model.edges.sparkSession.createDataFrame([(int(v),) for v in sorted(got["var_id"].unique())], "var_id long")).orderBy("var_id").toPandas()
        a = np.zeros((len(rows), len(variables)))
        at_row = {r: i for i, r in enumerate(rows["row_id"])}
        at_var = {v: j for j, v in enumerate(variables["var_id"])}
        for r, v, coef in got[["row_id", "var_id", "coef"]].itertuples(index=False):
            a[at_row[r], at_var[v]] += coef
        # x = lo + z with z >= 0.
        rhs = rows["b"].to_numpy(float) - a.sum(1) * bounds.lo
        if np.isfinite(bounds.hi):
            a = np.vstack([a, np.eye(len(variables))])
            rhs = np.concatenate([rhs, np.full(len(variables), bounds.hi - bounds.lo)])
        z, _ = simplex(a, rhs, variables["c"].to_numpy(float))
        x = model.edges.sparkSession.createDataFrame([(int(v), float(bounds.lo + q)) for v, q in zip(variables["var_id"], z, strict=True)], "var_id long, x double")
    start = (F.col("var_id") / (1 << 32)).cast("long")
    return x.select(start.alias("src"), (F.col("var_id") - start * (1 << 32)).alias("dst"), F.col("x").alias("w"))
