"""Many small systems at once, such as one for each component or snapshot."""

from __future__ import annotations

from pyspark.sql import DataFrame

from .objective import Bounds
from .simplex import simplex


def solve_groups(cells: DataFrame, rows: DataFrame, bounds: Bounds = Bounds()) -> DataFrame:
    """grp, var_id, x, solved: the least sum of variables of each group's system a x <= b, by simplex.

    cells: grp, row_id, var_id, coef; rows: grp, row_id, b. A group is one task's, and a system too large for a dense
    table raises ValueError. A system without a solution has its variables with x null and solved false."""

    def one(key, a, b):
        import numpy as np
        import pandas as pd

        names, column = np.unique(a["var_id"], return_inverse=True)
        at = pd.Series(np.arange(len(b)), index=b["row_id"].to_numpy())
        table = np.zeros((len(b), len(names)))
        known = a["row_id"].isin(at.index).to_numpy()
        np.add.at(table, (at[a["row_id"][known]].to_numpy(), column[known]), a["coef"][known])
        rhs = b["b"].to_numpy(float) - table.sum(1) * bounds.lo  # x = lo + z with z >= 0
        if np.isfinite(bounds.hi):
            table = np.vstack([table, np.eye(len(names))])
            rhs = np.concatenate([rhs, np.full(len(names), bounds.hi - bounds.lo)])
        try:
            x = bounds.lo + simplex(table, rhs, np.ones(len(names)))[0]
        except ValueError as error:
            if str(error) != "no solution":
                raise
            x = None
        return pd.DataFrame({"grp": key[0], "var_id": names, "x": x, "solved": x is not None}).astype({"x": "float64"})

    a = cells.selectExpr("cast(grp AS long) AS grp", "row_id", "var_id", "cast(coef AS double) AS coef")
    b = rows.selectExpr("cast(grp AS long) AS grp", "row_id", "cast(b AS double) AS b")
    return a.groupBy("grp").cogroup(b.groupBy("grp")).applyInPandas(one, "grp long, var_id long, x double, solved boolean")
