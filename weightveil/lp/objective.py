"""Linear objectives over edge weights, and bounds of them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Bounds:
    """Of every edge weight, in hundredths."""

    lo: float = 1.0
    hi: float = float("inf")


class Objective:
    """coefficient(var): the column to be minimised with, made from the variable's id; or a table (var_id, c)."""

    def __init__(self, coefficient=None, table: DataFrame | None = None):
        self._coefficient, self._table = coefficient, table

    @staticmethod
    def min_sum() -> Objective:
        return Objective(lambda var: F.lit(1.0))

    @staticmethod
    def max_sum() -> Objective:
        return Objective(lambda var: F.lit(-1.0))

    @staticmethod
    def random(seed: int = 0) -> Objective:
        """0.5..1.5, another corner of the system for each seed."""
        return Objective(lambda var: 0.5 + F.pmod(F.xxhash64(var, F.lit(seed)), F.lit(10007)) / 10007.0)

    @staticmethod
    def weighted(table: DataFrame) -> Objective:
        return Objective(table=table)

    def of(self, variables: DataFrame) -> DataFrame:
        """variables (var_id) with c."""
        if self._table is not None:
            return variables.join(self._table.select("var_id", F.col("c").cast("double").alias("c")), "var_id", "left").fillna(0.0, ["c"])
        c: Column = self._coefficient(F.col("var_id"))
        return variables.withColumn("c", c.cast("double"))
