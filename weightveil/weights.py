"""Edge weights: drawn ones, the same on every run and in every engine, and weights that data give.

A drawn weight starts from a uniform whole number 0..9900 made of the two ids by small products."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPAN = 9901
DISTRIBUTIONS = ("uniform", "exponential", "pareto", "normal", "jitter")


def _uniform(seed: int) -> Column:
    return (F.col("src") * 7919 + F.col("dst") * 104729 + F.lit(12345 + seed)) % SPAN


def uniform(arcs: DataFrame, lo: int = 100, hi: int = 10000, seed: int = 0) -> DataFrame:
    """lo..hi in hundredths."""
    k = _uniform(seed)
    w = k + lo if hi - lo + 1 == SPAN else F.floor(k * (hi - lo + 1) / SPAN) + lo
    return arcs.select("src", "dst", w.cast("long").alias("w"))


def draw(arcs: DataFrame, dist: str = "uniform", seed: int = 0) -> DataFrame:
    """Weights by the inverse distribution function of the uniform number."""
    if dist == "uniform":
        return uniform(arcs, seed=seed)
    k = _uniform(seed)
    u = k / F.lit(float(SPAN))
    if dist == "exponential":
        w = F.floor(F.lit(-2000.0) * F.ln(1 - u)) + 100
    elif dist == "pareto":
        w = F.floor(F.lit(100.0) * F.pow(1 - u, F.lit(-0.8)))
    elif dist == "jitter":
        w = F.floor(F.lit(500.0) * u) + 5000
    elif dist == "normal":
        # Twelve uniform numbers have a sum of variance 1; clipped to 1..100.
        total = sum(((_uniform(seed) * (2 * i + 3) + i * 4409) % SPAN / F.lit(float(SPAN)) for i in range(12)), F.lit(0.0))
        w = F.greatest(F.lit(100), F.least(F.lit(10000), F.floor(5050 + 1500 * (total - 6))))
    else:
        raise ValueError(f"dist must be one of {DISTRIBUTIONS}")
    return arcs.select("src", "dst", w.cast("long").alias("w"))


def from_column(rows: DataFrame, value: Column | str = "w", how: str = "sum") -> DataFrame:
    """One weight for each arc of rows that may repeat it: sum, count, avg, min or max of a value, 1 at least."""
    value = F.col(value) if isinstance(value, str) else value
    agg = {"sum": F.sum, "count": F.count, "avg": F.avg, "min": F.min, "max": F.max}[how](value)
    return rows.groupBy("src", "dst").agg(F.greatest(F.round(agg).cast("long"), F.lit(1).cast("long")).alias("w"))
