"""The same models in Spark SQL text, over temporary views of one graph, and a few reports in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

LINEAR_COUNTS = """
WITH arrivals AS (SELECT src, dst, d + w AS t, rk AS rk_src FROM {edges} JOIN {ord} ON src = v),
met AS (
  SELECT src, dst, t, CASE WHEN dst = 0 THEN 0 ELSE
    min(t) OVER (PARTITION BY dst ORDER BY rk_src ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) END AS known
  FROM arrivals)
SELECT CASE WHEN known IS NULL OR t < known THEN 'I' ELSE 'II' END AS category, known IS NULL AS vacuous, count(*) AS n_rows
FROM met GROUP BY GROUPING SETS ((1, 2), (1), ())
"""

HOPS = """
WITH RECURSIVE hop(v, h) AS (
  SELECT 0L, 0 UNION ALL SELECT DISTINCT dst, h + 1 FROM hop JOIN {edges} ON src = v WHERE h < {k})
SELECT v, min(h) AS hops FROM hop GROUP BY v
"""


def register(spark: SparkSession, prefix: str, **frames: DataFrame) -> dict[str, str]:
    """Temporary views prefix_name; returns their names by name."""
    for name, df in frames.items():
        df.createOrReplaceTempView(f"{prefix}_{name}")
    return {name: f"{prefix}_{name}" for name in frames}


def linear_counts(spark: SparkSession, edges: DataFrame, order: DataFrame, prefix: str = "veil") -> DataFrame:
    """category, vacuous, n_rows with subtotals, by SQL text alone."""
    return spark.sql(LINEAR_COUNTS.format(**register(spark, prefix, edges=edges, ord=order)))


def hops(spark: SparkSession, edges: DataFrame, k: int, prefix: str = "veil") -> DataFrame:
    """v, hops by a recursive query that lists every walk's end once a hop; for small graphs and few hops."""
    return spark.sql(HOPS.format(k=k, **register(spark, prefix, edges=edges)))
