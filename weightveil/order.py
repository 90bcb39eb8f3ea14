"""Ranks, neighbours and sums along one global order, without a window that holds all rows.

Rows are dealt by ranges of the key, sorted inside each partition and written with their place in it; then one
number a partition goes through the driver."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import stored

_PLACE_BITS = 33


def _laid_out(df: DataFrame, keys: list) -> DataFrame:
    """df in ranges of the keys, with _part and _at (place in the partition)."""
    df = df.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_m", F.monotonically_increasing_id())
    df = stored(df, "ordered")
    return df.withColumns({"_part": F.shiftright("_m", _PLACE_BITS), "_at": F.col("_m").bitwiseAND(F.lit((1 << _PLACE_BITS) - 1))}).drop("_m")


def _with_base(df: DataFrame, per_part: DataFrame) -> DataFrame:
    """df with _base: the sum of n over the partitions before its own. per_part: _part, n."""
    before, total = [], 0
    for part, n in sorted((r["_part"], r["n"]) for r in per_part.collect()):  # a row for each partition
        before.append((part, total))
        total += n
    if not before:
        return df.withColumn("_base", F.lit(0).cast("long"))
    bases = df.sparkSession.createDataFrame(before, "_part long, _base long")
    return df.join(F.broadcast(bases), "_part")


def global_rank(df: DataFrame, keys: list, name: str = "rk") -> DataFrame:
    """df with its rank from 0; keys should be unique, for ties are cut anyhow."""
    laid = _laid_out(df, keys)
    return _with_base(laid, laid.groupBy("_part").agg(F.count("*").alias("n"))).withColumn(name, F.col("_base") + F.col("_at")).drop("_part", "_at", "_base")


def global_lag(df: DataFrame, keys: list, columns: list[str], rank: str = "rk") -> DataFrame:
    """df with prev_<column>: values of the row before, null for the first. Uses the column rank if df has it."""
    ranked = df if rank in df.columns else global_rank(df, keys, rank)
    before = ranked.select((F.col(rank) + 1).alias(rank), *(F.col(c).alias(f"prev_{c}") for c in columns))
    return ranked.join(before, rank, "left")


def global_cumsum(df: DataFrame, keys: list, value: Column | str, name: str = "total") -> DataFrame:
    """df with the sum of value over all rows up to and including its own."""
    laid = _laid_out(df.withColumn("_value", F.col(value) if isinstance(value, str) else value), keys)
    inside = Window.partitionBy("_part").orderBy("_at").rowsBetween(Window.unboundedPreceding, 0)
    based = _with_base(laid, laid.groupBy("_part").agg(F.sum("_value").alias("n")))
    return based.withColumn(name, F.col("_base") + F.sum("_value").over(inside)).drop("_part", "_at", "_base", "_value")


def running_min(df: DataFrame, key: str, at: str, value: Column, name: str, bucket: int | None = None) -> DataFrame:
    """df with the least value among the earlier rows (smaller at) of its key, null for the first.

    bucket cuts a key's rows into stretches of that many values of at: a key that holds a large share of all
    rows is then several windows, and only one row a stretch meets the others."""
    df = df.withColumn("_value", value)
    if not bucket:
        before = Window.partitionBy(key).orderBy(at).rowsBetween(Window.unboundedPreceding, -1)
        return df.withColumn(name, F.min("_value").over(before)).drop("_value")
    df = df.withColumn("_stretch", F.floor(F.col(at) / bucket))
    earlier = Window.partitionBy(key).orderBy("_stretch").rowsBetween(Window.unboundedPreceding, -1)
    lows = df.groupBy(key, "_stretch").agg(F.min("_value").alias("_low")).select(key, "_stretch", F.min("_low").over(earlier).alias("_low"))
    lows = lows.filter("_low IS NOT NULL")  # none for a key of one stretch
    inside = Window.partitionBy(key, "_stretch").orderBy(at).rowsBetween(Window.unboundedPreceding, -1)
    df = df.withColumn("_own", F.min("_value").over(inside)).join(lows, [key, "_stretch"], "left")
    return df.withColumn(name, F.least("_low", "_own")).drop("_value", "_stretch", "_own", "_low")
