"""Tables in, edges and models out: Parquet, CSV, JSON, ORC, edge-list text and LP text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE_SCHEMA = "src long, dst long, w long"
ROW_SCHEMA = "row_id long, category string, lhs_label long, rhs_label long, base_label long, margin long, vacuous boolean"


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edges(spark: SparkSession, path: str, format: str = "parquet") -> DataFrame:
    """src, dst, w. Text: three numbers a line, blanks between them, # before remarks."""
    if format == "text":
        part = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).filter(F.col("value").rlike(r"^\s*\d"))
        return lines.select(part[0].cast("long").alias("src"), part[1].cast("long").alias("dst"), part[2].cast("long").alias("w"))
    reader = spark.read.schema(EDGE_SCHEMA)
    return reader.option("header", True).csv(path) if format == "csv" else reader.format(format).load(path)


def write_edges(edges: DataFrame, path: str, format: str = "parquet", by: str = "src") -> None:
    """Sorted by src inside ranges of it, so that readers prune and neighbouring ids compress."""
    out = edges.repartitionByRange(by).sortWithinPartitions(by, "dst")
    if format == "text":
        out.select(F.concat_ws(" ", "src", "dst", "w").alias("value")).write.mode("overwrite").text(path)
    elif format == "csv":
        out.write.mode("overwrite").option("header", True).csv(path)
    else:
        out.write.mode("overwrite").format(format).save(path)


def write_rows(rows: DataFrame, path: str) -> None:
    rows.write.mode("overwrite").partitionBy("category").parquet(path)


def read_rows(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(ROW_SCHEMA).parquet(path)


def lp_lines(rows: DataFrame) -> DataFrame:
    """One line of LP text for each row: category, id, and lhs + margin <= rhs - base over label variables.
    A vacuous row is a remark."""
    name = lambda c: F.when(F.col(c) == -1, F.lit("0")).otherwise(F.concat(F.lit("t"), F.col(c).cast("string")))
    head = F.concat(F.lower("category"), F.lit("_"), F.col("row_id").cast("string"), F.lit(": "))
    right = F.concat(name("rhs_label"), F.when(F.col("base_label").isNotNull(), F.concat(F.lit(" - "), name("base_label"))).otherwise(""))
    body = F.concat(head, name("lhs_label"), F.lit(" + "), F.col("margin").cast("string"), F.lit(" <= "), right, F.lit(";"))
    note = F.concat(F.lit("/* "), head, F.lit("t"), F.col("lhs_label").cast("string"), F.lit(" first reach */"))
    return rows.select(F.when(F.col("vacuous"), note).otherwise(body).alias("value"))


def write_lp(rows: DataFrame, path: str) -> None:
    lp_lines(rows).write.mode("overwrite").text(path)


def read_lp(spark: SparkSession, path: str) -> DataFrame:
    """The rows of a text that write_lp wrote."""
    v = F.col("value")
    pick = lambda pattern: F.regexp_extract(v, pattern, 1)
    label = lambda s: F.when(s == "", F.lit(None)).when(s == "0", F.lit(-1)).otherwise(F.expr("null")).cast("long")
    number = lambda s: F.coalesce(F.nullif(F.regexp_extract(s, r"t(\d+)", 1), F.lit("")).cast("long"), label(s))
    row = r"([a-z]+)_(-?\d+): "
    vacuous = v.startswith("/*")
    lhs = F.when(vacuous, pick(row.replace("(", "(?:") + r"(t\d+)")).otherwise(pick(row.replace("(", "(?:") + r"(t\d+|0) \+"))
    return spark.read.text(path).select(
        F.regexp_extract(v, row, 2).cast("long").alias("row_id"),
        F.upper(F.regexp_extract(v, row, 1)).alias("category"),
        number(lhs).alias("lhs_label"),
        number(pick(r"<= (t\d+|0)")).alias("rhs_label"),
        number(pick(r" - (t\d+|0)")).alias("base_label"),
        F.when(vacuous, F.lit(0)).otherwise(F.coalesce(F.nullif(pick(r" \+ (\d+) <="), F.lit("")), F.lit("0"))).cast("long").alias("margin"),
        vacuous.alias("vacuous"),
    )
