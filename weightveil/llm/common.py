"""Tables, shared working folders and Arrow buffers, as every operator here uses them."""

from __future__ import annotations

import gc
import io
import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that a numpy step looks at together; a longer text is a step of its own.
SLICE_BYTES = (1 << 20) - 64


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Give executors this package, so that functions pickled by reference load there."""
    sc = spark.sparkContext
    if getattr(sc, "_weightveil_shipped", False):
        return
    root = Path(__file__).resolve().parents[1]
    buffer = io.BytesIO()
    with zipfile.ZipFile(buffer, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    path = os.path.join(tempfile.mkdtemp(), "weightveil_code.zip")  # the driver serves it; executors fetch it
    Path(path).write_bytes(buffer.getvalue())
    sc.addPyFile(path)
    sc._weightveil_shipped = True


def work_dir(spark: SparkSession) -> str:
    """The cluster's shared folder; a folder of our own only on one machine whose session names none."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = os.path.join(tempfile.gettempdir(), "checkpoints")
    return f"{base.rstrip('/')}/weightveil"


def stored(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """Write df as Parquet in the shared folder and read it again: a lost executor costs no more
    than the stage it worked on. Returns the reread table and its path, for drop()."""
    spark = df.sparkSession
    path = f"{work_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def drop(spark: SparkSession, *paths: str) -> None:
    """Delete written tables that no later step reads."""
    jvm = spark.sparkContext._jvm
    for path in paths:
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def keyed(docs: DataFrame) -> DataFrame:
    """doc_id, fp, text, one row per row of docs. (doc_id, fp) stands for a row: rows equal in both
    have the same text, and so the same result. Null ids and texts get a key too; no other column
    of docs is kept, so clashing names do no harm."""
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.xxhash64(F.coalesce(F.col("doc_id").cast("long"), F.lit(-1).cast("long")), F.coalesce("text", F.lit(""))).alias("fp"),
        F.coalesce("text", F.lit("")).alias("text"),
    )


def rowed(docs: DataFrame) -> DataFrame:
    """row (a struct of all columns, whatever their names), doc_id, fp, text as keyed() makes them."""
    whole = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    d = docs.select(whole, F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    return d.withColumn("fp", F.xxhash64(F.coalesce("doc_id", F.lit(-1).cast("long")), "text"))


def without(docs: DataFrame, bad: DataFrame) -> DataFrame:
    """Rows of docs, all columns, whose (doc_id, fp) isn't in bad."""
    keys = bad.select(F.col("doc_id").alias("_id"), F.col("fp").alias("_fp")).distinct()
    d = rowed(docs)
    return d.join(keys, (d["fp"] == keys["_fp"]) & d["doc_id"].eqNullSafe(keys["_id"]), "left_anti").select("row.*")


def utf8(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets (one more than rows) of an Arrow string or binary column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    big = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if column.null_count:
        column = pc.fill_null(column, "" if "string" in str(column.type) else b"")
    _, off, data = column.buffers()
    n = len(column)
    offs = np.frombuffer(off, np.int64 if big else np.int32)[column.offset : column.offset + n + 1].astype(np.int64) if n else np.zeros(1, np.int64)
    buf = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return buf[offs[0] : offs[-1]], offs - offs[0]


def slices(offs: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Runs [a, b) of rows with at most that many bytes together, or a single longer row."""
    a, n = 0, len(offs) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(offs, offs[a] + most, "right")) - 1)
        yield a, min(b, n)
        a = b


def batches(it: Iterator[pa.RecordBatch], column: str = "text", most: int = SLICE_BYTES):
    """(rows of the batch, bytes, offsets) for each slice of each batch."""
    for batch in it:
        buf, offs = utf8(batch.column(column))
        for a, b in slices(offs, most):
            yield batch.slice(a, b - a), buf[offs[a] : offs[b]], offs[a : b + 1] - offs[a]



def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of finished steps that nothing refers to any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
