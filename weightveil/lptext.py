"""Rows of a model as LP text: a data source (format "lpmodel") that reads and writes it, and a table function (lp_lines) for SQL.

A statement is `category_id: t<lhs> + margin <= t<rhs> - t<base>;`, label -1 is written 0, a vacuous row is a remark."""

from __future__ import annotations

import os
import re
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import Row, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage
from pyspark.sql.functions import udtf
from pyspark.sql.types import StringType, StructField, StructType

from .io import ROW_SCHEMA

STATEMENT = re.compile(r"([a-z]+)_(-?\d+): (t-?\d+|0) \+ (\d+) <= (t-?\d+|0)(?: - (t-?\d+|0))?;")
REMARK = re.compile(r"/\* ([a-z]+)_(-?\d+): (t-?\d+|0) first reach \*/")


def parsed(line: str) -> tuple | None:
    """The columns of one line; None for a line that is no statement of a model."""
    line = line.strip()
    value = lambda t: None if t is None else -1 if t == "0" else int(t[1:])
    if m := STATEMENT.fullmatch(line):
        return int(m[2]), m[1].upper(), value(m[3]), value(m[5]), value(m[6]), int(m[4]), False
    if m := REMARK.fullmatch(line):
        return int(m[2]), m[1].upper(), value(m[3]), None, None, 0, True
    return None


def printed(category: str, row_id: int, lhs: int, rhs: int | None, base: int | None, margin: int, vacuous: bool) -> str:
    name = lambda t: "0" if t == -1 else f"t{t}"
    head = f"{category.lower()}_{row_id}: "
    if vacuous:
        return f"/* {head}t{lhs} first reach */"
    return f"{head}{name(lhs)} + {margin} <= {name(rhs)}{'' if base is None else ' - ' + name(base)};"


@dataclass
class _File(InputPartition):
    path: str


@dataclass
class _Written(WriterCommitMessage):
    path: str | None


class LpModel(DataSource):
    """spark.read.format("lpmodel").load(folder) and df.write.format("lpmodel").save(folder). The folder is on a file
    system that all executors mount; other stores take io.read_lp and io.write_lp. A file is one task's."""

    @classmethod
    def name(cls) -> str:
        return "lpmodel"

    def schema(self) -> str:
        return ROW_SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return _Writer(self.options["path"], overwrite)


class _Reader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        if os.path.isfile(self.path):
            return [_File(self.path)]
        return [_File(os.path.join(self.path, f)) for f in sorted(os.listdir(self.path)) if not f.startswith(("_", "."))]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(partition.path, encoding="utf-8") as lines:
            yield from filter(None, map(parsed, lines))


class _Writer(DataSourceWriter):
    """Each task writes a hidden file; commit shows those of the tasks that count, so a task run twice leaves no rows."""

    def __init__(self, path: str, overwrite: bool):
        self.path, self.overwrite = path, overwrite

    def write(self, rows: Iterator[Row]) -> WriterCommitMessage:
        os.makedirs(self.path, exist_ok=True)
        path = os.path.join(self.path, f".{uuid.uuid4().hex}.lp")
        with open(path, "w", encoding="utf-8") as out:
            for r in rows:
                out.write(printed(r["category"], r["row_id"], r["lhs_label"], r["rhs_label"], r["base_label"], r["margin"], r["vacuous"]) + "\n")
        return _Written(path)

    def commit(self, messages: list[WriterCommitMessage | None]) -> None:
        os.makedirs(self.path, exist_ok=True)
        old = [f for f in os.listdir(self.path) if f.endswith(".lp") and not f.startswith(".")] if self.overwrite else []
        for m in filter(None, messages):
            folder, name = os.path.split(m.path)
            os.rename(m.path, os.path.join(folder, f"part-{name[1:]}"))
        for f in old:
            os.remove(os.path.join(self.path, f))
        self._clear()

    def abort(self, messages: list[WriterCommitMessage | None]) -> None:
        self._clear()

    def _clear(self) -> None:
        for f in os.listdir(self.path) if os.path.isdir(self.path) else ():
            if f.startswith(".") and f.endswith(".lp"):
                os.remove(os.path.join(self.path, f))


@udtf(returnType=StructType([StructField("value", StringType())]))
class LpLines:
    """lp_lines(category, row_id, lhs_label, rhs_label, base_label, margin, vacuous): one line."""

    def eval(self, category: str, row_id: int, lhs: int, rhs: int, base: int, margin: int, vacuous: bool):
        yield (printed(category, row_id, lhs, rhs, base, margin, vacuous),)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LpModel)
    spark.udtf.register("lp_lines", LpLines)
