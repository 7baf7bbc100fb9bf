"""Coordinate text, CSV and JSON-lines sources and sinks for sparse tensors."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..operators.tensor import SparseTensor


def write_coo_text(t: SparseTensor, path: str) -> None:
    """A nonzero a line: 1-based indices, then the value, parted by blanks."""
    t.nz.select(F.concat_ws(" ", *((F.col(c) + 1).cast("string") for c in t.ids), F.col("x").cast("string")).alias("value")).write.mode("overwrite").text(path)


def read_coo_text(spark: SparkSession, path: str, order: int | None = None) -> SparseTensor:
    """Lines of indices and a value; # begins a comment, also after an entry. The order is that of the first line, if not given."""
    body = F.trim(F.regexp_replace("value", "#.*", ""))
    lines = spark.read.text(path).select(F.split(body, r"\s+").alias("f")).filter("size(f) > 1")
    if order is None:
        first = lines.first()
        if first is None:
            raise ValueError("an empty file has no order")
        order = len(first["f"]) - 1
    nz = lines.select(*((F.col("f")[m].cast("long") - 1).alias(f"i{m + 1}") for m in range(order)), F.col("f")[order].cast("double").alias("x"))
    return SparseTensor(nz, order)


def _schema(order: int) -> str:
    return ", ".join(f"i{m} long" for m in range(1, order + 1)) + ", x double, bad string"


def _parted(df: DataFrame, order: int) -> tuple[SparseTensor, DataFrame]:
    df = df.cache()  # a query of the corrupt column alone is refused on a raw text scan
    return SparseTensor(df.filter("bad is null").drop("bad"), order), df.filter("bad is not null").select("bad")


def read_coo_csv(spark: SparkSession, path: str, order: int) -> tuple[SparseTensor, DataFrame]:
    """The tensor, and the lines that are no entry (bad)."""
    return _parted(spark.read.schema(_schema(order)).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "bad").csv(path), order)


def read_coo_json(spark: SparkSession, path: str, order: int) -> tuple[SparseTensor, DataFrame]:
    """The tensor, and the lines that are no entry (bad)."""
    return _parted(spark.read.schema(_schema(order)).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "bad").json(path), order)


class _Piece(InputPartition):
    def __init__(self, path: str, begin: int, end: int):
        self.path, self.begin, self.end = path, begin, end


class CooSource(DataSource):
    """format("coo"): coordinate text in a folder or file that all executors see, read in byte ranges. Options: path, order, split (bytes)."""

    @classmethod
    def name(cls) -> str:
        return "coo"

    def schema(self) -> str:
        order = int(self.options.get("order", 0)) or len(next(_entries(*_files(self.options["path"])[0]))) - 1
        return ", ".join(f"i{m} long" for m in range(1, order + 1)) + ", x double"

    def reader(self, schema) -> DataSourceReader:
        return _CooReader(self.options)


class _CooReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.split = options["path"], int(options.get("split", 64 << 20))

    def partitions(self) -> list[_Piece]:
        return [_Piece(f, at, min(at + self.split, size)) for f, _, size in _files(self.path) for at in range(0, size, self.split)]

    def read(self, piece: _Piece) -> Iterator[tuple]:
        for fields in _entries(piece.path, piece.begin, piece.end):
            yield (*(int(f) - 1 for f in fields[:-1]), float(fields[-1]))


def _files(path: str) -> list[tuple[str, int, int]]:
    path = path.removeprefix("file://")
    names = [path] if os.path.isfile(path) else sorted(os.path.join(path, f) for f in os.listdir(path) if not f.startswith((".", "_")))
    return [(f, 0, os.path.getsize(f)) for f in names]


def _entries(path: str, begin: int, end: int) -> Iterator[list[str]]:
    """Fields of the lines that begin in the byte range."""
    with open(path, "rb") as f:
        if begin:
            f.seek(begin - 1)
            f.readline()
        while f.tell() < end and (line := f.readline()):
            fields = line.split(b"#", 1)[0].decode().split()
            if len(fields) > 1:
                yield fields


def register_coo(spark: SparkSession) -> None:
    spark.dataSource.register(CooSource)
