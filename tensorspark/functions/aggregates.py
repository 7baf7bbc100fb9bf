"""Aggregates and table functions that SQL functions alone can't express, registered for SQL."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, LongType, StructField, StructType

_VECTOR = ArrayType(DoubleType())
_PINS = StructType([StructField("mode", IntegerType()), StructField("idx", LongType())])
_PAIRS = StructType([*_PINS.fields, StructField("mode2", IntegerType()), StructField("idx2", LongType())])
_ENTRY = StructType([StructField("ids", ArrayType(LongType())), StructField("x", DoubleType())])


@pandas_udf(_VECTOR)
def vec_sum(v: pd.Series) -> np.ndarray:
    """Sum of vectors of one length, component by component; nulls are left out, no vectors give an empty one."""
    rows = [x for x in v if x is not None]
    return np.sum(np.stack(rows), axis=0).tolist() if rows else []


@pandas_udf(_VECTOR)
def gram_agg(v: pd.Series) -> np.ndarray:
    """The Gram matrix of the rows, flattened row by row."""
    rows = [x for x in v if x is not None]
    if not rows:
        return []
    u = np.stack(rows)
    return (u.T @ u).ravel().tolist()


def vec_sum_native(df: DataFrame, by: list[str], column: str) -> DataFrame:
    """The same as vec_sum by DataFrame functions alone, with partial sums before the exchange."""
    long = df.select(*by, F.posexplode(column).alias("r", "v")).groupBy(*by, "r").agg(F.sum("v").alias("v"))
    return long.groupBy(*by).agg(F.array_sort(F.collect_list(F.struct("r", "v"))).alias("rv")).select(*by, F.col("rv.v").alias("total"))


@udtf(returnType=_PINS)
class NzPins:
    """A row for each mode of a coordinate of any order."""

    def eval(self, *ids: int) -> Iterator[tuple[int, int]]:
        for m, i in enumerate(ids, 1):
            yield m, i


@udtf(returnType=_PAIRS)
class ModeIndexPairs:
    """A row for each ordered pair of modes of a coordinate."""

    def eval(self, *ids: int) -> Iterator[tuple[int, int, int, int]]:
        for m, i in enumerate(ids, 1):
            for k, j in enumerate(ids, 1):
                if m != k:
                    yield m, i, k, j


@udtf(returnType=_ENTRY)
class CooEntries:
    """The entries of coordinate text: 1-based indices and a value a line; # begins a comment, also after an entry."""

    def eval(self, text: str) -> Iterator[tuple[list[int], float]]:
        for line in (text or "").splitlines():
            fields = line.split("#", 1)[0].split()
            if len(fields) > 1:
                yield [int(f) - 1 for f in fields[:-1]], float(fields[-1])


def register_aggregates(spark: SparkSession) -> None:
    spark.udf.register("vec_sum", vec_sum)
    spark.udf.register("gram_agg", gram_agg)
    for name, f in (("nz_pins_any", NzPins), ("mode_index_pairs", ModeIndexPairs), ("coo_entries", CooEntries)):
        spark.udtf.register(name, f)
