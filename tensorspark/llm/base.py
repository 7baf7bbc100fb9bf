"""What the training-data operators share: tables, scratch space, text rules."""

from __future__ import annotations

import ctypes
import gc
import re
import tempfile
import uuid
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

#: ASCII white space, as the result contracts define it.
SPACE = "\x20\x09\x0a\x0b\x0c\x0d"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
SPACE_SQL = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """The shared folder for cut lineage. A folder of this machine only where none is set."""
    sc = spark.sparkContext
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        if sc._jsc.sc().getCheckpointDir().isEmpty():
            sc.setCheckpointDir(root)
        return root.rstrip("/")
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        if not sc.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="tensorspark-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def stored(df: DataFrame, name: str) -> DataFrame:
    """Writes df as Parquet to the shared folder and reads it: its lineage ends there."""
    spark = df.sparkSession
    path = f"{scratch(spark)}/{name}-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.parquet(path)
    return spark.read.schema(schema).parquet(path)


def held_out(doc_id: Column) -> Column:
    """The contract's third of rows from which nothing is learned; a null id is learned from."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def maybe_among(df: DataFrame, key: Column, ids: DataFrame, bits: int = 24) -> DataFrame:
    """The rows of df whose key may be in ids (one column, long): all that are, and a few that aren't, without moving df.

    ids become a bitmap of 2 ** bits places by hash, at most 2 ** (bits - 6) rows of
    64 places, which are broadcast however many ids there are. Joins that need
    exactness follow on what is left; they are inner joins with distinct ids, as Spark
    moves a semi join below this one, and then all of df.
    """
    at = lambda c: F.pmod(F.xxhash64(c.cast("long")), F.lit(1 << bits))
    word, bit = F.shiftright("_at", 6).cast("int").alias("_word"), F.expr("shiftleft(1L, cast(_at & 63 as int))")
    places = ids.select(F.col(ids.columns[0]).alias("_id")).filter("_id is not null").select(at(F.col("_id")).alias("_at"))
    words = stored(places.groupBy(word).agg(F.bit_or(bit).alias("_bits")), "places")
    marked = df.filter(key.isNotNull()).withColumn("_at", at(key)).select("*", word)
    return marked.join(F.broadcast(words), "_word").filter(F.col("_bits").bitwiseAND(bit) != 0).select(*df.columns)


def crc_of_ids(ids) -> int:
    return zlib.crc32(ids.astype("<u4").tobytes())


#: What a slice of an Arrow batch holds at most, however many rows a batch has and however long they are (one row at least).
SLICE_ROWS, SLICE_BYTES = 512, 4 << 20


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS, most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Parts of the batches bounded in rows and in bytes of text, without a copy."""
    for batch in batches:
        size = np.zeros(batch.num_rows, np.int64)
        for column in batch.columns:
            if pa.types.is_string(column.type) or pa.types.is_binary(column.type) or pa.types.is_large_string(column.type):
                size += pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
        total, at = np.concatenate([[0], size.cumsum()]), 0
        while at < batch.num_rows:
            to = int(np.searchsorted(total, total[at] + most, "right")) - 1
            to = min(max(to, at + 1), at + rows, batch.num_rows)
            yield batch.slice(at, to - at)
            at = to


def release() -> None:
    """Gives a task's memory back: the worker process serves further tasks and stages."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass  # another C library: nothing to trim


def map_frames(df: DataFrame, run: Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]], schema: str | StructType, rows: int = SLICE_ROWS, most: int = SLICE_BYTES) -> DataFrame:
    """mapInPandas with frames bounded in rows and bytes: a batch of very long texts is never turned into Python strings at once.

    Whole numbers with nulls stay whole numbers (objects), and the worker's memory goes back at a task's end.
    """
    target = to_arrow_schema(schema if isinstance(schema, StructType) else StructType.fromDDL(schema))

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frames = (b.to_pandas(integer_object_nulls=True) for b in slices(batches, rows, most))
        try:
            for pdf in run(frames):
                if len(pdf):
                    yield pa.RecordBatch.from_arrays([pa.Array.from_pandas(pdf[f.name], type=f.type) for f in target], schema=target)
        finally:
            release()

    return df.mapInArrow(go, schema)


def map_texts(df: DataFrame, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], columns: list[str]) -> DataFrame:
    """Slices of all rows with all columns through run, which filters rows or replaces a column; the others pass untouched."""

    def go(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(slices(batches))
        finally:
            release()

    src = df.select(*columns)
    return src.mapInArrow(go, src.schema)


def with_column(batch: pa.RecordBatch, name: str, values: pa.Array) -> pa.RecordBatch:
    at = batch.schema.get_field_index(name)
    return pa.RecordBatch.from_arrays([values if i == at else c for i, c in enumerate(batch.columns)], schema=batch.schema)


def texts_of(pdf: pd.DataFrame, column: str = "text") -> list[str]:
    return ["" if x is None or x != x else x for x in pdf[column].tolist()]
