"""Exact deduplication by a distributed content sort.

Rows are dealt by sampled splitters over (leading text, digest, doc_id), so one
group of copies may span many partitions; an external sort brings equal texts
together; a streaming pass compares each text with the one before it in full and
closes runs. Runs that touch a partition's edge, two at most per partition, are
joined by digest afterwards.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import SPACE_SQL, stored

#: Characters of the text in a splitter: what is sampled stays small for any text.
LEAD = 24
_RUNS = "doc_id long, text_sha256 string, head long, n long, first_here boolean, edge boolean, part int"


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE_SQL, " ")


def _close_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by content → each row's run in this partition: head, size, at an edge or not."""
    part = TaskContext.get().partitionId()
    schema = pa.schema([("doc_id", pa.int64()), ("text_sha256", pa.string()), ("head", pa.int64()), ("n", pa.int64()), ("first_here", pa.bool_()), ("edge", pa.bool_()), ("part", pa.int32())])
    last, sha, ids, opening = None, None, [], True

    def closed(edge: bool) -> pa.RecordBatch:
        """The open run: doc_ids are held, texts are not. A run of n rows becomes n output rows."""
        got = pa.concat_arrays(ids)
        n, head = len(got), pc.min(got).as_py()
        flags = pa.array([True] + [False] * (n - 1))
        same = lambda v, t: pa.repeat(pa.scalar(v, t), n)
        return pa.RecordBatch.from_arrays([got, same(sha, pa.string()), same(head, pa.int64()), same(n, pa.int64()), flags, same(edge, pa.bool_()), same(part, pa.int32())], schema=schema)

    small: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        doc, text, digest = batch.column("doc_id"), batch.column("norm"), batch.column("text_sha256")
        new = pc.not_equal(text.slice(1), text.slice(0, len(text) - 1)).to_pylist() if len(text) > 1 else []
        starts = [i + 1 for i, x in enumerate(new) if x]
        if last is None or text[0].as_py() != last:
            starts = [0, *starts]
        at = 0
        for i in starts:
            if i > at:
                ids.append(doc.slice(at, i - at))
            if ids:
                small.append(closed(opening))
                opening, ids = False, []
            at, sha = i, digest[i].as_py()
            if len(small) >= 2000:
                yield from pa.Table.from_batches(small).combine_chunks().to_batches()
                small = []
        if at < len(doc):
            ids.append(doc.slice(at))
        last = text[len(text) - 1].as_py()
    if ids:
        small.append(closed(True))
    if small:
        yield from pa.Table.from_batches(small).combine_chunks().to_batches()


def exact_duplicates(docs: DataFrame, partitions: int | None = None) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    Null texts count as empty and are equal to each other. Of rows with the same
    text and the same doc_id one is kept. Null doc_ids come last in a group, so
    they stay only where the group has nothing else. An empty table gives no rows;
    further columns are not read.
    """
    parts = partitions or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    src = docs.select(F.col("doc_id").cast("long").alias("doc_id"), normalised(F.col("text")).alias("norm"))
    src = src.withColumn("text_sha256", F.sha2(F.col("norm").cast("binary"), 256))
    order = [F.substring("norm", 1, LEAD).alias("lead"), F.col("text_sha256"), F.col("doc_id").asc_nulls_last()]
    src = src.withColumn("lead", order[0])
    dealt = src.repartitionByRange(parts, F.col("lead"), order[1], order[2])
    dealt = dealt.sortWithinPartitions("lead", "text_sha256", "norm", order[2]).select("doc_id", "norm", "text_sha256")
    runs = stored(dealt.mapInArrow(_close_runs, _RUNS), "runs")
    # Two rows at most from each partition: bounded by the number of partitions, not by the rows.
    ends = runs.filter("edge and first_here").groupBy("text_sha256").agg(F.min("head").alias("all_head"), F.sum("n").alias("all_n"), F.min("part").alias("first_part"))
    edge = runs.filter("edge").join(F.broadcast(ends), "text_sha256", "left")
    settled = runs.filter("not edge").select("doc_id", F.col("head").alias("keep_id"), F.col("n").alias("group_size"), F.col("first_here").alias("kept"), "text_sha256")
    joined = edge.select("doc_id", F.col("all_head").alias("keep_id"), F.col("all_n").alias("group_size"), (F.col("first_here") & (F.col("part") == F.col("first_part"))).alias("kept"), "text_sha256")
    return settled.unionByName(joined)


def drop_exact_duplicates(docs: DataFrame) -> DataFrame:
    """Documents with the first of each group of equal texts; all their columns.

    Rows with one doc_id and one text become one row; different texts under one
    doc_id are documents of their own. Rows without a doc_id stay.
    """
    found = exact_duplicates(docs)  # its runs are stored
    marks = found.groupBy("doc_id").agg(F.max("kept").alias("any_kept"), F.count("*").alias("n_rows"))
    marks = stored(marks.filter("doc_id is not null and (not any_kept or n_rows > 1)"), "marks")
    once = docs.join(marks.select("doc_id"), "doc_id", "left_anti").select(*docs.columns)
    several = marks.filter("any_kept").select("doc_id")
    stay = found.filter("kept").join(several, "doc_id", "left_semi").select("doc_id", F.col("text_sha256").alias("__sha256"))
    again = docs.join(several, "doc_id", "left_semi").withColumn("__sha256", F.sha2(normalised(F.col("text")).cast("binary"), 256))
    again = again.join(stay, ["doc_id", "__sha256"], "left_semi").dropDuplicates(["doc_id", "__sha256"])
    return once.unionByName(again.select(*docs.columns))


SQL = r"""
WITH t AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g')) AS text_sha256 FROM documents)
SELECT doc_id, min(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size, doc_id = min(doc_id) OVER g AS kept, text_sha256
FROM t WINDOW g AS (PARTITION BY text_sha256)
"""
