"""Growing tensors: events become coordinates; batches are merged and the fit goes on from the last model."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.fit import CPModel, als_fit
from ..operators.hypergraph import refine_placement
from ..operators.placement import Placement
from ..operators.tensor import SparseTensor
from ..sources.store import Cut

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def stream_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream with a zoned timestamp, which watermarks need."""
    src = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return src.withColumn("ts", F.col("ts").cast("timestamp"))


def daily(events: DataFrame, late: str = "1 day") -> DataFrame:
    """user_id, event_type, day, cents: tumbling days as the time mode."""
    w = F.window(F.col("ts"), "1 day")
    return events.withWatermark("ts", late).groupBy("user_id", "event_type", w.alias("w")).agg(F.sum(F.round(F.col("value") * 100)).alias("cents")).select("user_id", "event_type", F.to_date("w.start").alias("day"), "cents")


def sliding(events: DataFrame, length: str = "7 days", step: str = "1 day", late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.window("ts", length, step).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame, late: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def profile_with_state(cells: DataFrame, parts: int) -> DataFrame:
    """mode, idx, nnz, part after each batch: a running slice profile kept as state by (mode, idx), and the part that a hash gives the slice.

    cells has mode and idx, a row for each mode of each new nonzero.
    """

    def count(key: tuple[int, int], frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"mode": [key[0]], "idx": [key[1]], "nnz": [n], "part": [int(key[1]) % parts]})

    return cells.groupBy("mode", "idx").applyInPandasWithState(count, "mode int, idx long, nnz long, part int", "n long", "update", GroupStateTimeout.NoTimeout)


def followed(events: DataFrame, first: str = "click", then: str = "purchase", within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """user_id, first_id, then_id: pairs of a user's events where one follows the other in time; nonzeros of co-occurrence."""
    a = events.filter(F.col("event_type") == first).select(F.col("user_id").alias("u"), F.col("event_id").alias("first_id"), F.col("ts").alias("t1")).withWatermark("t1", late)
    b = events.filter(F.col("event_type") == then).select("user_id", F.col("event_id").alias("then_id"), F.col("ts").alias("t2")).withWatermark("t2", late)
    return a.join(b, F.expr(f"u = user_id AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}")).select("user_id", "first_id", "then_id")


class GrowingDictionary:
    """foreachBatch target: known keys keep their ids, unseen ones get the next; a batch is stored once, by its id.

    A batch's new keys are numbered within it; the driver holds one number, the
    dictionary's length before the batch.
    """

    def __init__(self, spark: SparkSession, path: str, column: str):
        self.spark, self.path, self.column = spark, path, column

    def table(self, before: int | None = None) -> DataFrame:
        """key, idx, batch of all batches, or of those before one."""
        try:
            df = self.spark.read.parquet(self.path)
        except Exception as e:
            if "PATH_NOT_FOUND" not in str(e) and "UNABLE_TO_INFER_SCHEMA" not in str(e):
                raise
            df = self.spark.createDataFrame([], "key string, idx long, batch long")
        return df if before is None else df.filter(F.col("batch") < before)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        known = self.table(batch_id)
        size = known.count()
        new = batch.select(F.col(self.column).cast("string").alias("key")).dropna().distinct().join(known, "key", "left_anti")
        counted = new.repartitionByRange("key").sortWithinPartitions("key").withColumn("at", F.monotonically_increasing_id())
        counted = Cut(self.spark).table(counted)
        part, local = F.shiftright("at", 33), F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
        starts, at = [], size
        for p, n in sorted((r["p"], r["n"]) for r in counted.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect()):
            starts.append((p, at))
            at += n
        if starts:
            base = F.broadcast(self.spark.createDataFrame(starts, "p long, base long"))
            out = counted.withColumn("p", part).join(base, "p").select("key", (F.col("base") + local).alias("idx"))
            out.write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")


def drain(stream: DataFrame, name: str, checkpoint: str, mode: str = "complete") -> DataFrame:
    """All that is there now, as a table in the shared folder: no row passes the driver.

    A batch has a folder by its id, so one that comes again replaces its own rows.
    complete: the last batch's rows; append and update: those of all batches.
    """
    spark, path, schema = stream.sparkSession, f"{Cut(stream.sparkSession).root}/{name}-{uuid.uuid4().hex}", stream.schema
    last: list[int] = []

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")
        last[:] = [batch_id]

    q = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    if not last:
        return spark.createDataFrame([], schema)
    return spark.read.schema(schema).parquet(f"{path}/batch={last[0] if mode == 'complete' else '*'}")


def drain_into(stream: DataFrame, target, checkpoint: str) -> None:
    """All that is there now, batch by batch, into a foreachBatch target; started again on its checkpoint it goes on."""
    stream.writeStream.foreachBatch(target).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


class GrowingTensor:
    """foreachBatch target: stores each batch's nonzeros under its id, merges them, refines the placement and refits from the last model.

    A batch that comes again, after a restart too, replaces its own folder with the
    same rows, so it changes nothing. The tensor is the first one plus all batches.
    """

    def __init__(self, t: SparseTensor, rank: int = 0, path: str | None = None, placement: Placement | None = None):
        self.spark, self.first, self.rank, self.model, self.placement = t.nz.sparkSession, t, rank, None, placement
        self.path = path or f"{Cut(self.spark).root}/growth-{uuid.uuid4().hex}"
        self.t = t

    def restored(self) -> SparseTensor:
        """The tensor as its stored batches have it."""
        ids = self.first.ids
        schema = ", ".join(f"{c} long" for c in ids) + ", x double, batch long"
        both = self.first.nz.unionByName(self.spark.read.schema(schema).parquet(self.path).select(*ids, "x"))
        return SparseTensor(both.groupBy(*ids).agg(F.sum("x").alias("x")), self.first.order, None, self.first.dictionaries)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        ids, cut = self.first.ids, Cut(self.spark)
        batch.groupBy(*ids).agg(F.sum("x").alias("x")).write.mode("overwrite").parquet(f"{self.path}/batch={batch_id}")
        grown = self.restored()
        self.t = grown.with_nz(cut.table(grown.nz))
        if self.placement is not None:
            self.placement = refine_placement(self.t, self.placement, batch.select(*ids), cut=cut.table)
        if self.rank:
            init: str | CPModel = self.model or "hash"
            self.model = als_fit(self.t, self.rank, max_iter=1, tol=None, init=init)
