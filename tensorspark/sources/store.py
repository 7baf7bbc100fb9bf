"""Where lineage ends: tables and checkpoints in the folder that all executors share."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


class Cut:
    """Cuts a frame's lineage: a checkpoint in the shared folder, or in one of this machine in local tests."""

    def __init__(self, spark: SparkSession):
        sc = spark.sparkContext
        root = spark.conf.get("spark.checkpoint.dir", None)
        if sc._jsc.sc().getCheckpointDir().isEmpty():
            if not root and not sc.master.startswith("local["):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            sc.setCheckpointDir(root or tempfile.mkdtemp(prefix="tensorspark-"))
        self.root = (root or sc._jsc.sc().getCheckpointDir().get()).rstrip("/")

    def __call__(self, df: DataFrame) -> DataFrame:
        return df.checkpoint(eager=True)

    def table(self, df: DataFrame) -> DataFrame:
        """Written as Parquet and read again: later scans read the columns they need, and the optimizer knows the size."""
        path, schema = f"{self.root}/table-{uuid.uuid4().hex}", df.schema
        df.write.parquet(path, compression="zstd")
        out = df.sparkSession.read.schema(schema).parquet(path)
        out.stored_at = path
        return out


def let_go(spark: SparkSession, *frames: DataFrame) -> None:
    """Deletes tables of Cut.table that nothing reads any more, and lets the driver drop shuffle files of queries that have ended."""
    sc = spark.sparkContext
    for path in (getattr(df, "stored_at", None) for df in frames):
        if path:
            where = sc._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(sc._jsc.hadoopConfiguration()).delete(where, True)
    gc.collect()
    sc._jvm.System.gc()
