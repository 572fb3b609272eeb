"""Cutting lineage on storage that every executor can read again."""

from __future__ import annotations

import gc
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names. Where the session names none, a temporary folder is set if
    everything runs in one process (tests); on a cluster that is an error, because executors would not see it."""
    context = spark.sparkContext
    named = context.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not context.master.startswith("local"):
        raise RuntimeError("name a folder that all executors share in spark.checkpoint.dir")
    context.setCheckpointDir(tempfile.mkdtemp(prefix="ck-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise ``df`` in the shared folder and return a flat plan over it: for tables of rounds, which are small or
    read once. Its files stay as long as the folder (Spark deletes them earlier where
    ``spark.cleaner.referenceTracking.cleanCheckpoints`` is set)."""
    spark = df.sparkSession
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(shared_folder(spark))
    return df.checkpoint(eager=True)


class Tables:
    """Compressed tables of one job in the shared folder, each deleted by name when nothing reads it any more."""

    def __init__(self, spark: SparkSession):
        self.spark, self.folder = spark, f"{shared_folder(spark)}/tables-{uuid.uuid4().hex}"

    def put(self, name: str, df: DataFrame) -> DataFrame:
        """Write ``df`` and return a frame that reads it."""
        path = f"{self.folder}/{name}"
        df.write.option("compression", "zstd").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        """Delete tables, and let Spark delete the shuffle files of plans that nothing refers to any more."""
        for name in names:
            path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{name}")
            path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        release(self.spark)


def release(spark: SparkSession, settle: bool = False) -> None:
    """Let Spark delete the shuffle files of plans that nothing refers to any more.

    Spark deletes them when the driver's garbage is collected, which an idle driver does rarely; a job of
    several rounds asks for it between rounds, so that the disk holds one round's shuffles only. Files
    of :func:`cut` and :class:`Tables` are not touched. The JVM hears of dropped Python references from a thread that
    sleeps up to a second: with ``settle`` the collection waits for it, else what was dropped last goes with the next call."""
    gc.collect()
    waiting = getattr(spark.sparkContext._gateway._gateway_client, "finalizer_deque", None)
    end = time.monotonic() + 5
    while settle and waiting and time.monotonic() < end:
        time.sleep(0.05)
    spark.sparkContext._jvm.System.gc()
    if settle:  # after a checkpoint, the second collection was seen to free what the first one left
        time.sleep(0.5)
        spark.sparkContext._jvm.System.gc()
