"""Written intermediate tables in the folder that the driver and all executors share."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; a local one only in local mode, where none is set."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    option = spark.sparkContext._jsc.sc().getCheckpointDir()
    if option.isEmpty():
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
        option = spark.sparkContext._jsc.sc().getCheckpointDir()
    return option.get().rstrip("/")


def bound_batches(spark: SparkSession, rows: int = 1_000) -> None:
    """Lower the session's rows for each Arrow batch: texts make batches of the default count large, and workers hold a few.

    The setting stays, since results are lazy and read it when they run.
    """
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(spark.conf.get(key)) > rows:
        spark.conf.set(key, rows)


class Scratch:
    """Tables written once and read again: they cut the lineage and survive a lost executor.

    Two effects reach beyond an operator's own tables: the session's Arrow batches become smaller (``bound_batches``), and
    ``release`` asks the driver's JVM to collect its garbage, as Spark removes shuffle files only then. Tables go when the
    Python process ends, or earlier by ``drop`` where nothing returned reads them.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.path = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"
        self.names: set[str] = set()
        bound_batches(spark)
        atexit.register(self.drop)

    def write(self, df: DataFrame, name: str) -> DataFrame:
        target = f"{self.path}/{name}"
        self.names.add(name)
        df.write.mode("overwrite").parquet(target)
        return self.spark.read.schema(df.schema).parquet(target)

    def keep_only(self, *names: str) -> None:
        """Delete all tables that nothing returned reads."""
        for name in self.names - set(names):
            self.drop(name)
        self.names &= set(names)

    def release(self) -> None:
        """Let Spark remove shuffle files of finished jobs, which it does when the driver's garbage is collected."""
        gc.collect()
        self.spark._jvm.System.gc()

    def drop(self, name: str = "") -> None:
        try:
            path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}".rstrip("/"))
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)
        except Exception:  # the session has ended; the shared folder is cleaned with it
            pass


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
