"""Session helpers: building one for tests and tools, and cutting lineage safely."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def build_session(app: str = "seedrank", cpus: int | str = "*", shuffle: int = 8) -> SparkSession:
    """A local session for tests and bench.py; on a cluster the submitter's session is used as given."""
    return (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName(app)
        .config("spark.sql.shuffle.partitions", str(shuffle))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared checkpoint folder: the session's spark.checkpoint.dir; only a local master may do without and gets a temporary one."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        given = sc.getConf().get("spark.checkpoint.dir")
        if not given and not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(given or tempfile.mkdtemp(prefix="seedrank-"))
    return sc.getCheckpointDir()


def hadoop_path(spark: SparkSession, path: str):
    """The path and its file system, whatever store it is in."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at, at.getFileSystem(spark._jsc.hadoopConfiguration())


class Scratch:
    """Tables of one call in the shared checkpoint folder; what is left of them goes when the application ends."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.folder, self.tables = spark, f"{ensure_checkpoint_dir(spark)}/{name}-{uuid.uuid4().hex}", 0
        at, files = hadoop_path(spark, self.folder)
        files.mkdirs(at)
        files.deleteOnExit(at)

    def put(self, df: DataFrame) -> DataFrame:
        """`df` written as Parquet and read again: its lineage ends there."""
        self.tables += 1
        path = f"{self.folder}/{self.tables}"
        df.write.parquet(path)
        kept = self.spark.read.schema(df.schema).parquet(path)
        kept.scratch_path = path
        return kept

    def drop(self, *kept: DataFrame) -> None:
        """Delete tables that nothing reads any more."""
        for df in kept:
            at, files = hadoop_path(self.spark, df.scratch_path)
            files.delete(at, True)


def cut(df: DataFrame) -> DataFrame:
    """Materialise `df` in reliable shared storage and return it with its lineage gone.

    checkpoint() and not localCheckpoint(): the rows must outlive any executor.
    """
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def free_shuffles(spark: SparkSession) -> None:
    """Have the files of finished shuffles deleted: Spark does so once the driver has collected what refers to them."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
