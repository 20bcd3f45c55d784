"""Written intermediate tables in the shared folder that the session names."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The folder that the session names; only where none is set and all runs on one machine, one of this process."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isEmpty():
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rulescape-"))
            held = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = held.get()
    return root.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    """A fresh folder under the shared root, deleted when the application ends."""
    path = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


def by_period(df: DataFrame, *order: str) -> DataFrame:
    """df dealt so that a task writes few periods and a large period goes to many tasks: parts of a shuffle by period are
    put together or split by their bytes (the advisory partition size); ``order`` sorts each part, for row-group statistics."""
    dealt = df.hint("rebalance", "period_id")
    return dealt.sortWithinPartitions("period_id", *order) if order else dealt


def written(df: DataFrame, name: str, partition_by: str | None = None) -> DataFrame:
    """df as a table on disk: its lineage ends here and a lost executor costs nothing."""
    path = new_path(df.sparkSession, name)
    writer = df.write
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path).select(*df.columns)
