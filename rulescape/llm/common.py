"""Shared plumbing: the shared scratch folder, written intermediate tables, partition counts, Arrow access."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import time
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

#: Bytes of input files that one shuffle partition stands for.
PARTITION_BYTES = 32 << 20


def scratch_root(spark: SparkSession) -> str:
    """The shared folder named in ``spark.checkpoint.dir``; where none is set and all runs on one machine (tests), a folder of this process."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isEmpty():
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="rulescape-"))
            held = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = held.get()
    return root.rstrip("/")


def stash(df: DataFrame, name: str, compact: bool = False) -> DataFrame:
    """Write df to the shared folder and read it back: cuts the lineage, survives a lost executor.

    ``compact``: narrow rows of many tasks are put together first, in as many files as their bytes need.
    The folder is deleted when the application ends.
    """
    df = df.hint("rebalance") if compact else df
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(target)
    return spark.read.schema(df.schema).parquet(path)


def release_shuffles(spark: SparkSession) -> None:
    """Let Spark's cleaner drop shuffle files of plans that no longer exist.

    Twice: what the first round frees may hold the last references to what the second one does.
    """
    for _ in range(2):
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.3)


def fresh_names(df: DataFrame, *wanted: str) -> list[str]:
    """Names like the wanted ones that no column of df has, in any case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def input_bytes(df: DataFrame) -> int | None:
    """Bytes of the tables that a plan reads; None where Spark does not know (rows from the driver, an RDD).

    Taken at the leaves: what Spark guesses above a join may be off by orders of magnitude.
    """
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size())]
    return None if any(s >= 1 << 60 for s in sizes) else sum(sizes)


def partitions_for(df: DataFrame, bytes_each: int = PARTITION_BYTES) -> int:
    """Shuffle partitions in proportion to the bytes that df reads, at least the session's number; where the bytes are
    not known, at least as many as df has itself."""
    size = input_bytes(df)
    own = df.rdd.getNumPartitions() if size is None else -(-size // bytes_each)
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), own)


def as_bytes(column: pa.Array) -> list[bytes | None]:
    """A string column's UTF-8, without decoding."""
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return column.cast(kind).to_pylist()


def text_runs(texts: pa.Array, rows: int, most: int) -> Iterator[tuple[int, int]]:
    """(first, how many) of runs of neighbours: at most so many rows, and bytes unless one text alone has more."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
    at = 0
    while at < len(ends):
        before = int(ends[at - 1]) if at else 0
        stop = min(at + rows, max(at + 1, int(np.searchsorted(ends, before + most, side="right"))))
        yield at, stop - at
        at = stop


def tidied(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same, giving free memory back to the system before and after: a Python worker outlives its tasks and stages, and
    what earlier ones left in it counts beside what this one takes."""

    def give_back() -> None:
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc only
        if trim is not None:
            trim(0)

    def around(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back()
        yield from run(batches)
        give_back()

    return around
