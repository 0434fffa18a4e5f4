"""What the operators of this subpackage share: table access, shared storage and release of shuffle files."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import time
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


CHUNK_CHARS = 2_000_000
WRITTEN: dict[str, list[str]] = {}  # by application


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a folder of our own only where the session names none (tests)."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="listmeet-"))
    return sc.getCheckpointDir()


def new_path(spark: SparkSession) -> str:
    """A place in shared storage, remembered for `clear`."""
    path = f"{shared_dir(spark)}/{uuid.uuid4().hex}"
    WRITTEN.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def cut(df: DataFrame, *partition_by: str) -> DataFrame:
    """Write to shared storage and read again: lineage ends here, and a lost executor loses nothing."""
    spark = df.sparkSession
    path = new_path(spark)
    writer = df.write.option("compression", "zstd")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path) if not partition_by else spark.read.parquet(path)


def hadoop_path(spark: SparkSession, path: str):
    """(file system, path) of a place in shared storage."""
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), place


def discard(df: DataFrame) -> None:
    """Delete the folder of a table that `cut` wrote and that nothing will read again."""
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        fs, place = hadoop_path(df.sparkSession, folder)
        fs.delete(place, True)


def clear(spark: SparkSession) -> None:
    """Delete all that the operators of this session have put into shared storage; results not yet stored are lost with it."""
    for path in WRITTEN.pop(spark.sparkContext.applicationId, []):
        fs, place = hadoop_path(spark, path)
        fs.delete(place, True)


def release(spark: SparkSession) -> None:
    """Let Spark delete shuffle files that no plan refers to any more (its cleaner follows garbage collection)."""
    for _ in range(2):  # what the first round frees may hold on to more
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.5)


def text_bytes(column: str = "text"):
    """A text as UTF-8 bytes, null as empty."""
    return F.coalesce(F.col(column), F.lit("")).cast("binary")


def groups_for(amount: float, per_group: float, least: int = 16) -> int:
    """How many groups hold `amount` in shares of about `per_group`."""
    return max(least, int(amount / per_group) + 1)


def slices(batch: pa.RecordBatch, text: int) -> Iterator[pa.RecordBatch]:
    """The batch in slices of about CHUNK_CHARS bytes of its column number `text`; an empty one as it is."""
    sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    turn = (np.cumsum(sizes) - sizes) // CHUNK_CHARS
    edges = [0, *(np.flatnonzero(np.diff(turn)) + 1).tolist(), len(sizes)]
    for a, b in zip(edges, edges[1:], strict=False):
        yield batch.slice(a, b - a)


def give_back() -> None:
    """Return to the system what this worker's earlier tasks have freed; workers are reused, and the allocators keep much of it."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError, TypeError):  # not the C library that has it
        pass
