"""Readers and writers of tables and of stored posting lists."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a folder of our own only where the session names none."""
    import tempfile

    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="listmeet-"))
    return sc.getCheckpointDir()


WRITTEN: dict[str, list[str]] = {}  # folders that `stored` chose, by application


def stored(df: DataFrame, path: str | None = None) -> DataFrame:
    """Write as Parquet to shared storage and read back, so that a lost executor costs no recomputation."""
    import uuid

    spark = df.sparkSession
    if path is None:
        path = f"{shared_dir(spark)}/{uuid.uuid4().hex}"
        WRITTEN.setdefault(spark.sparkContext.applicationId, []).append(path)
    df.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def clear(spark: SparkSession) -> None:
    """Delete what `stored` has written for this application; results that still hang on it are lost."""
    for path in WRITTEN.pop(spark.sparkContext.applicationId, []):
        place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)


def write_postings(postings: DataFrame, path: str, buckets: int = 8) -> None:
    """Postings by id range, sorted within files, so that scans of an id range skip the others' row groups."""
    spread = postings.repartitionByRange(buckets, "id").sortWithinPartitions("id", "list_id")
    spread.write.mode("overwrite").parquet(path)


def write_bucketed(postings: DataFrame, name: str, buckets: int = 8) -> None:
    """Postings as a table bucketed and sorted by id: joins of its lists need no exchange."""
    postings.repartition(buckets, "id").write.mode("overwrite").bucketBy(buckets, "id").sortBy("id").saveAsTable(name)


def read_text(spark: SparkSession, path: str, kind: str, schema: str | None = None) -> DataFrame:
    """csv (with header), json, orc, text or parquet."""
    reader = spark.read.schema(schema) if schema else spark.read
    return reader.option("header", True).format(kind).load(path)


def id_range(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").cast("long").alias("id"))
