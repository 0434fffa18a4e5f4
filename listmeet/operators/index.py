"""A stored posting index: range-partitioned once, so that later intersections need no exchange.

Blocks of ids are written under the range they belong to, in a table bucketed by range, with the summary of all lists
and a zone for each range and list beside them. A query reads its lists' blocks of the ranges that all of them
reach; a bucket's ranges are in one task already, which intersects them by the array form of a method.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.summary import SCHEMA
from ..plans.partition import _batch, partition_sorted, partition_unsorted, slices
from .ranged import meet

ZONE_ROWS = 1_000_000  # rows (range, lowest, highest) that are sent to all executors; more are joined in place
MOST_BUCKETS = 10_000
BLOCKS = "part_id int, list_id string, lo long, hi long, n long, ids array<long>"


@dataclass
class PostingIndex:
    """Blocks (part_id, list_id, lo, hi, n, ids) in a bucketed table, zones without the ids, the bounds and the summary."""

    spark: SparkSession
    path: str

    @property
    def name(self) -> str:
        return "posting_index_" + hashlib.sha256(self.path.encode()).hexdigest()[:24]

    @classmethod
    def build(cls, postings: DataFrame, path: str, parts: int | None = None, eps: float | None = None, presorted: bool = False) -> PostingIndex:
        """Write the index of (list_id, id) postings; the slices of each range go to that range's task."""
        spark = postings.sparkSession
        ranges = (partition_sorted if presorted else partition_unsorted)(postings, parts, eps)
        index = cls(spark, path)
        buckets = min(ranges.parts, MOST_BUCKETS)
        moved = slices(ranges.runs, ranges.bounds).repartition(buckets, "part_id")
        blocks = moved.select("part_id", "list_id", F.element_at("ids", 1).alias("lo"), F.element_at("ids", -1).alias("hi"), F.size("ids").cast("long").alias("n"), "ids")
        spark.sql(f"DROP TABLE IF EXISTS {index.name}")
        blocks.write.mode("overwrite").bucketBy(buckets, "part_id").sortBy("part_id", "list_id", "lo").option("path", f"{path}/blocks").saveAsTable(index.name)
        zones = index.blocks().groupBy("part_id", "list_id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("n").alias("n"))
        zones.write.mode("overwrite").parquet(f"{path}/zones")
        spark.createDataFrame([(ranges.bounds, buckets)], "bounds array<long>, buckets int").write.mode("overwrite").parquet(f"{path}/bounds")
        spark.createDataFrame(_batch([ranges.summary]), SCHEMA).write.mode("overwrite").parquet(f"{path}/summary")
        return index

    def blocks(self) -> DataFrame:
        """The table of blocks, registered again where another session wrote it."""
        if not self.spark.catalog.tableExists(self.name):
            buckets = self.spark.read.parquet(f"{self.path}/bounds").first().buckets
            self.spark.sql(f"CREATE TABLE {self.name} ({BLOCKS}) USING parquet CLUSTERED BY (part_id) SORTED BY (part_id, list_id, lo) INTO {buckets} BUCKETS LOCATION '{self.path}/blocks'")
        return self.spark.table(self.name)

    def zones(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/zones")

    def drop(self) -> None:
        """Forget the table and delete the files."""
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")
        place = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        place.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(place, True)

    def candidates(self, lists: list[str]) -> DataFrame:
        """(part_id, list_id, ids): blocks in ranges that every list reaches and that overlap the lists' common span there."""
        own = self.zones().where(F.col("list_id").isin(lists))
        reach = own.groupBy("part_id").agg(F.count(F.lit(1)).alias("k"), F.max("lo").alias("low"), F.min("hi").alias("high"))
        reach = reach.where((F.col("k") == len(set(lists))) & (F.col("low") <= F.col("high"))).select("part_id", "low", "high")
        # one row for each range
        small = reach.count() <= ZONE_ROWS
        blocks = self.blocks().where(F.col("list_id").isin(lists)).join(F.broadcast(reach) if small else reach, "part_id")
        return blocks.where((F.col("hi") >= F.col("low")) & (F.col("lo") <= F.col("high"))).select("part_id", "list_id", "ids")

    def intersect(self, lists: list[str], method: str = "quantile_split", **options) -> DataFrame:
        """DataFrame(id) by `hash_segments`, `micro_index` or `quantile_split`, without an exchange."""
        lists = list(dict.fromkeys(lists))
        middles = None
        if method == "quantile_split":
            row = self.spark.read.parquet(f"{self.path}/summary").select("v").toArrow()["v"]
            middles = row.combine_chunks().values.to_numpy(zero_copy_only=False) if len(row) else np.zeros(0, np.int64)
        bounds = self.spark.read.parquet(f"{self.path}/bounds").first().bounds
        return meet(self.candidates(lists), lists, method, bounds, middles, **options)
