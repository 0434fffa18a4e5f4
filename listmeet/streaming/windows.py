"""Intersections over event streams: which users were seen with all event types.

A bounded source is read with availableNow into a stored table, which is returned; event times are UTC timestamps.
"""

from __future__ import annotations

import uuid
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import shared_dir, table


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a file stream, with `at` as event time."""
    schema = table(spark, sf_dir, "events").schema
    path = f"{sf_dir}/events.parquet"
    # a table is one file or a folder of files; the stream watches what holds the files
    is_file = spark.read.format("binaryFile").load(path).select("path").first().path.rstrip("/").endswith("/events.parquet")
    reader = spark.readStream.schema(schema)
    stream = reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir) if is_file else reader.parquet(path)
    return stream.withColumn("at", F.col("ts").cast("timestamp"))


def run_to_end(stream: DataFrame, mode: str) -> DataFrame:
    """All of a bounded stream's output as a table in shared storage: each batch of appended rows, or the last complete one."""
    spark, path = stream.sparkSession, f"{shared_dir(stream.sparkSession)}/{uuid.uuid4().hex}"
    spark.createDataFrame([], stream.schema).write.parquet(f"{path}/rows/batch=-1")

    def write(batch: DataFrame, number: int) -> None:
        # the batch number in the path makes a repeated batch replace itself
        batch.write.mode("overwrite").parquet(f"{path}/rows/batch={number if mode == 'append' else -1}")

    query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/rows").select(*stream.columns)


def type_mask(types: list[str]):
    return F.coalesce(*[F.when(F.col("event_type") == t, F.lit(1 << i).cast("long")) for i, t in enumerate(types)])


def users_with_all(stream: DataFrame, types: list[str], window) -> DataFrame:
    """(start, user_id) of windows in which a user had every type."""
    marked = stream.withWatermark("at", "1 hour").groupBy(window.alias("w"), "user_id").agg(F.bit_or(type_mask(types)).alias("m"))
    return marked.where(F.col("m") == (1 << len(types)) - 1).select(F.unix_seconds(F.col("w.start")).alias("start"), "user_id")


HORIZON_DAYS = 400  # a key that is not seen for so long is forgotten


def first_seen(stream: DataFrame, keys: list[str], days: int = HORIZON_DAYS) -> DataFrame:
    """The keys, each once within the horizon; older state is dropped."""
    return stream.withWatermark("at", f"{days} days").dropDuplicatesWithinWatermark(keys).select(*keys)


def running_masks(stream: DataFrame, types: list[str], days: int = HORIZON_DAYS) -> DataFrame:
    """(user_id): users seen with every type, each named once, from a mask kept in state; users out of sight are forgotten."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    full, index, horizon = (1 << len(types)) - 1, {t: i for i, t in enumerate(types)}, days * 86_400_000

    def step(key, frames, state: GroupState):
        import pandas as pd

        if state.hasTimedOut:
            state.remove()
            return
        mask, last = state.get if state.exists else (0, 0)
        before = mask
        for frame in frames:
            if last and frame["at"].min().timestamp() * 1_000 - last > horizon:
                mask = before = 0  # back after too long; the timer fires only for users without new rows
            last = max(last, int(frame["at"].max().timestamp() * 1_000))
            for t in frame["event_type"].dropna().unique():
                if t in index:
                    mask |= 1 << index[t]
        state.update((mask, last))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + horizon)
        yield pd.DataFrame({"user_id": [key[0]] if mask == full != before else []}, dtype="int64")

    rows = stream.where("user_id is not null and at is not null").withWatermark("at", "1 hour")
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long", "mask long, last long", "append", GroupStateTimeout.EventTimeTimeout)


def append_blocks(stream: DataFrame, list_column: str, id_column: str, path: str) -> None:
    """Every micro-batch becomes a sorted file of new (list_id, id) postings under path."""

    def write(batch: DataFrame, number: int) -> None:
        rows = batch.select(F.col(list_column).alias("list_id"), F.col(id_column).cast("long").alias("id")).where("list_id is not null and id is not null").distinct()
        # the batch number in the path makes a repeated batch replace itself
        rows.sortWithinPartitions("list_id", "id").write.mode("overwrite").parquet(f"{path}/batch={number}")

    spark = stream.sparkSession
    query = stream.writeStream.foreachBatch(write).option("checkpointLocation", f"{shared_dir(spark)}/append_{uuid.uuid4().hex}").trigger(availableNow=True).start()
    query.awaitTermination()
