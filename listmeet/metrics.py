"""Measures of lists, results, ranges and summaries."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.summary import Summary, query_ranks
from .operators.native import by_length, mask
from .operators.ranged import chosen


def list_sizes(postings: DataFrame, lists: list[str]) -> DataFrame:
    return chosen(postings, lists).groupBy("list_id").agg(F.count(F.lit(1)).alias("n"))


def selectivity(postings: DataFrame, lists: list[str]) -> DataFrame:
    """(result, shortest, selectivity): the result's size over the shortest list's."""
    shortest = list_sizes(postings, lists).agg(F.min("n").alias("shortest"))
    result = mask(postings, lists).agg(F.count(F.lit(1)).alias("result"))
    # two single rows
    return result.join(F.broadcast(shortest), F.lit(True)).withColumn("selectivity", F.round(F.col("result") / F.col("shortest"), 6))


def load_disparity(load: DataFrame) -> DataFrame:
    """(parts, over_mean, over_min) of a (part_id, n) table: (max - mean) / mean and (max - min) / max."""
    out = load.agg(F.count(F.lit(1)).alias("parts"), F.max("n").alias("high"), F.min("n").alias("low"), F.avg("n").alias("mean"))
    return out.select("parts", F.round((F.col("high") - F.col("mean")) / F.col("mean"), 6).alias("over_mean"), F.round((F.col("high") - F.col("low")) / F.col("high"), 6).alias("over_min"))


def rank_error(summary: Summary, ids: np.ndarray) -> float:
    """Largest distance from an asked rank to the ranks of the id returned, over the number of ids (test scale)."""
    ids = np.sort(ids)
    ranks = np.arange(1, len(ids) + 1)
    v = summary.v[query_ranks(summary, ranks)]
    low, high = np.searchsorted(ids, v, "left") + 1, np.searchsorted(ids, v, "right")
    return float(np.maximum(np.maximum(low - ranks, ranks - high), 0).max() / len(ids))


def fixed_order_probes(postings: DataFrame, lists: list[str]) -> DataFrame:
    """Probes of one order by length for all ids, from masks."""
    order = by_length(postings, lists)
    bits = F.coalesce(*[F.when(F.col("list_id") == x, F.lit(1 << i).cast("long")) for i, x in enumerate(order)])
    masks = chosen(postings, lists).groupBy("id").agg(F.bit_or(bits).alias("m"))
    ones = F.expr("bit_count(m ^ (m + 1)) - 1")
    return masks.where("(m & 1) = 1").agg(F.coalesce(F.sum(F.least(F.lit(len(lists) - 1), ones)), F.lit(0)).cast("long").alias("probes"))


def build_probe_rows(postings: DataFrame, lists: list[str]) -> DataFrame:
    """(build, probe): rows of the shortest list, and of the others, that counting by hash reads."""
    n = list_sizes(postings, lists)
    return n.agg(F.min("n").alias("build"), (F.sum("n") - F.min("n")).cast("long").alias("probe"))


def run_counts(postings: DataFrame, lists: list[str], run_len: int) -> DataFrame:
    """Runs of each list when every run is full but its last."""
    return list_sizes(postings, lists).select("list_id", F.ceil(F.col("n") / F.lit(run_len)).cast("long").alias("runs"))


def _totals(spark: SparkSession) -> dict[str, int]:
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    rows = sc.statusStore().executorList(False)
    every = [rows.apply(i) for i in range(rows.size())]
    return {"read_bytes": sum(r.totalInputBytes() for r in every), "shuffle_read": sum(r.totalShuffleRead() for r in every), "shuffle_write": sum(r.totalShuffleWrite() for r in every)}


def cost(spark: SparkSession, run: Callable[[], object]) -> dict[str, float]:
    """Seconds of a call, and the bytes its jobs read from storage, wrote to shuffles and read from them."""
    before, began = _totals(spark), time.perf_counter()
    run()
    spent = time.perf_counter() - began
    return {"seconds": round(spent, 3)} | {k: v - before[k] for k, v in _totals(spark).items()}


def speedup(seconds_by_cores: dict[int, float]) -> dict[int, float]:
    """Time on the fewest cores over the time on each number of cores."""
    one = seconds_by_cores[min(seconds_by_cores)]
    return {c: round(one / t, 3) for c, t in seconds_by_cores.items()}
