"""Connected components over an edge table by alternating star contractions."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, discard


def local_stars(n: int, near: Callable[[int, np.ndarray], np.ndarray]) -> np.ndarray:
    """The smallest node that each of n nodes reaches; `near(i, rest)` tells which of the nodes `rest` node i is linked to."""
    root, rest = np.arange(n), np.arange(n)
    while len(rest):
        least, queue, rest = rest[0], [rest[0]], rest[1:]
        while queue and len(rest):
            linked = near(queue.pop(), rest)
            root[rest[linked]] = least
            queue += list(rest[linked])
            rest = rest[~linked]
    return root


def local_forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links to as few that keep the same components: (node, least node it reaches) for all but the least ones."""
    nodes, at = np.unique(np.r_[u, v], return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(nodes))
    while (root[a] != root[b]).any():
        x, y = root[a], root[b]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]
    some = root != np.arange(len(nodes))
    return nodes[some], nodes[root[some]]


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return row[0], row[1]


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    return both.join(least, "u").where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame) -> DataFrame:
    """Edges (u, v), u > v, to (u, v) with v the smallest node that u reaches; smallest nodes have no row.

    Every round is two aggregations with map-side combining and two equi-joins, so a node with very many
    neighbours is never gathered in one task. No edges give no rows.
    """
    now = cut(edges.distinct())
    before = _state(now)
    if not before[0]:
        return now
    while True:
        last, now = now, cut(_small_star(_large_star(now)))
        discard(last)
        after = _state(now)
        if after == before:
            return now
        before = after
