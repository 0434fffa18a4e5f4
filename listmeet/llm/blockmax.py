"""Exact top-k inner products by block-at-a-time pruning.

A component is a term, its integer value the weight. Rows are put in order of their nearest pivot and cut into
ranges; a block holds the largest and smallest weight of each term and the weights of its rows. For a query
the sum over terms of the larger of weight times maximum and weight times minimum bounds every row of a block.
Blocks are scored by falling bound until the bound lies below the k-th score so far. The search starts from
the k-th score within a bounded sample of rows, which all tasks know.

Defined results: null vectors and those with null or non-finite components take no part, zero vectors do;
weights are floor(1024 x), held to the range of a long, as are scores; equal scores go to the smaller id;
a query with fewer candidates gets all; query rows of one id are asked each, and rows that carry the query's own
id are its own; empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .additive import _nearest
from .common import cut, table
from .vectors import best, matrix, sample, search, valid_vectors

SCALE = 1024
BLOCK_ROWS = 128
PIVOTS = 64
SAMPLE_ROWS = 4_096  # bound of the sample for pivots and starting thresholds
EXACT = float(2**53)
LONG = np.iinfo(np.int64)


def weights(v: np.ndarray) -> np.ndarray:
    """floor(SCALE x) as float64, exact, held to what a long can carry."""
    return np.clip(np.floor(SCALE * v), -(2.0**63), np.nextafter(2.0**63, 0))


def products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a @ b.T as longs: in float64 while every partial sum is exact there, else in unbounded integers."""
    high = np.abs(a).max(initial=0) * np.abs(b).max(initial=0) * a.shape[1]
    if high < EXACT:
        return (a @ b.T).astype(np.int64)
    whole = lambda x: np.array([[int(y) for y in row] for row in x], object).reshape(x.shape)
    return np.clip(whole(a) @ whole(b).T, LONG.min, LONG.max).astype(np.int64)


def pivots(some: np.ndarray) -> np.ndarray:
    """A few rounds of k-means over the sample, seeded."""
    rng = np.random.default_rng(11)
    centres = some[rng.choice(len(some), min(PIVOTS, len(some)), replace=False)].copy()
    for _ in range(6):
        at = _nearest(some, centres)
        for c in range(len(centres)):
            if (at == c).any():
                centres[c] = some[at == c].mean(0)
    return centres


def build_index(rows: DataFrame, dim: int, centres: np.ndarray) -> DataFrame:
    """(ids, most, least, forward): one row for each block of at most BLOCK_ROWS rows, in pivot order."""

    def order(batches):
        for batch in batches:
            near = _nearest(matrix(batch.column("v"), dim), centres) if len(centres) else np.zeros(len(batch))
            yield pa.RecordBatch.from_arrays([pa.array(near.astype(np.int32)), *batch.columns], ["pivot", "vec_id", "v"])

    def pack(batches):
        for batch in batches:
            ids, w = batch.column("vec_id").to_numpy(), weights(matrix(batch.column("v"), dim))
            parts = [(ids[a : a + BLOCK_ROWS], w[a : a + BLOCK_ROWS]) for a in range(0, len(ids), BLOCK_ROWS)]
            cols = [[i.tobytes() for i, _ in parts], [x.max(0).tobytes() for _, x in parts], [x.min(0).tobytes() for _, x in parts], [x.tobytes() for _, x in parts]]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.binary()) for c in cols], ["ids", "most", "least", "forward"])

    ordered = rows.mapInArrow(order, "pivot int, vec_id long, v array<double>")
    spread = ordered.repartitionByRange("pivot", "vec_id").sortWithinPartitions("pivot", "vec_id")
    return spread.mapInArrow(pack, "ids binary, most binary, least binary, forward binary")


def _float_bounds(q: np.ndarray, most: np.ndarray, least: np.ndarray) -> np.ndarray:
    """Upper bounds (queries, blocks), never below the true sums: exact while small, else padded upwards."""
    up, down = np.maximum(q, 0), np.minimum(q, 0)
    bound = up @ most.T + down @ least.T
    size = up @ np.abs(most).T - down @ np.abs(least).T
    return np.where(size < EXACT, bound, bound + size * 1e-9)


def top_k(df: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """The k rows of df with the highest integer inner products, for each query row."""
    rows, dim = valid_vectors(df, zero=True)
    asked, asked_dim = valid_vectors(queries, zero=True)
    if asked_dim != dim:
        asked = asked.where("false")
    some_ids, some = sample(rows, SAMPLE_ROWS)
    index = cut(build_index(rows, dim, pivots(some) if len(some) else some))
    some = weights(some)

    def prepare(ids: np.ndarray, q: np.ndarray) -> tuple:
        """Ids, weights and starting thresholds of a block of queries."""
        q = weights(q)
        known = products(q, some)
        known[some_ids == ids[:, None]] = LONG.min
        return ids, q, np.partition(known, known.shape[1] - k, axis=1)[:, -k] if known.shape[1] >= k else np.full(len(q), LONG.min)

    def plan(block):
        def run(batches):
            ids, q, start = block.value
            found: list[tuple] = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * len(ids)
            for batch in batches:
                read = [[np.frombuffer(x, t) for x in batch.column(c).to_pylist()] for c, t in (("ids", np.int64), ("most", float), ("least", float), ("forward", float))]
                bounds = _float_bounds(q, np.array(read[1]).reshape(-1, dim), np.array(read[2]).reshape(-1, dim))
                for i, own in enumerate(ids):
                    have_ids, have = found[i]
                    for b in np.argsort(-bounds[i], kind="stable"):
                        floor = max(start[i], have[k - 1] if len(have) == k else LONG.min)
                        if bounds[i, b] < floor:
                            break
                        score = products(q[i : i + 1], read[3][b].reshape(-1, dim))[0]
                        keep = (read[0][b] != own) & (score >= floor)
                        if keep.any():
                            new_ids, new = np.r_[have_ids, read[0][b][keep]], np.r_[have, score[keep]]
                            top = np.lexsort((new_ids, -new))[:k] if new.min() > LONG.min else best(new, new_ids, k)
                            have_ids, have = new_ids[top], new[top]
                    found[i] = have_ids, have
            sizes, (vec_id, score) = [len(x[0]) for x in found], (np.concatenate(x) for x in zip(*found, strict=True))
            out = [np.repeat(np.arange(len(ids), dtype=np.int32), sizes), np.repeat(ids, sizes), vec_id, score, score]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in out], ["q", "query_id", "vec_id", "estimate", "score"])

        return run

    return search(index, asked, prepare, plan, k, "long")


def op10_block_max_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "embeddings")
    return top_k(df, df.where("vec_id % 100 = 0"), 10)


OP10_SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS w FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NOT NULL AND isfinite(x))) = len(embedding)
), n AS (SELECT *, row_number() OVER () AS place FROM v), s AS (
  SELECT q.place, q.vec_id AS query_id, d.vec_id, CAST(list_inner_product(q.w, d.w) AS BIGINT) AS score
  FROM n q JOIN n d ON q.vec_id % 100 = 0 AND d.vec_id <> q.vec_id
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY place ORDER BY score DESC, vec_id) AS INT) AS rank, vec_id, score FROM s
)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""
