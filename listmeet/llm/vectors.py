"""Vector tables: validity, bounded samples, blocks of queries and the final ranking of partial winners."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

QUERIES_PER_BLOCK = 2048
BLOCKS_PER_PLAN = 32


def valid_vectors(df: DataFrame, zero: bool) -> tuple[DataFrame, int]:
    """(vec_id, v array<double>) of the rows that take part, and their dimension.

    Rows with a null id, a null or empty vector, or a null or non-finite component are left out, all-zero
    vectors too unless `zero`. The dimension is the most frequent one (ties: the smaller); vectors of another
    length have no inner product with the rest and are left out.
    """
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    rows = df.select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    rows = rows.where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & fine)
    if not zero:
        rows = rows.where(F.exists("v", lambda x: x != 0))
    most = rows.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    dim = most.d if most else 0
    return rows.where(F.size("v") == dim), dim


def matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def sample(rows: DataFrame, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids and vectors of at most `most` rows, the first by a hash of the id."""
    got = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(most).toArrow()
    ids = got.column("vec_id").to_numpy()
    v = got.column("v").combine_chunks()
    return ids, np.array(v.flatten().to_numpy(zero_copy_only=False)).reshape(len(ids), -1 if len(ids) else 0)


def query_blocks(queries: DataFrame, size: int = QUERIES_PER_BLOCK) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids and vectors of the query rows, `size` at a time; the driver holds one block. Rows of one id are asked each."""
    ids, vectors = [], []
    for row in queries.select("vec_id", "v").orderBy("vec_id", "v").toLocalIterator():
        ids.append(row.vec_id)
        vectors.append(row.v)
        if len(ids) == size:
            yield np.array(ids), np.array(vectors)
            ids, vectors = [], []
    if ids:
        yield np.array(ids), np.array(vectors)


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k highest scores, highest first, ties to the smaller id."""
    if len(scores) > 4 * k:
        floor = np.partition(scores, len(scores) - k)[len(scores) - k]
        some = np.flatnonzero(scores >= floor)
        return some[np.lexsort((ids[some], -scores[some]))[:k]]
    return np.lexsort((ids, -scores))[:k]


def search(index: DataFrame, queries: DataFrame, prepare: Callable, plan: Callable, k: int, kind: str) -> DataFrame:
    """Run `plan(broadcast of prepare(ids, vectors))`, a function over the index's batches, for every block of queries.

    It yields (place in the block, query_id, vec_id, estimate, score) of its task; the k best scores of a query stay.
    """
    schema = f"q int, query_id long, vec_id long, estimate {kind}, score {kind}"
    spark = index.sparkSession
    done, parts, held = [], [], []

    def finish() -> None:
        done.append(cut(_ranked(parts, k)))
        # the rows are stored, so no task will ask for these blocks again
        while held:
            held.pop().destroy()
        parts.clear()

    for number, (ids, vectors) in enumerate(query_blocks(queries)):
        held.append(spark.sparkContext.broadcast(prepare(ids, vectors)))
        parts.append(index.mapInArrow(plan(held[-1]), schema).withColumn("part", F.lit(number)))
        if len(parts) == BLOCKS_PER_PLAN:
            finish()
    if parts:
        finish()
    out = done[0] if done else _ranked([spark.createDataFrame([], schema + ", part int")], k)
    for more in done[1:]:
        out = out.union(more)
    return out


def _ranked(parts: list[DataFrame], k: int) -> DataFrame:
    rows = parts[0]
    for more in parts[1:]:
        rows = rows.union(more)
    query = Window.partitionBy("part", "q")
    rank = F.row_number().over(query.orderBy(F.desc("score"), "vec_id"))
    return rows.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
