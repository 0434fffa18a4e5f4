"""Nearest neighbours by additive quantisation, exact.

Directions (vectors over their norms) are sums of one codeword from each of CODEBOOKS full-dimensional
codebooks, learnt on the residuals of a bounded sample and assigned by beam search; the norm is stored beside
the codes, and the length of what the codes leave of the direction. A query turns every codebook into a table of inner
products; a row's estimate is its norm times the sum of its table entries, and the length left bounds how far the exact
product may lie above. Each task takes the exact products of its best estimates, and then of every row whose bound
reaches the k-th of them, so that no neighbour is lost however badly the codes fit a row; bad codes cost time only.

Queries go out in blocks: a block of vectors and the codebooks are what is sent, both of bounded size, and a task
makes the tables itself.

Defined results: null, zero and non-finite vectors take no part (`valid_vectors`); a query with fewer
candidates gets all; equal scores go to the smaller id; products beyond double precision are infinities; repeated rows are candidates as often as they occur; query
rows of one id are asked each, and rows that carry the query's own id are its own; empty tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import cut, table
from .vectors import best, matrix, sample, search, valid_vectors

CODEBOOKS = 32  # half a byte for each of 64 dimensions
CODEWORDS = 256
BEAM = 4
SAMPLE_ROWS = 16_384  # bound of the sample that the codebooks are fitted on
ROUNDS = 6
FIRST = 2  # best estimates of a batch that are scored before the bounds are asked, for each row asked for
TINY, LARGE = np.finfo(float).tiny, 1e300


def _nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.argmin((centres**2).sum(1) - 2 * x @ centres.T, axis=1)


def polar(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Directions and norms; scaled first, so that squares of very large or small components stay finite."""
    top = np.abs(v).max(1, keepdims=True, initial=0)
    unit = v / top
    length = np.linalg.norm(unit, axis=1, keepdims=True)
    with np.errstate(over="ignore"):
        return unit / length, (length * top)[:, 0]


def fit(vectors: np.ndarray, codebooks: int = CODEBOOKS, codewords: int = CODEWORDS) -> np.ndarray:
    """Codebooks (codebooks, codewords, dim): k-means on what the books so far leave, seeded."""
    rng = np.random.default_rng(7)
    left = polar(vectors)[0]
    books = np.zeros((codebooks, codewords, vectors.shape[1]))
    for book in books:
        book[:] = left[rng.choice(len(left), codewords, replace=len(left) < codewords)]
        for _ in range(ROUNDS):
            at = _nearest(left, book)
            count = np.bincount(at, minlength=codewords)
            sums = np.zeros_like(book)
            np.add.at(sums, at, left)
            book[count > 0] = sums[count > 0] / count[count > 0, None]
        left = left - book[_nearest(left, book)]
    return books


def encode(directions: np.ndarray, books: np.ndarray, beam: int = BEAM) -> np.ndarray:
    """Codes (rows, codebooks): keep the `beam` partial sums of least squared error at every book."""
    n, words = len(directions), books.shape[1]
    rows = np.arange(n)[:, None]
    left = directions[:, None, :]
    codes = np.zeros((n, 1, 0), np.uint8)
    error = (left**2).sum(2)
    for book in books:
        width = left.shape[1]
        cost = error[:, :, None] + (book**2).sum(1) - 2 * left @ book.T
        cost = cost.reshape(n, width * words)
        keep = min(beam, width * words)
        pick = np.argpartition(cost, keep - 1, axis=1)[:, :keep]
        error = np.take_along_axis(cost, pick, 1)
        parent, word = pick // words, pick % words
        left = left[rows, parent] - book[word]
        codes = np.concatenate([codes[rows, parent], word[:, :, None].astype(np.uint8)], axis=2)
    return codes[np.arange(n), error.argmin(1)]


def build_index(rows: DataFrame, dim: int) -> tuple[DataFrame, np.ndarray]:
    """(vec_id, v, norm, rest, codes) of every row, and the codebooks, fitted on at most SAMPLE_ROWS rows.

    rest: the length of the direction less the sum of its codewords.
    """
    _, some = sample(rows, SAMPLE_ROWS)
    books = fit(some) if len(some) else np.zeros((CODEBOOKS, CODEWORDS, dim))
    held = rows.sparkSession.sparkContext.broadcast(books)

    def run(batches):
        for batch in batches:
            v = matrix(batch.column("v"), dim)
            directions, norm = polar(v)
            codes, rest = [], [np.zeros(0)]
            for a in range(0, len(v), 256):
                some = directions[a : a + 256]
                code = encode(some, held.value)
                codes += [x.tobytes() for x in code]
                rest.append(np.linalg.norm(some - held.value[np.arange(len(held.value)), code].sum(1), axis=1))
            cols = [batch.column("vec_id"), batch.column("v"), pa.array(norm), pa.array(np.concatenate(rest)), pa.array(codes, pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, ["vec_id", "v", "norm", "rest", "codes"])

    return rows.mapInArrow(run, "vec_id long, v array<double>, norm double, rest double, codes binary"), books


def exact_scores(v: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products row by row, so that equal vectors have equal scores wherever they stand."""
    with np.errstate(over="ignore", invalid="ignore"):
        scores = np.multiply(v, q).sum(axis=1)
        wild = np.flatnonzero(~np.isfinite(scores))
        if len(wild):
            # sums that overflow on the way are taken of scaled vectors
            top, own = np.abs(v[wild]).max(1), np.abs(q).max()
            scores[wild] = np.multiply(v[wild] / top[:, None], q / own).sum(axis=1) * top * own
    return scores


def bounds(estimate: np.ndarray, rest: np.ndarray, reach: np.ndarray, slack: float) -> np.ndarray:
    """What the exact products do not exceed, rounding included; reach: the products of the norms."""
    with np.errstate(invalid="ignore"):
        return np.where(np.isfinite(reach), reach * (estimate + rest + slack) + TINY, np.inf)


def nearest(df: DataFrame, queries: DataFrame, k: int, first: int = FIRST) -> DataFrame:
    """The k nearest rows of df (largest inner product) to each query row (vec_id, v)."""
    rows, dim = valid_vectors(df, zero=False)
    index, books = build_index(rows, dim)
    index = cut(index)
    asked, asked_dim = valid_vectors(queries, zero=False)
    if asked_dim != dim:
        asked = asked.where("false")
    shape = books.shape
    held_books = df.sparkSession.sparkContext.broadcast(books)

    def plan(block):
        def run(batches):
            ids, q = block.value
            directions, length = polar(q)
            tables = (directions @ held_books.value.reshape(-1, dim).T).astype(np.float32)
            found: list[tuple] = [(np.zeros(0, np.int64), np.zeros(0))] * len(ids)

            def add(i: int, vec_id: np.ndarray, v: np.ndarray) -> None:
                new_ids, new = np.r_[found[i][0], vec_id], np.r_[found[i][1], exact_scores(v, q[i])]
                top = best(new, new_ids, k)
                found[i] = new_ids[top], new[top]

            for batch in batches:
                vec_id = batch.column("vec_id").to_numpy()
                v = matrix(batch.column("v"), dim)
                norm, rest = batch.column("norm").to_numpy(), batch.column("rest").to_numpy()
                codes = np.frombuffer(b"".join(batch.column("codes").to_pylist()), np.uint8).reshape(-1, shape[0])
                flat = np.ascontiguousarray((codes.astype(np.intp) + np.arange(shape[0]) * shape[1]).T)
                for i, own in enumerate(ids):
                    estimate = np.zeros(len(vec_id), np.float32)
                    look = tables[i]
                    for at in flat:
                        estimate += look.take(at)
                    # single precision in the table and its sums, double in the exact products
                    slack = (shape[0] + 2) * 2.0**-23 * float(np.abs(look).reshape(shape[:2]).max(1).sum()) + dim * 2.0**-50
                    with np.errstate(over="ignore"):
                        reach = norm * length[i]
                    bound = bounds(estimate, rest, reach, slack)
                    may = vec_id != own
                    if len(found[i][0]) == k:
                        may &= bound >= found[i][1][-1]
                    some = np.flatnonzero(may)
                    if len(some) > k * first:
                        early = best(np.minimum(reach, LARGE)[some] * estimate[some], vec_id[some], k * first)
                        add(i, vec_id[some[early]], v[some[early]])
                        some = np.delete(some, early)
                        some = some[bound[some] >= found[i][1][-1]]
                    if len(some):
                        add(i, vec_id[some], v[some])
            sizes, (vec_id, score) = [len(x[0]) for x in found], (np.concatenate(x) for x in zip(*found, strict=True))
            out = [np.repeat(np.arange(len(ids), dtype=np.int32), sizes), np.repeat(ids, sizes), vec_id, score, score]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in out], ["q", "query_id", "vec_id", "estimate", "score"])

        return run

    return search(index, asked, lambda ids, q: (ids, q), plan, k, "double")


def op8_additive_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "embeddings")
    return nearest(df, df.where("vec_id % 20 = 0"), 20)
