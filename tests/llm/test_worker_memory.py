"""Tasks hold a slice of an Arrow batch at a time, and a text goes to a worker once."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from listmeet.llm import bpe, jaccard, toxicity
from listmeet.llm.common import text_bytes

from .conftest import prose

WEIGHTS = np.random.default_rng(3).normal(size=toxicity.LETTERS**3).astype(np.float32)


def model():
    return toxicity.Model(WEIGHTS, -0.5, 2.0, 0.1)


@pytest.fixture(scope="module")
def long_docs(spark):
    """Seven megabytes of text in few rows, with null and empty ones."""
    texts = [None if i == 5 else "" if i == 60 else f"{prose(i, 20)} {i} " * 600 for i in range(90)]
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1).cache()


def sent(df, monkeypatch, make):
    """(columns that the last mapInArrow under `make` sends, its function)."""
    found = []
    plain = type(df).mapInArrow
    monkeypatch.setattr(type(df), "mapInArrow", lambda self, f, *a: found.append((self.columns, f)) or plain(self, f, *a))
    make()
    monkeypatch.undo()
    return found[-1]


def batch(columns, rows):
    return pa.RecordBatch.from_pylist([dict(zip(columns, r, strict=True)) for r in rows])


def test_scores_are_made_slice_by_slice(spark, long_docs, monkeypatch):
    columns, run = sent(long_docs, monkeypatch, lambda: toxicity.by_position(long_docs, model()))
    assert len(columns) == len(long_docs.columns)
    rows = [tuple(r) for r in long_docs.collect()]
    out = list(run(iter([batch(columns, rows)])))
    assert len(out) > 2 and max(x.nbytes for x in out) < 4_000_000 and min(x.num_rows for x in out) > 0
    assert [r for x in out for r in zip(*(c.to_pylist() for c in x.columns[:2]), strict=True)] == rows
    one = [x for r in rows for part in run(iter([batch(columns, [r, (-1, "x")])])) for x in part.column(2).to_pylist()[:1]]
    np.testing.assert_allclose([x for part in out for x in part.column(2).to_pylist()], one, rtol=1e-5)


def test_tokens_are_made_slice_by_slice(spark, long_docs, monkeypatch):
    columns, run = sent(long_docs, monkeypatch, lambda: bpe.token_digests(long_docs))
    rows = [tuple(r) for r in long_docs.select(*[F.col(c) if c != "text" else text_bytes().alias("text") for c in columns]).collect()]
    out = list(run(iter([batch(columns, rows)])))
    assert len(out) > 2 and sum(x.num_rows for x in out) == len(rows)
    assert {tuple(r) for r in bpe.token_digests(long_docs).collect()} == {r for x in out for r in zip(*(c.to_pylist() for c in x.columns), strict=True)}


def test_sets_are_made_slice_by_slice(long_docs):
    texts = [bytes(r[0]) for r in long_docs.select(text_bytes()).collect()]
    out = list(jaccard._sets(iter([pa.RecordBatch.from_arrays([pa.array(texts, pa.binary())], ["text"])])))
    assert len(out) > 2
    assert [x for b in out for x in b.column("shingles").to_pylist()] == [jaccard.shingle_set(t).tobytes() for t in texts]


def test_empty_batches_keep_their_columns(long_docs, monkeypatch):
    columns, run = sent(long_docs, monkeypatch, lambda: toxicity.by_position(long_docs, model()))
    empty = pa.RecordBatch.from_arrays([pa.array([], pa.int64()), pa.array([], pa.string())], columns[:2])
    assert [(x.num_rows, x.num_columns) for x in run(iter([empty]))] == [(0, 3)]
