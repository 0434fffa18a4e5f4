"""The pipeline's stages one after another, each against a plain version on its own input."""

import hashlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from listmeet.llm import bpe, registry, toxicity
from listmeet.llm.common import cut

from ..conftest import SMALL
from . import plain
from .conftest import pairs


@pytest.fixture(scope="module")
def stages(spark):
    docs, seen = spark.read.parquet(f"{SMALL}/documents.parquet"), []
    for name, f in corpus_pipeline.STAGES:
        out = cut(f(spark, docs, SMALL))
        seen.append((name, docs, out))
        docs = out
    return seen


def test_columns(stages):
    for name, before, after in stages[:-1]:
        assert after.columns == before.columns == ["doc_id", "text", "lang", "source", "n_chars"]


def test_stages(stages):
    (_, docs, clean), (_, _, single), (_, _, lean), (_, _, mixed), (_, _, ids) = stages
    labels = docs.sparkSession.read.parquet(f"{SMALL}/labels.parquet")
    scores = toxicity.scored(docs, toxicity.fit(docs, labels)).collect()
    assert sorted(i for i, _ in pairs(clean)) == sorted(r.doc_id for r in scores if r.toxicity_score < 0.5) and clean.count() < docs.count()
    assert sorted(i for i, _ in pairs(single)) == plain.kept_ids(pairs(clean))
    assert dict(pairs(lean)) == plain.kept_text(pairs(single))
    texts, copies = dict(pairs(lean)), Counter(pairs(mixed))
    assert all(texts[i] == t and n <= 3 for (i, t), n in copies.items())
    total = sum(len(plain.BLANK.findall(t or "")) for t in texts.values())
    assert abs(sum(len(plain.BLANK.findall(t)) * n for (_, t), n in copies.items()) / total - 1) < 0.1
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.default_path())
    digest = {i: hashlib.sha256(np.array(t.encode(x, add_special_tokens=False).ids, "<u4").tobytes()).hexdigest() for i, x in texts.items()}
    assert Counter((r.doc_id, r.ids_sha256) for r in ids.collect()) == Counter({(i, digest[i]): n for (i, _), n in copies.items()})


def test_run_applies_the_stages(spark, stages):
    got = corpus_pipeline.run(spark, SMALL)
    assert got.columns == stages[-1][2].columns
    assert Counter(map(tuple, got.collect())) == Counter(map(tuple, stages[-1][2].collect()))


def test_stages_take_odd_and_empty_input(spark, odd_docs):
    names = ["doc_id", "text", "lang", "source", "n_chars"]
    for docs in (odd_docs.withColumn("mix_shard", F.lit(1)).withColumn("mix_order", F.lit("x")), odd_docs.select(*names).where("false")):
        width = len(docs.columns)
        for name, f in corpus_pipeline.STAGES[:-1]:
            docs = cut(f(spark, docs, SMALL))
            assert docs.columns[:5] == names and len(docs.columns) == width
        assert corpus_pipeline.STAGES[-1][1](spark, docs, SMALL).count() == docs.count()


def test_registry():
    assert {int(q[2:].split("_")[0]) for q in registry.QUERIES} == set(range(1, 11))
    assert set(registry.ORACLES) <= set(registry.QUERIES)
