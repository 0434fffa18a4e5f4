"""The near-copy stage's fingerprints, blocks and exact check."""

import numpy as np
import pytest

import corpus_pipeline
from listmeet.llm import jaccard
from listmeet.llm.components import local_forest

from ..conftest import SMALL
from .conftest import pairs
from .plain import kept_ids


@pytest.mark.parametrize("common, own", [(4, (0, 1)), (8, (1, 1)), (80, (10, 10)), (400, (0, 100))])
def test_pairs_at_the_bound_share_a_block_and_lie_in_the_radius(common, own):
    tables, width = jaccard.tables_for(200_000)
    draw, met = np.random.default_rng(common), 0
    for _ in range(400):
        both = draw.integers(0, 2**64, common, np.uint64)
        a, b = (jaccard.fingerprint(np.r_[both, draw.integers(0, 2**64, n, np.uint64)], max(jaccard.CHECKED, tables * width)) for n in own)
        shared = jaccard.block_keys(a, tables, width) == jaccard.block_keys(b, tables, width)
        met += shared.any() and (a != b)[: jaccard.CHECKED].sum() <= jaccard.RADIUS
    assert met >= 396


def family(at, base=60):
    """Texts in a row, each like its neighbours at 0.8 or more, the ends unlike; then a text that is near but under the bound."""
    words = [f"{at}w{i}" for i in range(base + 40)]
    texts = [" ".join(words[2 * i : base + 2 * i]) for i in range(12)]
    return [*texts, " ".join([*words[:20], "other", *words[21:40], "words", *words[41:base]])]


def docs_of(spark, families):
    rows = [(100 * f + i, t) for f in range(families) for i, t in enumerate(family(f))]
    return rows, spark.createDataFrame(rows, "doc_id long, text string")


def test_classes_come_from_fingerprints_and_are_checked(spark, monkeypatch):
    rows, docs = docs_of(spark, 3)
    seen, real = [], jaccard.checked_links
    monkeypatch.setattr(jaccard, "checked_links", lambda rows, nodes, coarse: seen.append(coarse) or real(rows, nodes, coarse))
    got = sorted(i for i, _ in pairs(corpus_pipeline.drop_near_copies(spark, docs, SMALL)))
    assert got == kept_ids(rows) == [0, 12, 100, 112, 200, 212]
    assert len(seen) == 1 and seen[0].count() == 3 * 12  # what is under the bound is in the coarse class and fails the check


def test_large_coarse_classes_are_checked_in_cells(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "SHARE", 200)  # a class of 13 texts in four parts
    rows, docs = docs_of(spark, 2)
    got = sorted(i for i, _ in pairs(corpus_pipeline.drop_near_copies(spark, docs, SMALL)))
    assert got == kept_ids(rows)


def test_links_of_a_large_group_grow_with_its_nodes(spark, monkeypatch):
    draw, words = np.random.default_rng(8), [f"w{i}" for i in range(120)]
    texts = [" ".join(f"new{i}" if j in changed else w for j, w in enumerate(words)) for i in range(400) for changed in [set(draw.integers(0, 120, 1))]]
    seen, real = [], jaccard.components
    monkeypatch.setattr(jaccard, "components", lambda links: seen.append(links.distinct().count()) or real(links))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert [i for i, _ in pairs(corpus_pipeline.drop_near_copies(spark, docs, SMALL))] == [0]
    assert max(seen) < 4 * len(texts)


def test_local_forest():
    draw = np.random.default_rng(3)
    for n in range(1, 40):
        u, v = draw.integers(0, n, (2, n))
        reach = np.eye(n, dtype=bool)
        reach[u, v] = reach[v, u] = True
        for _ in range(6):
            reach = reach @ reach
        got = local_forest(u, v)
        assert sorted(zip(*(x.tolist() for x in got), strict=True)) == [(i, j) for i in range(n) if (j := int(reach[i].argmax())) < i]
