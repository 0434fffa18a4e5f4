"""The pipeline's near copies against every pair's five-word similarity."""

import corpus_pipeline

from ..conftest import SMALL
from .conftest import pairs, prose
from .plain import kept_ids


def test_near_copies_of_similarity_above_the_bound_go(spark):
    # copies with one to six changed words of 150, and one with twelve, which stays
    rows = []
    for n in range(12):
        words = [f"{w}{i * n % 17}" for i, w in enumerate(prose(n, 150).split())]
        changed = list(words)
        for j in range(1 + n % 6 if n < 11 else 12):
            changed[11 * j + 7] = "changed"
        rows += [(n, " ".join(words)), (100 + n, " ".join(changed))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(i for i, _ in pairs(corpus_pipeline.drop_near_copies(spark, docs, SMALL)))
    assert got == kept_ids(rows) and got != [i for i, _ in sorted(rows)]


def test_given_documents(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text")
    got = sorted(i for i, _ in pairs(corpus_pipeline.drop_near_copies(spark, docs, SMALL)))
    assert got == kept_ids(pairs(docs))


def test_crowded_buckets_are_finished_between_components(spark):
    from pyspark.sql import functions as F

    from listmeet.llm import jaccard

    # thirty nodes in one bucket of band 0; node 29 is too small to be like the others; band 1 has buckets of one
    schema = "h long, size long, keys array<long>"
    nodes = spark.createDataFrame([(i, 10 if i == 29 else 100 + i % 3, [7, 1_000 + i]) for i in range(30)], schema)
    label = nodes.select("h", F.when(F.col("h") < 27, 0).otherwise(F.col("h")).cast("long").alias("label"))
    got = {(r.u, r.v) for r in jaccard.left_over(nodes, label).collect()}
    assert got == {(b, a) for b in (27, 28) for a in range(27)} | {(28, 27)}
    assert jaccard.left_over(nodes, nodes.select("h", F.lit(0).cast("long").alias("label"))).count() == 0
    assert jaccard.left_over(nodes.where("h < 9"), nodes.select("h", F.col("h").alias("label"))).count() == 0  # compared in full before


def test_many_copies_and_a_link_among_them(spark):
    # near copies of one text in one large class, and a pair of unlike texts; every class is found as by all pairs
    base = [f"b{i}" for i in range(120)]
    rows = [(i, " ".join([*base[: 100 + i % 20], f"end{i}"])) for i in range(40)] + [(90, "one two three four five six"), (91, "one two three four five six")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(i for i, _ in pairs(corpus_pipeline.drop_near_copies(spark, docs, SMALL)))
    assert got == kept_ids(rows)
