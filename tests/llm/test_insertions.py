"""Insults set apart by several characters each."""

import pytest

from listmeet.llm import toxicity


@pytest.mark.parametrize("between", ["**", "***", "---", "xx", "xqx"])
def test_every_inner_triple_is_in_reach(between):
    # the triples that hold neither end of the unit: i-d-i, d-i-o, i-o-t
    code = lambda x: int(toxicity.CODES[ord(x)])
    want = {(code(a) * 40 + code(b)) * 40 + code(c) for a, b, c in ("idi", "dio", "iot")}
    got = {int(x) for at, _ in toxicity.triples(toxicity.code_units([between.join("idiot")])) for x in at.ravel()}
    assert want <= got


def test_letters_set_apart_by_many_blanks_are_one_unit():
    assert "idiot" in toxicity.units("an i     d  i o \t\n   t here")


def test_gapped_insults_are_learnt(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = toxicity.fit(docs, labels)
    tops = model.unit_scores(["idiot", "i**d**i**o**t", "i***d***i***o***t", "i---d---i---o---t", "b---a---d", "w***o***r***d", "the"])
    assert model.probability(tops[:4]).min() > 0.5 > model.probability(tops[4:]).max()
