"""Operators on documents against brute force, with odd inputs."""

import hashlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from listmeet.llm import bpe, chunking, lexicon, mixing, repeats, simhash, toxicity
from listmeet.llm.components import components
from listmeet.llm.suffixes import DEPTH, shared_with_previous, two_stage

from ..conftest import SMALL, same_rows
from . import plain
from .conftest import PASSAGE, pairs, prose


def small_docs(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")


def sized_docs(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, text string, source string, lang string")


# near duplicates
@pytest.mark.parametrize("which", ["odd", "given"])
def test_simhash(spark, odd_docs, which):
    docs = odd_docs if which == "odd" else small_docs(spark)
    got = sorted((r.doc_id, f"{r.fp % 2**64:016x}", r.component_id) for r in simhash.near_classes(docs).collect())
    assert got == plain.near_classes(pairs(docs))


def test_simhash_empty(no_docs):
    assert simhash.near_classes(no_docs).count() == 0
    assert simhash.keep_first(no_docs).columns == no_docs.columns


def test_keep_first(odd_docs):
    kept = simhash.keep_first(odd_docs)
    assert kept.columns == odd_docs.columns
    first = set(plain.kept_ids([(i, t) for i, t in pairs(odd_docs) if i is not None]))
    want = Counter(i for i, _ in pairs(odd_docs) if i is None or i in first)
    assert Counter(i for i, _ in pairs(kept)) == want


def test_chain_of_near_prints_is_one_class(spark):
    # one group of 3,000 prints in which neighbours differ by a bit, and far ones by many
    prints = [0]
    for i in range(3_000):
        prints.append(prints[-1] ^ (1 << (i * 7 % 64)))
    distinct = sorted(set(prints))
    rows = spark.createDataFrame([(f - 2**64 if f >> 63 else f, n) for n, f in enumerate(distinct)], "fp long, rep long")
    stars = components(simhash.links(rows, len(distinct)))
    assert {r.v for r in stars.collect()} == {0} and stars.count() == len(distinct) - 1


def test_components(spark):
    edges = [(i + 1, i) for i in range(40)] + [(100 + i, 100) for i in range(1, 30)] + [(203, 200)]
    got = {r.u: r.v for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {i: 0 for i in range(1, 41)} | {100 + i: 100 for i in range(1, 30)} | {203: 200}


# repeated strings
def test_two_stage_sorting():
    rng = np.random.default_rng(2)
    for t in range(120):
        s = bytes(rng.integers(1, 2 + t % 4, rng.integers(1, 150)).astype(np.uint8))
        s = s[:3] * 40 if t % 6 == 0 else s
        text = np.frombuffer(s, np.uint8)
        order = two_stage(text)
        assert sorted(order.tolist()) == list(range(len(s)))
        starts = [s[i : i + DEPTH] for i in order]
        assert starts == sorted(starts)
        for j, n in enumerate(shared_with_previous(text, order).tolist()):
            a, b = (s[order[j] :], s[order[j - 1] :]) if j else (b"", b"")
            assert n == min(DEPTH, next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b))))


@pytest.mark.parametrize("hot", [repeats.HOT, 1])
@pytest.mark.parametrize("which", ["odd", "given"])
def test_repeats(spark, odd_docs, hot, which):
    docs = odd_docs if which == "odd" else small_docs(spark)
    rows = repeats.repeat_spans(docs, hot).collect()
    got = sorted((r.doc_id, r.n_bytes, sum(s.end - s.start for s in r.spans), len(r.spans), r.kept_sha256) for r in rows)
    assert got == plain.without_repeats(pairs(docs))


def test_keys_that_are_hot_over_all_groups_only(spark):
    # one sentence in 150 unlike surroundings: few strings of its keys in each of the 16 groups, many in all
    held = "this sentence of more than fifty bytes stands in every text, whatever is around it"
    docs = sized_docs(spark, [(i, f"{prose(i, 4)} {held} {prose(1_000 + i, 4)}", "a", "en") for i in range(150)])
    placed, told, groups = repeats.grouped(repeats._own(docs), 40)
    per_group = placed.groupBy("g").count().agg(F.max("count")).first()[0]
    kinds = {r.kind for r in told.select("kind").distinct().collect()}
    assert groups == 16 and per_group < 40 and repeats.WINDOWS in kinds
    got = sorted((r.doc_id, r.n_bytes, sum(s.end - s.start for s in r.spans), len(r.spans), r.kept_sha256) for r in repeats.repeat_spans(docs, 40).collect())
    assert got == plain.without_repeats(pairs(docs))


def test_query_of_repeats(spark):
    got = sorted(tuple(r) for r in repeats.op4_suffix_array_dedup(spark, SMALL).collect())
    assert got == plain.without_repeats(pairs(small_docs(spark)))


def test_smallest_ids_of_windows():
    rng = np.random.default_rng(4)
    base = [bytes(rng.integers(97, 100, 120).astype(np.uint8)) for _ in range(6)]
    parts = [x[a : a + n] for x in base for a, n in ((0, 80), (20, 90), (30, 49), (10, 50))]
    ids = rng.permutation(len(parts)) - 5
    want = {}
    for x, i in zip(parts, ids.tolist(), strict=True):
        for a in range(len(x) - repeats.WINDOW + 1):
            w = x[a : a + repeats.WINDOW]
            want[w] = min(i, want.get(w, i))
    part, place, least = repeats.least_ids(parts, ids)
    assert [least_id for least_id in least.tolist()] == [want[parts[p][a : a + repeats.WINDOW]] for p, a in zip(part.tolist(), place.tolist())]
    assert len(part) == sum(max(0, len(x) - repeats.WINDOW + 1) for x in parts)


def test_without_repeats(odd_docs, no_docs):
    out = repeats.without_repeats(odd_docs)
    assert out.columns == odd_docs.columns and out.count() == odd_docs.count()
    texts = {r.doc_id: (r.text, r.n_chars) for r in out.select("doc_id", "text", "n_chars").collect() if r.doc_id is not None}
    assert PASSAGE not in texts[3][0] and PASSAGE not in texts[4][0] and texts[-15][0] == PASSAGE
    want = plain.kept_text([(i, t) for i, t in dict(pairs(odd_docs)).items() if i is not None])
    assert {i: t for i, (t, _) in texts.items()} == want
    assert all(n == len(t) for t, n in texts.values())
    assert repeats.without_repeats(no_docs).count() == 0 and repeats.repeat_spans(no_docs).count() == 0


def plain_chunks(rows):
    gear, seen, out = [int(x) for x in chunking.GEAR], set(), {}
    for i, t in sorted((i, t) for i, t in rows if i is not None):
        b, last, h, ends = (t or "").encode(), 0, 0, []
        for p, c in enumerate(b, 1):
            h = (2 * h + gear[c]) % 2**32
            if (h >> (32 - chunking.CUT_BITS) == 0 and p - last >= chunking.LEAST) or p - last == chunking.MOST:
                ends.append(p)
                last = p
        if last < len(b):
            if len(b) - last < chunking.LEAST and ends:
                ends.pop()
            ends.append(len(b))
        kept, start = b"", 0
        for e in ends:
            if b[start:e] not in seen:
                kept += b[start:e]
                seen.add(b[start:e])
            start = e
        out[i] = (len(ends), hashlib.sha256(kept).hexdigest())
    return out


def test_chunks(spark, odd_docs, no_docs):
    once = odd_docs.where("doc_id <> 10 or doc_id is null")
    for docs in (once, small_docs(spark)):
        got = {r.doc_id: (r.n_chunks, r.kept_sha256) for r in chunking.deduplicated(docs).collect()}
        assert got == plain_chunks(pairs(docs))
    both = chunking.deduplicated(odd_docs.where("doc_id = 10")).collect()
    assert len(both) == 2 and {r.n_removed for r in both} == {0}
    assert chunking.deduplicated(no_docs).count() == 0


def test_chunks_resist_insertions():
    base = prose(5, 800).encode()
    moved = base[:100] + b"inserted words " + base[100:]
    cut = lambda b, ends: {b[x:y] for x, y in zip([0, *ends], ends)}
    a, b = (cut(x, chunking.chunk_ends([x])[0]) for x in (base, moved))
    assert len(a & b) > 0.9 * len(a)


# encoding
def test_bpe_equals_library(spark, odd_docs, no_docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.default_path())
    for docs in (odd_docs, small_docs(spark)):
        want = Counter()
        for i, x in pairs(docs):
            ids = t.encode(x or "", add_special_tokens=False).ids
            want[i, tuple(ids), t.decode(ids, skip_special_tokens=False)] += 1
        assert Counter((r.doc_id, tuple(r.ids), r.decoded) for r in bpe.tokenize(docs).collect()) == want
    digest = bpe.token_digests(odd_docs.where("doc_id = 8")).first()
    ids = t.encode("one", add_special_tokens=False).ids
    assert digest.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
    assert bpe.token_digests(no_docs).count() == 0


def test_bpe_words():
    import random

    from tokenizers import Tokenizer

    t, e = Tokenizer.from_file(bpe.default_path()), bpe.Encoder(bpe.read_model(bpe.default_path()))
    rng = random.Random(8)
    texts = ["".join(rng.choice("abcdeéßñ'’ .,1SΣİ́\n<|>") if rng.random() < 0.9 else chr(rng.randrange(32, 0x3000)) for _ in range(rng.randrange(1, 60))) for _ in range(400)]
    texts += ["a" * 3_000, "ab" * 400 + "the" * 300, "<|endoftext|>" * 3, "<|endof", "ΑΣ ΑΣΑ", "日本語 テスト", "՘ Ᲊ", ""]
    for x, (ids, said) in zip(texts, e.encode_many(texts), strict=True):
        want = t.encode(x, add_special_tokens=False).ids
        assert ids.tolist() == want and said.decode() == t.decode(want, skip_special_tokens=False) == e.decode(ids)


def test_bpe_needs_no_file_of_the_driver(tmp_path):
    import shutil

    shutil.copy(bpe.default_path(), tmp_path / "model.json")
    e = bpe.Encoder(bpe.read_model(str(tmp_path / "model.json")))
    (tmp_path / "model.json").unlink()
    assert e.encode_many(["Ჿ a"])[0][0].tolist()  # a character that the library has to split at


def test_whole_query_of_bpe(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.default_path())
    texts = dict(pairs(small_docs(spark)))
    for r in bpe.op3_transducer_bpe(spark, SMALL).collect():
        ids = t.encode(texts[r.doc_id] or "", add_special_tokens=False).ids
        said = t.decode(ids, skip_special_tokens=False)
        assert (r.n_tokens, r.ids_sha256, r.decoded_sha256) == (len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(said.encode()).hexdigest())


def test_whole_queries_of_chunks_and_prints(spark):
    docs = pairs(small_docs(spark))
    got = {r.doc_id: (r.n_chunks, r.kept_sha256) for r in chunking.op7_gear_chunks(spark, SMALL).collect()}
    assert got == plain_chunks(docs)
    assert sorted(map(tuple, simhash.op9_simhash_near_dedup(spark, SMALL).collect())) == plain.near_classes(docs)


def test_what_was_written_can_be_cleared(spark, tmp_path):
    from listmeet.llm import common

    df = common.cut(spark.range(5))
    files = df.inputFiles()
    common.discard(df)
    assert files and not any(__import__("os").path.exists(f.removeprefix("file:")) for f in files)


def test_lexicon(tmp_path):
    words = sorted({w.encode() for w in (prose(3, 300) + " nation nations station stations stationing é ß").split()})
    outputs = [np.arange(i % 4 + 1, dtype=np.int32) + i for i in range(len(words))]
    arrays = lexicon.compile_words(words, outputs)
    lexicon.save(str(tmp_path / "x"), arrays)
    held = lexicon.load(str(tmp_path / "x"))
    assert all((held[k] == v).all() for k, v in arrays.items())
    asked = [*words, b"", b"nat", b"nationss", b"zz", b"\xff"]
    assert lexicon.numbers(held, asked).tolist() == [*range(len(words)), -1, -1, -1, -1, -1]
    for i, x in enumerate(outputs):
        assert held["out_ids"][held["out_start"][i] : held["out_start"][i + 1]].tolist() == x.tolist()
    # shared endings are stored once: fewer states than a tree of prefixes has
    assert len(arrays["final"]) < len({w[:i] for w in words for i in range(len(w) + 1)})
    assert lexicon.numbers(lexicon.compile_words([], []), [b"a"]).tolist() == [-1]


# mixing
def plain_targets(sizes):
    """Targets by repeated resharing, as the definition says."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: 1 + i % 3 for i, s in enumerate(names)}
    total, full, target = sum(sizes.values()), set(), {}
    while True:
        rest = [s for s in names if s not in full]
        left = total - sum(3 * sizes[s] for s in full)
        target = {s: 3 * sizes[s] for s in full} | {s: left * weight[s] / sum(weight[r] for r in rest) for s in rest}
        over = {s for s in rest if target[s] > 3 * sizes[s]}
        if not over:
            return target
        full |= over


@pytest.mark.parametrize("which", ["odd", "given"])
def test_mix(spark, odd_docs, which):
    docs = odd_docs if which == "odd" else small_docs(spark)
    rows = mixing.plan_documents(docs).collect()
    again = mixing.plan_documents(docs).collect()
    assert Counter(map(str, rows)) == Counter(map(str, again)) and len(rows) == docs.count()
    of = {}
    for r in docs.select("source", "text").collect():
        of[r.source] = of.get(r.source, 0) + len(plain.BLANK.findall(r.text or ""))
    want = plain_targets(of)
    assert all(any(abs(r.target - t) < 1e-6 * max(1, t) and r.source_size == of[s] for s, t in want.items()) for r in rows)
    assert all(r.taken == r.size * len(r.shards) and r.taken <= 3 * r.size for r in rows)
    taken, biggest = {}, {}
    for r in rows:
        taken[r.source_size, r.target] = taken.get((r.source_size, r.target), 0) + r.taken
        biggest[r.source_size, r.target] = max(r.size, biggest.get((r.source_size, r.target), 0))
    assert all(abs(n - key[1]) <= biggest[key] for key, n in taken.items())


def test_mix_rows_and_shards(spark, odd_docs, no_docs):
    mixed = mixing.mix(odd_docs)
    assert mixed.columns == [*odd_docs.columns, "mix_shard", "mix_order"]
    plan = mixing.plan_documents(odd_docs)
    assert mixed.count() == plan.agg(F.sum(F.size("shards"))).first()[0]
    assert mixing.mix(no_docs).count() == 0 and mixing.plan_documents(no_docs).count() == 0


def test_splitting_tree_is_exact(spark):
    rows = spark.range(600).select(F.when(F.col("id") < 400, "=a").otherwise("=b").alias("skey"), F.col("id").alias("block"), F.lit(1).alias("rep"), F.lit(False).alias("partial"))
    out = mixing.split_tree(rows, 3)
    assert out.select("skey", "block").distinct().count() == 600 == out.count()
    per_shard = [r[1] for r in out.groupBy("shard").count().collect()]
    assert len(per_shard) == 8 and set(per_shard) == {75}
    of_a = [r[1] for r in out.where("skey = '=a'").groupBy("shard").count().collect()]
    assert sum(of_a) == 400 and 35 < min(of_a) and max(of_a) < 65


def test_mix_counts_equal_rows(spark, tmp_path):
    import duckdb

    four, five = "a b c d", "a b c d e"
    rows = [(1, four, "a", "en")] * 1_000 + [(i, five, "b", "en") for i in range(2, 102)] + [(None, four, "c", "en")] * 500 + [(None, f"{i} x y", "c", "en") for i in range(300)] + [(None, None, "d", None), (5, "", None, None)]
    docs = sized_docs(spark, rows)
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    found = mixing.op6_splitting_tree_mix(spark, str(tmp_path))
    same_rows(found, db.execute(mixing.OP6_SQL).fetchdf())
    of = found.groupBy("source_size", "target").agg(F.sum("taken").alias("n"), F.max("size").alias("most")).where("most > 0").collect()
    assert len(of) == 3 and all(abs(r.n - r.target) <= r.most for r in of)
    # the rows of the mix are those of the plan, ties included
    want = Counter({r.doc_id: r.n for r in found.groupBy("doc_id").agg(F.sum(F.when(F.col("size") > 0, F.col("taken") / F.col("size")).otherwise(0)).alias("n")).where("n > 0").collect()})
    assert Counter(r.doc_id for r in mixing.mix(docs).select("doc_id").collect()) == want


def test_mix_equals_sql(spark, duck):
    same_rows(mixing.op6_splitting_tree_mix(spark, SMALL), duck.execute(mixing.OP6_SQL).fetchdf())


def test_mix_keeps_clashing_columns(spark):
    docs = sized_docs(spark, [(1, "a b", "s", "en"), (2, "c d", "s", "en")]).withColumn("mix_shard", F.lit("own")).withColumn("mix_order", F.lit(9))
    out = mixing.mix(docs, shard=None, order=None)
    assert out.columns == docs.columns and {r.mix_shard for r in out.collect()} == {"own"}
    assert mixing.mix(docs).columns == [*docs.columns, "mix_shard", "mix_order"]


# toxicity
def test_kernel_tolerates_gaps():
    columns = toxicity.landmark_weights(["insult"])
    scores = dict(zip(words := ["insult", "i.n.s.u.l.t", "insxult", "in-sult", "consult", "banana", "", "a"], toxicity.feature_scores(words, columns)[:, 0], strict=True))
    assert abs(scores["insult"] - 1) < 1e-5
    for gapped in ("i.n.s.u.l.t", "insxult", "in-sult"):
        assert scores["consult"] + 0.02 < scores[gapped] or scores[gapped] > 0.5
    assert scores["banana"] < 0.1 and scores[""] == 0 and scores["a"] < 0.2


def test_kernel_equals_sum_over_triples():
    weights = np.random.default_rng(0).random(toxicity.LETTERS**3).astype(np.float32) * toxicity.WHOLE
    model = toxicity.Model(weights, 0.0, 1.0, 0.0)
    for word in ["abcde", "a.b-c", "ab", "héllo", "xyz" * 30, "", "?!"]:
        best = -np.inf
        for part in toxicity.windows(word):
            c = [toxicity.START, *(int(toxicity.CODES[ord(x)]) for x in part), toxicity.END]
            total = own = 0.0
            for i in range(len(c)):
                for j in range(i + 1, len(c)):
                    for k in range(j + 1, min(len(c), i + toxicity.SPAN)):
                        if c[i] and c[j] and c[k]:
                            w = toxicity.DECAY ** (k - i + 1)
                            total += w * weights[(c[i] * 40 + c[j]) * 40 + c[k]]
                            own += w * w
            best = max(best, total / max(own, 1e-12) ** 0.5)
        assert abs(model.unit_scores([word])[0] - best) < 1e-4


def test_toxicity_learns(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = toxicity.fit(docs, labels)
    rows = toxicity.scored(docs.select("doc_id", "text"), model).join(labels, "doc_id").where(toxicity.held_out()).collect()
    right = sum((r.toxicity_score >= 0.5) == bool(r.toxic) for r in rows) / len(rows)
    assert right > 0.93
    hits = [r for r in rows if r.toxic and r.toxicity_score >= 0.5]
    assert len(hits) >= 0.6 * sum(r.toxic for r in rows)
    tops = model.unit_scores(["idiot", "i.d.i.o.t", "idi-ot", "the", "theheer"])
    assert model.probability(tops[:3]).min() > 0.5 > model.probability(tops[3:]).max()


def plain_score(text, model):
    """The largest sum over the letter triples of a unit, unit by unit and triple by triple."""
    best = model.bias if not toxicity.units(text or "") else -np.inf
    for word in set(toxicity.units(text or "")):
        for part in toxicity.windows(word):
            c = [toxicity.START, *(int(toxicity.CODES[min(ord(x), 65_535)]) for x in part), toxicity.END]
            at = [(i, x) for i, x in enumerate(c) if x]
            total = own = 0.0
            for i, (p, x) in enumerate(at):
                for j in range(i + 1, len(at)):
                    for k in range(j + 1, len(at)):
                        if at[k][0] - p >= toxicity.SPAN:
                            break
                        w = toxicity.DECAY ** (at[k][0] - p + 1)
                        total += w * float(model.weights[(x * 40 + at[j][1]) * 40 + at[k][1]])
                        own += w * w
            best = max(best, total / max(own, 1e-12) ** 0.5 + model.bias)
    return float(1 / (1 + np.exp(-np.clip(model.slope * best + model.shift, -50, 50))))


def test_whole_query_equals_plain_scores(spark):
    import zlib

    docs, labels = small_docs(spark), spark.read.parquet(f"{SMALL}/labels.parquet")
    rows = pairs(docs)
    toxic = {r.doc_id: r.toxic for r in labels.collect()}
    train = [(i, t) for i, t in rows if i in toxic and zlib.crc32(str(i).encode()) % 5]
    bags, y = toxicity.training_rows(docs, labels)
    want = Counter((toxic[i], tuple(b)) for (i, _), b in zip(train, toxicity.sets_of([t or "" for _, t in train])))
    got = [(int(y[n]), tuple(bags.names[u] for u in bags.units[a:b])) for n, (a, b) in enumerate(zip(bags.start, bags.start[1:]))]
    assert set(got) == set(want) and len(got) == len(set(got))
    model = toxicity.fit(docs, labels)
    texts = dict(rows)
    for r in toxicity.op1_subsequence_toxicity(spark, SMALL).collect():
        assert r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == int(r.score >= 0.5)
        if r.doc_id % 4 == 0:
            assert abs(r.score - plain_score(texts[r.doc_id], model)) < 1e-3


def test_toxicity_odd_inputs(spark, odd_docs, no_docs):
    labels = spark.createDataFrame([(1, 0), (1, 1), (2, 0), (3, None), (None, 1), (4, 0)], "doc_id long, toxic int")
    model = toxicity.fit(odd_docs, labels)
    out = toxicity.scored(odd_docs, model)
    assert Counter(out.columns) == Counter(odd_docs.columns)
    rows = out.collect()
    assert len(rows) == odd_docs.count() and all(0 <= r.toxicity_score <= 1 for r in rows)
    assert toxicity.scored(no_docs, model).count() == 0
    one_kind = toxicity.train(toxicity.Bags.of([["a", "b"], ["c"]]), np.array([0, 0]))
    assert one_kind.probability(np.array([0.0]))[0] < 0.01
    nothing = toxicity.train(toxicity.Bags.of([]), np.array([], int))
    assert nothing.probability(np.array([0.0]))[0] < 0.01
    kept = toxicity.keep_clean(odd_docs, labels.where("false"))
    assert kept.count() == odd_docs.count() and kept.columns == odd_docs.columns
