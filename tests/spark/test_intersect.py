import pytest
from pyspark.sql import functions as F

from listmeet import metrics
from listmeet.functions import summary as S
from listmeet.kernels import KERNELS
from listmeet.operators import native, ranged
from listmeet.operators.intersect import SET_FORMS, choose, conjunctive_select, intersect, intersect_many, search
from listmeet.plans import partition as part
from listmeet.plans.workloads import WORKLOADS
from listmeet.sources.tables import stored

from ..conftest import SMALL


@pytest.fixture(scope="module")
def lopsided(spark):
    w = WORKLOADS["w_anticorr_k16_s10"]
    rows = stored(w.postings(spark, SMALL))
    found = {}
    for r in rows.collect():
        found.setdefault(r.list_id, set()).add(r.id)
    return rows, w.lists, set.intersection(*found.values()), found


def ids(df):
    got = [r.id for r in df.collect()]
    assert len(got) == len(set(got))
    return set(got)


@pytest.mark.parametrize("method", [*SET_FORMS, "auto", "sort_then_quantile_split", "sort_then_small_adaptive"])
def test_set_forms(lopsided, method):
    rows, lists, want, _ = lopsided
    assert ids(intersect(rows, lists, method)) == want


@pytest.mark.parametrize("method", KERNELS)
def test_kernels(lopsided, method):
    rows, lists, want, _ = lopsided
    for presorted, parts in ((True, 3), (False, 1)):
        got, stats = intersect(rows, lists, method, presorted, stats=True, parts=parts, run_len=100)
        assert ids(got) == want
        assert stats.count() <= parts and set(stats.columns) >= {"method", "probes", "steps"}


def small(spark, lists):
    return spark.createDataFrame([(n, i) for n, x in lists.items() for i in x], "list_id string, id long")


@pytest.mark.parametrize("method", [*SET_FORMS, "sort_then_quantile_split", *KERNELS])
def test_repeated_postings_count_once(spark, method):
    rows = small(spark, {"a": [3, 3, 1, 8, 8, 8], "b": [1, 5, 6, 7, 8], "c": [8, 1, 1, 8, 9]})
    for kernel in (True, False) if method in KERNELS and method in SET_FORMS else (None,):
        assert ids(intersect(rows, ["c", "a", "b"], method, kernel=kernel)) == {1, 8}


@pytest.mark.parametrize("method", ["mask", "quantile_split", "hash_segments", "micro_index", "static_order", "small_adaptive", "linear_merge", "quantile_masks", "zone_semi"])
def test_edge_lists(spark, method):
    top = 2**63 - 1
    rows = small(spark, {"a": [1, 2, 3, 3, None, -5, top], "b": [3, top, -5], "c": [9], "d": [None]})
    assert ids(intersect(rows, ["a", "b"], method)) == {3, -5, top}
    assert ids(intersect(rows, ["a"], method)) == {1, 2, 3, -5, top}
    assert ids(intersect(rows, ["a", "c"], method)) == set()
    assert ids(intersect(rows, ["a", "nowhere"], method)) == set()
    assert ids(intersect(rows, ["b", "b"], method)) == {3, -5, top}
    with pytest.raises(ValueError):
        intersect(rows, [], method)


def test_ranges_are_independent_and_even(spark, lopsided):
    rows, lists, _, found = lopsided
    total = sum(map(len, found.values()))
    everything = sorted(i for x in found.values() for i in x)
    for make in (part.partition_sorted, part.partition_unsorted):
        ranges = make(rows, 8, 0.01)
        assert ranges.total == total == ranges.summary.n
        assert metrics.rank_error(ranges.summary, __import__("numpy").array(everything)) <= 0.01 + len(lists) / total
        load = ranged.load(rows, lists, ranges.bounds)
        assert load.agg(F.sum("n")).first()[0] == total
        assert metrics.load_disparity(load).first().over_mean < 0.16  # 2 eps P
        cut = part.slices(ranges.runs, ranges.bounds).select("part_id", F.explode("ids").alias("id"))
        seen = cut.groupBy("id").agg(F.count_distinct("part_id").alias("n"))
        assert seen.where("n > 1").count() == 0
    exact = part.partition_exact(rows, 8)
    assert exact == sorted({everything[-(-i * total // 8) - 1] for i in range(1, 8)})
    assert len(part.partition_builtin(rows, 8)) == 7


def test_stored_index(spark, lopsided, tmp_path):
    from listmeet.operators.index import PostingIndex

    rows, lists, want, found = lopsided
    index = PostingIndex.build(rows, str(tmp_path / "index"), 6, 0.01)
    assert ids(index.intersect(lists)) == want
    assert ids(index.intersect(lists[:2])) == found[lists[0]] & found[lists[1]]
    assert ids(index.intersect([lists[0], "nowhere"])) == set()


def test_many_phases(spark, lopsided):
    rows, lists, want, found = lopsided
    parts = part.summaries(part.build_runs(rows, 50), 0.005)
    whole, rounds = part.combine_tree(parts, 2, S.budget(0.05, parts.count(), 4)[1], budget_items=3_000)
    assert rounds >= 1
    everything = __import__("numpy").array([i for x in found.values() for i in x])
    assert metrics.rank_error(whole, everything) <= 0.05


def test_few_long_lists_are_cut_among_cores(spark):
    rows = small(spark, {"a": range(1000), "b": range(0, 1000, 10)})
    blocks = part.build_blocks(rows, 50)
    spread = part.core_of_blocks(blocks, 4).groupBy("core").agg(F.sum("n").alias("n")).collect()
    assert len(spread) == 4 and max(r.n for r in spread) <= 350 and sum(r.n for r in spread) == 1100


def test_split_orders_save_probes(lopsided):
    rows, lists, want, _ = lopsided
    masks, leaves = ranged.leaf_masks(rows, lists, parts=1)
    split = ranged.probes_of(masks, len(lists)).first().probes
    fixed = metrics.fixed_order_probes(rows, lists).first().probes
    assert len(leaves) > 1 and split < fixed


def test_part_expression_equals_function(spark):
    rows = spark.range(-50, 50).select(F.col("id"))
    bounds = [-10, 0, 7, 30]
    both = rows.select(part.part_of(bounds).alias("a"), part.part_function(bounds)("id").alias("b"))
    assert both.where("a <> b").count() == 0


def test_many_queries(spark):
    rows = small(spark, {"a": [1, 2, 3, 4], "b": [2, 3, 4], "c": [3, 9]})
    log = spark.createDataFrame([(1, "a"), (1, "b"), (2, "a"), (2, "b"), (2, "c"), (3, "c"), (4, "a"), (4, "none")], "qid long, list_id string")
    for some in (rows, rows.union(rows)):
        got = [(r.qid, r.id) for r in intersect_many(some, log).collect()]
        assert sorted(got) == [(1, 2), (1, 3), (1, 4), (2, 3), (3, 3), (3, 9)]


def test_uses(spark):
    docs = spark.createDataFrame([(1, "x y y"), (2, "x"), (3, "y x z")], "id long, text string")
    from listmeet.sources.postings import scored_postings

    hits = search(scored_postings(docs, "id"), ["x", "y"], top=5).collect()
    assert [(r.id, r.score) for r in hits] == [(1, 3), (3, 2)]
    rows = spark.createDataFrame([(1, "a", 5), (2, "a", 50), (3, "b", 5)], "k long, t string, n int")
    assert [r.k for r in conjunctive_select(rows, "k", {"t": "t = 'a'", "n": "n < 10"}).collect()] == [1]


def test_chooser():
    assert choose({"a": 10, "b": 20}, True)[0] == "mask"
    assert choose({"a": 10**8, "b": 10**8}, True)[0] == "linear_merge"
    assert choose({"a": 10**8, "b": 10**8, "c": 10**8}, True)[0] == "quantile_split"
    assert choose({"a": 10**8, "b": 10**8, "c": 10**8}, False)[0] == "hash_segments"


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, lopsided):
    rows, lists, _, _ = lopsided
    mask = plan_of(native.mask(rows, lists))
    assert mask.count("Exchange") == 1 and "partial_bit_or" in mask and "PushedFilters: [In(list_id" in mask
    for form in (ranged.hash_segments, ranged.quantile_split, ranged.micro_index):
        plan = plan_of(form(rows, lists, parts=4))
        # the slices of the stored runs move once, as arrays
        assert plan.count("Exchange") == 1 and "hashpartitioning(part_id" in plan and "SinglePartition" not in plan


def test_sorted_lists_are_summarised_where_they_are(spark, lopsided):
    rows, lists, _, _ = lopsided
    blocks = stored(part.build_runs(rows, 64))
    assert "Exchange" not in plan_of(part.build_runs(rows, 64)) and "Exchange" not in plan_of(part.summaries(blocks, 0.01))
    own = part.core_of_blocks(part._summaries_with_ends(blocks, 0.01), 4)
    assert "ids" not in own.columns  # what meets on a core is summaries


def test_stored_index_needs_no_exchange_of_blocks(spark, lopsided, tmp_path):
    from listmeet.operators.index import PostingIndex

    rows, lists, want, _ = lopsided
    index = PostingIndex.build(rows, str(tmp_path / "index"), 6, 0.01)
    for method in ("hash_segments", "micro_index", "quantile_split"):
        df = index.intersect(lists, method)
        assert ids(df) == want
        # the plan's exchanges are those of the zones, below the broadcast; none lies between the blocks and the grouping
        plan = df._jdf.queryExecution().executedPlan().toString()
        above = plan[: plan.index("BroadcastHashJoin")]
        assert "FlatMapGroupsInArrow" in above and "Exchange" not in above and "Bucketed: true" in plan
    spark.sql(f"DROP TABLE {index.name}")
    assert ids(PostingIndex(spark, index.path).intersect(lists)) == want  # found again by its path
    index.drop()


def test_more_lists_than_bits(spark):
    lists = [f"n{i}" for i in range(70)]
    rows = small(spark, {x: [5, 6, 100 + i] for i, x in enumerate(lists)})
    for method in ("quantile_split", "hash_segments", "micro_index", "quantile_masks", "mask"):
        assert ids(intersect(rows, lists, method)) == {5, 6}


def test_many_ranges_are_cut_in_levels(spark, lopsided, monkeypatch):
    rows, lists, want, found = lopsided
    monkeypatch.setattr(part, "COARSE_PARTS", 4)
    ranges = part.partition_unsorted(rows, 32, run_len=500)
    assert ranges.summary.size < ranges.total / 4 and 28 <= ranges.parts <= 33
    assert metrics.load_disparity(ranged.load(rows, lists, ranges.bounds)).first().over_mean < 0.5
    assert ids(ranged.hash_segments(rows, lists, 32)) == want


def test_what_was_stored_can_be_cleared(spark, monkeypatch):
    import os

    from listmeet.sources import tables

    monkeypatch.setattr(tables, "WRITTEN", {})
    path = stored(spark.range(3)).inputFiles()[0].removeprefix("file:")
    assert os.path.exists(path)
    tables.clear(spark)
    assert not os.path.exists(path)
