import random

import pytest

from listmeet.kernels import KERNELS, and_tree, hash_count, linear_merge, micro_index, quantile_split, small_adaptive, static_order
from listmeet.kernels.search import binary, gallop, interpolate
from listmeet.kernels.stats import Stats

OPTIONS = {
    "micro_index": [{}, {"t_dp": 0}, {"t_dp": 1e9}, {"eliminator": "smallest_remaining"}, {"order": "remaining"}, {"index_rows": 2}, {"stop_on_exhaust": False}],
    "quantile_split": [{}, {"t_qb": 0}, {"max_sub": 0}, {"t_qb": 2, "max_sub": 4}, {"search": "binary"}],
    "and_tree": [{}, {"shape": "bushy"}], "prob_probe": [{}, {"p": 0.5, "seed": 3}], "hash_segments": [{}, {"build": "first"}], "small_adaptive": [{}, {"search": "binary"}],
}


@pytest.mark.parametrize("name", KERNELS)
def test_equals_set_intersection(name):
    rng = random.Random(name)
    for t in range(250):
        universe = rng.choice([5, 30, 300])
        lists = [sorted(rng.sample(range(-universe // 3, universe), rng.randrange(universe))) for _ in range(rng.randrange(1, 7))]
        if t % 7 == 0:
            lists = [lists[0]] * len(lists)
        for options in OPTIONS.get(name, [{}]):
            assert KERNELS[name](lists, **options)[0] == sorted(set.intersection(*map(set, lists)))


@pytest.mark.parametrize("name", KERNELS)
def test_edges(name):
    f, top = KERNELS[name], 2**63 - 1
    assert f([[1, 5]])[0] == [1, 5]
    assert f([[1, 5], []])[0] == []
    assert f([[1], [2]])[0] == []
    assert f([[-top, top], [-top, 0, top], [top]])[0] == [top]
    assert f([[7], list(range(10_000))])[0] == [7]
    with pytest.raises(ValueError):
        f([])


def test_searches():
    rng = random.Random(4)
    for _ in range(500):
        a = sorted(rng.sample(range(1000), rng.randrange(1, 60)))
        x = rng.randrange(-5, 1005)
        want = (sum(v < x for v in a), x in a)
        for f in (binary, gallop, interpolate):
            assert f(a, x, 0, len(a) - 1, Stats()) == want


def filled(anchors):
    """An array through (position, id) anchors, by integer interpolation between them."""
    out = []
    for (p0, a), (p1, b) in zip(anchors, anchors[1:]):
        out += [a + (b - a) * (p - p0) // (p1 - p0) for p in range(p0, p1)]
    return [*out, anchors[-1][1]]


def test_micro_index_example():
    a1 = [100, 400, 800, 1200, 1600]
    a2 = filled([(1, 10), (6, 100), (12, 150), (25, 200), (50, 750), (100, 1750)])
    a3 = filled([(1, 12), (9, 100), (18, 350), (37, 500), (75, 700), (150, 1900)])
    for a, touched in ((a2, [50, 25, 12, 6]), (a3, [75, 37, 18, 9])):
        seen = []
        assert binary(a, 100, 0, len(a) - 1, Stats(), seen)[1]
        assert [p + 1 for p, _ in seen] == touched
    trace = []
    found, stats = micro_index([a1, a2, a3], trace=trace)
    assert found == [100]
    # id 400 goes to the narrower interval first; id 800 is over all that is known, so both tails are halved
    assert trace[1] == (400, [(2, 18, 37, False), (1, 25, 50, False)])
    assert trace[2] == (800, [(1, 50, 100, True), (2, 75, 150, True)])
    assert stats.refreshes > 0


A1, A2 = [1, 2, 3, 4, 5, 6, 7, 8, 11, 13], [3, 6, 7, 8, 9, 10, 11, 12, 14]


def test_lopsided_example():
    found, stats = quantile_split([A1, A2], t_qb=1, max_sub=2)
    assert found == [3, 6, 7, 8, 11] and stats.probes == 6 and stats.splits == 1 and stats.leaves == 2
    assert static_order([A1, A2], order=[0, 1])[1].probes == 10
    assert static_order([A1, A2], order=[1, 0])[1].probes == 9
    assert quantile_split([A1, A2], max_sub=0)[1].leaves == 1


def test_segments_example():
    low, high = ([2, 5, 9, 1, 7], [1, 3, 9]), ([14, 12, 16], [16, 10, 11, 15, 20])
    results = [hash_count(list(x)) for x in (low, high)]
    assert sorted(results[0][0] + results[1][0]) == [1, 9, 16]
    assert [(s.build, s.probed) for _, s in results] == [(3, 5), (3, 5)]


def test_costs_move_as_reported():
    n = 4_000
    spread = [[x for x in range(n) if (x * m) % 97 < 48 or x % 40 == 0] for m in (11, 23, 31, 47)]
    merged, adaptive = linear_merge(spread)[1], small_adaptive(spread)[1]
    assert merged.steps > adaptive.probes  # merging reads everything
    clustered = [[x for x in range(n) if (x < n // 2) == (i % 2 == 0) and x % 2 == 0 or x % 10 == 1] for i in range(4)]
    assert quantile_split(clustered)[1].probes < static_order(clustered)[1].probes  # orders by piece pay on lopsided lists
    counts = {s: hash_count([list(range(100)), list(range(100 - s, 200 - s))])[1].probed for s in (1, 50, 99)}
    assert len(set(counts.values())) == 1  # counting does not depend on selectivity
    assert and_tree(spread)[0] == and_tree(spread, "bushy")[0]


@pytest.mark.parametrize("name", ["hash_segments", "micro_index", "quantile_split"])
def test_array_forms_equal_set_intersection(name):
    import numpy as np

    from listmeet.kernels.arrays import ARRAY_FORMS

    rng = np.random.default_rng(len(name))
    options = {"micro_index": [{}, {"block": 3}], "quantile_split": [{}, {"t_qb": 0}, {"t_qb": 1, "max_sub": 4}]}.get(name, [{}])
    for _ in range(200):
        n = int(rng.choice([5, 40, 400]))
        lists = [rng.integers(-n, n, rng.integers(0, 2 * n)) for _ in range(rng.integers(1, 6))]
        want = sorted(set.intersection(*(set(x.tolist()) for x in lists)))
        for more in options:
            assert ARRAY_FORMS[name](lists, **more).tolist() == want


def test_exact_medians_equal_those_of_merged_ranks():
    from listmeet.kernels.quantile_split import exact_median, median_of

    rng = random.Random(8)
    for _ in range(300):
        lists = [sorted(rng.sample(range(-20, 40), rng.randrange(0, 30))) for _ in range(rng.randrange(1, 5))]
        items = [(v, i, i) for i, v in enumerate(sorted(x for ids in lists for x in ids), 1)]
        low, high = sorted(rng.sample(range(-25, 45), 2))
        for a, b in ((None, None), (low, None), (None, high), (low, high)):
            assert exact_median(lists, a, b) == median_of(items, a, b)


def test_serial_mode_holds_few_bytes_an_id():
    """Lists of one range come as plain arrays, and cutting them at medians makes no merged copy."""
    import tracemalloc

    import numpy as np
    import pyarrow as pa

    from listmeet.operators.ranged import gather

    wide = pa.RecordBatch.from_arrays([pa.array(["a", "b", "a", "a"]), pa.array([5, 1, 2**40, 5])], ["list_id", "id"])
    assert [x.tolist() for x in gather([wide, wide], {"a": 0, "b": 1})] == [[5, 2**40], [1]]

    n = 100_000
    make = lambda a: pa.RecordBatch.from_arrays([pa.array(["a", "b"] * 5_000), pa.array(np.arange(a, a + 10_000) // 2 * 3)], ["list_id", "id"])
    tracemalloc.start()
    lists = gather((make(a) for a in range(0, 2 * n, 10_000)), {"a": 0, "b": 1, "none": 2})
    held = tracemalloc.get_traced_memory()[1]
    tracemalloc.reset_peak()
    start = tracemalloc.get_traced_memory()[0]
    found, stats = quantile_split(lists[:2], t_qb=1)
    cut = tracemalloc.get_traced_memory()[1] - start
    tracemalloc.stop()
    assert [len(x) for x in lists] == [n, n, 0] and found == list(range(0, 3 * n, 3)) and stats.leaves >= 1
    assert held < 16 * 2 * n and cut < 60 * n  # the list of results takes 40 bytes an id; the merged ranks took 300
