import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from listmeet.functions import summary as S
from listmeet.metrics import rank_error

A1 = np.array([1, 2, 3, 5, 9, 10, 12, 15, 18, 20, 40])
A2 = np.array([4, 8, 11, 13, 14, 16, 17, 39, 41, 42, 50])


def test_worked_example():
    one, two = S.from_sorted(A1, 0.1), S.from_sorted(A2, 0.1)
    assert one.v.tolist() == [1, 3, 9, 12, 18, 40] and two.v.tolist() == [4, 11, 14, 17, 41, 50]
    assert one.rmin.tolist() == [1, 3, 5, 7, 9, 11]
    assert S.combine(one, two).v.tolist() == [1, 3, 4, 9, 11, 12, 14, 17, 18, 40, 41, 50]
    exact = S.combine(S.from_sorted(A1, 0.001), S.from_sorted(A2, 0.001))
    assert S.bounds(exact, 2) == [13]
    parts = S.partition_sorted([A1, A2], 2, 0.001)
    assert [sum(map(len, p)) for p in parts] == [11, 11]


def test_runs_example():
    runs = [np.sort(x) for x in ([9, 2, 14, 5], [1, 12, 7, 16], [3, 9, 16, 1], [11, 15, 10, 20])]
    whole = S.combine(*(S.from_sorted(r, 0.001) for r in runs))
    assert S.bounds(whole, 2) == [9]
    assert [S.locate(r, [9]).tolist() for r in runs] == [[0, 3, 4], [0, 2, 4], [0, 3, 4], [0, 0, 4]]
    assert S.filter_scan(runs[0], None, 9).tolist() == [2, 5, 9] and S.filter_scan(runs[0], 9, None).tolist() == [14]
    assert S.run_count(8, 4) == 2 and S.run_count(9, 4) == 3 and S.unsorted_parts(16, 8) == 2


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sets(st.integers(0, 5_000), min_size=1, max_size=400), min_size=1, max_size=8), st.sampled_from([0.01, 0.05, 0.1, 0.5]), st.integers(3, 40))
def test_rank_error_is_bounded(lists, eps, size):
    parts = [S.from_sorted(np.array(sorted(x)), eps) for x in lists]
    whole = S.combine(*parts)
    union = np.concatenate([np.array(sorted(x)) for x in lists])
    n, k = len(union), len(lists)
    assert whole.n == n and whole.size == sum(p.size for p in parts) and whole.eps == eps
    assert all(p.size <= max(1 / (2 * eps) + 2, 1) or 2 * eps * p.n <= 1 for p in parts)
    assert rank_error(whole, union) * n <= eps * n + k / 2
    few = S.prune(whole, size)
    assert few.size <= size + 1 and rank_error(few, union) * n <= (eps + 1 / (2 * size)) * n + k / 2 + 1


def test_many_phases_keep_the_error():
    rng = np.random.default_rng(1)
    runs = [np.sort(rng.choice(100_000, 500, replace=False)) for _ in range(40)]
    eps, size, levels = S.budget(0.05, len(runs), 4)
    assert eps == 0.025 and levels == 3
    now = [S.from_sorted(r, eps) for r in runs]
    while len(now) > 1:
        now = [S.prune(S.combine(*now[i : i + 4]), size) for i in range(0, len(now), 4)]
    assert rank_error(now[0], np.concatenate(runs)) <= 0.05


def test_chunks_cover_lists_evenly():
    plan = S.greedy_chunks([100, 7, 3], 5)
    sizes = [sum(b - a for _, a, b in core) for core in plan]
    assert sum(sizes) == 110 and max(sizes) <= 22
    taken = sorted((i, a, b) for core in plan for i, a, b in core)
    for i, n in enumerate([100, 7, 3]):
        spans = [(a, b) for j, a, b in taken if j == i]
        assert spans[0][0] == 0 and spans[-1][1] == n and all(x[1] == y[0] for x, y in zip(spans, spans[1:]))


def test_empty_and_small():
    nothing = S.from_sorted(np.array([], int), 0.1)
    assert nothing.n == 0 and S.combine(nothing).n == 0 and S.bounds(nothing, 4) == []
    one = S.from_sorted(np.array([5]), 0.5)
    assert S.query_rank(one, 1) == 5 and S.bounds(one, 3) == [5]
    assert S.from_sorted(np.arange(1000), 0.5).size == 2
    assert S.eps_for(8) == pytest.approx(0.0125)
