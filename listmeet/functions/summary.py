"""Mergeable quantile summaries with a guaranteed rank error.

A summary of n ids is an ascending list of ids with bounds on their ranks (counted from 1); the id returned for
a rank is at most eps * n ranks off, and half a rank more for each list where ranks are rounded. All operations are array arithmetic.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np

SLACK = 1e-9  # products such as 2 * eps * n are rounded up only beyond this
SCHEMA = "n long, eps double, v array<long>, rmin array<long>, rmax array<long>"


@dataclass
class Summary:
    n: int
    eps: float
    v: np.ndarray
    rmin: np.ndarray
    rmax: np.ndarray

    @property
    def size(self) -> int:
        return len(self.v)

    def items(self) -> list[tuple[int, int, int]]:
        return list(zip(self.v.tolist(), self.rmin.tolist(), self.rmax.tolist(), strict=True))


def _ceil(x: float) -> int:
    return math.ceil(x - SLACK)


def ranks_for(n: int, eps: float) -> np.ndarray:
    """Ranks kept of a sorted list: the first, every 2 eps n further, and the last; all where that is under one."""
    step = 2 * eps * n
    if step <= 1:
        return np.arange(1, n + 1)
    inner = [_ceil(step * j) for j in range(1, math.ceil(n / step) + 1)]
    return np.array(sorted({1, *(r for r in inner if r < n), n}))


def from_sorted(ids: np.ndarray, eps: float) -> Summary:
    """Summary of an ascending list: exact ranks of few enough ids that no gap is over 2 eps n."""
    ids = np.asarray(ids, np.int64)
    if not len(ids):
        return Summary(0, eps, ids, ids, ids)
    r = ranks_for(len(ids), eps)
    return Summary(len(ids), eps, ids[r - 1], r, r)


def combine(*parts: Summary) -> Summary:
    """Summary of the union: error the largest of the parts, size the sum of theirs. One sort, then running sums of ranks."""
    parts = tuple(p for p in parts if p.n)
    if len(parts) <= 1:
        return parts[0] if parts else Summary(0, 0.0, *[np.zeros(0, np.int64)] * 3)
    v, rmin, rmax = (np.concatenate([getattr(p, c) for p in parts]) for c in ("v", "rmin", "rmax"))
    sizes = np.array([p.size for p in parts])
    first, last = np.cumsum(sizes) - sizes, np.cumsum(sizes) - 1
    # equal ids of earlier parts count as before ours, those of later parts as behind: the sort is stable
    order = np.argsort(v, kind="stable")
    # least ranks: behind an item, its part counts by what the item adds to the one before it
    added = np.diff(rmin, prepend=0)
    added[first] = rmin[first]
    low = np.cumsum(added[order])
    # greatest ranks: before an item, its part counts by one less than the item's; behind its last by all it has
    after = np.r_[rmax[1:] - 1, 0]
    after[last] = [p.n for p in parts]
    less = (rmax - 1 - after)[order]
    high = rmax[order] + sum(p.n for p in parts) + (less.sum() - np.cumsum(less)) - after[order]
    return Summary(sum(p.n for p in parts), max(p.eps for p in parts), v[order], low, high)


def query_ranks(s: Summary, ranks: np.ndarray) -> np.ndarray:
    """Place in the summary of the id whose true rank is surely nearest to each rank."""
    ranks = np.asarray(ranks)
    mid = s.rmin + s.rmax
    # the best item is next to where the rank falls among the mid ranks; look around it, as bounds overlap
    at = np.searchsorted(mid, 2 * ranks)
    near = np.clip(at[:, None] + np.arange(-3, 4), 0, s.size - 1)
    off = np.maximum(ranks[:, None] - s.rmin[near], s.rmax[near] - ranks[:, None])
    return near[np.arange(len(ranks)), off.argmin(1)]


def query_rank(s: Summary, rank: int) -> int:
    """An id within eps * n of the rank."""
    return int(s.v[query_ranks(s, np.array([rank]))[0]])


def prune(s: Summary, size: int) -> Summary:
    """At most size + 1 items; the error grows by 1 / (2 size)."""
    if s.size <= size + 1:
        return s
    ranks = np.array([1, *(_ceil(s.n * i / size) for i in range(1, size + 1))])
    keep = np.unique(query_ranks(s, ranks))
    return Summary(s.n, s.eps + 1 / (2 * size), s.v[keep], s.rmin[keep], s.rmax[keep])


def budget(eps: float, runs: int, fan_in: int) -> tuple[float, int, int]:
    """(error of each run's summary, items after pruning, prune levels) that keep the total within eps."""
    levels = 0
    while fan_in ** max(levels, 0) < runs:
        levels += 1
    return (eps, 0, 0) if levels == 0 else (eps / 2, max(1, math.ceil(levels / eps)), levels)


def bounds(s: Summary, parts: int) -> list[int]:
    """The parts - 1 inner bounds: ids of ranks i n / parts; range i holds ids in (bound i - 1, bound i]."""
    if parts <= 1 or not s.n:
        return []
    ranks = np.array([_ceil(i * s.n / parts) for i in range(1, parts)])
    return sorted(set(s.v[query_ranks(s, ranks)].tolist()))


def partition_sorted(lists: list[np.ndarray], parts: int, eps: float) -> list[list[np.ndarray]]:
    """All in one process: the sublists of every range, by range and list."""
    cuts = bounds(combine(*(from_sorted(x, eps) for x in lists)), parts)
    split = [np.split(x, np.searchsorted(x, cuts, "right")) for x in map(np.asarray, lists)]
    return [list(x) for x in zip(*split, strict=True)]


def run_count(n: int, run_len: int) -> int:
    return -(-n // run_len)


def unsorted_parts(total: int, part_ids: int) -> int:
    """Ranges such that one holds about part_ids ids."""
    return max(1, -(-total // part_ids))


def eps_for(parts: int, disparity: float = 0.2) -> float:
    """The error under which no range is surely larger than (1 + disparity) times its share."""
    return disparity / (2 * max(1, parts))


def greedy_chunks(lengths: list[int], cores: int) -> list[list[tuple[int, int, int]]]:
    """(list, from, to) chunks by core: the list with the most left gives each core up to its share."""
    left = sorted(((n, i) for i, n in enumerate(lengths)), key=lambda x: (-x[0], x[1]))
    given = [0] * len(lengths)
    share = -(-sum(lengths) // cores)
    plan: list[list[tuple[int, int, int]]] = [[] for _ in range(cores)]
    for core in range(cores):
        room = share
        while room and left[0][0]:
            n, i = left[0]
            take = min(n, room)
            plan[core].append((i, given[i], given[i] + take))
            given[i] += take
            room -= take
            left[0] = (n - take, i)
            left.sort(key=lambda x: (-x[0], x[1]))
    return plan


def locate(run: np.ndarray, cuts: list[int]) -> np.ndarray:
    """Places where the bounds fall in a sorted run, ends included: segment i is run[p[i]:p[i + 1]]."""
    return np.r_[0, np.searchsorted(run, np.asarray(cuts, np.int64), "right"), len(run)]


def filter_scan(ids: np.ndarray, low: int | None, high: int | None) -> np.ndarray:
    """The plain way to a segment: read every id and keep those in (low, high]."""
    keep = np.ones(len(ids), bool)
    if low is not None:
        keep &= ids > low
    if high is not None:
        keep &= ids <= high
    return ids[keep]
