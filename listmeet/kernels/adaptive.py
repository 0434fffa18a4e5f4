"""Adaptive baselines that re-decide the next list from what is left or from how often lists have missed."""

from __future__ import annotations

import random

from .search import SEARCHES, gallop
from .stats import Stats, checked


def small_adaptive(lists: list[list[int]], search: str = "gallop") -> tuple[list[int], Stats]:
    """Eliminators from the list with the least left, tried in the second smallest, and in the others on a match only."""
    stats = Stats()
    if not checked(lists):
        return (list(lists[0]) if len(lists) == 1 else []), stats
    find, at, out = SEARCHES[search], [0] * len(lists), []
    order = sorted(range(len(lists)), key=lambda i: (len(lists[i]), i))
    while True:
        first = order[0]
        x = lists[first][at[first]]
        at[first] += 1
        stats.eliminators += 1
        for i in order[1:]:
            stats.probes += 1
            at[i], found = find(lists[i], x, at[i], len(lists[i]) - 1, stats)
            if not found:
                break
        else:
            out.append(x)
        if any(p >= len(ids) for p, ids in zip(at, lists, strict=True)):
            return out, stats
        new = sorted(order, key=lambda i: (len(lists[i]) - at[i], i))
        stats.reorders += new != order
        order = new


def _chase(lists: list[list[int]], stats: Stats, choose) -> list[int]:
    """Raise an eliminator by every miss until all lists agree on it; choose(waiting lists, last list) names the next list."""
    at, out = [0] * len(lists), []
    x, agreed, last = lists[0][0], {0}, 0
    stats.eliminators += 1
    while True:
        i = choose([j for j in range(len(lists)) if j not in agreed], last)
        last = i
        stats.probes += 1
        at[i], found = gallop(lists[i], x, at[i], len(lists[i]) - 1, stats)
        choose.told(i, found)
        if at[i] >= len(lists[i]):
            return out
        if not found:
            x, agreed = lists[i][at[i]], {i}
            stats.eliminators += 1
            continue
        agreed.add(i)
        if len(agreed) == len(lists):
            out.append(x)
            at[i] += 1
            if at[i] >= len(lists[i]):
                return out
            x, agreed = lists[i][at[i]], {i}
            stats.eliminators += 1


class _Cycle:
    def __init__(self, k: int):
        self.k = k

    def __call__(self, waiting: list[int], last: int) -> int:
        return min(waiting, key=lambda j: (j - last - 1) % self.k)

    def told(self, i: int, found: bool) -> None:
        pass


class _Promising(_Cycle):
    """With probability p the next list of the cycle, else the one that has missed most often (add-one smoothed)."""

    def __init__(self, k: int, p: float, seed: int):
        super().__init__(k)
        self.p, self.draw = p, random.Random(seed).random
        self.missed, self.asked = [1] * k, [2] * k

    def __call__(self, waiting: list[int], last: int) -> int:
        if self.draw() < self.p:
            return super().__call__(waiting, last)
        return max(waiting, key=lambda j: (self.missed[j] / self.asked[j], -j))

    def told(self, i: int, found: bool) -> None:
        self.asked[i] += 1
        self.missed[i] += not found


def round_robin(lists: list[list[int]]) -> tuple[list[int], Stats]:
    """All lists in turn, galloping."""
    stats = Stats()
    if not checked(lists):
        return (list(lists[0]) if len(lists) == 1 else []), stats
    return _chase(lists, stats, _Cycle(len(lists))), stats


def prob_probe(lists: list[list[int]], p: float = 0.1, seed: int = 42) -> tuple[list[int], Stats]:
    """Mostly the list that has missed most, sometimes the next in turn."""
    stats = Stats()
    if not checked(lists):
        return (list(lists[0]) if len(lists) == 1 else []), stats
    return _chase(lists, stats, _Promising(len(lists), p, seed)), stats
