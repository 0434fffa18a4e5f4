"""Baselines without adaptivity: one order, trees of pairs, and a merge of all lists."""

from __future__ import annotations

from .quantile_split import probe_piece
from .search import SEARCHES
from .stats import Stats, checked


def static_order(lists: list[list[int]], order: list[int] | None = None, search: str = "interpolation") -> tuple[list[int], Stats]:
    """One order for the whole input, by length unless given."""
    stats = Stats()
    if not checked(lists):
        return (list(lists[0]) if len(lists) == 1 else []), stats
    order = order or sorted(range(len(lists)), key=lambda i: (len(lists[i]), i))
    return probe_piece(lists, [(0, len(x)) for x in lists], order, SEARCHES[search], stats), stats


def and_tree(lists: list[list[int]], shape: str = "left_deep", search: str = "gallop") -> tuple[list[int], Stats]:
    """Pairs of lists, smallest first: the result with the next list (left_deep), or halves of the lists (bushy)."""
    stats = Stats()
    checked(lists)
    todo = sorted(lists, key=len)

    def pair(a: list[int], b: list[int]) -> list[int]:
        one, part = static_order([a, b], search=search)
        stats.add(part)
        return one

    while len(todo) > 1:
        if shape == "left_deep":
            todo = [pair(todo[0], todo[1]), *todo[2:]]
        else:
            todo = [pair(*todo[i : i + 2]) if i + 1 < len(todo) else todo[i] for i in range(0, len(todo), 2)]
    return list(todo[0]), stats


def linear_merge(lists: list[list[int]]) -> tuple[list[int], Stats]:
    """All lists read forward together; every list catches up with the largest head."""
    stats = Stats()
    if not checked(lists):
        return (list(lists[0]) if len(lists) == 1 else []), stats
    at, k, out = [0] * len(lists), len(lists), []
    high = max(x[0] for x in lists)
    stats.touched += k
    while True:
        same = 0
        for i, ids in enumerate(lists):
            p = at[i]
            while ids[p] < high:
                p += 1
                stats.steps += 1
                stats.touched += 1
                if p == len(ids):
                    return out, stats
            stats.steps += 1
            at[i] = p
            if ids[p] > high:
                high = ids[p]
                break
            same += 1
        if same == k:
            out.append(high)
            stats.eliminators += 1
            at[0] += 1
            stats.touched += 1
            if at[0] == len(lists[0]):
                return out, stats
            high = lists[0][at[0]]
