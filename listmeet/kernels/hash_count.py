"""Intersection of unsorted lists by counting in a hash table of the shortest one."""

from __future__ import annotations

from .stats import Stats, checked


def hash_count(lists: list[list[int]], build: str = "shortest") -> tuple[list[int], Stats]:
    """Ids counted once by every list, ascending; lists may stand in any order. build: shortest, or first."""
    stats = Stats()
    if not checked(lists):
        return (sorted(lists[0]) if len(lists) == 1 else []), stats
    order = sorted(range(len(lists)), key=lambda i: (len(lists[i]), i)) if build == "shortest" else [*range(len(lists))]
    counts = dict.fromkeys(lists[order[0]], 1)
    stats.build = len(counts)
    for turn, i in enumerate(order[1:], 1):
        for x in lists[i]:
            stats.probed += 1
            if counts.get(x) == turn:
                counts[x] = turn + 1
                stats.hits += 1
    return sorted(x for x, n in counts.items() if n == len(lists)), stats
