"""Intersection guided by a small index of elements that earlier probes have looked at.

The index of a list is a few ascending (element, position) pairs. They bound an eliminator's place without
reading the list, so both the order of the lists and the interval of each search are decided anew for every
eliminator.
"""

from __future__ import annotations

from bisect import bisect_left

from .search import binary, interpolate
from .stats import Stats, checked


class _Indexed:
    """A list, its index, and the place under which everything is known to be too small."""

    __slots__ = ("ids", "values", "places", "halt", "cap")

    def __init__(self, ids: list[int], rows: int | None):
        self.ids, self.values, self.places, self.halt = ids, [], [], 0
        self.cap = rows or max(1, (len(ids) - 1).bit_length()) + 1

    def interval(self, x: int) -> tuple[int, int, bool, bool]:
        """(low, high, whether the index has no larger element, whether x itself is indexed)."""
        at = bisect_left(self.values, x)
        low = max(self.halt, self.places[at - 1] if at else 0)
        if at == len(self.values):
            return low, len(self.ids) - 1, True, False
        if self.values[at] == x:
            return self.places[at], self.places[at], False, True
        return low, self.places[at], False, False

    def learn(self, x: int, seen: list[tuple[int, int]]) -> None:
        """Merge what a search has looked at; below x only the largest element stays."""
        pairs = sorted({*zip(self.places, self.values), *((p, v) for p, v in seen if v > x)})
        below = [i for i, (_, v) in enumerate(pairs) if v < x]
        pairs = pairs[below[-1] if below else 0 :][: self.cap]
        self.places, self.values = [p for p, _ in pairs], [v for _, v in pairs]


def micro_index(
    lists: list[list[int]], t_dp: float | None = None, eliminator: str = "shortest", order: str = "interval",
    index_rows: int | None = None, stop_on_exhaust: bool = True, trace: list | None = None,
) -> tuple[list[int], Stats]:
    """Intersect; intervals longer than t_dp are searched by halving and refresh the index.

    eliminator: take ids from the shortest list, or from the one with the least left (`smallest_remaining`).
    order: by interval, or by what is left of each list (`remaining`). trace receives, for each eliminator,
    (id, [(list, low, high, whether halving), ...] in the order decided), positions counted from 1.
    """
    stats = Stats()
    if not checked(lists):
        return (list(lists[0]) if len(lists) == 1 else []), stats
    order_of = sorted(range(len(lists)), key=lambda i: (len(lists[i]), i))
    held = [_Indexed(lists[i], index_rows) for i in order_of]
    k, out = len(held), []
    limits = [t_dp if t_dp is not None else max(32, len(x.ids) / (16 * k)) for x in held]
    source, place, first, last_order = 0, 0, True, None
    while place < len(held[source].ids):
        x = held[source].ids[place]
        stats.eliminators += 1
        held[source].halt = place
        plan = []
        for i, h in enumerate(held):
            if i != source:
                low, high, open_end, known = h.interval(x)
                left = len(h.ids) - h.halt if order == "remaining" else high - low
                plan.append((left, i, low, high, open_end, known))
        if not first:
            plan.sort()
            now = [p[1] for p in plan]
            stats.reorders += last_order is not None and now != last_order
            last_order = now
        if trace is not None:
            trace.append((x, [(order_of[i], low + 1, high + 1, bool(open_end or high - low > limits[i])) for _, i, low, high, open_end, _ in plan]))
        everywhere = True
        for _, i, low, high, open_end, known in plan:
            h = held[i]
            stats.probes += 1
            if known:
                at, found = low, True
            elif first or open_end or high - low > limits[i]:
                seen: list[tuple[int, int]] = []
                at, found = binary(h.ids, x, low, high, stats, seen)
                h.learn(x, seen)
                stats.refreshes += not first
            else:
                at, found = interpolate(h.ids, x, low, high, stats)
            h.halt = at
            everywhere &= found
            # the first eliminator fills the index of every list
            if not found and not first:
                break
        if everywhere:
            out.append(x)
        first = False
        if stop_on_exhaust and any(h.halt >= len(h.ids) for h in held):
            break
        if eliminator == "smallest_remaining":
            source = min(range(k), key=lambda i: (len(held[i].ids) - held[i].halt, i))
            ids, place = held[source].ids, held[source].halt
            while place < len(ids) and ids[place] <= x:
                place += 1
        else:
            place += 1
    return out, stats
