"""Intersection with one fixed probing order for each piece of the id range.

Pieces are cut at approximate medians, which the summary made for balancing already holds, as long as some list
lies lopsided around them. Inside a piece the lists are probed in order of their length there.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections import deque

from .search import SEARCHES
from .stats import Stats, checked

MAX_SUB = 64
Piece = list[tuple[int, int]]  # [from, to) in each list


def median_of(items: list[tuple[int, int, int]], low: int | None, high: int | None) -> int | None:
    """Middle of the summary's (value, least rank, greatest rank) items in (low, high]; None if none lies inside."""
    inside = [(v, (a + b) / 2) for v, a, b in items if (low is None or v > low) and (high is None or v <= high)]
    if not inside:
        return None
    before = [(a + b) / 2 for v, a, b in items if low is not None and v <= low]
    start = before[-1] if before else 0
    middle = start + (inside[-1][1] - start + 1) // 2
    # the first item whose rank reaches the middle
    value = next((v for v, r in inside if r >= middle), inside[-1][0])
    return value if high is None or value < high else next((v for v, _ in reversed(inside) if v < high), None)


def exact_median(lists: list[list[int]], low: int | None, high: int | None) -> int | None:
    """What `median_of` answers for the exact ranks of all ids, found by searches in the lists instead of a merged copy."""

    def rank(x: int) -> int:
        return sum(bisect_right(ids, x) for ids in lists)

    start = rank(low) if low is not None else 0
    end = rank(high) if high is not None else sum(map(len, lists))
    if start == end:
        return None
    middle = start + (end - start + 1) // 2
    some = [ids for ids in lists if ids]
    a, b = min(ids[0] for ids in some), max(ids[-1] for ids in some)
    while a < b:
        x = (a + b) // 2
        if rank(x) >= middle:
            b = x
        else:
            a = x + 1
    if high is None or a < high:
        return a
    places = [(ids, bisect_left(ids, high)) for ids in lists]
    below = max((ids[p - 1] for ids, p in places if p), default=None)
    return below if below is not None and (low is None or below > low) else None


def leaves(lists: list[list[int]], items: list[tuple[int, int, int]] | None, t_qb: float | None = None, max_sub: int = MAX_SUB, stats: Stats | None = None) -> list[Piece]:
    """The pieces, in no particular order; every split counts two towards max_sub."""
    stats = stats or Stats()
    total = sum(map(len, lists))
    limit = t_qb if t_qb is not None else max(8, total / (8 * len(lists)))
    queue = deque([(None, None, [(0, len(x)) for x in lists])])
    done, made = [], 0
    while queue:
        if made >= max_sub:
            break
        low, high, piece = queue.popleft()
        middle = median_of(items, low, high) if items is not None else exact_median(lists, low, high)
        if middle is None or any(a == b for a, b in piece):
            done.append(piece)
            continue
        at = [bisect_right(ids, middle, a, b) for ids, (a, b) in zip(lists, piece, strict=True)]
        if any(abs((c - a) - (b - c)) > limit for (a, b), c in zip(piece, at, strict=True)):
            queue.append((low, middle, [(a, c) for (a, _), c in zip(piece, at, strict=True)]))
            queue.append((middle, high, [(c, b) for (_, b), c in zip(piece, at, strict=True)]))
            made += 2
            stats.splits += 1
        else:
            done.append(piece)
    done += [piece for _, _, piece in queue]
    stats.leaves += len(done)
    return done


def probe_piece(lists: list[list[int]], piece: Piece, order: list[int], search, stats: Stats) -> list[int]:
    """Ids of the first list of `order` that all others hold, within the piece."""
    if any(a == b for a, b in piece):
        return []
    first, rest = order[0], order[1:]
    at = [a for a, _ in piece]
    out = []
    for p in range(*piece[first]):
        x = lists[first][p]
        stats.eliminators += 1
        for i in rest:
            stats.probes += 1
            at[i], found = search(lists[i], x, at[i], piece[i][1] - 1, stats)
            if not found:
                break
        else:
            out.append(x)
        if any(at[i] >= piece[i][1] for i in rest):
            break
    return out


def quantile_split(lists: list[list[int]], items: list | None = None, t_qb: float | None = None, max_sub: int = MAX_SUB, search: str = "interpolation") -> tuple[list[int], Stats]:
    """Intersect; items is the summary of the union, exact ranks of all ids if left out."""
    stats = Stats()
    if not checked(lists):
        return (list(lists[0]) if len(lists) == 1 else []), stats
    out: list[int] = []
    for piece in leaves(lists, items, t_qb, max_sub, stats):
        order = sorted(range(len(lists)), key=lambda i: (piece[i][1] - piece[i][0], i))
        out += probe_piece(lists, piece, order, SEARCHES[search], stats)
    return sorted(out), stats
