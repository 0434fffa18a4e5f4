"""The three methods over numpy arrays: one call handles one id range, a whole piece of a list at a time.

Segments may repeat ids and, for `count_segments`, stand in any order. Results are ascending and distinct.
"""

from __future__ import annotations

from collections import deque

import numpy as np

BLOCK = 4_096  # ids of the shortest list that share one order of the others
MAX_SUB = 64
NONE = np.zeros(0, np.int64)


def kept(ids: np.ndarray, segment: np.ndarray) -> np.ndarray:
    """Those of the ids that the ascending segment holds."""
    if not len(segment):
        return ids[:0]
    at = np.minimum(np.searchsorted(segment, ids), len(segment) - 1)
    return ids[segment[at] == ids]


def count_segments(segments: list[np.ndarray]) -> np.ndarray:
    """A table of the shortest segment's ids; every other segment marks those it has, and the others leave the table."""
    order = sorted(segments, key=len)
    build = np.unique(order[0])
    for segment in order[1:]:
        if not len(build):
            break
        at = np.minimum(np.searchsorted(build, segment), len(build) - 1)
        hit = np.zeros(len(build), bool)
        hit[at[build[at] == segment]] = True
        build = build[hit]
    return build


def probe_intervals(segments: list[np.ndarray], block: int = BLOCK) -> np.ndarray:
    """Blocks of the shortest list: in each, the other lists' intervals between its ends decide their order anew."""
    lists = sorted((np.unique(x) for x in segments), key=len)
    first, rest, out = lists[0], lists[1:], [NONE]
    for a in range(0, len(first), block):
        ids = first[a : a + block]
        spans = [x[np.searchsorted(x, ids[0]) : np.searchsorted(x, ids[-1], "right")] for x in rest]
        for span in sorted(spans, key=len):
            ids = kept(ids, span)
            if not len(ids):
                break
        out.append(ids)
    return np.concatenate(out)


def probe_leaves(segments: list[np.ndarray], middles: np.ndarray | None = None, t_qb: float | None = None, max_sub: int = MAX_SUB) -> np.ndarray:
    """Pieces cut at medians while some list lies lopsided around them, each with its own order of the lists.

    middles: ascending ids that stand for the quantiles of all lists, those of the shared summary; of the
    segments themselves if left out.
    """
    lists = [np.unique(x) for x in segments]
    if middles is None:
        middles = np.sort(np.concatenate([x[:: max(1, len(x) // 512)] for x in lists]))
    limit = t_qb if t_qb is not None else max(8, sum(map(len, lists)) / (8 * len(lists)))
    queue, done, made = deque([(lists, middles)]), [], 0
    while queue and made < max_sub:
        piece, inside = queue.popleft()
        if not len(inside) or not all(map(len, piece)):
            done.append(piece)
            continue
        m = inside[(len(inside) - 1) // 2]
        at = [int(np.searchsorted(x, m, "right")) for x in piece]
        if any(abs(2 * n - len(x)) > limit for n, x in zip(at, piece, strict=True)):
            j = int(np.searchsorted(inside, m, "right"))
            queue.append(([x[:n] for n, x in zip(at, piece, strict=True)], inside[: j - 1]))
            queue.append(([x[n:] for n, x in zip(at, piece, strict=True)], inside[j:]))
            made += 2
        else:
            done.append(piece)
    out = [NONE]
    for piece in [*done, *(p for p, _ in queue)]:
        order = sorted(piece, key=len)
        ids = order[0]
        for x in order[1:]:
            if not len(ids):
                break
            ids = kept(ids, x)
        out.append(ids)
    return np.sort(np.concatenate(out))


ARRAY_FORMS = {"hash_segments": count_segments, "micro_index": probe_intervals, "quantile_split": probe_leaves}
