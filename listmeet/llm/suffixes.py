"""Suffix arrays by two-stage sorting, to a given depth, and the prefixes that neighbours share.

Suffixes smaller than their successors are sorted directly, by the first DEPTH bytes. All others follow from a
scan of the buckets of first bytes in ascending order: when the scan meets suffix i, suffix i - 1, if it is
larger than i, goes to the next free place of its bucket. The scan takes a bucket in rounds, as suffixes placed
in the bucket that is being read are read in their turn.
"""

from __future__ import annotations

import numpy as np

WORDS = 7
DEPTH = 8 * WORDS


def words_at(text: np.ndarray, at: np.ndarray, word: int) -> np.ndarray:
    """Eight bytes from at + 8 * word as big-endian numbers, so that they compare like the bytes; text is padded."""
    view = np.lib.stride_tricks.sliding_window_view(text, 8)
    return np.ascontiguousarray(view[at + 8 * word]).view(">u8")[:, 0].astype(np.uint64)


def smaller_than_successor(text: np.ndarray) -> np.ndarray:
    """True where a suffix is smaller than the next one; equal bytes are decided by the end of their run."""
    n = len(text)
    change = np.flatnonzero(text[1:] != text[:-1])
    run_end = change[np.minimum(np.searchsorted(change, np.arange(n)), max(0, len(change) - 1))] if len(change) else np.full(n, n - 1)
    follows = np.minimum(run_end + 1, n - 1)
    return (text[follows] > text) & (run_end >= np.arange(n))


def sort_directly(padded: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Suffixes by their first DEPTH bytes, word by word; each word only moves those still tied."""
    key = words_at(padded, at, 0)
    order = np.argsort(key)
    at, key = at[order], key[order]
    group = np.cumsum(np.r_[False, key[1:] != key[:-1]])
    for w in range(1, WORDS):
        tied = np.r_[False, group[1:] == group[:-1]]
        tied[:-1] |= tied[1:]
        tied = np.flatnonzero(tied)
        if not len(tied):
            break
        key, own = words_at(padded, at[tied], w), group[tied]
        order = np.lexsort((key, own))
        at[tied], key = at[tied][order], key[order]
        step = np.zeros(len(at), bool)
        step[tied[1:]] = (key[1:] != key[:-1]) & (own[1:] == own[:-1])
        group = np.cumsum(step | np.r_[False, group[1:] != group[:-1]])
    return at


def two_stage(text: np.ndarray) -> np.ndarray:
    """Order of all suffixes of a byte string, right to DEPTH bytes; ties beyond stand in any order."""
    n = len(text)
    if not n:
        return np.zeros(0, np.int64)
    padded = np.concatenate([text, np.zeros(DEPTH + 8, np.uint8)])
    # the end of the string counts as smaller than any byte, so the last suffix is larger than its successor
    direct = smaller_than_successor(text)
    at = np.flatnonzero(direct)
    at = sort_directly(padded, at)
    heads = np.searchsorted(text[at], np.arange(257))
    order: list[np.ndarray] = []
    waiting: list[list[np.ndarray]] = [[] for _ in range(256)]

    def induce(found: np.ndarray) -> None:
        before = found[found > 0] - 1
        before = before[~direct[before]]
        if not len(before):
            return
        first = text[before]
        split = np.argsort(first, kind="stable")
        before, first = before[split], first[split]
        edges = np.flatnonzero(np.r_[True, first[1:] != first[:-1]])
        for a, b in zip(edges, np.r_[edges[1:], len(first)], strict=True):
            waiting[first[a]].append(before[a:b])

    # the empty suffix comes first of all and places the last one
    if not direct[n - 1]:
        waiting[text[n - 1]].append(np.array([n - 1]))
    for c in range(256):
        while waiting[c]:
            now = np.concatenate(waiting[c])
            waiting[c] = []
            order.append(now)
            induce(now)
        now = at[heads[c] : heads[c + 1]]
        if len(now):
            order.append(now)
            induce(now)
    return np.concatenate(order)


def shared_with_previous(text: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Bytes that each suffix shares with the one before it in order, DEPTH at most."""
    padded = np.concatenate([text, np.zeros(DEPTH + 8, np.uint8)])
    out = np.zeros(len(order), np.int64)
    on = np.arange(1, len(order))
    for w in range(WORDS):
        differ = words_at(padded, order[on], w) ^ words_at(padded, order[on - 1], w)
        # leading equal bytes: the highest byte that differs
        same = np.full(len(on), 8)
        for b in range(8):
            same[(differ >> np.uint64(8 * b)) & np.uint64(255) != 0] = 7 - b
        out[on] += same
        on = on[same == 8]
    room = len(text) - order
    return np.minimum(out, np.minimum(room, np.r_[0, room[:-1]]))
