"""Searches in a[lo..hi], bounds included. Each returns the place of x, or of the first larger element, and whether x is there.

Comparisons are added to stats.steps and elements read to stats.touched.
"""

from __future__ import annotations

from .stats import Stats


def binary(a: list[int], x: int, lo: int, hi: int, stats: Stats, record: list[tuple[int, int]] | None = None) -> tuple[int, bool]:
    """Halving; `record` receives (position, element) of every element looked at, in order."""
    while lo <= hi:
        mid = (lo + hi) // 2
        at = a[mid]
        stats.steps += 1
        stats.touched += 1
        if record is not None:
            record.append((mid, at))
        if at == x:
            return mid, True
        if at < x:
            lo = mid + 1
        else:
            hi = mid - 1
    return lo, False


def gallop(a: list[int], x: int, lo: int, hi: int, stats: Stats) -> tuple[int, bool]:
    """Strides that double from lo, then halving inside the last one."""
    stride, low = 1, lo
    while True:
        at = min(lo + stride - 1, hi)
        if at < low:
            return low, False
        stats.steps += 1
        stats.touched += 1
        if a[at] == x:
            return at, True
        if a[at] > x:
            return binary(a, x, low, at - 1, stats)
        low = at + 1
        if at == hi:
            return low, False
        stride *= 2


def interpolate(a: list[int], x: int, lo: int, hi: int, stats: Stats) -> tuple[int, bool]:
    """Guesses in proportion to the values, and halving once they have not settled in 2 log2(n) steps."""
    left = 2 * max(1, (hi - lo + 1).bit_length())
    while lo <= hi:
        if left == 0:
            return binary(a, x, lo, hi, stats)
        left -= 1
        low, high = a[lo], a[hi]
        stats.touched += 2
        if x <= low:
            stats.steps += 1
            return lo, x == low
        if x > high:
            stats.steps += 1
            return hi + 1, False
        mid = lo + (x - low) * (hi - lo) // (high - low)
        at = a[mid]
        stats.steps += 1
        stats.touched += 1
        if at == x:
            return mid, True
        if at < x:
            lo = mid + 1
        else:
            hi = mid - 1
    return lo, False


SEARCHES = {"binary": binary, "gallop": gallop, "interpolation": interpolate}
