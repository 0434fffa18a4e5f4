"""Counters of an intersection."""

from __future__ import annotations

from dataclasses import asdict, dataclass, fields


@dataclass
class Stats:
    """probes: lookups of an id in a list; steps: comparisons within them; touched: elements read.

    refreshes, reorders, splits and leaves count adaptive work; build, probed and hits the work of hashing.
    """

    eliminators: int = 0
    probes: int = 0
    steps: int = 0
    touched: int = 0
    refreshes: int = 0
    reorders: int = 0
    splits: int = 0
    leaves: int = 0
    build: int = 0
    probed: int = 0
    hits: int = 0

    def row(self) -> dict[str, int]:
        return asdict(self)

    def add(self, other: Stats) -> None:
        for f in fields(self):
            setattr(self, f.name, getattr(self, f.name) + getattr(other, f.name))


FIELDS = [f.name for f in fields(Stats)]


def checked(lists: list[list[int]]) -> bool:
    """Whether there is anything to intersect beyond one list."""
    if not lists:
        raise ValueError("an intersection needs at least one list")
    return len(lists) > 1 and all(lists)
