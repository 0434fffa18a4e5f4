"""Probe-counting intersection kernels over sorted arrays: one call handles one id range of all lists.

Every kernel takes lists of distinct ascending integers and returns (common ids, Stats). No lists is an error,
one list is its own intersection, an empty list empties the result. Ties in length go to the earlier list.
"""

from __future__ import annotations

from .adaptive import prob_probe, round_robin, small_adaptive
from .hash_count import hash_count
from .micro_index import micro_index
from .quantile_split import leaves, quantile_split
from .static import and_tree, linear_merge, static_order
from .stats import Stats

KERNELS = {
    "micro_index": micro_index,
    "quantile_split": quantile_split,
    "small_adaptive": small_adaptive,
    "prob_probe": prob_probe,
    "round_robin": round_robin,
    "linear_merge": linear_merge,
    "static_order": static_order,
    "and_tree": and_tree,
    "hash_segments": hash_count,
}

__all__ = ["KERNELS", "Stats", "leaves", *KERNELS.keys() - {"hash_segments"}, "hash_count"]
