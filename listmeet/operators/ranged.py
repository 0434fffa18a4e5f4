"""Intersections over balanced id ranges: counting kernels, and plans that keep their logic in the JVM."""

from __future__ import annotations

from array import array
from collections import deque
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import summary as S
from ..kernels import KERNELS
from ..kernels.arrays import ARRAY_FORMS
from ..kernels.stats import FIELDS, Stats
from ..plans.partition import Ranges, arrays_of, build_blocks, build_runs, list_summaries, part_of, partition_exact, partition_sorted, partition_unsorted, slices, zones
from ..sources.tables import stored
from .native import MASK_LISTS, by_length, list_mask, one_list

STATS = ", ".join(f"{f} long" for f in FIELDS)
MAX_SUB = 64


def chosen(postings: DataFrame, lists: list[str]) -> DataFrame:
    return postings.where(F.col("list_id").isin(lists) & F.col("id").isNotNull()).select("list_id", "id")


def segments(rows: pa.Table, index: dict[str, int]) -> list[np.ndarray]:
    """The ids of each list in the rows (list_id, ids) of one range."""
    pieces: list[list[np.ndarray]] = [[] for _ in index]
    for name, ids in zip(rows["list_id"].to_pylist(), arrays_of(rows["ids"]), strict=True):
        pieces[index[name]].append(ids)
    return [np.concatenate(some) if some else np.zeros(0, np.int64) for some in pieces]


def meet(slices_: DataFrame, lists: list[str], method: str, bounds: list[int], middles: np.ndarray | None = None, **options) -> DataFrame:
    """(id) of slices (part_id, list_id, ids), range by range, by the array form of a method.

    middles: the summary's ids, for the medians of `quantile_split`.
    """
    form, index = ARRAY_FORMS[method], {x: i for i, x in enumerate(lists)}
    edges = [None, *bounds, None]

    def run(rows: pa.Table) -> pa.Table:
        more = dict(options)
        if method == "quantile_split" and middles is not None:
            low, high = edges[rows["part_id"][0].as_py()], edges[rows["part_id"][0].as_py() + 1]
            a = np.searchsorted(middles, low, "right") if low is not None else 0
            more["middles"] = middles[a : np.searchsorted(middles, high, "right") if high is not None else len(middles)]
        data = segments(rows, index)
        return pa.table({"id": pa.array(form(data, **more) if all(map(len, data)) else np.zeros(0, np.int64), pa.int64())})

    return slices_.groupBy("part_id").applyInArrow(run, "id long")


def run_kernel(ranges: Ranges, lists: list[str], method: str, how: str = "search", **options) -> DataFrame:
    """(part_id, id, counters): the ids with null counters, and one row of counters for each range with null id."""
    kernel, items = KERNELS[method], ranges.summary.items() if method == "quantile_split" and ranges.summary.n else None
    edges = [None, *ranges.bounds, None]
    index = {x: i for i, x in enumerate(lists)}

    def run(rows: pa.Table) -> pa.Table:
        part = rows["part_id"][0].as_py()
        # lists are sets of ids: the counting kernel too takes a repeated posting once
        data = [np.unique(ids).tolist() for ids in segments(rows, index)]
        more = dict(options)
        if items is not None:
            low, high = edges[part], edges[part + 1]
            more["items"] = [x for x in items if (low is None or x[0] > low) and (high is None or x[0] <= high)]
        if method == "prob_probe":
            more["seed"] = more.get("seed", 42) * 1_000_003 + part
        return _answer(part, *kernel(data, **more))

    cut = slices(ranges.runs.where(F.col("list_id").isin(lists)), ranges.bounds, how)
    return cut.groupBy("part_id").applyInArrow(run, f"part_id int, id long, {STATS}")


def _answer(part: int, found: list[int], stats: Stats) -> pa.Table:
    counters = {f: pa.array([None] * len(found) + [v], pa.int64()) for f, v in stats.row().items()}
    return pa.table({"part_id": pa.array([part] * (len(found) + 1), pa.int32()), "id": pa.array([*found, None], pa.int64()), **counters})


def gather(batches: Iterable[pa.RecordBatch], index: dict[str, int]) -> list[array]:
    """The ids of each list in the rows (list_id, id), ascending and once each; four bytes an id where a list's ids allow it.

    The arrays grow in place, so that beside them only a batch and the copy of one list are held.
    """
    held = [array("i") for _ in index]
    small = np.iinfo(np.int32)
    for batch in batches:
        codes = batch.column("list_id").dictionary_encode()
        at, ids = codes.indices.to_numpy(), batch.column("id").to_numpy()
        for code, name in enumerate(codes.dictionary.to_pylist()):
            some, i = ids[at == code], index[name]
            if held[i].typecode == "i" and (some.min() < small.min or some.max() > small.max):
                held[i] = array("q", held[i])
            held[i].frombytes(some.astype(held[i].typecode).tobytes())
    for i, ids in enumerate(held):
        if ids:
            flat = np.frombuffer(ids, ids.typecode)  # the array's own memory, sorted in place
            flat.sort()
            again = flat[1:] == flat[:-1]
            if again.any():
                held[i] = array(ids.typecode)
                held[i].frombytes(flat[np.r_[True, ~again]].tobytes())
    return held


def run_serial(runs: DataFrame, lists: list[str], method: str, **options) -> DataFrame:
    """`run_kernel` over one range that is the whole id space: one task, which holds all lists as plain arrays.

    Runs move, and are taken apart after the exchange: a batch of rows stays small, whatever a list holds.
    """
    kernel, index = KERNELS[method], {x: i for i, x in enumerate(lists)}

    def run(batches):
        data = gather(batches, index)
        if any(data):
            more = dict(options)
            if method == "prob_probe":
                more["seed"] = more.get("seed", 42) * 1_000_003
            yield from _answer(0, *kernel(data, **more)).to_batches()

    one = runs.select("list_id", "ids").repartition(1).select("list_id", F.explode("ids").alias("id"))
    return one.mapInArrow(run, f"part_id int, id long, {STATS}")


def kernel_plan(postings: DataFrame, lists: list[str], method: str, presorted: bool = True, parts: int | None = None, eps: float | None = None, **options) -> tuple[DataFrame, DataFrame, Ranges]:
    """(ids, counters by range, ranges) of a kernel; parts=1 is the serial mode, which needs no summary."""
    how = options.pop("locate", "search")
    run_len = options.pop("run_len", None)
    rows = chosen(postings, lists)
    size = {"run_len": run_len} if run_len else {}
    if parts == 1:
        # serial mode: one range needs neither a summary nor a second pass
        ranges = Ranges([], S.combine(), build_runs(rows, **size), 0)
    elif method == "hash_segments" or not presorted:
        ranges = partition_unsorted(rows, parts, eps, **size)
    else:
        ranges = partition_sorted(rows, parts, eps, **({"block_ids": run_len} if run_len else {}))
    out = stored(run_serial(ranges.runs, lists, method, **options) if parts == 1 else run_kernel(ranges, lists, method, how, **options))
    return out.where("id is not null").select("id"), out.where("id is null").drop("id").withColumn("method", F.lit(method)), ranges


def sort_then(postings: DataFrame, lists: list[str], method: str = "quantile_split", parts: int | None = None, **options) -> tuple[DataFrame, DataFrame, Ranges]:
    """The sorting baseline: exact bounds, a full sort that is stored, then a kernel for sorted lists."""
    rows = stored(chosen(postings, lists))
    parts = parts or rows.sparkSession.sparkContext.defaultParallelism
    bounds = partition_exact(rows, parts)
    ordered = stored(rows.withColumn("part_id", part_of(bounds)).repartitionByRange(parts, "part_id").sortWithinPartitions("part_id", "list_id", "id").drop("part_id"))
    blocks = stored(build_blocks(ordered))
    eps = min(0.01, S.eps_for(parts))
    whole = S.combine(*list_summaries(blocks, lists, eps).values())
    ranges = Ranges(bounds, whole, blocks, whole.n)
    out = stored(run_kernel(ranges, lists, method, **options))
    return out.where("id is not null").select("id"), out.where("id is null").drop("id").withColumn("method", F.lit("sort_then_" + method)), ranges


def hash_segments(postings: DataFrame, lists: list[str], parts: int | None = None, eps: float | None = None, **options) -> DataFrame:
    """Counting by range over unsorted lists: a table of the range's shortest segment, marked by one list after another.

    The slices of the sorted runs move once. Ids that a list does not mark leave the table, so what is counted in the
    end is what the shortest segment and all lists before had in common. Repeated postings do no harm.
    """
    ranges = partition_unsorted(chosen(postings, lists), parts, eps, **options)
    return meet(slices(ranges.runs, ranges.bounds), lists, "hash_segments", ranges.bounds)


def _share(s: S.Summary, low: int | None, high: int | None) -> float:
    """About how many ids of a list lie in (low, high], from its summary."""
    if not s.n:
        return 0.0

    def rank(x: int | None, end: float) -> float:
        if x is None:
            return end
        p = int(np.searchsorted(s.v, x, "right"))
        if p == 0:
            return 0.0
        if p == s.size:
            return float(s.n)
        a, b = s.v[p - 1], s.v[p]
        low_rank, high_rank = (s.rmin[p - 1] + s.rmax[p - 1]) / 2, (s.rmin[p] + s.rmax[p]) / 2
        return float(low_rank + (high_rank - low_rank) * (x - a) / max(1, b - a))

    return max(0.0, rank(high, float(s.n)) - rank(low, 0.0))


def leaf_orders(of: dict[str, S.Summary], lists: list[str], whole: S.Summary, bounds: list[int], t_qb: float | None = None, max_sub: int = MAX_SUB) -> list[tuple[int | None, list[str]]]:
    """(upper bound, lists in probing order) of the leaves of all ranges in id order, split at medians of the summary."""
    leaves: list[tuple[int | None, list[str]]] = []
    edges = [None, *bounds, None]
    for low, high in zip(edges, edges[1:], strict=False):
        size = sum(_share(of[x], low, high) for x in lists)
        limit = t_qb if t_qb is not None else max(8, size / (8 * len(lists)))
        queue, done, made = deque([(low, high)]), [], 0
        while queue and made < max_sub:
            a, b = queue.popleft()
            inside = whole.v[(whole.v > (a if a is not None else -(2**63))) & (whole.v < (b if b is not None else 2**63 - 1))]
            m = int(inside[(len(inside) - 1) // 2]) if len(inside) else None
            if m is not None and any(abs(_share(of[x], a, m) - _share(of[x], m, b)) > limit for x in lists):
                queue += [(a, m), (m, b)]
                made += 2
            else:
                done.append((a, b))
        for a, b in sorted([*done, *queue], key=lambda r: r[0] if r[0] is not None else -(2**63)):
            leaves.append((b, sorted(lists, key=lambda x: (_share(of[x], a, b), lists.index(x)))))
    return leaves


def leaf_masks(postings: DataFrame, lists: list[str], parts: int | None = None, eps: float | None = None, t_qb: float | None = None, max_sub: int = MAX_SUB) -> tuple[DataFrame, list]:
    """(leaf, id, m): bit s of m tells that the id is in the list probed at stage s of its leaf."""
    rows = chosen(postings, lists)
    ranges = partition_sorted(rows, parts, eps)
    of = list_summaries(ranges.runs, lists, min(0.005, S.eps_for(ranges.parts)))
    leaves = leaf_orders(of, lists, ranges.summary, ranges.bounds, t_qb, max_sub)
    leaf = part_of([b for b, _ in leaves[:-1]])
    # the stage of a list in a leaf is data: one small array for all leaves
    stages = F.array(*[F.lit(order.index(x)) for _, order in leaves for x in lists])
    number = F.coalesce(*[F.when(F.col("list_id") == x, F.lit(i)) for i, x in enumerate(lists)])
    tagged = rows.withColumn("leaf", leaf).withColumn("stage", F.element_at(stages, F.col("leaf") * len(lists) + number + 1))
    bit = F.expr("shiftleft(1L, stage)")
    return tagged.groupBy("leaf", "id").agg(F.bit_or(bit).alias("m")), leaves


def quantile_split(postings: DataFrame, lists: list[str], parts: int | None = None, eps: float | None = None, t_qb: float | None = None, max_sub: int = MAX_SUB, **options) -> DataFrame:
    """Pieces cut at the summary's medians, each with its own probing order; the slices of the blocks move once."""
    ranges = partition_sorted(chosen(postings, lists), parts, eps, **options)
    return meet(slices(ranges.runs, ranges.bounds), lists, "quantile_split", ranges.bounds, ranges.summary.v, t_qb=t_qb, max_sub=max_sub)


def quantile_masks(postings: DataFrame, lists: list[str], **options) -> DataFrame:
    """Per-leaf probing orders as bits of one aggregation in the JVM; beyond 62 lists the bits run out and arrays do it."""
    if len(lists) > MASK_LISTS:
        return quantile_split(postings, lists)
    masks, _ = leaf_masks(postings, lists, **options)
    return masks.where(F.col("m") == (1 << len(lists)) - 1).select("id")


def probes_of(masks: DataFrame, k: int) -> DataFrame:
    """Probes that the leaves' orders cost: an id of a leaf's first list is looked up until the first miss."""
    ones = F.expr("bit_count(m ^ (m + 1)) - 1")
    first = masks.where("(m & 1) = 1")
    return first.agg(F.coalesce(F.sum(F.least(F.lit(k - 1), ones)), F.lit(0)).cast("long").alias("probes"))


def staged_semi(postings: DataFrame, lists: list[str], parts: int | None = None, eps: float | None = None, **options) -> DataFrame:
    """Stage by stage: survivors of each leaf, narrowed by the list its order names next."""
    rows = stored(chosen(postings, lists))
    ranges = partition_sorted(rows, parts, eps)
    leaves = leaf_orders(list_summaries(ranges.runs, lists, min(0.005, S.eps_for(ranges.parts))), lists, ranges.summary, ranges.bounds, **options)
    tagged = rows.withColumn("leaf", part_of([b for b, _ in leaves[:-1]]))
    order = rows.sparkSession.createDataFrame([(i, s, x) for i, (_, o) in enumerate(leaves) for s, x in enumerate(o)], "leaf int, stage int, list_id string")
    staged = tagged.join(F.broadcast(order), ["leaf", "list_id"])
    out = staged.where("stage = 0").select("leaf", "id").distinct()
    for s in range(1, len(lists)):
        out = out.join(staged.where(F.col("stage") == s).select("leaf", "id"), ["leaf", "id"], "left_semi")
    return out.select("id")


def micro_index(postings: DataFrame, lists: list[str], parts: int | None = None, eps: float | None = None, block: int = 4_096, **options) -> DataFrame:
    """Blocks of the shortest list, with the order of the others decided anew in each by what they have between its ends."""
    ranges = partition_sorted(chosen(postings, lists), parts, eps, **options)
    return meet(slices(ranges.runs, ranges.bounds), lists, "micro_index", ranges.bounds, block=block)


def zone_semi(postings: DataFrame, lists: list[str], block_ids: int = 4_096, zone_rows: int = 200_000) -> DataFrame:
    """Zones in the JVM: of sorted blocks only those that overlap a block of the shortest list are read and joined."""
    rows = chosen(postings, lists)
    order = by_length(rows, lists)
    blocks = stored(build_blocks(rows, block_ids))
    first = blocks.where(F.col("list_id") == order[0])
    spans = zones(first).select(F.col("lo").alias("from_id"), F.col("hi").alias("to_id"))
    small = spans.count() <= zone_rows
    candidates, left = {}, {}
    for x in order[1:]:
        own = blocks.where(F.col("list_id") == x)
        if small:
            # blocks of one list do not overlap, so a block's spans are found by its ends alone
            own = own.join(F.broadcast(spans), (F.col("hi") >= F.col("from_id")) & (F.col("lo") <= F.col("to_id")), "left_semi")
        candidates[x] = own
        left[x] = own.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    out = first.select(F.explode("ids").alias("id")).distinct()
    for x in sorted(order[1:], key=lambda x: (left[x], order.index(x))):
        out = out.join(candidates[x].select(F.explode("ids").alias("id")), "id", "left_semi")
    return out


def load(postings: DataFrame, lists: list[str], bounds: list[int]) -> DataFrame:
    """(part_id, n): what each range holds of the lists."""
    return chosen(postings, lists).groupBy(part_of(bounds).alias("part_id")).agg(F.count(F.lit(1)).alias("n"))


__all__ = ["hash_segments", "kernel_plan", "leaf_masks", "list_mask", "load", "meet", "micro_index", "one_list", "probes_of", "quantile_masks", "quantile_split", "run_kernel", "sort_then", "staged_semi", "zone_semi"]
