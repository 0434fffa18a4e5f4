"""Id ranges of near-equal total size, from summaries of sorted blocks or of sorted runs of unsorted lists."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import summary as S
from ..sources.tables import stored

RUN_LEN = 65_536
PART_IDS = 4_000_000
BUDGET_ITEMS = 1_000_000  # summary items that one task combines at once
OPEN_RUNS = 64  # runs' worth of ids that a task may hold while lists interleave
RUNS = "list_id string, run_id long, lo long, hi long, n long, ids array<long>"
COARSE_PARTS = 256  # ranges that one summary cuts; more are cut inside them
BLOCK_ROWS = 1_000_000  # blocks that one task numbers within a list
CASE_BOUNDS = 4_096  # bounds that are worth an expression; beyond, an Arrow function searches them


@dataclass
class Ranges:
    """Bounds of P ranges (range i holds ids in (bound i - 1, bound i]), the summary behind them, and the runs."""

    bounds: list[int]
    summary: S.Summary
    runs: DataFrame
    total: int

    @property
    def parts(self) -> int:
        return len(self.bounds) + 1


def build_runs(postings: DataFrame, run_len: int = RUN_LEN) -> DataFrame:
    """Sorted runs of at most run_len ids of one list each, made where the rows are; their order is free.

    A task holds at most OPEN_RUNS * run_len ids: when more lists interleave, the fullest goes out early.
    """

    def run(batches: Iterable[pa.RecordBatch]):
        held: dict[str, list[np.ndarray]] = {}
        sizes: dict[str, int] = {}
        made = 0

        def flush(names: list[str], whole_only: bool):
            nonlocal made
            rows = []
            for name in names:
                ids = np.concatenate(held[name])
                stop = len(ids) // run_len * run_len if whole_only else len(ids)
                for a in range(0, stop, run_len):
                    part = np.sort(ids[a : min(a + run_len, stop)])
                    rows.append((name, made, int(part[0]), int(part[-1]), len(part), part))
                    made += 1
                if stop < len(ids):
                    held[name], sizes[name] = [ids[stop:]], len(ids) - stop
                else:
                    del held[name], sizes[name]
            if rows:
                names_, numbers, lo, hi, n, parts = zip(*rows, strict=True)
                ids = pa.ListArray.from_arrays(np.r_[0, np.cumsum(n)].astype(np.int32), pa.array(np.concatenate(parts)))
                yield pa.RecordBatch.from_arrays([pa.array(names_), pa.array(numbers, pa.int64()), pa.array(lo, pa.int64()), pa.array(hi, pa.int64()), pa.array(n, pa.int64()), ids], ["list_id", "run_id", "lo", "hi", "n", "ids"])

        for batch in batches:
            codes = batch.column("list_id").dictionary_encode()
            index, ids = codes.indices.to_numpy(), batch.column("id").to_numpy()
            order = np.argsort(index, kind="stable")
            index, ids = index[order], ids[order]
            edges = np.flatnonzero(np.r_[True, index[1:] != index[:-1]]) if len(index) else []
            for a, b in zip(edges, np.r_[edges[1:], len(index)] if len(index) else [], strict=True):
                name = codes.dictionary[int(index[a])].as_py()
                held.setdefault(name, []).append(ids[a:b])
                sizes[name] = sizes.get(name, 0) + b - a
            yield from flush([x for x, n in sizes.items() if n >= run_len], True)
            while sum(sizes.values()) > OPEN_RUNS * run_len:
                yield from flush([max(sizes, key=sizes.get)], False)
        yield from flush(list(held), False)

    return postings.where("list_id is not null and id is not null").select("list_id", F.col("id").cast("long")).mapInArrow(run, RUNS)


def arrays_of(column: pa.Array | pa.ChunkedArray) -> list[np.ndarray]:
    """The lists of an Arrow column as arrays, without a copy of their ids."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat, at = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()
    return [flat[a:b] for a, b in zip(at, at[1:], strict=False)]


def build_blocks(postings: DataFrame, block_ids: int = RUN_LEN, partitions: int | None = None) -> DataFrame:
    """Runs that follow one another in each list: the postings are put in order of (list, id) first."""
    by = ["list_id", "id"]
    spread = postings.repartitionByRange(partitions, *by) if partitions else postings.repartitionByRange(*by)
    return build_runs(spread.sortWithinPartitions(*by), block_ids)


def zones(blocks: DataFrame) -> DataFrame:
    """(list_id, block_no, lo, hi, n): where each block lies; numbers follow the ids."""
    number = F.row_number().over(Window.partitionBy("list_id").orderBy("lo", "hi", "run_id")) - 1
    return blocks.select("list_id", "lo", "hi", "n", "run_id").withColumn("block_no", number).drop("run_id")


def _batch(parts: list[S.Summary], names: list | None = None) -> pa.Table:
    cols = {"n": pa.array([p.n for p in parts], pa.int64()), "eps": pa.array([p.eps for p in parts], pa.float64())}
    for c in ("v", "rmin", "rmax"):
        cols[c] = pa.array([getattr(p, c) for p in parts], pa.list_(pa.int64()))
    return pa.table(cols if names is None else {"list_id": pa.array(names, pa.string()), **cols})


def _summaries_of(rows: pa.Table) -> list[S.Summary]:
    if not len(rows):
        return []
    cols = [rows["n"].to_pylist(), rows["eps"].to_pylist(), *(arrays_of(rows[c]) for c in ("v", "rmin", "rmax"))]
    return [S.Summary(n, e, *arrays) for n, e, *arrays in zip(*cols, strict=True)]


def summaries(runs: DataFrame, eps: float) -> DataFrame:
    """One summary for each run: (list_id, n, eps, v, rmin, rmax)."""

    def run(batches):
        for batch in batches:
            parts = [S.from_sorted(x, eps) for x in arrays_of(batch.column("ids"))]
            yield from _batch(parts, batch.column("list_id").to_pylist()).to_batches()

    return runs.select("list_id", "ids").mapInArrow(run, "list_id string, " + S.SCHEMA)


def _combined(parts: DataFrame, group: Column, size: int | None) -> DataFrame:
    def run(rows: pa.Table) -> pa.Table:
        one = S.combine(*_summaries_of(rows))
        return _batch([S.prune(one, size) if size else one])

    return parts.withColumn("g", group).groupBy("g").applyInArrow(run, S.SCHEMA)


def combine_tree(parts: DataFrame, cores: int, prune_to: int | None = None, budget_items: int = BUDGET_ITEMS) -> tuple[S.Summary, int]:
    """All summaries into one, and the number of prune rounds.

    While the summaries hold more items than the budget, groups that fit it are combined and pruned. Then each
    of `cores` tasks combines its share, and the driver the results.
    """
    columns = ["n", "eps", "v", "rmin", "rmax"]
    now, rounds = stored(parts.select(*columns)), 0
    while True:
        count, items = now.agg(F.count(F.lit(1)), F.sum(F.size("v"))).first()
        if not count:
            return S.combine(), rounds
        if not prune_to or items <= budget_items or count <= 1:
            break
        groups = max(1, min(-(-items // budget_items), count // 2))
        now = stored(_combined(now, F.pmod(F.xxhash64("n", "v"), F.lit(groups)), prune_to))
        rounds += 1
    few = _combined(now, F.pmod(F.xxhash64("n", "v"), F.lit(cores)), None)
    return S.combine(*_summaries_of(few.toArrow())), rounds


def _cores(df: DataFrame) -> int:
    return df.sparkSession.sparkContext.defaultParallelism


def _ranges(runs: DataFrame, parts: int | None, eps: float | None, part_ids: int, budget_items: int, fan_in: int, combine=None) -> Ranges:
    """Ranges from stored runs: summaries where the runs are, one phase of combining or several with pruning.

    Beyond COARSE_PARTS ranges the summary cuts that many, and each of them is cut by summaries of its own, so
    that no summary has to keep all ids.
    """
    count, total = runs.agg(F.count(F.lit(1)), F.coalesce(F.sum("n"), F.lit(0))).first()
    cores = _cores(runs)
    parts = parts or max(cores, S.unsorted_parts(total, part_ids))
    coarse = min(parts, COARSE_PARTS)
    eps = eps or min(0.01, S.eps_for(coarse))
    if count * (1 / (2 * eps) + 1) < budget_items:
        whole = combine(eps) if combine else combine_tree(summaries(runs, eps), cores)[0]
    else:
        own, size, _ = S.budget(eps, count, fan_in)
        whole, _ = combine_tree(summaries(runs, own), cores, size or None, budget_items)
    bounds = S.bounds(whole, coarse)
    if parts > coarse:
        bounds = sorted({*bounds, *_inner_bounds(runs, bounds, -(-parts // coarse))})
    return Ranges(bounds, whole, runs, total)


def _inner_bounds(runs: DataFrame, bounds: list[int], parts: int) -> list[int]:
    """Bounds that cut each range into `parts`: summaries of the runs' pieces, combined range by range."""
    eps = min(0.01, S.eps_for(parts))

    def pieces(batches):
        for batch in batches:
            found, of = [], []
            for ids in arrays_of(batch.column("ids")):
                at = S.locate(ids, bounds)
                for p in np.flatnonzero(np.diff(at)):
                    found.append(S.from_sorted(ids[at[p] : at[p + 1]], eps))
                    of.append(int(p))
            yield from _batch(found).append_column("part_id", pa.array(of, pa.int64())).to_batches()

    def cut(rows: pa.Table) -> pa.Table:
        return pa.table({"bound": pa.array(S.bounds(S.combine(*_summaries_of(rows)), parts), pa.int64())})

    found = runs.select("ids").mapInArrow(pieces, S.SCHEMA + ", part_id long").groupBy("part_id").applyInArrow(cut, "bound long")
    return found.toArrow()["bound"].to_pylist()


def partition_unsorted(
    postings: DataFrame, parts: int | None = None, eps: float | None = None, run_len: int = RUN_LEN, part_ids: int = PART_IDS, budget_items: int = BUDGET_ITEMS, fan_in: int = 2,
) -> Ranges:
    """Ranges over unsorted lists: sorted runs, a summary of each, one phase of combining or several with pruning."""
    return _ranges(stored(build_runs(postings, run_len)), parts, eps, part_ids, budget_items, fan_in)


def core_of_blocks(blocks: DataFrame, cores: int) -> DataFrame:
    """Blocks with the core that combines their summaries.

    With as many lists as cores or more, each core gets whole lists; with fewer, the longest are cut into
    contiguous chunks, so that every core gets about an equal share; into chunks by hash where blocks are very many.
    """
    lengths = blocks.groupBy("list_id").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("blocks")).orderBy("list_id").collect()
    if len(lengths) >= cores:
        return blocks.withColumn("core", F.pmod(F.xxhash64("list_id"), F.lit(cores)).cast("int"))
    if max((r.blocks for r in lengths), default=0) > BLOCK_ROWS:
        return blocks.withColumn("core", F.pmod(F.xxhash64("list_id", "lo", "hi"), F.lit(cores)).cast("int"))
    plan = S.greedy_chunks([r.n for r in lengths], cores)
    rows = [(lengths[i].list_id, a, b, core) for core, chunks in enumerate(plan) for i, a, b in chunks]
    chunks = blocks.sparkSession.createDataFrame(rows, "list_id string, first long, past long, core int")
    start = F.coalesce(F.sum("n").over(Window.partitionBy("list_id").orderBy("lo", "hi").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = blocks.withColumn("start", start)
    # a block goes to the core of its first id; at most k + cores chunks are sent around
    return placed.join(F.broadcast(chunks), "list_id").where("start >= first and start < past").drop("first", "past", "start")


def partition_sorted(postings: DataFrame, parts: int | None = None, eps: float | None = None, block_ids: int = RUN_LEN, part_ids: int = PART_IDS, budget_items: int = BUDGET_ITEMS) -> Ranges:
    """Ranges over sorted lists: blocks are summarised where they are, every core combines its share of the summaries.

    Ids stay in place and are not sorted again: rows that come in order make blocks that follow one another, others
    make overlapping ones, which the summaries bear.
    """
    blocks = stored(build_runs(postings, block_ids))

    def combine(eps: float) -> S.Summary:
        named = _summaries_with_ends(blocks, eps)
        own = core_of_blocks(named, _cores(postings)).groupBy("core").applyInArrow(lambda rows: _batch([S.combine(*_summaries_of(rows))]), S.SCHEMA)
        return S.combine(*_summaries_of(own.toArrow()))

    return _ranges(blocks, parts, eps, part_ids, budget_items, 2, combine)


def _summaries_with_ends(blocks: DataFrame, eps: float) -> DataFrame:
    """Summaries of blocks with the list and the first and last id: (list_id, lo, hi, n, eps, v, rmin, rmax)."""
    rows = stored(summaries(blocks, eps))
    return rows.withColumn("lo", F.element_at("v", 1)).withColumn("hi", F.element_at("v", -1))


def partition_exact(postings: DataFrame, parts: int, buckets: int = 4_096) -> list[int]:
    """The ids of ranks ceil(i N / parts), exactly: counts by id bucket, prefix sums, then ranks inside the buckets hit."""
    low, high, total = postings.agg(F.min("id"), F.max("id"), F.count("id")).first()
    if not total or parts <= 1:
        return []
    width = (high - low) // buckets + 1
    of = F.floor((F.col("id") - F.lit(low)) / F.lit(width))
    counts = postings.where("id is not null").groupBy(of.alias("b")).agg(F.count(F.lit(1)).alias("n")).orderBy("b").collect()
    ranks, at, before, wanted = [-(-i * total // parts) for i in range(1, parts)], 0, 0, []
    for row in counts:
        while at < len(ranks) and ranks[at] <= before + row.n:
            wanted.append((row.b, ranks[at] - before))
            at += 1
        before += row.n
    goal = postings.sparkSession.createDataFrame(wanted, "b long, r long")
    hit = postings.withColumn("b", of).join(F.broadcast(goal.select("b").distinct()), "b")
    ranked = hit.withColumn("r", F.row_number().over(Window.partitionBy("b").orderBy("id")).cast("long"))
    return sorted({r.id for r in ranked.join(F.broadcast(goal), ["b", "r"]).select("id").collect()})


SKETCHES = ("percentile_approx", "approx_quantile", "kll")


def partition_builtin(postings: DataFrame, parts: int, accuracy: int = 10_000, how: str = "percentile_approx") -> list[int]:
    """Bounds from one of Spark's own quantile sketches."""
    if parts <= 1:
        return []
    shares = [i / parts for i in range(1, parts)]
    if how == "approx_quantile":
        found = postings.approxQuantile("id", shares, 1 / accuracy)
    elif how == "kll":
        sketch = F.kll_sketch_agg_bigint("id", F.lit(800))
        row = postings.where("id is not null").agg(F.count(F.lit(1)).alias("n"), sketch.alias("s")).where("n > 0").select(F.kll_sketch_get_quantile_bigint("s", F.array(*map(F.lit, shares))).alias("q")).first()
        found = row.q if row else []
    else:
        found = postings.agg(F.percentile_approx("id", shares, accuracy)).first()[0]
    return sorted({int(x) for x in found or []})


def part_of(bounds: list[int], column: str = "id") -> Column:
    """The range of an id: a decision tree over the bounds, or an Arrow function where they are many."""
    if len(bounds) > CASE_BOUNDS:
        return part_function(bounds)(F.col(column))

    def tree(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        mid = (low + high) // 2
        return F.when(F.col(column) <= bounds[mid], tree(low, mid)).otherwise(tree(mid + 1, high))

    return tree(0, len(bounds))


def part_function(bounds: list[int]):
    """The range of an id by binary search over the bounds, as an Arrow function."""
    cuts = np.array(bounds, np.int64)

    @F.arrow_udf("int")
    def part(ids: pa.Array) -> pa.Array:
        return pa.array(np.searchsorted(cuts, ids.to_numpy(zero_copy_only=False)).astype(np.int32))

    return part


def slices(runs: DataFrame, bounds: list[int], how: str = "search") -> DataFrame:
    """(part_id, list_id, ids): the part of each run in each range, by searching the bounds or by scanning (`scan`)."""

    def run(batches):
        for batch in batches:
            parts, names, out = [], [], []
            for name, ids in zip(batch.column("list_id").to_pylist(), arrays_of(batch.column("ids")), strict=True):
                if how == "scan":
                    edges = [None, *bounds, None]
                    pieces = [(p, S.filter_scan(ids, a, b)) for p, (a, b) in enumerate(zip(edges, edges[1:], strict=False))]
                else:
                    at = S.locate(ids, bounds)
                    pieces = [(p, ids[at[p] : at[p + 1]]) for p in np.flatnonzero(np.diff(at)).tolist()]
                for p, piece in pieces:
                    if len(piece):
                        parts.append(p)
                        names.append(name)
                        out.append(piece)
            lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, out)]).astype(np.int32)), pa.array(np.concatenate(out) if out else np.zeros(0, np.int64)))
            yield pa.RecordBatch.from_arrays([pa.array(parts, pa.int32()), pa.array(names, pa.string()), lists], ["part_id", "list_id", "ids"])

    return runs.select("list_id", "ids").mapInArrow(run, "part_id int, list_id string, ids array<long>")


def list_summaries(runs: DataFrame, lists: list[str], eps: float) -> dict[str, S.Summary]:
    """One summary for each named list, combined where the runs are and once more on the driver."""

    def run(rows: pa.Table) -> pa.Table:
        return _batch([S.combine(*_summaries_of(rows))], [rows["list_id"][0].as_py()])

    found = summaries(runs.where(F.col("list_id").isin(lists)), eps).groupBy("list_id").applyInArrow(run, "list_id string, " + S.SCHEMA).toArrow()
    empty = S.combine()
    return {x: empty for x in lists} | dict(zip(found["list_id"].to_pylist(), _summaries_of(found), strict=True))
