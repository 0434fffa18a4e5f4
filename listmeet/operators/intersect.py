"""The entry points: intersect lists, many queries at once, and the uses on top of them."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..kernels import KERNELS
from ..sources.postings import predicate_postings
from ..sources.tables import stored
from . import native, ranged

SERIAL_IDS = 50_000
QUERY_ROWS = 300_000  # rows of the tables of queries that are sent to all executors

SET_FORMS = {
    "mask": native.mask,
    "static_order": native.semi_chain,
    "linear_merge": lambda p, x, **o: native.semi_chain(p, x, hint="merge", **o),
    "shuffle_hash": lambda p, x, **o: native.semi_chain(p, x, hint="shuffle_hash", **o),
    "broadcast_hash": native.broadcast_chain,
    "and_tree": native.and_tree,
    "set_intersect": native.set_intersect,
    "bitmaps": native.bitmaps,
    "hash_segments": ranged.hash_segments,
    "quantile_split": ranged.quantile_split,
    "quantile_masks": ranged.quantile_masks,
    "staged_semi": ranged.staged_semi,
    "micro_index": ranged.micro_index,
    "zone_semi": ranged.zone_semi,
}


def choose(sizes: Mapping[str, int], presorted: bool) -> tuple[str, dict]:
    """(method, options): serial for little work, a join for two lists, split orders for sorted lists, counting for others."""
    if sum(sizes.values()) <= SERIAL_IDS:
        return "mask", {}
    if len(sizes) == 2:
        return ("linear_merge" if presorted else "shuffle_hash"), {}
    return ("quantile_split" if presorted else "hash_segments"), {}


def intersect(postings: DataFrame, lists: list[str], method: str = "auto", presorted: bool = True, kernel: bool | None = None, stats: bool = False, **options):
    """Ids that all of `lists` hold: DataFrame(id); with stats a second one of counters by id range.

    method: a name of SET_FORMS, of the counting kernels (always so for the adaptive baselines, for others with
    kernel=True), `sort_then_<kernel>`, or auto. Null ids are dropped; a posting may be repeated and counts once; a
    name without ids is an empty list; no list is an error.
    """
    if not lists:
        raise ValueError("an intersection needs at least one list")
    lists = list(dict.fromkeys(lists))
    if method == "auto":
        method, options = choose(native.lengths(postings, lists), presorted)
    if method.startswith("sort_then_"):
        ids, counters, _ = ranged.sort_then(postings, lists, method.removeprefix("sort_then_"), **options)
        return (ids, counters) if stats else ids
    if stats or kernel or method not in SET_FORMS:
        if method not in KERNELS:
            raise ValueError(f"no such method: {method}")
        ids, counters, _ = ranged.kernel_plan(postings, lists, method, presorted, **options)
        return (ids, counters) if stats else ids
    if len(lists) == 1:
        return native.one_list(postings, lists[0]).distinct()
    return SET_FORMS[method](postings, lists, **options)


def intersect_many(postings: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, id) for queries (qid, list_id): two scans for all.

    Only the ids of each query's shortest list are carried on. They are looked up in the query's other lists by an
    equi-join on (list, id), so that a list which is in every query is no hot key; an id that all of them have stays.
    """
    wanted = stored(queries.select("qid", "list_id").distinct())
    named = wanted.select("list_id").distinct()
    used = postings.where("id is not null").join(_small(named), "list_id", "left_semi").select("list_id", "id").distinct()
    n = used.groupBy("list_id").agg(F.count(F.lit(1)).alias("n"))
    # a list without ids is missing here, and a query with one has no result
    sized = wanted.join(_small(stored(n)), "list_id")
    plan = sized.groupBy("qid").agg(F.count(F.lit(1)).alias("k"), F.min_by("list_id", F.struct("n", "list_id")).alias("own"))
    plan = stored(plan.join(wanted.groupBy("qid").agg(F.count(F.lit(1)).alias("all")), "qid").where("k = all").select("qid", "own", (F.col("k") - 1).alias("others")))
    first = used.join(_small(plan.withColumnRenamed("own", "list_id")), "list_id").select("qid", "id", "others")
    rest = wanted.join(plan.select("qid", "own"), "qid").where("list_id <> own").select("qid", "list_id")
    asked = first.where("others > 0").join(_small(rest), "qid").select("qid", "id", "others", "list_id")
    hits = asked.join(used, ["list_id", "id"], "left_semi").groupBy("qid", "id").agg(F.count(F.lit(1)).alias("n"), F.first("others").alias("others"))
    return hits.where("n = others").select("qid", "id").union(first.where("others = 0").select("qid", "id"))


def _small(side: DataFrame) -> DataFrame:
    """A table of queries or lists, for all executors while it is counted to be small."""
    return F.broadcast(side) if side.count() <= QUERY_ROWS else side


def conjunctive_select(df: DataFrame, key: str, predicates: Mapping[str, Column | str], method: str = "mask") -> DataFrame:
    """Rows whose key meets every predicate, by intersecting the predicates' lists and fetching the rows."""
    ids = intersect(predicate_postings(df, key, predicates), list(predicates), method)
    return df.join(ids, df[key] == ids["id"], "left_semi")


def search(scored: DataFrame, terms: list[str], attributes: DataFrame | None = None, top: int | None = None, method: str = "mask") -> DataFrame:
    """(id, score) of documents with all terms, and in all lists of `attributes`; score is the sum of the terms' tf."""
    postings = scored.select("list_id", "id")
    names = list(terms)
    if attributes is not None:
        postings = postings.union(attributes.select("list_id", "id"))
        names += [r.list_id for r in attributes.select("list_id").distinct().collect()]
    ids = intersect(postings, names, method)
    hits = scored.where(F.col("list_id").isin(terms)).join(ids, "id", "left_semi")
    out = hits.groupBy("id").agg(F.sum("tf").cast("long").alias("score"))
    return out.orderBy(F.desc("score"), "id").limit(top) if top else out
