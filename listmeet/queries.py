"""Registered queries: every method on the natural workloads, the experiments, measures and the operators around them.

Each comes with DuckDB SQL for the same rows where SQL can express it.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import metrics
from .functions import summary as S
from .kernels import KERNELS
from .operators import native, ranged
from .operators.index import PostingIndex
from .operators.intersect import SET_FORMS, conjunctive_select, intersect, intersect_many, search
from .plans import partition as part
from .plans.workloads import LOG_SQL, STOP_WORDS, WORDS_SQL, WORKLOADS, event_types, query_log, query_log_sql
from .sources import postings as P
from .sources.tables import id_range, read_text, shared_dir, stored, table, write_bucketed, write_postings
from .streaming import windows as st

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


# Methods. Adaptive baselines exist as kernels; methods with a set form run as such, and once more as a kernel.
METHODS = {
    "micro_index": {"method": "micro_index"}, "micro_index_kernel": {"method": "micro_index", "kernel": True},
    "quantile_split": {"method": "quantile_split"}, "quantile_split_kernel": {"method": "quantile_split", "kernel": True}, "staged_semi": {"method": "staged_semi"}, "quantile_masks": {"method": "quantile_masks"}, "zone_semi": {"method": "zone_semi"},
    "hash_segments": {"method": "hash_segments", "presorted": False}, "hash_segments_kernel": {"method": "hash_segments", "kernel": True, "presorted": False},
    "small_adaptive": {"method": "small_adaptive"}, "prob_probe": {"method": "prob_probe"}, "round_robin": {"method": "round_robin"},
    "linear_merge": {"method": "linear_merge"}, "linear_merge_kernel": {"method": "linear_merge", "kernel": True},
    "static_order": {"method": "static_order"}, "static_order_kernel": {"method": "static_order", "kernel": True},
    "and_tree": {"method": "and_tree"}, "and_tree_bushy": {"method": "and_tree", "shape": "bushy"},
    "sort_split": {"method": "sort_then_quantile_split"}, "sort_micro": {"method": "sort_then_micro_index"}, "mask": {"method": "mask"},
    "shuffle_hash": {"method": "shuffle_hash"}, "broadcast_hash": {"method": "broadcast_hash"}, "set_intersect": {"method": "set_intersect"}, "auto": {"method": "auto"},
}
METHOD_WORKLOADS = ("w_orders_conj4", "w_li_flags6", "w_text_top4", "w_anticorr_k16_s10")


def _run(workload: str, **how) -> Query:
    return lambda s, d: intersect(WORKLOADS[workload].postings(s, d), WORKLOADS[workload].lists, **how)


for _w, _workload in WORKLOADS.items():
    query(_w, _workload.sql())(_run(_w, method="quantile_split" if _w.startswith("w_uniform_k16") else "mask"))
for _w in METHOD_WORKLOADS:
    for _m, _how in METHODS.items():
        query(f"{_w}__{_m}", WORKLOADS[_w].sql())(_run(_w, **_how))
for _k in (2, 4, 8, 16):
    _w = f"w_uniform_k{_k}_s10"
    query(f"w_unsorted_k{_k}", WORKLOADS[_w].sql())(_run(_w, method="hash_segments", presorted=False, run_len=4_096, parts=8))
    query(f"w_unsorted_text_k{_k}", WORKLOADS[f"w_text_top{_k}"].sql())(_run(f"w_text_top{_k}", method="hash_segments", presorted=False, run_len=512, parts=8))
query("w_uniform_k16_p8", WORKLOADS["w_uniform_k16_s10"].sql())(_run("w_uniform_k16_s10", method="quantile_split", kernel=True, parts=8))
query("w_serial_k8", WORKLOADS["w_uniform_k8_s10"].sql())(_run("w_uniform_k8_s10", method="small_adaptive", parts=1))
query("w_multi_phase", WORKLOADS["w_uniform_k8_s10"].sql())(
    lambda s, d: intersect(WORKLOADS["w_uniform_k8_s10"].postings(s, d), WORKLOADS["w_uniform_k8_s10"].lists, "hash_segments", False, run_len=512, budget_items=2_000, fan_in=4, parts=8)
)
query("w_locate_by_scan", WORKLOADS["w_uniform_k8_s10"].sql())(_run("w_uniform_k8_s10", method="hash_segments", kernel=True, presorted=False, locate="scan", build="first", parts=8))


# more ranges than one summary cuts
query("w_many_ranges", WORKLOADS["w_uniform_k8_s10"].sql())(_run("w_uniform_k8_s10", method="quantile_split", parts=1_000))


@query("w_large_k4", "WITH u AS (SELECT range AS id FROM range((SELECT 10 * count(*) FROM orders))) SELECT id FROM u WHERE id % 2 = 0 AND id % 3 = 0 AND id % 5 < 4 AND id % 7 < 6")
def _large(s: SparkSession, d: str) -> DataFrame:
    rows = id_range(s, 10 * table(s, d, "orders").count())
    return intersect(P.predicate_postings(rows, "id", {"a": "id % 2 = 0", "b": "id % 3 = 0", "c": "id % 5 < 4", "d": "id % 7 < 6"}), list("abcd"), "quantile_split")


@query("w_events_users5", "SELECT user_id AS id FROM events WHERE user_id IS NOT NULL GROUP BY user_id HAVING count(DISTINCT event_type) = (SELECT count(DISTINCT event_type) FROM events)")
def _events(s: SparkSession, d: str) -> DataFrame:
    return intersect(P.column_postings(table(s, d, "events"), "user_id", "event_type"), event_types(s, d), "mask")


for _k in range(2, 7):
    query(f"w_text_log_k{_k}", LOG_SQL + query_log_sql(_k))(lambda s, d, k=_k: intersect_many(P.term_postings(table(s, d, "documents"), "doc_id"), query_log(s, d, k)))


@query("w_text_log_all", LOG_SQL + " UNION ALL ".join(query_log_sql(k, 1000 * k) for k in range(2, 7)))
def _log_all(s: SparkSession, d: str) -> DataFrame:
    logs = [query_log(s, d, k).withColumn("qid", F.col("qid") + 1000 * k) for k in range(2, 7)]
    whole = logs[0]
    for more in logs[1:]:
        whole = whole.union(more)
    return intersect_many(P.term_postings(table(s, d, "documents"), "doc_id"), whole)


def _sweep(option: str, values: list, method: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        w = WORKLOADS["w_text_top3"]
        rows = stored(w.postings(s, d))
        out = None
        for v in values:
            ids = intersect(rows, w.lists, method, kernel=True, **{option: v}).withColumn("threshold", F.lit(v).cast("long"))
            out = ids if out is None else out.union(ids)
        return out

    return run


_TOP3 = WORKLOADS["w_text_top3"].sql()
for _name, _option, _method in (("w_tqb_sweep", "t_qb", "quantile_split"), ("w_tdp_sweep", "t_dp", "micro_index")):
    query(_name, f"SELECT id, CAST(t AS BIGINT) AS threshold FROM ({_TOP3}), (SELECT unnest([4, 64, 1024]) AS t)")(_sweep(_option, [4, 64, 1024], _method))


# Measures
def _measure(workload: str, f: Callable, *more) -> Query:
    return lambda s, d: f(WORKLOADS[workload].postings(s, d), WORKLOADS[workload].lists, *more)


for _w in METHOD_WORKLOADS:
    _rows, _k = WORKLOADS[_w].rows_sql, len(WORKLOADS[_w].lists)
    _sizes = f"WITH p AS (SELECT DISTINCT list_id, id FROM ({_rows}) WHERE id IS NOT NULL), n AS (SELECT list_id, count(*) AS n FROM p GROUP BY list_id)"
    query(f"m_list_sizes__{_w}", f"{_sizes} SELECT list_id, n FROM n")(_measure(_w, metrics.list_sizes))
    query(f"m_run_counts__{_w}", f"{_sizes} SELECT list_id, CAST(ceil(n / 512.0) AS BIGINT) AS runs FROM n")(_measure(_w, metrics.run_counts, 512))
    query(f"m_build_probe_rows__{_w}", f"{_sizes} SELECT min(n) AS build, CAST(sum(n) - min(n) AS BIGINT) AS probe FROM n")(_measure(_w, metrics.build_probe_rows))
    query(
        f"m_selectivity__{_w}",
        f"{_sizes}, r AS (SELECT count(*) AS result FROM (SELECT id FROM p GROUP BY id HAVING count(*) = {_k})) SELECT result, (SELECT min(n) FROM n) AS shortest, round(result / (SELECT min(n) FROM n), 6) AS selectivity FROM r",
    )(_measure(_w, metrics.selectivity))
    _names = ", ".join(f"('{x}', {i})" for i, x in enumerate(WORKLOADS[_w].lists))
    query(
        f"m_fixed_order_probes__{_w}",
        f"""{_sizes}, o AS (SELECT list_id, row_number() OVER (ORDER BY n.n, names.i) - 1 AS stage FROM n JOIN (VALUES {_names}) names(list_id, i) USING (list_id)),
m AS (SELECT id, list(stage ORDER BY stage) AS stages FROM p JOIN o USING (list_id) GROUP BY id)
SELECT CAST(coalesce(sum(least({_k - 1}, len(list_filter(range(1, len(stages) + 1), lambda i: stages[i] = i - 1)))), 0) AS BIGINT) AS probes FROM m WHERE stages[1] = 0""",
    )(_measure(_w, metrics.fixed_order_probes))


@query("m_partition_exact", f"""WITH p AS ({WORKLOADS["w_uniform_k8_s10"].rows_sql}), r AS (SELECT id, row_number() OVER (ORDER BY id) AS r, count(*) OVER () AS n FROM p)
SELECT DISTINCT id AS bound FROM r, range(1, 8) i(i) WHERE r = (i.i * n + 7) // 8""")
def _exact(s: SparkSession, d: str) -> DataFrame:
    found = part.partition_exact(WORKLOADS["w_uniform_k8_s10"].postings(s, d), 8)
    return s.createDataFrame([(b,) for b in found], "bound long")


@query("m_union_size", f"WITH p AS ({WORKLOADS['w_uniform_k8_s10'].rows_sql}) SELECT count(DISTINCT id) AS n_union, count(*) AS n_postings FROM p")
def _union_size(s: SparkSession, d: str) -> DataFrame:
    return WORKLOADS["w_uniform_k8_s10"].postings(s, d).agg(F.count_distinct("id").alias("n_union"), F.count(F.lit(1)).alias("n_postings"))


def _balance(how: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        w = WORKLOADS["w_text_top4"]
        rows = stored(w.postings(s, d))
        if how == "exact":
            bounds = part.partition_exact(rows, 8)
        elif how in part.SKETCHES:
            bounds = part.partition_builtin(rows, 8, how=how)
        else:
            make = part.partition_sorted if how == "sorted" else part.partition_unsorted
            bounds = make(rows, 8, 0.01).bounds
        return metrics.load_disparity(ranged.load(rows, w.lists, bounds)).withColumn("how", F.lit(how))

    return run


for _how in ("sorted", "unsorted", "exact", *part.SKETCHES):
    query(f"m_load_disparity__{_how}")(_balance(_how))


@query("m_rank_error")
def _rank_error(s: SparkSession, d: str) -> DataFrame:
    """Asked and true ranks of the summary's answers over all postings of a workload."""
    rows = stored(WORKLOADS["w_uniform_k8_s10"].postings(s, d))
    found = part.partition_unsorted(rows, 8, 0.01, run_len=2_048)
    asked = [S._ceil(i * found.total / 64) for i in range(1, 65)]
    pairs = s.createDataFrame([(r, S.query_rank(found.summary, r)) for r in asked], "asked long, id long")
    counts = rows.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    below = pairs.join(counts, counts.id <= pairs.id).groupBy("asked", pairs.id).agg(F.sum("n").alias("true_rank"))
    return below.select("asked", "id", "true_rank", F.round(F.abs(F.col("true_rank") - F.col("asked")) / F.lit(found.total), 6).alias("error"))


@query("m_split_probes")
def _split_probes(s: SparkSession, d: str) -> DataFrame:
    """Probes of per-leaf orders, and of one order, on lopsided lists."""
    w = WORKLOADS["w_anticorr_k16_s10"]
    rows = stored(w.postings(s, d))
    masks, leaves = ranged.leaf_masks(rows, w.lists, parts=1)
    fixed = metrics.fixed_order_probes(rows, w.lists).withColumnRenamed("probes", "fixed_probes")
    return ranged.probes_of(masks, len(w.lists)).withColumn("leaves", F.lit(len(leaves))).join(F.broadcast(fixed), F.lit(True))


@query("m_kernel_counters")
def _counters(s: SparkSession, d: str) -> DataFrame:
    """Counters of every kernel on the lopsided lists."""
    w = WORKLOADS["w_anticorr_k16_s10"]
    rows = stored(w.postings(s, d))
    out = None
    for m in KERNELS:
        c = intersect(rows, w.lists, m, stats=True, parts=1)[1].drop("part_id").groupBy("method").sum()
        out = c if out is None else out.union(c)
    return out.toDF(*[c.removeprefix("sum(").removesuffix(")") for c in out.columns])


# Operators around them
_TERMS = f"SELECT DISTINCT list_id, id FROM (SELECT {WORDS_SQL} AS list_id, doc_id AS id FROM documents) WHERE list_id <> ''"
_P4 = f"({WORKLOADS['w_text_top4'].rows_sql})"
_FOUR = WORKLOADS["w_text_top4"]
_THE = "SELECT id FROM p WHERE list_id = 'the'"


def _docs(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents")


query("build_text", _TERMS)(lambda s, d: P.term_postings(_docs(s, d), "doc_id"))
query("build_df_table", f"SELECT list_id, count(*) AS df FROM ({_TERMS}) GROUP BY list_id")(lambda s, d: P.list_lengths(P.term_postings(_docs(s, d), "doc_id")).withColumnRenamed("n", "df"))
query("build_rid", "SELECT DISTINCT o_orderpriority AS list_id, o_orderkey AS id FROM orders")(lambda s, d: P.column_postings(table(s, d, "orders"), "o_orderkey", "o_orderpriority"))
query("build_scored", f"SELECT list_id, id, count(*) AS tf FROM (SELECT {WORDS_SQL} AS list_id, doc_id AS id FROM documents) WHERE list_id <> '' GROUP BY list_id, id")(
    lambda s, d: P.scored_postings(_docs(s, d), "doc_id")
)
query("build_packed", f"SELECT list_id, CAST(list_sum(ids) AS BIGINT) AS total, ids[1] AS low, len(ids) AS n FROM (SELECT list_id, list(id ORDER BY id) AS ids FROM {_P4} GROUP BY list_id)")(
    lambda s, d: P.packed(_FOUR.postings(s, d)).select("list_id", F.aggregate("ids", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.element_at("ids", 1).alias("low"), "n")
)
for _t, _key, _text in (("benchmark", "item_id", "text"), ("conversations", "conv_id", "text"), ("pages", "page_id", "html")):
    query(f"build_{_t}", f"SELECT list_id, count(*) AS df FROM (SELECT DISTINCT unnest(regexp_split_to_array(lower({_text}), '[^\\p{{L}}\\p{{N}}]+')) AS list_id, {_key} AS id FROM {_t}) WHERE list_id <> '' GROUP BY list_id")(
        lambda s, d, t=_t, key=_key, text=_text: P.list_lengths(P.term_postings(table(s, d, t), key, text)).withColumnRenamed("n", "df")
    )
query("scan_postings", f"SELECT list_id, id FROM {_P4}")(lambda s, d: _stored_postings(s, _FOUR.postings(s, d)))
query("scan_blocks", f"SELECT list_id, id FROM {_P4}")(lambda s, d: stored(part.build_blocks(_FOUR.postings(s, d), 64)).select("list_id", F.explode("ids").alias("id")))
query("scan_zones", f"SELECT list_id, CAST(sum(n) AS BIGINT) AS n, min(id) AS low, max(id) AS high FROM (SELECT list_id, id, 1 AS n FROM {_P4}) GROUP BY list_id")(
    lambda s, d: part.zones(part.build_blocks(_FOUR.postings(s, d), 64)).groupBy("list_id").agg(F.sum("n").alias("n"), F.min("lo").alias("low"), F.max("hi").alias("high"))
)


def _path(s: SparkSession) -> str:
    return f"{shared_dir(s)}/{uuid.uuid4().hex}"


def _stored_postings(s: SparkSession, rows: DataFrame) -> DataFrame:
    path = _path(s)
    write_postings(rows, path)
    return s.read.parquet(path)


def _roundtrip(kind: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        path = _path(s)
        _FOUR.postings(s, d).write.option("header", True).format(kind).save(path)
        return read_text(s, path, kind, "list_id string, id long")

    return run


for _kind in ("csv", "json", "orc", "parquet"):
    query(f"sink_roundtrip_{_kind}", f"SELECT list_id, id FROM {_P4}")(_roundtrip(_kind))


@query("sink_bucketed_join", _FOUR.sql())
def _bucketed(s: SparkSession, d: str) -> DataFrame:
    name = "postings_" + uuid.uuid4().hex
    write_bucketed(_FOUR.postings(s, d), name)
    found = stored(native.semi_chain(s.table(name), _FOUR.lists))
    s.sql(f"DROP TABLE {name}")
    return found


for _name, _where in {
    "f_eq": "o_orderstatus = 'F'", "f_in": "o_orderpriority IN ('1-URGENT', '2-HIGH')", "f_range": "o_totalprice BETWEEN 1000 AND 50000", "f_like": "o_orderpriority LIKE '%H'", "f_null": "o_custkey IS NOT NULL",
}.items():
    query(_name, f"SELECT o_orderkey AS id FROM orders WHERE {_where}")(lambda s, d, w=_where: table(s, d, "orders").where(w).select(F.col("o_orderkey").alias("id")))
query("f_json", "SELECT event_id AS id FROM events WHERE CAST(json_extract_string(props, '$.k') AS BIGINT) < 50")(
    lambda s, d: table(s, d, "events").where(F.get_json_object("props", "$.k").cast("long") < 50).select(F.col("event_id").alias("id"))
)

query("j_bhj", _FOUR.sql())(lambda s, d: native.broadcast_chain(_FOUR.postings(s, d), _FOUR.lists))
for _name, _hint in (("j_semi_chain", None), ("j_shj", "shuffle_hash"), ("j_smj", "merge")):
    query(_name, _FOUR.sql())(lambda s, d, h=_hint: native.semi_chain(_FOUR.postings(s, d), _FOUR.lists, hint=h))
query("j_anti", f"WITH p AS {_P4} {_THE} EXCEPT SELECT id FROM p WHERE list_id = 'of'")(
    lambda s, d: native.one_list(_FOUR.postings(s, d), "the").join(native.one_list(_FOUR.postings(s, d), "of"), "id", "left_anti")
)
query("j_fetch", f"SELECT doc_id, lang, source FROM documents WHERE doc_id IN ({_FOUR.sql()})")(
    lambda s, d: _docs(s, d).select("doc_id", "lang", "source").join(intersect(_FOUR.postings(s, d), _FOUR.lists, "mask"), F.col("doc_id") == F.col("id"), "left_semi")
)
query("j_asof", """SELECT a.event_id, max(b.ts_s) AS last_purchase FROM (SELECT event_id, user_id, CAST(floor(epoch(ts)) AS BIGINT) AS ts_s FROM events WHERE event_type = 'click') a
  LEFT JOIN (SELECT user_id, CAST(floor(epoch(ts)) AS BIGINT) AS ts_s FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND b.ts_s <= a.ts_s GROUP BY a.event_id""")(
    lambda s, d: _as_of(table(s, d, "events"))
)


def _as_of(events: DataFrame) -> DataFrame:
    """The latest purchase up to each click, by one window over both."""
    rows = events.where("event_type in ('click', 'purchase')").withColumn("s", F.unix_seconds(F.col("ts").cast("timestamp")))
    upto = Window.partitionBy("user_id").orderBy("s").rangeBetween(Window.unboundedPreceding, 0)
    bought = F.max(F.when(F.col("event_type") == "purchase", F.col("s"))).over(upto)
    return rows.withColumn("last_purchase", bought).where("event_type = 'click'").select("event_id", "last_purchase")


# A zone holds ids of one hundred only, so a point or a zone can meet zones of its own hundred alone: an equi-join with a range test.
def _zone_rows(s: SparkSession, d: str, name: str) -> DataFrame:
    ids = native.one_list(_FOUR.postings(s, d), name).withColumn("b", F.floor(F.col("id") / 100))
    return ids.groupBy("b").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.count(F.lit(1)).alias("n"))


_ZONES = "SELECT id // 100 AS b, min(id) AS lo, max(id) AS hi, count(*) AS n FROM p WHERE list_id = '{}' GROUP BY id // 100"
query("j_range_zone", f"WITH p AS {_P4}, z AS ({_ZONES.format('of')}) SELECT p.id, z.b FROM p JOIN z ON p.id BETWEEN z.lo AND z.hi WHERE p.list_id = 'the'")(
    lambda s, d: native.one_list(_FOUR.postings(s, d), "the").withColumn("b", F.floor(F.col("id") / 100)).join(_zone_rows(s, d, "of"), "b").where("id BETWEEN lo AND hi").select("id", "b")
)
query("j_overlap", f"WITH p AS {_P4}, x AS ({_ZONES.format('the')}), y AS ({_ZONES.format('of')}) SELECT x.b AS b1, y.b AS b2 FROM x JOIN y ON x.lo <= y.hi AND y.lo <= x.hi")(
    lambda s, d: _zone_rows(s, d, "the").alias("x").join(_zone_rows(s, d, "of").alias("y"), F.expr("x.b = y.b AND x.lo <= y.hi AND y.lo <= x.hi")).select(F.col("x.b").alias("b1"), F.col("y.b").alias("b2"))
)

query("a_count_k", _FOUR.sql())(lambda s, d: _FOUR.postings(s, d).groupBy("id").agg(F.count(F.lit(1)).alias("n")).where("n = 4").select("id"))
query("a_bitor_k", _FOUR.sql())(lambda s, d: native.mask(_FOUR.postings(s, d), _FOUR.lists))
query("a_distinct", f"SELECT count(DISTINCT id) AS n, count(DISTINCT list_id) AS k FROM {_P4}")(lambda s, d: _FOUR.postings(s, d).agg(F.count_distinct("id").alias("n"), F.count_distinct("list_id").alias("k")))
_HITS = f"SELECT lang, source FROM documents WHERE doc_id IN ({_FOUR.sql()})"


def _hits(s: SparkSession, d: str) -> DataFrame:
    return _docs(s, d).join(intersect(_FOUR.postings(s, d), _FOUR.lists, "mask"), F.col("doc_id") == F.col("id"), "left_semi")


query("a_cube", f"SELECT lang, source, count(*) AS n FROM ({_HITS}) GROUP BY CUBE (lang, source)")(lambda s, d: _hits(s, d).cube("lang", "source").agg(F.count(F.lit(1)).alias("n")))
query("a_rollup", f"SELECT lang, source, count(*) AS n FROM ({_HITS}) GROUP BY ROLLUP (lang, source)")(lambda s, d: _hits(s, d).rollup("lang", "source").agg(F.count(F.lit(1)).alias("n")))
query("a_gsets", f"SELECT lang, source, count(*) AS n FROM ({_HITS}) GROUP BY GROUPING SETS ((lang), (source))")(
    lambda s, d: _hits(s, d).groupingSets([[F.col("lang")], [F.col("source")]], "lang", "source").agg(F.count(F.lit(1)).alias("n"))
)
query("a_percentile", f"SELECT list_id, round(quantile_cont(id, 0.25), 6) AS q1, round(quantile_cont(id, 0.5), 6) AS q2 FROM {_P4} GROUP BY list_id")(
    lambda s, d: _FOUR.postings(s, d).groupBy("list_id").agg(F.round(F.percentile("id", 0.25), 6).alias("q1"), F.round(F.percentile("id", 0.5), 6).alias("q2"))
)


@query("a_sketches")
def _sketches(s: SparkSession, d: str) -> DataFrame:
    """Distinct counts by sketch beside the exact one."""
    rows = P.term_postings(_docs(s, d), "doc_id")
    hll = F.hll_sketch_estimate(F.hll_sketch_agg("list_id"))
    return rows.agg(F.count_distinct("list_id").alias("exact"), F.approx_count_distinct("list_id", 0.02).alias("approx"), hll.alias("hll"))


def _by_list():
    return Window.partitionBy("list_id").orderBy("id")


for _name, _expr, _sql in (
    ("win_pos", lambda w: F.row_number().over(w).cast("long"), "row_number() OVER w"), ("win_gap", lambda w: F.col("id") - F.lag("id").over(w), "id - lag(id) OVER w"), ("win_succ", lambda w: F.lead("id").over(w), "lead(id) OVER w"),
    ("win_ntile", lambda w: F.ntile(8).over(w).cast("long"), "ntile(8) OVER w"),
    ("win_density", lambda w: F.count(F.lit(1)).over(w.rangeBetween(-50, 50)), "count(*) OVER (PARTITION BY list_id ORDER BY id RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING)"),
    ("win_running", lambda w: F.sum("id").over(w.rowsBetween(-3, 0)), "CAST(sum(id) OVER (PARTITION BY list_id ORDER BY id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS BIGINT)"),
):
    query(_name, f"SELECT list_id, id, {_sql} AS x FROM {_P4} WINDOW w AS (PARTITION BY list_id ORDER BY id)")(lambda s, d, e=_expr: _FOUR.postings(s, d).select("list_id", "id", e(_by_list()).alias("x")))
query("win_rank", """SELECT list_id, id, tf, rank() OVER w AS r, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd
FROM (SELECT list_id, id, count(*) AS tf FROM (SELECT """ + WORDS_SQL + """ AS list_id, doc_id AS id FROM documents) WHERE list_id IN ('the', 'of') GROUP BY list_id, id) WINDOW w AS (PARTITION BY list_id ORDER BY tf DESC)""")(
    lambda s, d: _ranks(P.scored_postings(_docs(s, d), "doc_id").where("list_id in ('the', 'of')"))
)


def _ranks(rows: DataFrame) -> DataFrame:
    w = Window.partitionBy("list_id").orderBy(F.desc("tf"))
    return rows.select("list_id", "id", "tf", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


_SCORES = f"SELECT id, CAST(sum(tf) AS BIGINT) AS score FROM (SELECT list_id, id, count(*) AS tf FROM (SELECT {WORDS_SQL} AS list_id, doc_id AS id FROM documents) WHERE list_id IN ('the', 'of', 'and', 'to') GROUP BY list_id, id) GROUP BY id HAVING count(*) = 4"
query("s_topk_score", f"{_SCORES} ORDER BY score DESC, id LIMIT 10")(lambda s, d: search(P.scored_postings(_docs(s, d), "doc_id"), STOP_WORDS[:4], top=10))
query("app_search", _SCORES)(lambda s, d: search(P.scored_postings(_docs(s, d), "doc_id"), STOP_WORDS[:4]))
query("app_search_attributes", f"SELECT * FROM ({_SCORES}) WHERE id IN (SELECT doc_id FROM labels WHERE quality = 1)")(
    lambda s, d: search(P.scored_postings(_docs(s, d), "doc_id"), STOP_WORDS[:4], P.predicate_postings(table(s, d, "labels"), "doc_id", {"good": "quality = 1"}))
)
query("app_conjunctive_select", "SELECT p_partkey, p_brand, p_size FROM part WHERE p_type = 'PROMO' AND p_size <= 25 AND p_brand IN ('Brand#1', 'Brand#2', 'Brand#3')")(
    lambda s, d: conjunctive_select(table(s, d, "part"), "p_partkey", {"a": "p_type = 'PROMO'", "b": "p_size <= 25", "c": "p_brand IN ('Brand#1', 'Brand#2', 'Brand#3')"}).select("p_partkey", "p_brand", "p_size")
)
query("s_shortest_lists", f"SELECT list_id, count(*) AS n FROM {_P4} GROUP BY list_id ORDER BY n, list_id LIMIT 2")(lambda s, d: P.list_lengths(_FOUR.postings(s, d)).orderBy("n", "list_id").limit(2))
query("s_group_topk", f"SELECT list_id, id FROM {_P4} QUALIFY row_number() OVER (PARTITION BY list_id ORDER BY id DESC) <= 5")(
    lambda s, d: _FOUR.postings(s, d).withColumn("r", F.row_number().over(Window.partitionBy("list_id").orderBy(F.desc("id")))).where("r <= 5").select("list_id", "id")
)
query("s_sorted", f"SELECT list_id, id FROM {_P4} ORDER BY list_id, id")(lambda s, d: _FOUR.postings(s, d).orderBy("list_id", "id"))

query("set_intersect_k", _FOUR.sql())(lambda s, d: native.set_intersect(_FOUR.postings(s, d), _FOUR.lists))
query("set_union_k", f"SELECT DISTINCT id FROM {_P4}")(lambda s, d: _FOUR.postings(s, d).select("id").distinct())
query("set_except", f"WITH p AS {_P4} {_THE} EXCEPT SELECT id FROM p WHERE list_id = 'to'")(lambda s, d: native.one_list(_FOUR.postings(s, d), "the").subtract(native.one_list(_FOUR.postings(s, d), "to")))
_KEYS = "SELECT l_partkey AS id FROM lineitem WHERE l_returnflag = "


def _flagged(s: SparkSession, d: str, flag: str) -> DataFrame:
    return table(s, d, "lineitem").where(F.col("l_returnflag") == flag).select(F.col("l_partkey").alias("id"))


query("set_intersect_all", f"{_KEYS}'A' INTERSECT ALL {_KEYS}'R'")(lambda s, d: _flagged(s, d, "A").intersectAll(_flagged(s, d, "R")))
query("set_except_all", f"{_KEYS}'A' EXCEPT ALL {_KEYS}'R'")(lambda s, d: _flagged(s, d, "A").exceptAll(_flagged(s, d, "R")))
query("set_t_of_k", f"SELECT id, count(*) AS n_lists FROM {_P4} GROUP BY id HAVING count(*) >= 3")(lambda s, d: native.at_least(_FOUR.postings(s, d), _FOUR.lists, 3))
query("set_symdiff", f"SELECT id FROM {_P4} GROUP BY id HAVING count(*) % 2 = 1")(lambda s, d: native.at_least(_FOUR.postings(s, d), _FOUR.lists, 1).where("n_lists % 2 = 1").select("id"))


def _arrays(s: SparkSession, d: str) -> DataFrame:
    """One row: the packed ids of the four lists, by name."""
    rows = P.packed(_FOUR.postings(s, d))
    return rows.agg(F.map_from_entries(F.collect_list(F.struct("list_id", "ids"))).alias("m"))


@query("arr_intersect_fold", _FOUR.sql())
def _fold(s: SparkSession, d: str) -> DataFrame:
    first, *rest = [F.col("m")[x] for x in _FOUR.lists]
    both = first
    for x in rest:
        both = F.array_intersect(both, x)
    return _arrays(s, d).select(F.explode(both).alias("id"))


query("arr_overlap", "SELECT doc_id AS id FROM documents WHERE list_has_any(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+'), ['idiot', 'loser'])")(
    lambda s, d: _docs(s, d).where(F.arrays_overlap(P.tokens(F.col("text")), F.array(F.lit("idiot"), F.lit("loser")))).select(F.col("doc_id").alias("id"))
)
query("arr_gap_encode", f"SELECT list_id, id - coalesce(lag(id) OVER (PARTITION BY list_id ORDER BY id), 0) AS gap FROM {_P4}")(
    lambda s, d: P.packed(_FOUR.postings(s, d)).select("list_id", F.explode(F.transform("ids", lambda x, i: x - F.when(i > 0, F.element_at("ids", F.when(i > 0, i).otherwise(1))).otherwise(0))).alias("gap"))
)
query("map_term_tf", f"SELECT doc_id, CAST(len(list_filter(regexp_split_to_array(lower(text), '[^\\p{{L}}\\p{{N}}]+'), lambda w: w = 'the')) AS BIGINT) AS tf FROM documents WHERE text IS NOT NULL")(
    lambda s, d: _docs(s, d).where("text is not null").select("doc_id", F.size(F.filter(P.tokens(F.col("text")), lambda w: w == "the")).cast("long").alias("tf"))
)
query("fn_tokens", "SELECT doc_id, CAST(len(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+'), lambda w: w <> '')) AS BIGINT) AS n FROM documents WHERE text IS NOT NULL")(
    lambda s, d: _docs(s, d).where("text is not null").select("doc_id", F.size(P.tokens(F.col("text"))).cast("long").alias("n"))
)
query("fn_dates", "SELECT o_orderkey AS id, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(month(o_orderdate) AS BIGINT) AS m FROM orders")(
    lambda s, d: table(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"))
)
query("fn_hash", "SELECT o_orderkey AS id, (o_orderkey * 25173 + 13849) % 65537 AS h, CAST(ceil(log2(o_orderkey + 2)) AS BIGINT) AS bits FROM orders")(
    lambda s, d: table(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.pmod(F.col("o_orderkey") * 25173 + 13849, F.lit(65537)).cast("long").alias("h"), F.ceil(F.log2(F.col("o_orderkey") + 2)).cast("long").alias("bits"))
)
query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k")))
query("bm_intersect_k", _FOUR.sql())(lambda s, d: native.bitmaps(_FOUR.postings(s, d), _FOUR.lists))
query("bm_build_count", f"SELECT list_id, count(*) AS n FROM {_P4} GROUP BY list_id")(
    lambda s, d: _FOUR.postings(s, d).groupBy("list_id", F.bitmap_bucket_number("id").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("bits")).groupBy("list_id").agg(F.sum(F.bitmap_count("bits")).alias("n"))
)
query("u_part_of", f"SELECT id, CAST(CASE WHEN id <= 100 THEN 0 WHEN id <= 200 THEN 1 WHEN id <= 500 THEN 2 ELSE 3 END AS BIGINT) AS part_id FROM {_P4}")(
    lambda s, d: _FOUR.postings(s, d).select("id", part.part_function([100, 200, 500])("id").cast("long").alias("part_id"))
)
query("u_part_expression", f"SELECT id, CAST(CASE WHEN id <= 100 THEN 0 WHEN id <= 200 THEN 1 WHEN id <= 500 THEN 2 ELSE 3 END AS BIGINT) AS part_id FROM {_P4}")(
    lambda s, d: _FOUR.postings(s, d).select("id", part.part_of([100, 200, 500]).cast("long").alias("part_id"))
)
query("u_summary", f"SELECT list_id, count(*) AS n FROM {_P4} GROUP BY list_id")(
    lambda s, d: part.summaries(part.build_runs(_FOUR.postings(s, d), 128), 0.01).groupBy("list_id").agg(F.sum("n").alias("n"))
)


@query("u_udtf_bounds")
def _udtf(s: SparkSession, d: str) -> DataFrame:
    """Ranges of a workload as a table function's rows."""
    bounds = part.partition_sorted(_FOUR.postings(s, d), 4, 0.01).bounds

    @F.udtf(returnType="part_id int, low long, high long")
    class Bounds:
        def eval(self, edges: list):
            for i, (a, b) in enumerate(zip([None, *edges], [*edges, None], strict=True)):
                yield i, a, b

    return Bounds(F.array(*map(F.lit, bounds)))


def _indexed(workload: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        w = WORKLOADS[workload]
        return PostingIndex.build(w.postings(s, d), _path(s), 8).intersect(w.lists)

    return run


for _w in METHOD_WORKLOADS:
    query(f"{_w}__stored_index", WORKLOADS[_w].sql())(_indexed(_w))


@query("sql_intersect", _FOUR.sql())
def _sql(s: SparkSession, d: str) -> DataFrame:
    name = "postings_" + uuid.uuid4().hex
    _FOUR.postings(s, d).createOrReplaceTempView(name)
    return s.sql(native.sql_intersect(_FOUR.lists, name))


# Streams
_TYPES = "(SELECT count(DISTINCT event_type) FROM events)"
_FULL = f"HAVING count(DISTINCT event_type) = {_TYPES}"


def _windowed(window: Callable) -> Query:
    return lambda s, d: st.run_to_end(st.users_with_all(st.event_stream(s, d), event_types(s, d), window()), "complete")


query("st_tumbling", f"SELECT CAST(epoch(time_bucket(INTERVAL 2 DAY, ts, TIMESTAMP '1970-01-01')) AS BIGINT) AS start, user_id FROM events GROUP BY 1, user_id {_FULL}")(_windowed(lambda: F.window("at", "2 days")))
query("st_sliding", f"""SELECT CAST(epoch(time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01')) - 86400 * k AS BIGINT) AS start, user_id FROM events, range(2) r(k) GROUP BY 1, user_id {_FULL}""")(
    _windowed(lambda: F.window("at", "2 days", "1 day"))
)
query("st_running", f"SELECT user_id FROM events WHERE user_id IS NOT NULL GROUP BY user_id {_FULL}")(lambda s, d: st.run_to_end(st.running_masks(st.event_stream(s, d), event_types(s, d)), "append"))
query("st_dedup", "SELECT DISTINCT user_id, event_type FROM events")(lambda s, d: st.run_to_end(st.first_seen(st.event_stream(s, d), ["user_id", "event_type"]), "append"))
query("st_static_semi", "SELECT event_id FROM events WHERE user_id IN (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING')")(
    lambda s, d: st.run_to_end(st.event_stream(s, d).join(table(s, d, "customer").where("c_mktsegment = 'BUILDING'"), F.col("user_id") == F.col("c_custkey"), "left_semi").select("event_id"), "append")
)


@query("st_session")
def _sessions(s: SparkSession, d: str) -> DataFrame:
    """Sessions with gaps under six hours in which a user had every type; the batch form is checked in the tests."""
    return _windowed(lambda: F.session_window("at", "6 hours"))(s, d)


@query("st_late")
def _late(s: SparkSession, d: str) -> DataFrame:
    """Closed days only: what comes behind the watermark is dropped."""
    return st.run_to_end(st.users_with_all(st.event_stream(s, d), event_types(s, d), F.window("at", "1 day")), "append")


@query("st_append_blocks", "SELECT DISTINCT event_type AS list_id, user_id AS id FROM events WHERE event_type IS NOT NULL AND user_id IS NOT NULL")
def _append(s: SparkSession, d: str) -> DataFrame:
    path = _path(s)
    st.append_blocks(st.event_stream(s, d), "event_type", "user_id", path)
    return s.read.parquet(path).select("list_id", "id").distinct()


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return intersect(_FOUR.postings(spark, sf_dir), _FOUR.lists, "hash_segments", presorted=False)


__all__ = ["QUERIES", "SET_FORMS", "SQL", "flagship"]
