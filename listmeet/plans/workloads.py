"""The experiment workloads on the given tables: posting lists in Spark, and the same lists as SQL."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources import postings as P
from ..sources.tables import table

STOP_WORDS = ["the", "of", "and", "to", "is", "that", "it", "as", "be", "was", "for", "with", "this", "are", "by", "from"]
WORDS_SQL = r"unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'))"


@dataclass
class Workload:
    """Named lists, how to build them, and SQL of their (list_id, id) rows."""

    lists: list[str]
    postings: Callable[[SparkSession, str], DataFrame]
    rows_sql: str

    def sql(self) -> str:
        """The ids that every list holds."""
        names = ", ".join(f"'{x}'" for x in self.lists)
        return f"WITH p AS ({self.rows_sql}) SELECT id FROM p WHERE id IS NOT NULL AND list_id IN ({names}) GROUP BY id HAVING count(DISTINCT list_id) = {len(self.lists)}"


def _union(parts: list[tuple[str, str]]) -> str:
    return " UNION ".join(f"SELECT '{name}' AS list_id, {rest}" for name, rest in parts)


def text(terms: list[str]) -> Workload:
    names = ", ".join(f"'{t}'" for t in terms)
    return Workload(
        terms,
        lambda s, d: P.term_postings(table(s, d, "documents"), "doc_id", terms=terms),
        f"SELECT DISTINCT list_id, id FROM (SELECT {WORDS_SQL} AS list_id, doc_id AS id FROM documents) WHERE list_id IN ({names})",
    )


def from_predicates(name: str, key: str, predicates: dict[str, str], sql: dict[str, str] | None = None) -> Workload:
    return Workload(
        list(predicates),
        lambda s, d: P.predicate_postings(table(s, d, name), key, predicates),
        _union([(x, f"{key} AS id FROM {name} WHERE {p}") for x, p in (sql or predicates).items()]),
    )


def from_columns(name: str, key: str, columns: list[str], lists: list[str]) -> Workload:
    label = " || '/' || ".join(f"CAST({c} AS VARCHAR)" for c in columns)
    return Workload(lists, lambda s, d: P.column_postings(table(s, d, name), key, *columns), f"SELECT DISTINCT {label} AS list_id, {key} AS id FROM {name}")


def _orders_conj4(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").join(table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"), "left")
    return P.predicate_postings(orders, "o_orderkey", {
        "status": "o_orderstatus = 'F'", "priority": "o_orderpriority = '1-URGENT'", "segment": "c_mktsegment = 'AUTOMOBILE'", "year": "year(o_orderdate) = 1997",
    })


def _docs_meta4(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    attributes = P.predicate_postings(docs, "doc_id", {"en": "lang = 'en'"}).union(P.predicate_postings(labels, "doc_id", {"good": "quality = 1", "civil": "toxic = 0"}))
    return attributes.union(P.term_postings(docs, "doc_id", terms=["the"]))


def _universe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("id"))


def uniform(k: int, percent: int) -> Workload:
    core = int(P.MODULUS * P.core_share(percent / 100, k))
    dense = int(P.MODULUS * P.DENSITY)
    rows = [
        (P.list_name(i), f"id FROM u WHERE (id * {P.CORE[0]} + {P.CORE[1]}) % {P.MODULUS} < {core} OR ((id * {P.FACTORS[i]} + {P.STEP * i}) % {P.MODULUS} < {dense} AND id % {k} <> {i})")
        for i in range(k)
    ]
    return Workload([P.list_name(i) for i in range(k)], lambda s, d: P.uniform_lists(_universe(s, d), k, percent / 100), f"WITH u AS (SELECT o_orderkey AS id FROM orders) {_union(rows)}")


def clustered(k: int, percent: int, weights: tuple[float, ...]) -> Workload:
    def build(spark: SparkSession, sf_dir: str) -> DataFrame:
        u = _universe(spark, sf_dir)
        return P.clustered_lists(u, u.count(), k, percent / 100, weights)

    c, rows = P.core_share(percent / 100, k), []
    for i in range(k):
        w = weights[i % len(weights)]
        below, above = int(P.MODULUS * 2 * P.DENSITY * w), int(P.MODULUS * 2 * P.DENSITY * (1 - w))
        h = f"(id * {P.FACTORS[i]} + {P.STEP * i}) % {P.MODULUS}"
        rows.append((P.list_name(i), f"id FROM u WHERE (id >= low AND id < low + m) OR ({h} < CASE WHEN id < low THEN {below} ELSE {above} END AND id % {k} <> {i})"))
    size = f"SELECT CAST(round({c!r} * count(*)) AS BIGINT) AS m, count(*) AS n FROM orders"
    return Workload([P.list_name(i) for i in range(k)], build, f"WITH u AS (SELECT o_orderkey AS id, m, (n - m) // 2 AS low FROM orders, ({size})) {_union(rows)}")


FLAGS = [f"{a}/{b}" for a in "ANR" for b in "FO"]
_ORDER_JOIN = "o_orderkey AS id FROM orders"

WORKLOADS: dict[str, Workload] = {
    **{f"w_text_top{k}": text(STOP_WORDS[:k]) for k in (2, 3, 4, 6, 8, 16)},
    "w_text_disjoint": text(["the", "le", "que", "der"]),
    "w_li_flags6": from_columns("lineitem", "l_orderkey", ["l_returnflag", "l_linestatus"], FLAGS),
    **{f"w_li_line{k}": from_columns("lineitem", "l_orderkey", ["l_linenumber"], [str(i + 1) for i in range(k)]) for k in (2, 4, 7)},
    "w_orders_conj4": Workload(["status", "priority", "segment", "year"], _orders_conj4, _union([
        ("status", f"{_ORDER_JOIN} WHERE o_orderstatus = 'F'"), ("priority", f"{_ORDER_JOIN} WHERE o_orderpriority = '1-URGENT'"),
        ("segment", f"{_ORDER_JOIN} JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'AUTOMOBILE'"), ("year", f"{_ORDER_JOIN} WHERE year(o_orderdate) = 1997"),
    ])),
    "w_part_conj3": from_predicates("part", "p_partkey", {"promo": "p_type = 'PROMO'", "small": "p_size <= 25", "brands": "p_brand IN ('Brand#1', 'Brand#2', 'Brand#3')"}),
    "w_docs_meta4": Workload(["en", "good", "civil", "the"], _docs_meta4, _union([
        ("en", "doc_id AS id FROM documents WHERE lang = 'en'"), ("good", "doc_id AS id FROM labels WHERE quality = 1"), ("civil", "doc_id AS id FROM labels WHERE toxic = 0"),
        ("the", f"id FROM (SELECT {WORDS_SQL} AS w, doc_id AS id FROM documents) WHERE w = 'the'"),
    ])),
    "w_part_years4": from_predicates("lineitem", "l_partkey", {str(y): f"year(l_shipdate) = {y}" for y in (1995, 1996, 1997, 1998)}),
    **{f"w_uniform_k{k}_s{s:02d}": uniform(k, s) for k in (2, 4, 8, 16) for s in (1, 10, 25, 50)},
    **{f"w_anticorr_k16_s{s}": clustered(16, s, P.ANTI) for s in (10, 50)},
    "w_corr_k16": clustered(16, 10, P.CORRELATED),
}


LOG_QUERIES = 1_000  # queries of each size


def event_types(spark: SparkSession, sf_dir: str) -> list[str]:
    """The event types, a handful of names."""
    return [r[0] for r in table(spark, sf_dir, "events").select("event_type").where("event_type is not null").distinct().orderBy("event_type").collect()]


def query_log(spark: SparkSession, sf_dir: str, k: int, queries: int = LOG_QUERIES) -> DataFrame:
    """(qid, list_id): k terms for each query, by their rank in document frequency; ranks repeat with the query number."""
    docs = table(spark, sf_dir, "documents")
    df = P.term_postings(docs, "doc_id").groupBy("list_id").agg(F.count(F.lit(1)).alias("df"))
    top = df.orderBy(F.desc("df"), "list_id").limit(400)
    from pyspark.sql import Window

    ranked = top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("df"), "list_id")).cast("long")).select("rank", "list_id")
    q = spark.range(queries).select(F.col("id").alias("qid"))
    places = F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda j: 1 + (F.col("qid") * 7 + j * (3 + F.col("qid") % 5)) % 400)
    return q.select("qid", F.explode(places).alias("rank")).join(F.broadcast(ranked), "rank").select("qid", "list_id")


def query_log_sql(k: int, first_qid: int = 0, queries: int = LOG_QUERIES) -> str:
    """The (qid, id) results of the log's queries of size k, as a WITH-less SELECT over the common tables of LOG_SQL."""
    return f"""SELECT qid + {first_qid} AS qid, id FROM (
  SELECT q.qid, p.id, p.list_id FROM (SELECT range AS qid FROM range({queries})) q, (SELECT range AS j FROM range({k})) js
    JOIN ranked r ON r.rank = 1 + (q.qid * 7 + js.j * (3 + q.qid % 5)) % 400 JOIN p ON p.list_id = r.list_id
) GROUP BY qid, id HAVING count(DISTINCT list_id) = {k}"""


LOG_SQL = f"""WITH p AS (SELECT DISTINCT list_id, id FROM (SELECT {WORDS_SQL} AS list_id, doc_id AS id FROM documents) WHERE list_id <> ''),
ranked AS (SELECT list_id, row_number() OVER (ORDER BY count(*) DESC, list_id) AS rank FROM p GROUP BY list_id)
"""
