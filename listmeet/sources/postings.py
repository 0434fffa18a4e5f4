"""Builders of posting lists (list_id, id): distinct, without nulls."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD_BREAK = r"[^\p{L}\p{N}]+"
# Residue generators of the synthetic lists; the core uses a multiplier of its own.
MODULUS = 65537
CORE = (25173, 13849)
FACTORS = (48271, 69621, 16807, 39373, 40692, 40014, 30269, 30307, 12345, 54773, 22611, 60013, 9301, 33797, 27197, 51749)
STEP = 7919
DENSITY = 0.5
ANTI = (0.1, 0.9, 0.3, 0.7, 0.2, 0.8, 0.4, 0.6)
CORRELATED = (0.3,)


def tokens(text: Column) -> Column:
    return F.filter(F.split(F.lower(text), WORD_BREAK), lambda w: w != "")


def term_postings(df: DataFrame, key: str, text: str = "text", terms: list[str] | None = None) -> DataFrame:
    """One list for each term; with `terms`, only those."""
    words = F.array_distinct(tokens(F.col(text)))
    if terms is not None:
        words = F.array_intersect(words, F.array(*map(F.lit, terms)))
    rows = df.where(F.col(key).isNotNull()).select(F.explode(words).alias("list_id"), F.col(key).cast("long").alias("id"))
    return rows.distinct()


def scored_postings(df: DataFrame, key: str, text: str = "text") -> DataFrame:
    """(list_id, id, tf): how often each document has each term."""
    rows = df.where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("id"), F.explode(tokens(F.col(text))).alias("list_id"))
    return rows.groupBy("list_id", "id").agg(F.count(F.lit(1)).alias("tf"))


def predicate_postings(df: DataFrame, key: str, predicates: Mapping[str, Column | str]) -> DataFrame:
    """One list of keys for each named predicate, from a single scan."""
    names = [F.when(F.expr(p) if isinstance(p, str) else p, F.lit(n)) for n, p in predicates.items()]
    rows = df.where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("id"), F.explode(F.array_compact(F.array(*names))).alias("list_id"))
    return rows.select("list_id", "id").distinct()


def column_postings(df: DataFrame, key: str, *columns: str) -> DataFrame:
    """One list of keys for each combination of values."""
    name = F.concat_ws("/", *[F.col(c).cast("string") for c in columns])
    return df.where(F.col(key).isNotNull()).select(name.alias("list_id"), F.col(key).cast("long").alias("id")).distinct()


def list_name(i: int) -> str:
    return f"l{i:02d}"


def core_share(selectivity: float, k: int) -> float:
    """Share of ids in all lists that gives a result of `selectivity` times the shortest list."""
    f = DENSITY * (1 - 1 / k)
    return selectivity * f / (1 - selectivity + selectivity * f)


def uniform_lists(universe: DataFrame, k: int, selectivity: float) -> DataFrame:
    """k lists over the ids of `universe`: a common core by one residue, the rest by others; no other id is in all."""
    core = (F.col("id") * CORE[0] + CORE[1]) % MODULUS < int(MODULUS * core_share(selectivity, k))
    inside = [(F.col("id") * FACTORS[i] + STEP * i) % MODULUS < int(MODULUS * DENSITY) for i in range(k)]
    rule = [F.when(core | (inside[i] & (F.col("id") % k != i)), F.lit(list_name(i))) for i in range(k)]
    return universe.select(F.explode(F.array_compact(F.array(*rule))).alias("list_id"), "id")


def clustered_lists(universe: DataFrame, size: int, k: int, selectivity: float, weights: tuple[float, ...]) -> DataFrame:
    """As uniform_lists with the core an id interval; list i has density 2 d w below it and 2 d (1 - w) above."""
    m = round(core_share(selectivity, k) * size)
    low = (size - m) // 2
    rule = []
    for i in range(k):
        w = weights[i % len(weights)]
        below, above = int(MODULUS * 2 * DENSITY * w), int(MODULUS * 2 * DENSITY * (1 - w))
        dense = (F.col("id") * FACTORS[i] + STEP * i) % MODULUS < F.when(F.col("id") < low, below).otherwise(above)
        core = (F.col("id") >= low) & (F.col("id") < low + m)
        rule.append(F.when(core | (dense & (F.col("id") % k != i)), F.lit(list_name(i))))
    return universe.select(F.explode(F.array_compact(F.array(*rule))).alias("list_id"), "id")


def packed(postings: DataFrame) -> DataFrame:
    """(list_id, ids, n): whole lists in one row each; for short lists only."""
    return postings.groupBy("list_id").agg(F.sort_array(F.collect_set("id")).alias("ids")).withColumn("n", F.size("ids").cast("long"))


def list_lengths(postings: DataFrame) -> DataFrame:
    return postings.groupBy("list_id").agg(F.count(F.lit(1)).alias("n"))
