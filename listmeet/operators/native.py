"""Plans that are joins, set operations or aggregations of Spark's own."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MASK_LISTS = 62
BROADCAST_IDS = 1_000_000  # a list goes to all executors only while it is shorter


def one_list(postings: DataFrame, name: str) -> DataFrame:
    return postings.where((F.col("list_id") == name) & F.col("id").isNotNull()).select("id")


def lengths(postings: DataFrame, lists: list[str]) -> dict[str, int]:
    """Length of each named list, 0 for those without ids; one row a list comes to the driver."""
    rows = postings.where(F.col("list_id").isin(lists) & F.col("id").isNotNull()).groupBy("list_id").agg(F.count(F.lit(1)).alias("n")).collect()
    return {x: 0 for x in lists} | {r.list_id: r.n for r in rows}


def by_length(postings: DataFrame, lists: list[str]) -> list[str]:
    n = lengths(postings, lists)
    return sorted(lists, key=lambda x: (n[x], lists.index(x)))


def list_mask(lists: list[str]):
    """The bit of a row's list."""
    bits = [F.when(F.col("list_id") == x, F.lit(1 << i).cast("long")) for i, x in enumerate(lists)]
    return F.coalesce(*bits)


def mask(postings: DataFrame, lists: list[str]) -> DataFrame:
    """One aggregation: ids whose rows cover all lists. Repeated postings do no harm."""
    rows = postings.where(F.col("list_id").isin(lists) & F.col("id").isNotNull())
    if len(lists) > MASK_LISTS:
        return rows.groupBy("id").agg(F.count_distinct("list_id").alias("n")).where(F.col("n") == len(lists)).select("id")
    return rows.groupBy("id").agg(F.bit_or(list_mask(lists)).alias("m")).where(F.col("m") == (1 << len(lists)) - 1).select("id")


def semi_chain(postings: DataFrame, lists: list[str], order: list[str] | None = None, hint: str | None = None) -> DataFrame:
    """The first list of the order, narrowed by one semi-join after another; by length unless an order is given.

    A semi-join keeps the rows of its left side, so the first list's repeated postings are merged; no other list's matter.
    """
    order = order or by_length(postings, lists)
    sides = [one_list(postings, x) for x in order]
    sides = [sides[0].distinct(), *(s.hint(hint) if hint else s for s in sides[1:])]
    return reduce(lambda a, b: a.join(b, "id", "left_semi"), sides)


def broadcast_chain(postings: DataFrame, lists: list[str]) -> DataFrame:
    """Semi-joins with broadcast sides as far as their length is bounded, shuffled hash joins for the rest."""
    n = lengths(postings, lists)
    order = sorted(lists, key=lambda x: (n[x], lists.index(x)))
    out = one_list(postings, order[0]).distinct()
    for x in order[1:]:
        side = one_list(postings, x)
        out = out.join(F.broadcast(side) if n[x] <= BROADCAST_IDS else side.hint("shuffle_hash"), "id", "left_semi")
    return out


def and_tree(postings: DataFrame, lists: list[str], shape: str = "left_deep") -> DataFrame:
    """Pairwise semi-joins, smallest lists first, as a chain or a bushy tree."""
    todo = [one_list(postings, x).distinct() for x in by_length(postings, lists)]
    while len(todo) > 1:
        if shape == "left_deep":
            todo = [todo[0].join(todo[1], "id", "left_semi"), *todo[2:]]
        else:
            todo = [todo[i].join(todo[i + 1], "id", "left_semi") if i + 1 < len(todo) else todo[i] for i in range(0, len(todo), 2)]
    return todo[0]


def set_intersect(postings: DataFrame, lists: list[str]) -> DataFrame:
    """SQL's INTERSECT, folded over the lists."""
    return reduce(lambda a, b: a.intersect(b), [one_list(postings, x) for x in by_length(postings, lists)])


def at_least(postings: DataFrame, lists: list[str], t: int) -> DataFrame:
    """Ids in t of the lists or more, with their number."""
    rows = postings.where(F.col("list_id").isin(lists) & F.col("id").isNotNull())
    return rows.groupBy("id").agg(F.count_distinct("list_id").alias("n_lists")).where(F.col("n_lists") >= t)


def sql_intersect(lists: list[str], view: str = "postings") -> str:
    """SQL text that intersects lists of a registered postings view."""
    quoted = [x.replace("'", "''") for x in lists]
    return "\nINTERSECT\n".join(f"SELECT id FROM {view} WHERE list_id = '{x}' AND id IS NOT NULL" for x in quoted)


def bitmaps(postings: DataFrame, lists: list[str]) -> DataFrame:
    """Non-negative ids by bitmaps: one for each list and bucket, and-ed by bucket where all lists have one."""
    rows = postings.where(F.col("list_id").isin(lists) & (F.col("id") >= 0))
    # positive numbers have buckets from 1 and places from 0
    rows = rows.select("list_id", (F.col("id") + 1).alias("x"))
    made = rows.groupBy("list_id", F.bitmap_bucket_number("x").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("x")).alias("bits"))
    both = made.groupBy("bucket").agg(F.count(F.lit(1)).alias("n"), F.expr("bitmap_and_agg(bits)").alias("bits")).where(F.col("n") == len(lists))
    # bytes back to ids: the bit of value 2**p in byte q stands for position 8 q + p
    codes = F.transform(F.split(F.hex("bits"), "(?<=\\G..)"), lambda x: F.conv(x, 16, 10).cast("int"))
    byte = both.select("bucket", F.posexplode(codes).alias("q", "b")).where("b > 0")
    bit = byte.select("bucket", "q", "b", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("p")).where("(shiftright(b, p) & 1) = 1")
    return bit.select(((F.col("bucket") - 1) * 32768 + F.col("q") * 8 + F.col("p")).cast("long").alias("id"))
