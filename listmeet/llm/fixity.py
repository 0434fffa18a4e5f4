"""Fixity audit of web archives by Merkle trees.

Pages become archive records, laid one after another in archives of RECORDS page numbers each. A record's leaf
is the digest of its bytes. RANGE page numbers form an offset range, whose node hashes its first and last
offset and its leaves in order; above, nodes of FAN children lead through the archives to one root. Two
replicas are compared from the root down: at each level only children of nodes that differ are joined.

Trees are keyed by page number, so a lost record changes one branch and the offsets behind it, not the shape.
Every step is an aggregation of at most max(RANGE, FAN) children to a parent; the two halves of a table with
negative and other numbers meet in one root of two children.

Defined results: null urls and contents are empty; records without a page number are left out; records of one
number are counted by digest, and the number's leaf hashes the counts through PREFIXES, so that a number with
very many records is never gathered in one place; empty replicas have no root and no differences; other columns
are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

RANGE_BITS, FAN_BITS = 5, 4
RANGE, FAN = 1 << RANGE_BITS, 1 << FAN_BITS
RECORDS = RANGE * FAN
PREFIXES = (6, 3, 0)  # hex digits by which the records of one number are hashed together, step by step


def record(url: Column, content: Column) -> Column:
    """An archive record: headers, blank line, content, two line ends."""
    body = F.coalesce(content, F.lit(""))
    head = F.concat(F.lit("WARC/1.1\r\nWARC-Type: resource\r\nWARC-Target-URI: "), F.coalesce(url, F.lit("")), F.lit("\r\nContent-Length: "), F.octet_length(body).cast("string"), F.lit("\r\n\r\n"))
    return F.concat(head, body, F.lit("\r\n\r\n"))


def leaves(pages: DataFrame) -> DataFrame:
    """(page_id, archive, rec_offset, rec_length, leaf): one row for each page number."""
    rows = pages.where("page_id is not null").select(F.col("page_id").cast("long").alias("page_id"), record(F.col("url"), F.col("html")).alias("r"))
    rows = rows.select("page_id", F.octet_length("r").cast("long").alias("size"), F.sha2("r", 256).alias("digest"))
    one = rows.groupBy("page_id").agg(F.sum("size").alias("rec_length"), F.count(F.lit(1)).alias("n"), F.min("digest").alias("d"))
    one = cut(one)
    # records of repeated numbers: equal ones are counted, the rest hashed by prefix of their digests
    again = rows.join(one.where("n > 1").select("page_id"), "page_id", "left_semi").groupBy("page_id", "digest").agg(F.count(F.lit(1)).alias("n"))
    node = again.select("page_id", F.col("digest").alias("at"), F.concat_ws(":", "digest", "n").alias("x"))
    for size in PREFIXES:
        node = node.groupBy("page_id", F.substring("at", 1, size).alias("at")).agg(F.sha2(F.array_join(F.sort_array(F.collect_list("x")), ","), 256).alias("x"))
    rows = one.join(node.select("page_id", F.col("x").alias("many")), "page_id", "left").withColumn("leaf", F.coalesce("many", "d"))
    rows = rows.withColumn("archive", F.shiftright("page_id", RANGE_BITS + FAN_BITS))
    upto = Window.partitionBy("archive").orderBy("page_id")
    return rows.select("page_id", "archive", (F.sum("rec_length").over(upto) - F.col("rec_length")).alias("rec_offset"), "rec_length", "leaf")


def tree(leaf_rows: DataFrame) -> list[DataFrame]:
    """Levels of (node, parent, digest), ranges first, the root last."""
    in_range = F.sort_array(F.collect_list(F.struct("page_id", "leaf")))
    span = [F.min("rec_offset").cast("string"), F.max(F.col("rec_offset") + F.col("rec_length")).cast("string")]
    node = leaf_rows.groupBy(F.shiftright("page_id", RANGE_BITS).alias("node")).agg(F.sha2(F.concat_ws(":", *span, F.array_join(F.transform(in_range, lambda x: F.concat(x["page_id"].cast("string"), F.lit("="), x["leaf"])), ",")), 256).alias("digest"))
    levels = []
    while True:
        level = cut(node.select("node", "digest"))
        low, high = level.agg(F.min("node"), F.max("node")).first()
        # shifting never joins -1 and 0, so the last two are joined by hand
        level = level.withColumn("parent", F.lit(0).cast("long") if (low, high) == (-1, 0) else F.shiftright("node", FAN_BITS))
        levels.append(level)
        if low == high:
            return levels
        kids = F.sort_array(F.collect_list(F.struct("node", "digest")))
        node = level.groupBy(F.col("parent").alias("node")).agg(F.sha2(F.array_join(F.transform(kids, lambda x: F.concat(x["node"].cast("string"), F.lit("="), x["digest"])), ","), 256).alias("digest"))


def differing_ranges(ours: list[DataFrame], theirs: list[DataFrame]) -> tuple[DataFrame, list[int]]:
    """Numbers of the ranges that differ, and how many nodes were compared at each level, root first."""
    a, b = list(ours), list(theirs)
    # the shallower tree starts at its root; levels that the other has above it tell nothing more
    depth = min(len(a), len(b))
    open_nodes, seen = None, []
    for level in range(depth - 1, -1, -1):
        x, y = a[level], b[level]
        if open_nodes is not None:
            x, y = (t.join(open_nodes.withColumnRenamed("node", "parent"), "parent", "left_semi") for t in (x, y))
        both = x.select("node", F.col("digest").alias("ours")).join(y.select("node", F.col("digest").alias("theirs")), "node", "full")
        both = cut(both)
        seen.append(both.count())
        open_nodes = both.where(~F.col("ours").eqNullSafe(F.col("theirs"))).select("node")
    return open_nodes, seen


def audit(ours: DataFrame, theirs: DataFrame) -> DataFrame:
    """Our records with a status: intact, changed, moved (other offset), missing; theirs alone are extra."""
    a, b = cut(leaves(ours)), cut(leaves(theirs))
    ranges, _ = differing_ranges(tree(a), tree(b))
    ranges = cut(ranges)
    inside = lambda t: t.withColumn("node", F.shiftright("page_id", RANGE_BITS)).join(ranges, "node", "left_semi")
    x, y = inside(a).select("page_id", "leaf", "rec_offset"), inside(b)
    z = y.select("page_id", F.col("archive").alias("archive2"), F.col("rec_offset").alias("offset2"), F.col("rec_length").alias("length2"), F.col("leaf").alias("leaf2"))
    both = x.join(z, "page_id", "full")
    status = (
        F.when(F.col("leaf2").isNull(), "missing").when(F.col("leaf").isNull(), "extra").when(F.col("leaf") != F.col("leaf2"), "changed")
        .when(F.col("rec_offset") != F.col("offset2"), "moved").otherwise("intact")
    )
    found = cut(both.select("page_id", status.alias("status"), "archive2", "offset2", "length2", "leaf2"))
    known = a.join(found.select("page_id", "status"), "page_id", "left").withColumn("status", F.coalesce("status", F.lit("intact")))
    extra = found.where("status = 'extra'").select("page_id", F.col("archive2").alias("archive"), F.col("offset2").alias("rec_offset"), F.col("length2").alias("rec_length"), F.col("leaf2").alias("leaf"), "status")
    return known.unionByName(extra)


def damaged(pages: DataFrame) -> DataFrame:
    """A second replica with planted damage: some contents changed, some records lost."""
    html = F.coalesce("html", F.lit(""))
    flip = F.concat(F.translate(F.substring(html, 1, 1), "<abc ", ">bcd_"), F.substring(html, F.lit(2), F.length(html)))
    changed = F.when(F.col("page_id") % 97 == 5, flip).otherwise(html)
    return pages.where("page_id is null or page_id % 1009 <> 7").select("page_id", "url", changed.alias("html"))


def op2_merkle_audit(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return audit(pages, damaged(pages))


def _leaf_sql(source: str) -> str:
    hashed = f"""SELECT page_id, digest AS pre, digest || ':' || count(*) AS x FROM r GROUP BY page_id, digest"""
    for size in PREFIXES:
        hashed = f"SELECT page_id, substr(pre, 1, {size}) AS pre, sha256(string_agg(x, ',' ORDER BY x)) AS x FROM ({hashed}) GROUP BY ALL"
    return f"""WITH r AS (SELECT page_id, sha256(r) AS digest, strlen(r) AS size
      FROM (SELECT page_id, 'WARC/1.1' || chr(13) || chr(10) || 'WARC-Type: resource' || chr(13) || chr(10) || 'WARC-Target-URI: ' || coalesce(url, '') || chr(13) || chr(10)
        || 'Content-Length: ' || strlen(coalesce(html, '')) || chr(13) || chr(10) || chr(13) || chr(10) || coalesce(html, '') || chr(13) || chr(10) || chr(13) || chr(10) AS r
      FROM {source} WHERE page_id IS NOT NULL)),
    many AS ({hashed}), one AS (SELECT page_id, CAST(sum(size) AS BIGINT) AS rec_length, count(*) AS n, min(digest) AS d FROM r GROUP BY page_id)
    SELECT page_id, page_id >> 9 AS archive, rec_length, CASE WHEN n = 1 THEN d ELSE many.x END AS leaf,
      CAST(sum(rec_length) OVER (PARTITION BY page_id >> 9 ORDER BY page_id) - rec_length AS BIGINT) AS rec_offset
    FROM one JOIN many USING (page_id)"""


OP2_SQL = f"""
WITH other AS (
  SELECT page_id, url, CASE WHEN page_id % 97 = 5 THEN translate(substr(coalesce(html, ''), 1, 1), '<abc ', '>bcd_') || substr(coalesce(html, ''), 2) ELSE coalesce(html, '') END AS html
  FROM pages WHERE page_id % 1009 <> 7
), a AS ({_leaf_sql("pages")}), b AS ({_leaf_sql("other")})
SELECT page_id, a.archive, a.rec_offset, a.rec_length, a.leaf,
  CASE WHEN b.leaf IS NULL THEN 'missing' WHEN a.leaf <> b.leaf THEN 'changed' WHEN a.rec_offset <> b.rec_offset THEN 'moved' ELSE 'intact' END AS status
FROM a LEFT JOIN b USING (page_id)
"""
