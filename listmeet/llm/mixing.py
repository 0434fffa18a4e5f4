"""Mixing sources to target weights with exact quotas, by a multivariate-hypergeometric splitting tree.

A source's words are its share of all words by weight, at most MOST_EPOCHS times what it has, with the excess
reshared. It is met by whole passes over the source and a last, partial one. Documents stand in the order of a
hash of id and text; the hash range is cut into equal blocks, and the partial pass takes the blocks in order up to
the quota. The boundary is found by refining one block per source three times, each time by an aggregation, so that
no source is ever sorted as a whole; the last document is the one whose middle lies within the quota. Equal rows
stand at one place and are counted there: the pass takes as many of them as the quota asks for.

The block quotas are split among output shards by a binary tree: at every node a uniformly random half of the
node's block slots goes left, so each child's counts by source are a multivariate-hypergeometric draw. A shard
then takes its count from the source's permuted blocks, disjointly, and is shuffled by a hash.

Everything is DataFrame operations. The tables of blocks and slots hold at most 2**BLOCK_BITS blocks for each
source, whatever the number of documents; the rules that order all sources by name and by cap see one row a source.

Defined results: a null text has size 0; a null source is a source of its own, last in order; a document of
size 0 or beyond the quota has taken 0; null ids are kept and take part; repeated rows take part each, and which of
equal rows the partial pass takes is left open; an empty table gives an empty result; other columns are carried
along by `mix`, whatever their names, and ignored by `plan_documents`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, table

MOST_EPOCHS = 3
WEIGHTS = (1, 2, 3)  # by the order of sources, repeating
BLOCK_BITS = 10
LEVELS = 3  # refinements of the boundary
HASH_BITS = 60
SHARD_BITS = 4
SEED = "mix-1"
BROADCAST_ROWS = 300_000  # tables by source, or by source and block, go to all executors only while they are smaller


def word_count() -> Column:
    return F.coalesce(F.regexp_count(F.col("text"), F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def place() -> Column:
    """A document's place in its source's permutation: the first 60 bits of a digest of seed, id and text."""
    digest = F.md5(F.concat(F.lit(SEED + ":"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.coalesce("text", F.lit(""))))
    return F.conv(F.substring(digest, 1, HASH_BITS // 4), 16, 10).cast("long")


def source_key() -> Column:
    return F.coalesce(F.concat(F.lit("="), F.col("source")), F.lit("~"))


def measured(docs: DataFrame) -> DataFrame:
    """(doc_id, skey, size, h): what the plan needs of each document."""
    return docs.select("doc_id", source_key().alias("skey"), word_count().alias("size"), place().alias("h"))


def _bits(level: int) -> Column:
    """The block of a document at a level of refinement."""
    shift = HASH_BITS - BLOCK_BITS * (level + 1)
    return F.shiftright("h", shift).bitwiseAND(F.lit((1 << BLOCK_BITS) - 1))


def targets(sized: DataFrame) -> DataFrame:
    """(skey, source_size, target, epochs, rest): one row for each source.

    A source is full when its cap lies under the level that the others would get; in order of cap over weight,
    the first source that is not full fixes that level.
    """
    by_name, everything = Window.orderBy("skey"), Window.partitionBy()
    weights = F.array(*[F.lit(float(w)) for w in WEIGHTS])
    s = sized.groupBy("skey").agg(F.sum("size").alias("source_size"))
    s = s.withColumn("weight", F.element_at(weights, F.pmod(F.row_number().over(by_name) - 1, F.lit(len(WEIGHTS))) + 1))
    s = s.withColumn("cap", F.lit(float(MOST_EPOCHS)) * F.col("source_size")).withColumn("ratio", F.col("cap") / F.col("weight"))
    before = Window.orderBy("ratio", "skey").rowsBetween(Window.unboundedPreceding, -1)
    level = (F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (
        F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    )
    s = s.withColumn("level", level)
    first = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("ratio", "skey", "level"))).over(everything)
    s = s.withColumn("target", F.least(F.col("cap"), F.coalesce(first["level"], F.lit(0.0)) * F.col("weight")))
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    s = s.withColumn("epochs", epochs.cast("int"))
    return s.select("skey", "source_size", "target", "epochs", (F.col("target") - F.col("epochs") * F.col("source_size")).alias("rest"))


def _spread(rows: int):
    """A broadcast for a table of so many rows, or nothing where they are too many."""
    return F.broadcast if rows <= BROADCAST_ROWS else (lambda df: df)


def rank_of() -> Column:
    """What a row's turn in its source depends on; equal only for equal rows (or by chance, which does no harm)."""
    return F.struct("h", F.coalesce("doc_id", F.lit(-(2**63))).cast("long").alias("id"), "size")


def boundaries(sized: DataFrame, goals: DataFrame, sources: int) -> DataFrame:
    """(skey, edge, at_edge, of_edge): the partial pass takes the rows before `edge`, and at_edge of the of_edge rows there."""
    spread = _spread(sources)
    counted = cut(sized.groupBy("skey", rank_of().alias("me")).agg(F.count(F.lit(1)).alias("n")).select("skey", "me", "n", F.col("me.h").alias("h"), (F.col("me.size") * F.col("n")).alias("words")))
    inside, open_rest = counted, goals.select("skey", F.col("rest"), F.lit(0).cast("long").alias("low"))
    for level in range(LEVELS):
        blocks = inside.groupBy("skey", _bits(level).alias("b")).agg(F.sum("words").alias("words"))
        upto = Window.partitionBy("skey").orderBy("b")
        blocks = blocks.withColumn("after", F.sum("words").over(upto)).join(spread(open_rest), "skey")
        at = blocks.where((F.col("after") - F.col("words") <= F.col("rest")) & (F.col("rest") < F.col("after")))
        shift = HASH_BITS - BLOCK_BITS * (level + 1)
        open_rest = cut(at.select("skey", (F.col("rest") - (F.col("after") - F.col("words"))).alias("rest"), (F.col("low") + F.shiftleft("b", shift)).alias("low")))
        inside = counted.join(spread(open_rest.select("skey", "low")), "skey")
        inside = inside.where(F.shiftright("h", shift) == F.shiftright("low", shift)).drop("low")
    before = F.coalesce(F.sum("words").over(Window.partitionBy("skey").orderBy("me").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    last = inside.withColumn("before", before).join(spread(open_rest), "skey")
    # row j of equal ones, counted from 1, has its middle at before + (j - 1/2) size
    middle = lambda j: 2 * F.col("before") + 2 * j * F.col("me.size") - F.col("me.size")
    guess = F.floor((2 * (F.col("rest") - F.col("before")) + F.col("me.size")) / (2 * F.col("me.size")))
    fit = F.when(middle(guess + 1) <= 2 * F.col("rest"), guess + 1).when(middle(guess) > 2 * F.col("rest"), guess - 1).otherwise(guess)
    fit = F.when(F.col("me.size") == 0, F.col("n")).otherwise(F.least("n", F.greatest(fit, F.lit(0))))
    last = last.withColumn("fit", fit.cast("long")).where("fit > 0")
    last = last.groupBy("skey").agg(F.max(F.struct("me", "fit", "n")).alias("x")).select("skey", F.col("x.me").alias("edge"), F.col("x.fit").alias("at_edge"), F.col("x.n").alias("of_edge"))
    none = F.struct((F.col("low") - 1).alias("h"), F.lit(2**63 - 1).alias("id"), F.lit(2**63 - 1).alias("size"))
    one = F.lit(1).cast("long")
    return open_rest.join(last, "skey", "left").select("skey", F.coalesce("edge", none).alias("edge"), F.coalesce("at_edge", one).alias("at_edge"), F.coalesce("of_edge", one).alias("of_edge"))


def slots(sized: DataFrame, goals: DataFrame, edges: DataFrame, sources: int) -> DataFrame:
    """(skey, block, rep, partial): a row for every block of every pass; the partial one has the blocks it takes words of."""
    spread = _spread(sources)
    at = sized.withColumn("me", rank_of()).join(spread(edges.select("skey", "edge")), "skey", "left")
    blocks = at.groupBy("skey", _bits(0).alias("block")).agg(F.max(F.when((F.col("size") > 0) & (F.col("me") <= F.col("edge")), 1).otherwise(0)).alias("more"))
    blocks = blocks.join(spread(goals.select("skey", "epochs")), "skey")
    passes = F.col("epochs") + F.col("more")
    rows = blocks.select("skey", "block", "epochs", F.explode(F.when(passes > 0, F.sequence(F.lit(1), passes))).alias("rep"))
    return rows.select("skey", "block", "rep", (F.col("rep") > F.col("epochs")).alias("partial"))


def _draw(*parts) -> Column:
    """A random number that hangs on the seed and the parts alone: a digest, in hex."""
    return F.md5(F.concat_ws(":", F.lit(SEED), *[p if isinstance(p, Column) else F.lit(p) for p in parts]))


def split_tree(rows: DataFrame, shard_bits: int) -> DataFrame:
    """(skey, block, rep, partial, shard): quotas from the tree, blocks from each source's permutation."""
    numbered = rows.withColumn("slot", F.row_number().over(Window.partitionBy("skey").orderBy("rep", "block")))
    tree = numbered.select("skey", "slot", F.lit(0).alias("node"))
    for level in range(shard_bits):
        key = _draw("t", str(level), F.col("node").cast("string"), F.col("slot").cast("string"), F.col("skey"))
        rank = F.row_number().over(Window.partitionBy("node").orderBy(key, "skey", "slot"))
        half = F.expr("(n + 1) div 2")
        tree = tree.withColumn("rank", rank).withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("node")))
        tree = tree.select("skey", "slot", (F.col("node") * 2 + (F.col("rank") > half).cast("int")).alias("node"))
    quota = tree.groupBy("skey", F.col("node").alias("shard")).agg(F.count(F.lit(1)).alias("quota"))
    # each shard takes the next `quota` blocks of the source's permutation
    start = F.sum("quota").over(Window.partitionBy("skey").orderBy("shard")) - F.col("quota")
    draws = quota.withColumn("start", start).select("skey", "shard", F.explode(F.sequence(F.col("start") + 1, F.col("start") + F.col("quota"))).alias("turn"))
    permuted = numbered.withColumn("turn", F.row_number().over(Window.partitionBy("skey").orderBy(_draw("p", F.col("slot").cast("string")), "slot")).cast("long"))
    return permuted.join(draws, ["skey", "turn"]).select("skey", "block", "rep", "partial", "shard")


def plan(sized: DataFrame, shard_bits: int = SHARD_BITS) -> tuple[DataFrame, DataFrame]:
    """(goals with edges by source, slots gathered by (skey, block)); both bounded by the number of sources."""
    goals = cut(targets(sized))
    sources = goals.count()
    edges = cut(boundaries(sized, goals, sources))
    drawn = split_tree(slots(sized, goals, edges, sources), shard_bits)
    by_block = drawn.groupBy("skey", "block").agg(F.sort_array(F.collect_list(F.struct("rep", "shard", "partial"))).alias("slots"))
    return goals.join(edges, "skey", "left"), cut(by_block)


def _first_of_equal(rows: DataFrame) -> DataFrame:
    """Rows at the edges of their sources, with `in_part` for at_edge of each source's.

    A row's number is its partition and its place there. Rows are counted by partition, so that only the partition in
    which a source's count is reached is looked at row by row.
    """
    held = cut(rows.withColumn("number", F.monotonically_increasing_id()))
    part = F.shiftright("number", 33)
    counts = held.groupBy("skey", part.alias("part")).agg(F.count(F.lit(1)).alias("here"))
    counts = counts.withColumn("before", F.sum("here").over(Window.partitionBy("skey").orderBy("part")) - F.col("here"))
    out = held.withColumn("part", part).join(counts, ["skey", "part"])
    place = F.row_number().over(Window.partitionBy("skey", "part").orderBy("number"))
    sure, open_rows = out.where("before + here <= at_edge or before >= at_edge"), out.where("before < at_edge and before + here > at_edge")
    both = sure.withColumn("in_part", F.col("before") < F.col("at_edge")).unionByName(open_rows.withColumn("in_part", F.col("before") + place <= F.col("at_edge")))
    return both.drop("number", "part", "here", "before")


def _with_copies(rows: DataFrame, goals: DataFrame, by_block: DataFrame) -> DataFrame:
    """rows (with doc_id, skey, size, h) and copies, an array of (rep, shard)."""
    spread = _spread(by_block.count())
    out = rows.withColumn("me", rank_of()).join(spread(goals), "skey")
    shared = F.coalesce((F.col("me") == F.col("edge")) & (F.col("at_edge") < F.col("of_edge")), F.lit(False))
    # sources whose edge lies among equal rows; none in most tables
    if goals.where("at_edge < of_edge").count():
        whole = out.where(~shared).withColumn("in_part", F.coalesce(F.col("me") <= F.col("edge"), F.lit(False)))
        out = whole.unionByName(_first_of_equal(out.where(shared)))
    else:
        out = out.withColumn("in_part", F.coalesce(F.col("me") <= F.col("edge"), F.lit(False)))
    out = out.withColumn("block", _bits(0)).join(spread(by_block), ["skey", "block"], "left")
    taken = F.filter("slots", lambda s: ~s["partial"] | F.col("in_part"))
    return out.withColumn("copies", F.when(F.col("size") > 0, F.coalesce(taken, F.array())).otherwise(F.array()))


def plan_documents(docs: DataFrame, shard_bits: int = SHARD_BITS) -> DataFrame:
    """(doc_id, size, source_size, target, taken, shards): what the mix takes of every document, and where to."""
    sized = cut(measured(docs))
    found = _with_copies(sized, *plan(sized, shard_bits))
    shards = F.transform("copies", lambda c: c["shard"])
    return found.select("doc_id", "size", "source_size", "target", (F.col("size") * F.size("copies")).alias("taken"), shards.alias("shards"))


def mix(docs: DataFrame, shard_bits: int = SHARD_BITS, shard: str | None = "mix_shard", order: str | None = "mix_order") -> DataFrame:
    """The documents as often as the mix takes them, with their shard and their place in its shuffle.

    The two columns come last, so that a column of the documents may have the same name; None leaves one out.
    """
    sized = cut(measured(docs))
    names = [f"c{i}" for i in range(len(docs.columns))]  # by position, so that no name can clash
    held = docs.select(F.struct(*[docs[c].alias(n) for c, n in zip(docs.columns, names, strict=True)]).alias("row"), "doc_id", source_key().alias("skey"), word_count().alias("size"), place().alias("h"))
    found = _with_copies(held, *plan(sized, shard_bits)).select("row", "h", F.explode("copies").alias("copy"))
    key = F.xxhash64(F.lit(SEED + "s"), "h", "copy.rep")
    more = [c for c, n in ((F.col("copy.shard"), shard), (key, order)) if n]
    return found.select(*[F.col(f"row.{n}") for n in names], *more).toDF(*docs.columns, *[n for n in (shard, order) if n])


def write_shards(mixed: DataFrame, path: str, shard: str = "mix_shard", order: str = "mix_order") -> None:
    """One folder for each shard, its documents shuffled."""
    mixed.repartition(shard).sortWithinPartitions(shard, order).write.partitionBy(shard).parquet(path)


def op6_splitting_tree_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = plan_documents(table(spark, sf_dir, "documents"))
    return found.withColumn("shards", F.array_join(F.transform("shards", lambda x: x.cast("string")), ","))


def _tree_sql() -> str:
    """The tree's levels as common tables."""
    parts = ["t0 AS (SELECT skey, slot, 0 AS node FROM numbered)"]
    for i in range(SHARD_BITS):
        key = f"md5(concat_ws(':', '{SEED}', 't', '{i}', CAST(node AS VARCHAR), CAST(slot AS VARCHAR), skey))"
        ranked = f"SELECT *, row_number() OVER (PARTITION BY node ORDER BY {key}, skey, slot) AS r, count(*) OVER (PARTITION BY node) AS n FROM t{i}"
        parts.append(f"t{i + 1} AS (SELECT skey, slot, node * 2 + CASE WHEN r > (n + 1) // 2 THEN 1 ELSE 0 END AS node FROM ({ranked}))")
    return ", ".join(parts)


OP6_SQL = r"""
WITH d AS (
  SELECT doc_id, coalesce('=' || source, '~') AS skey,
    CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size,
    CAST('0x' || substr(md5('mix-1:' || coalesce(CAST(doc_id AS VARCHAR), '') || ':' || coalesce(text, '')), 1, 15) AS BIGINT) AS h
  FROM documents
), s0 AS (SELECT skey, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY skey),
s1 AS (SELECT *, CAST(1 + (row_number() OVER (ORDER BY skey) - 1) % 3 AS DOUBLE) AS weight FROM s0),
s2 AS (SELECT *, 3.0::DOUBLE * source_size AS cap, (3.0::DOUBLE * source_size) / weight AS ratio FROM s1),
s3 AS (SELECT *, (CAST(sum(source_size) OVER () AS DOUBLE) - coalesce(sum(cap) OVER b, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER b, 0)) AS level
  FROM s2 WINDOW b AS (ORDER BY ratio, skey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
l AS (SELECT level FROM s3 WHERE level <= ratio ORDER BY ratio, skey LIMIT 1),
s4 AS (SELECT skey, source_size, least(cap, coalesce((SELECT level FROM l), 0) * weight) AS target FROM s3),
s5 AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS epochs FROM s4),
c AS (SELECT d.*, s5.source_size, s5.target, s5.epochs, target - epochs * source_size AS rest, h >> 50 AS block,
    sum(size) OVER (PARTITION BY skey ORDER BY h, doc_id NULLS FIRST, size ROWS UNBOUNDED PRECEDING) AS cum
  FROM d JOIN s5 USING (skey)),
p AS (SELECT *, 2 * cum - size <= 2 * rest AS in_part FROM c),
slots AS (SELECT skey, block, unnest(range(1, 1 + CAST(epochs + more AS BIGINT))) AS rep, epochs
  FROM (SELECT skey, block, epochs, max(CASE WHEN in_part AND size > 0 THEN 1 ELSE 0 END) AS more FROM p GROUP BY skey, block, epochs)),
numbered AS (SELECT *, row_number() OVER (PARTITION BY skey ORDER BY rep, block) AS slot FROM slots),
""" + _tree_sql() + f""",
turns AS (SELECT skey, node AS shard, row_number() OVER (PARTITION BY skey ORDER BY node) AS turn FROM t{SHARD_BITS}),
drawn AS (SELECT skey, block, rep, rep > epochs AS partial, shard
  FROM (SELECT *, row_number() OVER (PARTITION BY skey ORDER BY md5(concat_ws(':', '{SEED}', 'p', CAST(slot AS VARCHAR))), slot) AS turn FROM numbered) JOIN turns USING (skey, turn)),
sent AS (SELECT skey, block, list(struct_pack(rep := rep, shard := shard, partial := partial) ORDER BY rep) AS slots FROM drawn GROUP BY skey, block)
SELECT doc_id, size, source_size, target, CAST(size * (epochs + CASE WHEN in_part THEN 1 ELSE 0 END) AS BIGINT) AS taken,
  CASE WHEN size > 0 THEN array_to_string(list_transform(list_filter(coalesce(slots, []), lambda s: NOT s.partial OR in_part), lambda s: s.shard), ',') ELSE '' END AS shards
FROM p LEFT JOIN sent USING (skey, block)
"""
