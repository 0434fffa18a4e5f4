"""Near-duplicate classes by SimHash fingerprints of five-word shingles, checked by Jaccard similarity.

Documents with equal shingle sets are one node; sets of fewer than FEWEST are like equal ones only. Any other node has a
wide fingerprint, the majority bits of its shingles' hashes, of which a pair at similarity 0.8 differs in 15 % on average.
The fingerprint is cut into blocks, one for each of `tables_for` tables; in a bucket of equal blocks nodes within RADIUS
of the first CHECKED bits are linked by a spanning forest. The forests' components are coarse classes: they hold every
pair that shares a block and lies in the radius. An exact check follows on the whole shingle sets of each class, by
spanning forests too. So no link inside a coarse class is lost, and pairs within a component are never all made.

Blocks get longer as nodes get more, so that a bucket holds about IN_BUCKET unlike nodes, and tables get more with them,
so that a pair at similarity 0.8 shares no block with a probability of MISSED only. A coarse class of more than SHARE
shingles is cut into parts at random, and every two parts meet in one cell: linear in memory, quadratic in time there.

Defined results: as for the fingerprints of `simhash`; null and blank texts have one empty shingle, texts of
fewer words than a shingle are one shingle.
"""

from __future__ import annotations

import math
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, give_back, groups_for, slices, text_bytes
from .components import components, local_forest, local_stars

LEAST = 0.8
SHINGLE_WORDS = 5
SEED = 42
DIFFERING = math.acos(2 * LEAST / (1 + LEAST)) / math.pi  # share of bits, on average, at similarity LEAST
FEWEST = 4  # the least n with n / (n + 1) at LEAST or above
MISSED = 0.0002
IN_BUCKET = 128
MOST_BITS = 20
CHECKED, RADIUS = 256, 64
ROWS_PER_GROUP = 400_000
SHARE = 500_000
AHEAD = 8
_RNG = np.random.default_rng(17)
SALTS = _RNG.integers(0, 2**64, 80, np.uint64)
COMMON = np.unpackbits(_RNG.integers(0, 2**64, 80, np.uint64).view(np.uint8))
ODD = _RNG.integers(0, 2**64, 2, np.uint64) | np.uint64(1)


def shingle_set(text: bytes) -> np.ndarray:
    """The distinct XXH64 values of the word shingles, ascending (bytes.split cuts at the six ASCII blanks)."""
    words = text.lower().split()
    last = max(1, len(words) - SHINGLE_WORDS + 1)
    digest = xxhash.xxh64_intdigest
    parts = []
    for at in range(0, last, 65_536):
        part = words[at : min(at + 65_536, last) + SHINGLE_WORDS - 1]
        shingles = [b" ".join(x) for x in zip(*(part[i:] for i in range(SHINGLE_WORDS)), strict=False)] or [b" ".join(part)]
        parts.append(np.fromiter((digest(x, SEED) for x in shingles), np.uint64, len(shingles)))
    return np.unique(np.concatenate(parts))


def set_digest(shingles: np.ndarray) -> int:
    return xxhash.xxh64_intdigest(shingles.tobytes(), SEED)


def tables_for(nodes: int) -> tuple[int, int]:
    """How many tables, and how many bits a block has, for so many nodes."""
    bits = min(MOST_BITS, max(8, math.ceil(math.log2(max(1, nodes) / IN_BUCKET))))
    return math.ceil(math.log(MISSED) / math.log1p(-((1 - DIFFERING) ** bits))), bits


def fingerprint(shingles: np.ndarray, bits: int) -> np.ndarray:
    """Majority bits of the shingles' hashes, 64 for each salt. One vote common to all texts keeps 4 and 5 shingles near."""
    salts = SALTS[: -(-bits // 64)]
    ones = COMMON[: 64 * len(salts)].astype(np.int64)
    for at in range(0, len(shingles), 255):  # a byte counts that far
        x = (shingles[at : at + 255, None] ^ salts) * ODD[0]
        x ^= x >> np.uint64(32)
        x *= ODD[1]
        x ^= x >> np.uint64(29)
        ones += np.unpackbits(x.view(np.uint8), axis=1).sum(0, dtype=np.uint8)
    return (2 * ones > len(shingles) + 1).astype(np.uint8)


def block_keys(bits: np.ndarray, tables: int, width: int) -> np.ndarray:
    """One key for each table: its number and its block of the fingerprint."""
    blocks = bits[: tables * width].reshape(tables, width).astype(np.int64) @ (np.int64(1) << np.arange(width, dtype=np.int64))
    return (np.arange(tables, dtype=np.int64) << 32) | blocks


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def _keys(batches, tables: int, width: int):
    give_back()
    for batch in (x for whole in batches for x in slices(whole, 1)):
        h, sizes, keys, fps = [], [], [np.zeros(0, np.int64)], []
        for x in batch.column(1):
            shingles = shingle_set(x.as_buffer().to_pybytes())
            bits = fingerprint(shingles, max(CHECKED, tables * width))
            h.append(set_digest(shingles))
            sizes.append(len(shingles))
            keys.append(block_keys(bits, tables, width))
            fps.append(np.packbits(bits[:CHECKED]).tobytes())
        lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(h) * tables + 1, tables, dtype=np.int32)), pa.array(np.concatenate(keys)))
        columns = [batch.column(0), pa.array(np.array(h, np.uint64).view(np.int64)), pa.array(sizes, pa.int64()), pa.array(fps, pa.binary()), lists]
        yield pa.RecordBatch.from_arrays(columns, ["doc_id", "h", "size", "fp", "keys"])


def _sets(batches):
    give_back()
    for batch in (x for whole in batches for x in slices(whole, 0)):
        sets = [shingle_set(x.as_buffer().to_pybytes()) for x in batch.column(0)]
        h = np.array([set_digest(s) for s in sets], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(h), pa.array([s.tobytes() for s in sets], pa.binary())], ["h", "shingles"])


def _runs(*columns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and lengths of the runs of equal values in sorted columns."""
    n = len(columns[0])
    new = np.zeros(n, bool)
    new[:1] = True
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    starts = np.flatnonzero(new)
    return starts, np.diff(np.r_[starts, n])


def _distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.bitwise_count(a ^ b).sum(-1, dtype=np.uint16)


def with_neighbours(fps: np.ndarray) -> np.ndarray:
    """Which of the fingerprints (rows of words) have another one within the radius."""
    out, step = np.zeros(len(fps), bool), max(1, 2**18 // len(fps))
    for at in range(0, len(fps), step):
        far = np.zeros((len(fps[at : at + step]), len(fps)), np.uint16)
        for word in fps.T:
            far += np.bitwise_count(word[at : at + step, None] ^ word)
        out[at : at + step] = (far <= RADIUS).sum(1) > 1
    return out


def _bucket_links(data: pa.Table) -> pa.Table:
    """Rows (key, h, fp) of one group of buckets to links (u > v), fewer than nodes, that keep the components of all of them whole."""
    give_back()
    key, h = (data.column(c).to_numpy() for c in ("key", "h"))
    fps = np.frombuffer(b"".join(data.column("fp").to_pylist()), np.uint64).reshape(len(h), CHECKED // 64)
    order = np.lexsort((h, key))
    key, h, fps = key[order], h[order], fps[order]
    u, v = [], []
    for a, n in zip(*_runs(key), strict=True):
        some = a + np.flatnonzero(with_neighbours(fps[a : a + n])) if n > 1 else []
        if len(some):
            near = fps[some]
            root = local_stars(len(some), lambda i, rest: _distance(near[rest], near[i]) <= RADIUS)
            u.append(h[some])
            v.append(h[some[root]])
    u, v = local_forest(*(np.concatenate([np.zeros(0, np.int64), *x]) for x in (u, v)))
    return pa.table({"u": u, "v": v})


def coarse_links(nodes: DataFrame, rows: int) -> DataFrame:
    """Nodes (h, size, fp, keys) to links (u, v), u > v, that keep whole all classes of fingerprints that meet in the radius."""
    found = nodes.where(F.col("size") >= FEWEST).select("h", "fp", F.explode("keys").alias("key")).withColumn("g", F.pmod(F.xxhash64("key"), F.lit(groups_for(rows, ROWS_PER_GROUP))))
    return found.groupBy("g").applyInArrow(_bucket_links, "u long, v long")


class Holders:
    """Which sets hold a shingle: how similar one set is to others takes the lists of its own shingles only."""

    def __init__(self, sets: list[np.ndarray]):
        self.sizes = np.array([len(s) for s in sets])
        self.at = np.r_[0, np.cumsum(self.sizes)]
        _, self.token = np.unique(np.concatenate(sets), return_inverse=True)
        self.owner = np.repeat(np.arange(len(sets)), self.sizes)[np.argsort(self.token, kind="stable")]
        self.ends = np.cumsum(np.bincount(self.token))

    def near(self, i: int, rest: np.ndarray) -> np.ndarray:
        token = self.token[self.at[i] : self.at[i + 1]]
        start = np.where(token > 0, self.ends[token - 1], 0)
        n = self.ends[token] - start
        listed = np.repeat(start - np.cumsum(n) + n, n) + np.arange(n.sum())
        both = np.bincount(self.owner[listed], minlength=len(self.sizes))[rest]
        return both / (self.sizes[i] + self.sizes[rest] - both) >= LEAST


def _checked(data: pa.Table) -> pa.Table:
    """Rows (label, one, two, h, shingles) of cells to links (u > v), a star for every component of a cell."""
    give_back()
    label, one, two, h = (data.column(c).to_numpy() for c in ("label", "one", "two", "h"))
    order = np.lexsort((h, two, one, label))
    sets = [np.frombuffer(x, np.uint64) for x in data.column("shingles").take(pa.array(order)).to_pylist()]
    label, one, two, h = label[order], one[order], two[order], h[order]
    u, v = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for a, n in zip(*_runs(label, one, two), strict=True):
        if n == 2 and similarity(sets[a], sets[a + 1]) >= LEAST:
            root = np.zeros(2, np.int64)
        elif n > 2:
            root = local_stars(n, Holders(sets[a : a + n]).near)
        else:
            continue
        u.append(h[a : a + n])
        v.append(h[a : a + n][root])
    u, v = np.concatenate(u), np.concatenate(v)
    return pa.table({"u": u[u > v], "v": v[u > v]})


def checked_links(rows: DataFrame, nodes: DataFrame, coarse: DataFrame) -> DataFrame:
    """(u, v), v the smallest node that u reaches over links of at least LEAST similarity inside its coarse class."""
    both = coarse.select(F.col("u").alias("h"), F.col("v").alias("label")).union(coarse.select("v", "v").distinct())
    members = cut(nodes.select("h", "rep", "size").join(both, "h"))
    parts = members.groupBy("label").agg(F.ceil(F.sum("size") / SHARE).alias("parts"))
    # an id's rows may have several texts; the digest tells which set is which
    some = members.select(F.col("rep").alias("doc_id")).distinct()
    sets = rows.join(some, "doc_id", "left_semi").select("text").mapInArrow(_sets, "h long, shingles binary").dropDuplicates(["h"])
    mine = F.pmod(F.xxhash64("h"), F.col("parts"))
    other = F.explode(F.expr("filter(sequence(0, parts - 1), x -> x <> mine or parts = 1)"))
    cells = members.join(parts, "label").withColumn("mine", mine).select("h", "size", "label", "mine", other.alias("other"))
    cells = cells.select("h", "size", "label", F.least("mine", "other").alias("one"), F.greatest("mine", "other").alias("two"))
    total, several = cells.agg(F.coalesce(F.sum("size"), F.lit(0)), F.coalesce(F.max("two"), F.lit(0))).first()
    cells = cells.drop("size").join(sets, "h").withColumn("g", F.pmod(F.xxhash64("label", "one", "two"), F.lit(groups_for(total, 2 * SHARE))))
    links = cut(cells.groupBy("g").applyInArrow(_checked, "u long, v long"))
    return components(links) if several else links


def left_over(nodes: DataFrame, label: DataFrame) -> DataFrame:
    """Pairs (u, v), u > v, of different components in one bucket of more nodes than were compared in full.

    The classes above need no such pairs; this is for nodes with keys of another kind.
    """
    rows = nodes.select("h", "size", F.posexplode("keys").alias("t", "key")).join(label, "h")
    several = rows.groupBy("t", "key").agg(F.count(F.lit(1)).alias("n"), F.min("label").alias("low"), F.max("label").alias("high"))
    several = several.where((F.col("n") > AHEAD + 1) & (F.col("low") < F.col("high"))).select("t", "key")
    some = cut(rows.join(several, ["t", "key"], "left_semi"))
    one, two = some.select("t", "key", F.col("h").alias("a"), F.col("size").alias("m"), F.col("label").alias("x")), some.select("t", "key", F.col("h").alias("b"), F.col("size").alias("n"), F.col("label").alias("y"))
    # the smaller set over the larger one bounds the similarity
    near = (F.col("x") < F.col("y")) & (F.least("m", "n") >= LEAST * F.greatest("m", "n"))
    return one.join(two, ["t", "key"]).where(near).select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct()


def near_classes(docs: DataFrame) -> DataFrame:
    """(doc_id, component_id): the smallest id that can be reached over links of at least LEAST similarity."""
    rows = docs.where("doc_id is not null").select("doc_id", text_bytes().alias("text"))
    n = rows.count()
    tables, width = tables_for(n)
    found = cut(rows.mapInArrow(partial(_keys, tables=tables, width=width), "doc_id long, h long, size long, fp binary, keys array<long>"))
    nodes = cut(found.groupBy("h").agg(F.min("doc_id").alias("rep"), F.first("size").alias("size"), F.first("fp").alias("fp"), F.first("keys").alias("keys")))
    stars = checked_links(rows, nodes, components(coarse_links(nodes, n * tables)))
    label = cut(nodes.select("h", "rep").join(stars, nodes.h == stars.u, "left").select("h", "rep", F.coalesce("v", "h").alias("label")))
    least = label.groupBy("label").agg(F.min("rep").alias("component_id"))
    return found.select("doc_id", "h").join(label.join(least, "label").select("h", "component_id"), "h").select("doc_id", "component_id")
