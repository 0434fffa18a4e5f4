"""Near-duplicate classes by SimHash fingerprints, found through pigeonhole blocks.

Fingerprints within `MAX_BITS` bits of each other agree on at least three of six bit blocks, so every close
pair meets in at least one of the twenty tables keyed by three blocks. Equal fingerprints are merged before
that. Inside a bucket of equal keys a spanning forest of the verified links is kept rather than all pairs, and
the forests are joined to components.

Defined results: a null or blank text has fingerprint zero and links like any other; rows with a null id are
left out; repeated rows come back as often as they occur; an empty table gives an empty result; other columns
are ignored whatever their names.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import jaccard
from .common import cut, groups_for, table, text_bytes
from .components import components

MAX_BITS = 3
SHINGLE_WORDS = 3
SEED = 42
BLOCKS = 6  # bit blocks; MAX_BITS of them may differ
ROWS_PER_GROUP = 400_000


def fingerprint(text: bytes) -> int:
    """Majority bits of the XXH64 values of the word shingles (bytes.split cuts at the six ASCII blanks)."""
    words = text.lower().split()
    if not words:
        return 0
    ones = np.zeros(64, np.int64)
    last = max(1, len(words) - SHINGLE_WORDS + 1)
    digest = xxhash.xxh64_intdigest
    for at in range(0, last, 65_536):
        part = words[at : min(at + 65_536, last) + SHINGLE_WORDS - 1]
        shingles = [b" ".join(x) for x in zip(*(part[i:] for i in range(SHINGLE_WORDS)), strict=False)] or [b" ".join(part)]
        values = np.fromiter((digest(x, SEED) for x in shingles), np.uint64, len(shingles))
        ones += np.unpackbits(values.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > last, bitorder="little").view("<u8")[0])


def _fingerprints(batches):
    for batch in batches:
        values = [fingerprint(x.as_buffer().to_pybytes()) for x in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.array(values, np.uint64).view(np.int64))], ["doc_id", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp): the 64 bits as a signed long."""
    rows = docs.where("doc_id is not null").select("doc_id", text_bytes().alias("text"))
    return rows.mapInArrow(_fingerprints, "doc_id long, fp long")


def _block_masks() -> list[int]:
    """Twenty masks, each the union of three of the six bit blocks."""
    cuts = [64 * i // BLOCKS for i in range(BLOCKS + 1)]
    block = [(1 << b) - (1 << a) for a, b in zip(cuts, cuts[1:], strict=False)]
    return [sum(block[i] for i in some) for some in combinations(range(BLOCKS), BLOCKS - MAX_BITS)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def spanning_links(fps: np.ndarray) -> list[tuple[int, int]]:
    """Links of a spanning forest over distinct fingerprints of which pairs within MAX_BITS are linked."""
    links, rest = [], np.arange(len(fps))
    while len(rest):
        queue, rest = [rest[0]], rest[1:]
        while queue and len(rest):
            u = queue.pop()
            near = np.bitwise_count(fps[rest] ^ fps[u]) <= MAX_BITS
            found = rest[near]
            links += [(u, v) for v in found]
            queue += list(found)
            rest = rest[~near]
    return links


def _links(data: pa.Table) -> pa.Table:
    """Rows (t, key, fp, rep) of one group of buckets to links (u > v) between representatives."""
    t, key, fp, rep = (data.column(c).to_numpy() for c in ("t", "key", "fp", "rep"))
    order = np.lexsort((rep, key, t))
    t, key, fp, rep = t[order], key[order], fp[order].view(np.uint64), rep[order]
    starts = np.flatnonzero(np.r_[True, (t[1:] != t[:-1]) | (key[1:] != key[:-1])])
    sizes = np.diff(np.r_[starts, len(t)])
    twos = starts[sizes == 2]
    twos = twos[np.bitwise_count(fp[twos] ^ fp[twos + 1]) <= MAX_BITS]
    u, v = [rep[twos + 1]], [rep[twos]]
    for a, n in zip(starts[sizes > 2], sizes[sizes > 2], strict=True):
        if pairs := spanning_links(fp[a : a + n]):
            ij = np.array(pairs) + a
            u.append(rep[ij.max(1)])
            v.append(rep[ij.min(1)])
    return pa.table({"u": np.concatenate(u), "v": np.concatenate(v)})


def links(distinct: DataFrame, n: int) -> DataFrame:
    """Distinct fingerprints (fp, rep), n of them, to links (u, v), u > v, that keep all components whole."""
    groups = groups_for(20 * n, ROWS_PER_GROUP)
    keys = F.array(*[F.struct(F.lit(i).alias("t"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("key")) for i, m in enumerate(_block_masks())])
    rows = distinct.select("fp", "rep", F.explode(keys).alias("k")).select("k.t", "k.key", "fp", "rep")
    rows = rows.withColumn("g", F.pmod(F.xxhash64("t", "key"), F.lit(groups)))
    return rows.groupBy("g").applyInArrow(_links, "u long, v long")


def near_classes(docs: DataFrame) -> DataFrame:
    """(doc_id, fp, component_id): the smallest id that can be reached over links of at most MAX_BITS bits."""
    fps = cut(fingerprints(docs))
    distinct = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("rep")))
    stars = components(links(distinct, distinct.count()))
    of = distinct.join(stars, distinct.rep == stars.u, "left").select("fp", F.coalesce("v", "rep").alias("component_id"))
    return fps.join(of, "fp").select("doc_id", "fp", "component_id")


def op9_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_classes(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame) -> DataFrame:
    """The documents that are the smallest id of their class at five-word Jaccard similarity; rows without an id stay."""
    gone = jaccard.near_classes(docs).where("doc_id <> component_id").select("doc_id").distinct()
    return docs.join(gone, docs.doc_id == gone.doc_id, "left_anti")
