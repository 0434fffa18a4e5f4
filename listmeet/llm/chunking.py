"""Substring deduplication by content-defined chunks.

A gear hash of the last 32 bytes runs over every text, and a chunk ends where its top CUT_BITS bits are zero,
at LEAST bytes or more and at MOST bytes at the latest; so an insertion moves the cuts near it only. A chunk
that stands earlier in the corpus, in order of (id, place), is dropped.

Digests are aggregated before they meet, and only digests that occur twice are joined back, as an equi-join
that Spark may split where one digest is very frequent.

Defined results: null texts are empty and have no chunk; a text under LEAST bytes is one chunk, and a last piece
under LEAST bytes belongs to the chunk before it; chunks repeated within one text go too; rows of one id count
as one text, and equal rows are kept alike; rows with a null id are left out; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, release, table, text_bytes
from .repeats import _drop, in_parts

LEAST, MOST, CUT_BITS = 32, 512, 5
GEAR = np.random.default_rng(31).integers(0, 2**32, 256, np.uint32)


def gear_hashes(data: np.ndarray) -> np.ndarray:
    """The gear hash after each byte: the byte's number added to twice the hash before, in 32 bits."""
    h, width = GEAR[data], 1
    while width < 32:
        more = h.copy()
        more[width:] += h[:-width] << np.uint32(width)
        h, width = more, 2 * width
    return h


def chunk_ends(texts: list[bytes]) -> list[list[int]]:
    """Ends of each text's chunks. A hash never reaches over LEAST bytes, so texts can be hashed as one string."""
    data = np.frombuffer(b"".join(texts), np.uint8)
    places = (np.flatnonzero(gear_hashes(data) >> np.uint32(32 - CUT_BITS) == 0) + 1).tolist() if len(data) else []
    out, j, start, n = [], 0, 0, len(places)
    for text in texts:
        end, last, ends = start + len(text), start, []
        while j < n and places[j] <= end:
            x = places[j]
            j += 1
            while x - last > MOST:
                last += MOST
                ends.append(last - start)
            if x - last >= LEAST:
                ends.append(x - start)
                last = x
        while end - last > MOST:
            last += MOST
            ends.append(last - start)
        if end > last:
            if end - last < LEAST and ends:
                ends.pop()
            ends.append(end - start)
        out.append(ends)
        start = end
    return out


def _chunks(batches):
    for batch in batches:
        ids, texts = batch.column("doc_id").to_numpy(), batch.column("text").to_pylist()
        who, starts, ends, digests = [], [], [], []
        for a, b in in_parts(texts):
            for i, stops in zip(range(a, b), chunk_ends(texts[a:b]), strict=True):
                begin, text = 0, texts[i]
                for stop in stops:
                    digests.append(hashlib.blake2b(text[begin:stop], digest_size=16).digest())
                    starts.append(begin)
                    begin = stop
                ends += stops
                who.append(len(stops))
        halves = np.frombuffer(b"".join(digests), "<i8").reshape(-1, 2)
        doc = np.repeat(ids, who)
        cols = [doc, halves[:, 0], halves[:, 1], np.array(starts, np.int64), np.array(ends, np.int64)]
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in cols], ["doc_id", "d1", "d2", "start", "end"])


def chunks(docs: DataFrame) -> DataFrame:
    """(doc_id, d1, d2, start, end) of every chunk; d1 and d2 are the halves of its digest."""
    rows = docs.where("doc_id is not null").select("doc_id", text_bytes().alias("text"))
    return rows.mapInArrow(_chunks, "doc_id long, d1 long, d2 long, start long, end long")


def repeated_chunks(all_chunks: DataFrame) -> DataFrame:
    """(doc_id, start, end) of the chunks that stand earlier in the corpus."""
    place = F.struct("doc_id", "start")
    twice = all_chunks.groupBy("d1", "d2").agg(F.min(place).alias("first"), F.max(place).alias("last")).where("first <> last")
    # stored, so that both sides are dealt out for the join alone and Spark may split a frequent digest
    twice = cut(twice.select("d1", "d2", "first"))
    return all_chunks.join(twice, ["d1", "d2"]).where(place != F.col("first")).select("doc_id", "start", "end")


def _kept(batches):
    for batch in batches:
        texts, spans, counts = (batch.column(c).to_pylist() for c in ("text", "spans", "n_chunks"))
        gone, kept = [], []
        for text, some in zip(texts, spans, strict=True):
            some = sorted({(s["start"], s["end"]) for s in some or ()})
            starts, ends = np.array([a for a, _ in some], np.int64), np.array([b for _, b in some], np.int64)
            gone.append(int((ends - starts).sum()))
            kept.append(hashlib.sha256(_drop(text, starts, ends) if some else text).hexdigest())
        n = [len(x) for x in texts]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(n, pa.int64()), pa.array([x or 0 for x in counts], pa.int64()), pa.array([len(s or ()) for s in spans], pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())], ["doc_id", "n_bytes", "n_chunks", "n_repeated", "n_removed", "kept_sha256"])


def deduplicated(docs: DataFrame) -> DataFrame:
    """(doc_id, n_bytes, n_chunks, n_repeated, n_removed, kept_sha256) of every document."""
    found = cut(chunks(docs))
    gone = found.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_chunks"))
    spans = cut(repeated_chunks(found)).groupBy("doc_id").agg(F.collect_set(F.struct("start", "end")).alias("spans"))
    release(docs.sparkSession)
    by_id = gone.join(spans, "doc_id", "left")
    rows = docs.where("doc_id is not null").select("doc_id", text_bytes().alias("text")).join(by_id, "doc_id", "left")
    return rows.mapInArrow(_kept, "doc_id long, n_bytes long, n_chunks long, n_repeated long, n_removed long, kept_sha256 string")


def op7_gear_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicated(table(spark, sf_dir, "documents"))
