"""Byte-pair encoding with word ends, through a lexicon of frequent words and exact merges for the rest.

Frequent words are counted over all documents, encoded once and compiled into a minimal acyclic transducer
(`lexicon`), which the executors memory-map. Words outside it are merged in step, all words of a length at
once, each by the lowest-ranked pair, leftmost first. The lexicon changes speed only, never a result.

Defined results: a null or empty text has no ids and decodes to the empty text; rows with a null id are kept;
repeated rows are encoded each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import os
import tempfile
import unicodedata
from collections import Counter
from itertools import chain

import numpy as np
import pyarrow as pa
import regex
from pyspark import SparkFiles
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import lexicon
from .common import give_back, hadoop_path, new_path, slices, table, text_bytes

LEXICON_WORDS = 65_536  # bound of the lexicon
LONGEST_IN_STEP = 40  # bytes; longer words are merged one by one with a heap
MEMO_WORDS = 400_000  # bound of what a task remembers
COUNTED_WORDS = 500_000  # a task hands on its counts beyond this
NO_RANK = np.int32(2**31 - 1)
# Blocks whose characters every Unicode version in use classes alike; texts with others are split by the library itself.
SETTLED = regex.compile("[\\u0000-\\u0557\\u1e00-\\u1fff\\u2000-\\u206f\\u20a0-\\u20bf\\u2100-\\u214f\\u3000-\\u30ff\\u4e00-\\u9fa5\\uac00-\\ud7a3]*")


def default_path() -> str:
    from listmeet import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in the vocabulary: itself where it prints, else from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


def read_model(path: str) -> dict[str, np.ndarray]:
    """Arrays of a tokenizer file: byte ids (inner and word-final), merge pairs and their results, token texts."""
    with open(path, "rb") as f:
        raw = f.read()
    data = json.loads(raw)
    vocab, end = data["model"]["vocab"], data["model"]["end_of_word_suffix"]
    letters = byte_letters()
    pairs = [x if isinstance(x, list) else x.split(" ") for x in data["model"]["merges"]]
    keys = np.array([vocab[a] << 32 | vocab[b] for a, b in pairs], np.uint64)
    made = np.array([vocab[a.removesuffix(end) + b if a.endswith(end) else a + b] for a, b in pairs], np.int32)
    rank_keys, rank_places = lexicon.hash_table(keys)
    added = {x["content"]: x["id"] for x in data["added_tokens"]}
    texts = {i: x for x, i in (vocab | added).items()}
    pieces = [texts.get(i, "").encode() for i in range(max(texts) + 1)]
    return {
        "inner": np.array([vocab[x] for x in letters], np.int32), "last": np.array([vocab[x + end] for x in letters], np.int32),
        "rank_keys": rank_keys, "rank_places": rank_places, "made": made,
        "piece_start": np.r_[0, np.cumsum([len(x) for x in pieces])].astype(np.int64), "piece_text": np.frombuffer(b"".join(pieces), np.uint8),
        "added_ids": np.array(list(added.values()), np.int32), "added_text": np.frombuffer("\n".join(added).encode(), np.uint8),
        "file": np.frombuffer(raw, np.uint8),
    }


class Encoder:
    """Encodes and decodes with the arrays of a model and, where given, of a lexicon."""

    def __init__(self, arrays: dict[str, np.ndarray]):
        self.a = arrays
        names = bytes(arrays["added_text"]).decode().split("\n")
        self.added = dict(zip(names, arrays["added_ids"].tolist(), strict=True))
        self.added_split = regex.compile("(" + "|".join(map(regex.escape, sorted(names, key=len, reverse=True))) + ")")
        self.words = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
        self.library = None
        text, start = bytes(arrays["piece_text"]), arrays["piece_start"].tolist()
        self.pieces = [text[i:j] for i, j in zip(start, start[1:])]
        self.forget()

    def forget(self) -> None:
        """Start the memo anew: word to position; ids (in one pool) and decoded text by position."""
        self.memo: dict[str, int] = {}
        self.pool, self.starts, self.sizes = np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.said: list[bytes] = []
        for name, i in self.added.items():
            self._learn([name], [np.array([i], np.int32)])

    def _learn(self, words: list[str], ids: list[np.ndarray]) -> None:
        at = len(self.said)
        self.memo.update(zip(words, range(at, at + len(words))))
        sizes = np.fromiter(map(len, ids), np.int64, len(ids))
        self.starts = np.r_[self.starts, len(self.pool) + np.cumsum(sizes) - sizes]
        self.sizes = np.r_[self.sizes, sizes]
        flat = np.concatenate(ids)
        self.pool = np.r_[self.pool, flat]
        said, pieces = [self.pieces[i] for i in flat.tolist()], 0
        for n in sizes.tolist():
            self.said.append(b" ".join(said[pieces : pieces + n]))
            pieces += n

    def split(self, text: str) -> list[str]:
        """Words of a text; added tokens stand as words of their own."""
        if "<|" not in text:
            return self._split_plain(text)
        out: list[str] = []
        for part in self.added_split.split(text):
            out += [part] if part in self.added else self._split_plain(part)
        return out

    def _split_plain(self, text: str) -> list[str]:
        if not text.isascii():
            if SETTLED.match(text).end() < len(text):
                return self._split_by_library(text)
            if not unicodedata.is_normalized("NFC", text):
                text = unicodedata.normalize("NFC", text)
        # the file's folding of white space is left out: no word holds any
        return self.words.findall(text.replace("Σ", "σ").lower())

    def _split_by_library(self, text: str) -> list[str]:
        """Words as the tokenizers library normalises and splits, which settles characters of recent Unicode versions."""
        if self.library is None:
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_str(bytes(self.a["file"]).decode())
            back = {x: i for i, x in enumerate(byte_letters())}
            self.from_letters = lambda x: bytes(back[c] for c in x).decode()
        normal = self.library.normalizer.normalize_str(text)
        return [self.from_letters(x) for x, _ in self.library.pre_tokenizer.pre_tokenize_str(normal)]

    def _ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        keys = (a.astype(np.uint64) << np.uint64(32)) | b.astype(np.uint64)
        at = lexicon.find(self.a["rank_keys"], self.a["rank_places"], keys.ravel())
        return np.where(at < 0, NO_RANK, at).astype(np.int32).reshape(a.shape)

    def merge_words(self, words: list[bytes]) -> list[np.ndarray]:
        """Ids of non-empty words by merging alone."""
        out: list[np.ndarray] = [None] * len(words)  # type: ignore[list-item]
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        for size in np.unique(sizes):
            rows = np.flatnonzero(sizes == size)
            if size > LONGEST_IN_STEP:
                for r in rows:
                    out[r] = self._merge_long(words[r])
                continue
            letters = np.frombuffer(b"".join([words[r] for r in rows]), np.uint8).reshape(-1, size)
            ids = self.a["inner"][letters]
            ids[:, -1] = self.a["last"][letters[:, -1]]
            ranks = self._ranks(ids[:, :-1], ids[:, 1:])
            while len(rows):
                width = ids.shape[1]
                if width > 1:
                    at = ranks.argmin(1)
                    low = ranks[np.arange(len(rows)), at]
                    done = low == NO_RANK
                else:
                    done = np.ones(len(rows), bool)
                for r, x in zip(rows[done].tolist(), ids[done], strict=True):
                    out[r] = x
                if done.all():
                    break
                rows, ids, ranks, at, low = rows[~done], ids[~done], ranks[~done], at[~done], low[~done]
                each, cols = np.arange(len(rows)), np.arange(width - 1)
                ids[each, at] = self.a["made"][low]
                ids = np.take_along_axis(ids, cols + (cols > at[:, None]), 1)
                cols = cols[:-1]
                ranks = np.take_along_axis(ranks, cols + (cols >= at[:, None]), 1)
                left, right = np.flatnonzero(at > 0), np.flatnonzero(at < width - 2)
                ranks[left, at[left] - 1] = self._ranks(ids[left, at[left] - 1], ids[left, at[left]])
                ranks[right, at[right]] = self._ranks(ids[right, at[right]], ids[right, at[right] + 1])
        return out

    def _merge_long(self, word: bytes) -> np.ndarray:
        """One long word: a heap of (rank, place) over a linked list of symbols."""
        letters = np.frombuffer(word, np.uint8)
        ids = self.a["inner"][letters]
        ids[-1] = self.a["last"][letters[-1]]
        heap = [(r, i) for i, r in enumerate(self._ranks(ids[:-1], ids[1:]).tolist()) if r != NO_RANK]
        heapq.heapify(heap)
        symbols, after, before = ids.tolist(), [*range(1, len(ids)), -1], [*range(-1, len(ids) - 1)]
        rank = lambda i, j: int(self._ranks(np.array([symbols[i]]), np.array([symbols[j]]))[0])
        while heap:
            r, i = heapq.heappop(heap)
            j = after[i]
            if symbols[i] < 0 or j < 0 or rank(i, j) != r:
                continue
            symbols[i], symbols[j] = int(self.a["made"][r]), -1
            after[i] = after[j]
            if after[i] >= 0:
                before[after[i]] = i
            for a, b in ((before[i], i), (i, after[i])):
                if a >= 0 and b >= 0 and (x := rank(a, b)) != NO_RANK:
                    heapq.heappush(heap, (x, a))
        return np.array([x for x in symbols if x >= 0], np.int32)

    def learn(self, words: list[str]) -> None:
        """Put distinct new words into the memo: through the transducer, the rest by merging."""
        raw = [x.encode() for x in words]
        ids: list[np.ndarray] = [None] * len(words)  # type: ignore[list-item]
        number = lexicon.numbers(self.a, raw) if "arc_keys" in self.a else np.full(len(words), -1)
        have = np.flatnonzero(number >= 0)
        start = self.a["out_start"][number[have]].tolist() if len(have) else []
        stop = self.a["out_start"][number[have] + 1].tolist() if len(have) else []
        held = self.a.get("out_ids")
        for w, i, j in zip(have.tolist(), start, stop, strict=True):
            ids[w] = held[i:j]
        rest = np.flatnonzero(number < 0).tolist()
        for w, x in zip(rest, self.merge_words([raw[w] for w in rest]), strict=True):
            ids[w] = x
        self._learn(words, ids)

    def encode_many(self, texts: list[str]) -> list[tuple[np.ndarray, bytes]]:
        """(ids, decoded text as UTF-8) of each text."""
        split = [self.split(x) for x in texts]
        new = set().union(*split) - self.memo.keys()
        if len(self.memo) + len(new) > MEMO_WORDS:
            self.forget()
            new = set().union(*split) - self.memo.keys()
        if new:
            self.learn(list(new))
        counts = np.fromiter(map(len, split), np.int64, len(split))
        at = np.fromiter(map(self.memo.__getitem__, chain.from_iterable(split)), np.int64, int(counts.sum()))
        sizes = self.sizes[at]
        ends = np.cumsum(sizes)
        ids = self.pool[np.repeat(self.starts[at] - ends + sizes, sizes) + np.arange(ends[-1] if len(ends) else 0)]
        stops = np.r_[0, ends][np.cumsum(counts)].tolist()
        places, said, out, w, start = at.tolist(), self.said, [], 0, 0
        for n, stop in zip(counts.tolist(), stops, strict=True):
            out.append((ids[start:stop], b" ".join([said[i] for i in places[w : w + n]])))
            w, start = w + n, stop
        return out

    def decode(self, ids: np.ndarray) -> str:
        """Token texts with blanks between, as the file names no decoder."""
        return b" ".join([self.pieces[i] for i in ids.tolist()]).decode()


def _texts(column: pa.Array) -> list[str]:
    return [str(x.as_buffer(), "utf-8", "replace") for x in column]


def word_counts(docs: DataFrame, arrays: dict[str, np.ndarray]) -> DataFrame:
    """(word, n) over all texts."""
    held = docs.sparkSession.sparkContext.broadcast(arrays)

    def run(batches):
        give_back()
        encoder, counts = Encoder(held.value), Counter()

        def out():
            return pa.RecordBatch.from_arrays([pa.array(list(counts)), pa.array(list(counts.values()), pa.int64())], ["word", "n"])

        for batch in (x for whole in batches for x in slices(whole, 0)):
            for text in _texts(batch.column(0)):
                counts.update(encoder.split(text))
                if len(counts) > COUNTED_WORDS:
                    yield out()
                    counts.clear()
        if counts:
            yield out()

    parts = docs.select(text_bytes().alias("text")).mapInArrow(run, "word string, n long")
    return parts.groupBy("word").agg(F.sum("n").alias("n"))


def build_lexicon(docs: DataFrame, arrays: dict[str, np.ndarray], most: int = LEXICON_WORDS) -> dict[str, np.ndarray]:
    """The transducer of the `most` most frequent words (ties: word order), with their ids as outputs."""
    rows = word_counts(docs, arrays).where(F.octet_length("word") <= 64).orderBy(F.desc("n"), "word").limit(most).toArrow()
    words = sorted(x.encode() for x in rows.column("word").to_pylist() if x not in {"<|startoftext|>", "<|endoftext|>"})
    return lexicon.compile_words(words, Encoder(arrays).merge_words(words))


def share(spark: SparkSession, arrays: dict[str, np.ndarray]) -> str:
    """Put a file of the arrays into shared storage and have Spark hand it to every executor; returns the name to ask for."""
    with tempfile.TemporaryDirectory(prefix="lexicon-") as folder:
        path = os.path.join(folder, "arrays")
        lexicon.save(path, arrays)
        target = new_path(spark)
        fs, place = hadoop_path(spark, target)
        fs.copyFromLocalFile(spark.sparkContext._jvm.org.apache.hadoop.fs.Path("file://" + path), place)
    spark.sparkContext.addFile(str(fs.makeQualified(place).toString()))
    return target.rsplit("/", 1)[1]


def encoded(docs: DataFrame, run_row, schema: str, keep: list, path: str | None = None) -> DataFrame:
    """Columns `keep` of docs (the text comes last, as bytes) with `run_row(ids, decoded)`'s columns of `schema`."""
    spark = docs.sparkSession
    model = read_model(path or default_path())
    name = share(spark, model | build_lexicon(docs, model))

    def run(batches):
        give_back()
        encoder = Encoder(lexicon.load(SparkFiles.get(name)))
        for batch in (x for whole in batches for x in slices(whole, whole.num_columns - 1)):
            rows = [run_row(*x) for x in encoder.encode_many(_texts(batch.column(batch.num_columns - 1)))]
            cols = [pa.array(list(c), f.type) for c, f in zip(zip(*rows, strict=True), new, strict=True)] if rows else [pa.array([], f.type) for f in new]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *cols], [*batch.schema.names[:-1], *(f.name for f in new)])

    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    rows = docs.select(*keep, text_bytes().alias("text"))
    new = list(to_arrow_schema(StructType.fromDDL(schema)))
    kept = StructType([f for f in rows.schema.fields if f.name != "text"])
    return rows.mapInArrow(run, StructType([*kept.fields, *StructType.fromDDL(schema).fields]))


def tokenize(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, ids array<int>, decoded) of every text."""
    return encoded(docs, lambda ids, text: (ids, text.decode()), "ids array<int>, decoded string", ["doc_id"], path)


def _digests(ids: np.ndarray, text: bytes) -> tuple:
    return len(ids), hashlib.sha256(ids.astype("<u4").tobytes()).hexdigest(), hashlib.sha256(text).hexdigest()


def token_digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every text."""
    return encoded(docs, _digests, "n_tokens long, ids_sha256 string, decoded_sha256 string", ["doc_id"], path)


def op3_transducer_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_digests(table(spark, sf_dir, "documents"))
