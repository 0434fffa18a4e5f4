"""Toxicity by a subsequence-kernel support vector machine with Nyström landmarks.

A text is a bag of units: its blank-delimited tokens, and runs of single-character tokens joined; a token of more than
LONGEST characters gives overlapping windows. Two units are compared by the subsequences of three letters they share,
each weighted by DECAY to the length it spans (at most SPAN), so letters may be separated by inserted characters or
punctuation; a unit's own weight normalises it. A text is as toxic as its most toxic unit.

The machine is trained on labelled texts, by alternation: first every unit carries the labels of all texts it stands in;
then those units of toxic texts are positive that the machine itself scores so, or that it scores highest in a text
without one; all units of clean texts stay negative, those scored as toxic with more weight, and the machine is fitted
again. A positive unit weighs by the texts it stands in, near copies counted once, and little while chance could have
put it there. The sure ones' spellings with inserted characters are added as lighter examples.

The Nyström map is built on LANDMARKS units. As the kernel's features are subsequences, a fitted machine folds
into one weight for each letter triple, and a unit is scored by adding the weights of its subsequences: cost is
linear in the text, with no length limit.

Training uses at most TRAIN_ROWS labelled rows (the first by a hash of the id), each as the set of its units, made where
the texts are; held-out rows never take part. Labels, language, source and id are no inputs of a score.

Defined results: a null or empty text scores like a text without insults; rows with a null id are kept and
count as not held out; rows with a null label are not learnt from; an id labelled both ways counts by its
larger label; without labels of both kinds every score is the share of toxic labels (0 without any); repeated
rows score alike; an empty table gives an empty result.
"""

from __future__ import annotations

import string
import zlib

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import give_back, slices, table

DECAY = 0.8
SPAN = 9
LETTERS = 40  # codes: 0 no letter, 1-26 a-z, 27-37 other letters by code point, 38 and 39 the ends of a unit
START, END = 38, 39
LANDMARKS = 256
TRAIN_ROWS = 8_000  # bound of the training sample
CLEAN_UNITS = 8_000  # bounds of the units that a round is fitted on
TOXIC_UNITS = 12_000
LONGEST = 32  # longer units are cut into overlapping windows
ROUNDS = 5
SEVERAL = 1.5  # toxic texts, near copies counted once, that a unit has to stand in to be learnt
SURE, WEAK, VARIANT, CLEAN, HARD = 40.0, 12.0, 10.0, 2.0, 20.0  # what an example weighs
MOST_TEXTS = 20  # toxic texts, near copies counted once, that are enough to learn a unit in any case
CHUNK_UNITS = 20_000
FIT_UNITS = 4_096
MEMO_UNITS = 250_000
SPACED = regex.compile(r"(?<!\S)\S(?:\s++\S(?!\S)){2,}")
EDGES = string.punctuation


def _letter_codes() -> np.ndarray:
    codes = np.zeros(65_536, np.uint8)
    for c in range(65_536):
        x = chr(c)
        if "a" <= x <= "z":
            codes[c] = 1 + c - ord("a")
        elif x.isalpha():
            codes[c] = 27 + c % 11
    return codes


CODES = _letter_codes()
GAPS = [(a, b) for a in range(1, SPAN) for b in range(1, SPAN - a)]


def units(text: str) -> list[str]:
    """Tokens of the lower-cased text, and runs of single characters joined; repeats included."""
    low = text.lower()
    return low.split() + ["".join(x.split()) for x in SPACED.findall(low)]


def windows(word: str) -> list[str]:
    """A unit without punctuation at its ends, in overlapping windows if it is long."""
    word = word.strip(EDGES)
    if len(word) <= LONGEST:
        return [word]
    return [word[a : a + LONGEST] for a in range(0, len(word) - LONGEST // 2, LONGEST // 2)]


def code_units(words: list[str]) -> np.ndarray:
    """Rows of letter codes between end marks, padded with 0; words of at most LONGEST characters."""
    width = max(1, max(map(len, words), default=1))
    points = np.array(words, dtype=f"<U{width}").view(np.uint32).reshape(len(words), width)
    codes = np.zeros((len(words), width + 2), np.uint8)
    codes[:, 0] = START
    codes[:, 1:-1] = CODES[np.minimum(points, 65_535)]
    codes[np.arange(len(words)), np.fromiter(map(len, words), np.int64, len(words)) + 1] = END
    return codes


def triples(codes: np.ndarray):
    """(index of the letter triple, weight) arrays for each pair of gaps."""
    c = codes.astype(np.int32)
    width = c.shape[1]
    first, second = c * (LETTERS * LETTERS), c * LETTERS
    for a, b in GAPS:
        if a + b < width:
            yield first[:, : width - a - b] + second[:, a : width - b] + c[:, a + b :], DECAY ** (a + b + 1)


# 1 for triples of letters, 0 where one of the three is none
WHOLE = np.ones((LETTERS, LETTERS, LETTERS), np.float32)
WHOLE[0], WHOLE[:, 0], WHOLE[:, :, 0] = 0, 0, 0
WHOLE = WHOLE.ravel()
# what the triples of n letters without a gap weigh, squared
PLAIN = np.array([sum(DECAY ** (2 * (a + b + 1)) * max(0, n - a - b) for a, b in GAPS) for n in range(LONGEST + 3)])


def own_weights(codes: np.ndarray) -> np.ndarray:
    """The norm of each row's features, each occurrence of a triple counted by itself."""
    letters = np.count_nonzero(codes, axis=1)
    out = PLAIN[letters]
    # the end mark stands at the last place that is not padding
    gapped = np.flatnonzero(codes.shape[1] - np.argmax(codes[:, ::-1] == END, axis=1) != letters)
    if len(gapped):
        out[gapped] = sum(w * w * WHOLE.take(at).sum(axis=1) for at, w in triples(codes[gapped]))
    return np.sqrt(np.maximum(out, 1e-12))


def feature_scores(parts: list[str], weights: np.ndarray) -> np.ndarray:
    """Normalised sums of `weights` (triples, or triples by columns) over units of at most LONGEST characters."""
    out = np.zeros((len(parts), *weights.shape[1:]), np.float32)
    at_once = CHUNK_UNITS if weights.ndim == 1 else 1 + 200_000 // weights.shape[1]
    order = np.argsort(np.fromiter(map(len, parts), np.int64, len(parts)), kind="stable")
    for a in range(0, len(parts), at_once):
        some = order[a : a + at_once]
        codes = code_units([parts[i] for i in some.tolist()])
        total = np.zeros((len(some), *weights.shape[1:]), np.float32)
        for at, w in triples(codes):
            total += np.float32(w) * weights.take(at, axis=0).sum(axis=1)
        out[some] = total / own_weights(codes).reshape(-1, *[1] * (weights.ndim - 1))
    return out


def landmark_weights(words: list[str]) -> np.ndarray:
    """The normalised features of each landmark as a column."""
    out = np.zeros((LETTERS**3, len(words)), np.float32)
    for i, w in enumerate(words):
        codes = code_units([w])
        for at, weight in triples(codes):
            np.add.at(out[:, i], at.ravel(), weight)
        out[:, i] *= WHOLE / own_weights(codes)[0]
    return out


def svm(x: np.ndarray, y: np.ndarray, cost: np.ndarray) -> np.ndarray:
    """Primal squared-hinge machine by Newton steps; the last column of x is the bias."""
    w = np.zeros(x.shape[1])
    ridge = np.eye(len(w))
    ridge[-1, -1] = 1e-3
    for _ in range(30):
        left, right = ridge.copy(), np.zeros(len(w))
        for a in range(0, len(x), FIT_UNITS):
            xs, ys, c = x[a : a + FIT_UNITS].astype(float), y[a : a + FIT_UNITS], cost[a : a + FIT_UNITS]
            on = ys * (xs @ w) < 1
            xs, c = xs[on], c[on]
            left += (xs * c[:, None]).T @ xs
            right += xs.T @ (c * ys[on])
        new = np.linalg.solve(left, right)
        if np.abs(new - w).max() < 1e-6:
            break
        w = new
    return w


def insertions(word: str) -> list[str]:
    """The word with its letters set apart, with characters put in and with one doubled."""
    mid = len(word) // 2
    return [".".join(word), "-".join(word), "**".join(word), "***".join(word), word[:mid] + "*" + word[mid:], word[: mid + 1] + "x" + word[mid + 1 :], word[:mid] + word[mid] + word[mid:], word[:1] + "_" + word[1:]]


class Model:
    """A weight for each letter triple, a bias, and the line that turns the largest unit score to log-odds."""

    def __init__(self, weights: np.ndarray, bias: float, slope: float, shift: float):
        self.weights, self.bias, self.slope, self.shift = weights, bias, slope, shift

    def unit_scores(self, words: list[str]) -> np.ndarray:
        """The score of each unit, of the best window of a long one."""
        parts = [windows(w) for w in words]
        scores = feature_scores([x for some in parts for x in some], self.weights)
        starts = np.cumsum([0, *map(len, parts)])[:-1]
        return np.maximum.reduceat(scores, starts) + self.bias if len(words) else scores

    def probability(self, top: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * top + self.shift, -50, 50)))


def _line(top: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Logistic regression of labels on the largest unit score, ridged; the slope is kept positive."""
    x = np.c_[top, np.ones(len(top))]
    w = np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -50, 50)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(2), x.T @ (y - p) - 1e-2 * w)
        w = w + step
        if np.abs(step).max() < 1e-8:
            break
    return max(float(w[0]), 1e-3), float(w[1])


class Bags:
    """The sets of units of labelled texts: unit texts, and the unit numbers of text i at [start[i], start[i + 1])."""

    def __init__(self, names: list[str], units: np.ndarray, start: np.ndarray):
        self.names, self.units, self.start = names, units, start

    @classmethod
    def of(cls, bags: list[list[str]]) -> Bags:
        names = sorted({w for bag in bags for w in bag})
        number = {w: i for i, w in enumerate(names)}
        return cls(names, np.array([number[w] for bag in bags for w in bag], np.int32), np.cumsum([0, *map(len, bags)]))

    def __len__(self) -> int:
        return len(self.start) - 1

    def shares(self) -> np.ndarray:
        """One over the number of texts that share a text's smallest unit hash: near copies mostly do, and weigh as one text."""
        hashes = np.fromiter((zlib.crc32(w.encode()) for w in self.names), np.int64, len(self.names))
        least = np.array([hashes[self.units[a:b]].min(initial=2**32) for a, b in zip(self.start, self.start[1:])], np.int64)
        _, of, size = np.unique(least, return_inverse=True, return_counts=True)
        return 1 / size[of]

    def counts(self, weight: np.ndarray) -> np.ndarray:
        """The weight of the texts that each unit stands in."""
        return np.bincount(self.units, np.repeat(weight, np.diff(self.start)), len(self.names))

    def best(self, scores: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray]:
        """(largest score, its unit or -1) of each text."""
        top, at = np.full(len(self), least), np.full(len(self), -1)
        for i, (a, b) in enumerate(zip(self.start, self.start[1:])):
            if b > a:
                own = self.units[a:b]
                j = own[scores[own].argmax()]
                if scores[j] > least:
                    top[i], at[i] = scores[j], j
        return top, at


def sets_of(texts: list[str]) -> list[list[str]]:
    """The distinct windows of each text's units."""
    return [sorted({x for w in set(units(t)) for x in windows(w)} - {""}) for t in texts]


def train(bags: Bags, labels: np.ndarray, variants: bool = True) -> Model:
    """Fit on bags labelled 0 and 1; without variants, on the units as they occur alone."""
    share = float(labels.mean()) if len(labels) else 0.0
    if not 0 < share < 1:
        return Model(np.zeros(LETTERS**3, np.float32), 0.0, 0.0, 50.0 * (2 * share - 1))
    rng = np.random.default_rng(5)
    toxic = labels == 1
    each = bags.shares()
    positive, negative = bags.counts(each * toxic), bags.counts(each * ~toxic)
    long = np.fromiter(map(len, bags.names), np.int64, len(bags.names)) >= 3
    least = min(MOST_TEXTS, max(1.5, np.log(10 * len(bags.names) + 1) / np.log(1 / share)))
    # the units of clean texts: the most frequent half of the bound, and an even sample of the others
    pool = np.flatnonzero((negative > 0) & long)
    pool = pool[np.lexsort((pool, -negative[pool]))]
    if len(pool) > CLEAN_UNITS:
        pool = np.r_[pool[: CLEAN_UNITS // 2], rng.choice(pool[CLEAN_UNITS // 2 :], CLEAN_UNITS // 2, replace=False)]
    # at first a unit stands for every text it is in, on both sides, each side's texts weighing one together
    lean = positive * (1 - share) - negative * share
    own = np.flatnonzero((positive > 0) & long)
    own = own[np.lexsort((own, -lean[own]))][:TOXIC_UNITS]
    chosen, weight = own, positive[own] * (1 - share)
    other, cost = own, negative[own] * share
    hard = np.zeros(0, np.int64)
    model = None
    for turn in range(ROUNDS):
        order = np.argsort(-weight if turn else -lean[own], kind="stable")
        marks = list(dict.fromkeys([*chosen[order[: LANDMARKS // 2]].tolist(), *hard[: LANDMARKS // 4].tolist()]))
        marks += rng.choice(pool, min(len(pool), LANDMARKS - len(marks)), replace=False).tolist() if len(pool) else []
        marks = list(dict.fromkeys(marks))
        columns = landmark_weights([bags.names[i] for i in marks])
        gram = feature_scores([bags.names[i] for i in marks], columns)
        value, vector = np.linalg.eigh((gram + gram.T) / 2)
        root = (vector / np.sqrt(np.maximum(value, 1e-3))) @ vector.T
        spread = [x for i in chosen[: int(sure.sum())] for x in insertions(bags.names[i])] if variants and turn else []
        spread = [x for x in spread if len(x) <= LONGEST]
        if turn:
            other, cost = np.r_[pool, hard], np.r_[np.full(len(pool), CLEAN), np.full(len(hard), HARD)]
        words = [bags.names[i] for i in chosen] + spread + [bags.names[i] for i in other]
        y = np.r_[np.ones(len(chosen) + len(spread)), -np.ones(len(other))]
        c = np.r_[weight, np.full(len(spread), VARIANT), cost]
        x = np.ones((len(words), len(marks) + 1), np.float32)
        for a in range(0, len(words), FIT_UNITS):
            x[a : a + FIT_UNITS, :-1] = feature_scores(words[a : a + FIT_UNITS], columns) @ root
        w = svm(x, y, c)
        del x
        model = Model((columns @ (root @ w[:-1])).astype(np.float32), float(w[-1]), 1.0, 0.0)
        scores = feature_scores(bags.names, model.weights) + model.bias
        # clean units that score as toxic are learnt from next time; each toxic text names its best unit
        clean = np.flatnonzero(negative > 0)
        worst = clean[np.argsort(-scores[clean], kind="stable")[: CLEAN_UNITS // 4]]
        hard = np.array(list(dict.fromkeys([*worst[scores[worst] > -0.5].tolist(), *hard.tolist()])), np.int64)
        top, at = bags.best(scores, -np.inf)
        named = toxic & (at >= 0) & (top <= 0)
        seen = scores > 0
        seen[at[named]] = True
        if turn:
            seen |= sure  # what was learnt once stays
        # a sure witness stands in more toxic texts than chance would put it in; others, never seen in clean texts, weigh little
        sure = seen & long & (positive >= least) & (positive > 2 * negative)
        weak = seen & long & (positive >= SEVERAL) & (negative == 0) & ~sure
        chosen = np.r_[np.flatnonzero(sure), np.flatnonzero(weak)]
        if not len(chosen):
            break
        weight = np.where(sure[chosen], SURE, WEAK) * np.sqrt(positive[chosen])
    top, _ = bags.best(scores, model.bias)
    model.slope, model.shift = _line(top, labels.astype(float))
    return model


def held_out() -> Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame) -> tuple[Bags, np.ndarray]:
    """The sets of units of at most TRAIN_ROWS rows with labels, none of them held out; equal sets once for each label."""
    marks = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    # chosen before the texts are fetched; the order is a hash, so the choice is an even sample
    some = marks.where(~held_out()).orderBy(F.xxhash64("doc_id"), "doc_id").limit(TRAIN_ROWS)

    def run(batches):
        give_back()
        for batch in (x for whole in batches for x in slices(whole, 2)):
            bags = sets_of([x or "" for x in batch.column("text").to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), pa.array(bags, pa.list_(pa.string()))], ["doc_id", "toxic", "units"])

    rows = docs.select("doc_id", "text").join(F.broadcast(some), "doc_id").select("doc_id", "toxic", "text").mapInArrow(run, "doc_id long, toxic int, units array<string>")
    got = rows.groupBy("toxic", F.xxhash64("units").alias("h")).agg(F.min("doc_id").alias("doc_id"), F.first("units").alias("units")).orderBy("doc_id", "toxic").toArrow()
    lists = got.column("units").combine_chunks()
    coded = lists.flatten().dictionary_encode()
    names = coded.dictionary.to_pylist()
    rank = np.empty(len(names), np.int32)
    order = sorted(range(len(names)), key=names.__getitem__)
    rank[order] = np.arange(len(names))
    start = np.r_[0, np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False))].astype(np.int64)
    labels_of = got.column("toxic").to_numpy().astype(int)
    return Bags([names[i] for i in order], rank[coded.indices.to_numpy()] if len(names) else np.zeros(0, np.int32), start), labels_of


def by_position(docs: DataFrame, model: Model) -> DataFrame:
    """The columns of docs as c0, c1, ..., and toxicity_score double."""
    held = docs.sparkSession.sparkContext.broadcast((model.weights, model.bias, model.slope, model.shift))

    def run(batches):
        give_back()
        model = Model(*held.value)
        memo: dict[str, float] = {}
        for batch in (x for whole in batches for x in slices(whole, at)):
            bags = [units(x or "") for x in batch.column(at).to_pylist()]
            new = set().union(*bags) - memo.keys()
            if len(memo) + len(new) > MEMO_UNITS:
                memo.clear()
                new = set().union(*bags)
            new = list(new)
            memo.update(zip(new, model.unit_scores(new).tolist()))
            tops = [max(map(memo.__getitem__, words), default=model.bias) for words in bags]
            score = model.probability(np.array(tops, float))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score)], [*batch.schema.names, "toxicity_score"])

    from pyspark.sql.types import DoubleType, StructField, StructType

    # by position, so that no column name can clash with ours; the text goes there once
    rows, at = docs.toDF(*[f"c{i}" for i in range(len(docs.columns))]), docs.columns.index("text")
    return rows.mapInArrow(run, StructType([*rows.schema.fields, StructField("toxicity_score", DoubleType())]))


def scored(docs: DataFrame, model: Model) -> DataFrame:
    """All columns of docs, and toxicity_score double, which takes the place of a column of that name."""
    out = by_position(docs, model)
    keep = [(c, n) for c, n in zip(out.columns, docs.columns, strict=False) if n.lower() != "toxicity_score"]
    return out.select(*[F.col(c).alias(n) for c, n in keep], "toxicity_score")


def fit(docs: DataFrame, labels: DataFrame) -> Model:
    return train(*training_rows(docs, labels))


def op1_subsequence_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(docs, table(spark, sf_dir, "labels"))
    found = scored(docs, model).select("doc_id", held_out().alias("held_out"), F.col("toxicity_score").alias("score"))
    return found.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def keep_clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that score below one half."""
    return by_position(docs, fit(docs, labels)).where("toxicity_score < 0.5").drop("toxicity_score").toDF(*docs.columns)
