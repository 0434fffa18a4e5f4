"""Suffix-array deduplication across documents: bytes under a 50-byte string that a smaller id holds too.

A document is cut into stretches of neighbouring 50-byte windows that have the same smallest hash of K bytes.
That hash depends on a window's bytes alone, so equal windows fall under equal keys, wherever they stand. Keys only
say which bytes have to meet: what is removed is decided by suffix sorting and common prefixes.

Documents are dealt out by id into groups of about GROUP_BYTES, and each group speaks for its documents.

1. Each group sends its keys, with the smallest and largest id that hold them. Keys of more than one id are
   shared; every group that has one is told.
2. Each group numbers the distinct strings of its stretches with shared keys and sends each once, with the
   smallest and largest id that hold it. Strings of one key meet, equal ones are merged byte by byte, and the distinct
   ones are joined and suffix-sorted in two stages (`suffixes`). Neighbours that share 50 bytes are equal
   windows; their smallest id is told to the groups that hold such a window under a larger one.
3. Each group finds its strings again by number, and every document drops the bytes under windows with a smaller
   id than its own.

A key for which more than HOT strings would meet, over all groups, goes by single windows in step 2, in all documents,
so that they spread by their own hashes. A group sends one row for each key, string or window, however many of its
documents hold it, so what meets in one place grows with the number of groups at most. Rows are packed: one row carries
all that one group has for another.

Defined results: null texts are empty; texts under 50 bytes lose nothing; a string repeated within one id only
is kept, so rows of one id do not empty each other; rows with a null id are left out (`without_repeats` keeps
them as they are); an empty table gives an empty result; other columns are ignored or carried along.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, give_back, groups_for, release, table, text_bytes
from .suffixes import shared_with_previous, two_stage

WINDOW = 50
K = 20  # longer keys meet by chance less often, shorter ones make fewer stretches
SPREAD = WINDOW - K + 1  # K-byte strings in a window
LONGEST_STRETCH = 2048  # windows
HOT = 4_096  # strings of one key, those of different groups counted each
GROUP_BYTES = 20e6
AT_ONCE = 100_000  # bytes hashed at a time, so that the arrays stay in cache
SORT_BYTES = 2_000_000  # bytes sorted at a time; the strings of one key stay together
U = np.uint64
# What a group sends to a key: one id's keys, or several ids'. What it is told: keys to send strings of, or windows of,
# and windows [low, high) of a string that ids above a smallest one lose.
ONE, SEVERAL = 0, 1
STRINGS, WINDOWS, RUN = 0, 1, 2
TABLE = np.random.default_rng(20).integers(0, 2**64, 256, U)
MULTIPLIER = 0x9E3779B97F4A7C15


MESSAGE = "g long, kind int, payload binary"


def mixed_bits(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U(32))) * U(0xD6E8FEB86659FD93)
    x = (x ^ (x >> U(29))) * U(0xD6E8FEB86659FD93)
    return x ^ (x >> U(32))


def _hashes(data: np.ndarray, *lengths: int) -> list[np.ndarray]:
    """Polynomial hashes of all strings of each length, by doubling; places past the end hold rubbish."""
    power, size, now = MULTIPLIER, 1, TABLE[data]
    made = {n: (None, 0) for n in lengths}
    while size <= max(lengths):
        for n in lengths:
            if n & size:
                have, width = made[n]
                if have is None:
                    made[n] = now, size
                else:
                    # the part so far, then `now` behind it
                    out = have * U(power)
                    out[: len(out) - width] += now[width:]
                    made[n] = out, width + size
        after = now * U(power)
        after[: len(after) - size] += now[size:]
        now, power, size = after, power * power % 2**64, 2 * size
    return [mixed_bits(made[n][0]) for n in lengths]


def stretches(texts: list[bytes]) -> tuple[np.ndarray, ...]:
    """(text number, first window, windows, key, digest) of each stretch, and (bytes, starts, window hashes)."""
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    data = np.frombuffer(b"".join(texts), np.uint8)
    starts = np.cumsum(sizes) - sizes
    none = np.zeros(0, np.int64)
    if len(data) < WINDOW:
        return none, none, none, none.astype(U), none.astype(U), data, starts, none.astype(U)
    small, whole = _hashes(data, K, WINDOW)
    windows = len(data) - WINDOW + 1
    least, width = small[: len(data) - K + 1], 1
    while 2 * width <= SPREAD:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    least = np.minimum(least[:windows], least[SPREAD - width :][:windows])
    of = np.repeat(np.arange(len(texts)), sizes)[:windows]
    fits = np.arange(windows) + WINDOW <= (starts + sizes)[of]
    first = np.r_[True, (least[1:] != least[:-1]) | ~fits[:-1] | (of[1:] != of[:-1])] & fits
    at = np.flatnonzero(first)
    if not len(at):
        return none, none, none, none.astype(U), none.astype(U), data, starts, whole[:windows]
    # windows without room are the last of each text, so a stretch ends before the next one or at its text's end
    ends = np.minimum(np.r_[at[1:], windows], (starts + sizes)[of[at]] - WINDOW + 1)
    if (ends - at).max() > LONGEST_STRETCH:
        parts = -(-(ends - at) // LONGEST_STRETCH)
        again = np.repeat(np.arange(len(at)), parts)
        step = np.arange(len(again)) - np.repeat(np.cumsum(parts) - parts, parts)
        at, ends = at[again] + step * LONGEST_STRETCH, ends[again]
        ends = np.minimum(ends, at + LONGEST_STRETCH)
    hashes = np.where(fits, whole[:windows], U(0))
    digest = mixed_bits(np.add.reduceat(hashes, at) + (ends - at).astype(U) * U(MULTIPLIER))
    return of[at], at, ends - at, least[at], digest, data, starts, whole[:windows]


def in_parts(texts: list[bytes]) -> Iterator[tuple[int, int]]:
    """Index ranges of about AT_ONCE bytes."""
    start = size = 0
    for i, x in enumerate(texts):
        size += len(x)
        if size >= AT_ONCE:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def group_of_key(keys: np.ndarray, groups: int) -> np.ndarray:
    return (mixed_bits(keys) % U(groups)).astype(np.int64)


def _packed(group: np.ndarray, *columns: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """(group, columns one after another) for each group that occurs."""
    order = np.argsort(group, kind="stable")
    group, columns = group[order], [c[order] for c in columns]
    edges = np.flatnonzero(np.r_[True, group[1:] != group[:-1]]) if len(group) else []
    for a, b in zip(edges, np.r_[edges[1:], len(group)] if len(group) else [], strict=True):
        yield int(group[a]), b"".join(c[a:b].tobytes() for c in columns)


def _unpacked(rows: list[bytes], *kinds: type) -> tuple[list[np.ndarray], np.ndarray]:
    """The columns of all rows, and the row that each value is from."""
    width = sum(np.dtype(k).itemsize for k in kinds)
    sizes = [len(row) // width for row in rows]
    parts = []
    for row, n in zip(rows, sizes, strict=True):
        at, cols = 0, []
        for k in kinds:
            cols.append(np.frombuffer(row, k, n, at))
            at += n * np.dtype(k).itemsize
        parts.append(cols)
    columns = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0, k) for k in kinds]
    return columns, np.repeat(np.arange(len(rows)), np.array(sizes, np.int64))


def _first_of(*columns: np.ndarray) -> np.ndarray:
    """True at the first of equal rows of sorted columns."""
    new = np.zeros(max(0, len(columns[0]) - 1), bool)
    for c in columns:
        new |= c[1:] != c[:-1]
    return np.r_[True, new] if len(columns[0]) else np.zeros(0, bool)


def _in_order(docs: pa.Table) -> tuple[np.ndarray, list[bytes], np.ndarray]:
    """Ids and texts by id and text, so that a group is read the same way each time, and their rows."""
    ids, texts = docs["doc_id"].to_numpy(), docs["text"].to_pylist()
    order = np.array(sorted(range(len(ids)), key=lambda i: (ids[i], texts[i])), np.int64)
    return ids[order], [texts[i] for i in order], order


def _send_keys(groups: int):
    """Step 1: rows (h, g, kind, payload) of the keys of one group of documents."""

    def run(docs: pa.Table) -> pa.Table:
        give_back()
        ids, texts, _ = _in_order(docs)
        found = []
        for a, b in in_parts(texts):
            of, _, _, key, digest, *_ = stretches(texts[a:b])
            found.append((key, digest, ids[a:b][of]))
        key, digest, doc = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.zeros(0, U), np.zeros(0, U), np.zeros(0, np.int64))
        # ids ascend, so of a key's rows in a stable order the first has the smallest id and the last the largest
        order = np.argsort(key, kind="stable")
        key, digest, doc = key[order], digest[order], doc[order]
        heads = np.flatnonzero(_first_of(key))
        sizes = np.diff(np.r_[heads, len(key)])
        low, high = doc[heads], doc[np.r_[heads[1:], len(key)][: len(heads)] - 1]
        # distinct strings of a key, by digest; only counted, so that a hash is good enough
        number = np.ones(len(heads), np.int32)
        many = np.flatnonzero(sizes > 1)
        if len(many):
            some = np.repeat(many, sizes[many])
            at = np.flatnonzero(np.repeat(sizes > 1, sizes))
            again = np.lexsort((digest[at], some))
            number[many] = np.bincount(some[again][_first_of(some[again], digest[at][again])], minlength=len(heads))[many]
        key = key[heads]
        one = (low == high) & (number == 1)
        out = [(h, ONE, x) for h, x in _packed(group_of_key(key[one], groups), key[one], low[one])]
        out += [(h, SEVERAL, x) for h, x in _packed(group_of_key(key[~one], groups), key[~one], low[~one], high[~one], number[~one])]
        h, kind, payload = zip(*out, strict=True) if out else ((), (), ())
        g = docs["g"][0].as_py()
        return pa.table({"h": pa.array(h, pa.int64()), "g": pa.array([g] * len(h), pa.int64()), "kind": pa.array(kind, pa.int32()), "payload": pa.array(payload, pa.binary())})

    return run


def _judge_keys(hot: int):
    """Step 1's answer: rows (g, kind, payload) of the shared keys that each group has."""

    def run(rows: pa.Table) -> pa.Table:
        give_back()
        kind, g, payload = np.array(rows["kind"].to_pylist()), rows["g"].to_numpy(), rows["payload"].to_pylist()
        at = [np.flatnonzero(kind == k) for k in (ONE, SEVERAL)]
        (key, doc), row = _unpacked([payload[i] for i in at[ONE]], U, np.int64)
        (key2, low, high, number), row2 = _unpacked([payload[i] for i in at[SEVERAL]], U, np.int64, np.int64, np.int32)
        key, low, high = np.r_[key, key2], np.r_[doc, low], np.r_[doc, high]
        number, g = np.r_[np.ones(len(doc), np.int64), number], np.r_[g[at[ONE]][row], g[at[SEVERAL]][row2]]
        order = np.argsort(key, kind="stable")
        key, low, high, number, g = (c[order] for c in (key, low, high, number, g))
        heads = np.flatnonzero(_first_of(key))
        if not len(heads):
            return _as_rows([])
        shared = np.minimum.reduceat(low, heads) < np.maximum.reduceat(high, heads)
        many = np.add.reduceat(number, heads) > hot
        sizes = np.diff(np.r_[heads, len(key)])
        shared, many = np.repeat(shared, sizes), np.repeat(many, sizes)
        return _as_rows([(group, says, x) for says, own in ((STRINGS, shared & ~many), (WINDOWS, shared & many)) for group, x in _packed(g[own], key[own])])

    return run


def _as_rows(out: list[tuple[int, int, bytes]]) -> pa.Table:
    g, kind, payload = zip(*out, strict=True) if out else ((), (), ())
    return pa.table({"g": pa.array(g, pa.int64()), "kind": pa.array(kind, pa.int32()), "payload": pa.array(payload, pa.binary())})


def _of_kind(messages: pa.Table, kind: int, *kinds: type) -> list[np.ndarray]:
    return _unpacked(messages.filter(pc.equal(messages["kind"], kind))["payload"].to_pylist(), *kinds)[0] if len(messages) else [np.zeros(0, k) for k in kinds]


def _is_in(x: np.ndarray, among: np.ndarray) -> np.ndarray:
    """Whether each value is among ascending ones."""
    if not len(among):
        return np.zeros(len(x), bool)
    return among[np.minimum(np.searchsorted(among, x), len(among) - 1)] == x


class Strings:
    """The distinct strings of a group under shared keys, numbered as they are met, and where each stands.

    text, place: the document (by its turn) and the first byte of every occurrence; number: its string.
    """

    def __init__(self, texts: list[bytes], messages: pa.Table):
        by_string, by_window = (np.sort(_of_kind(messages, kind, U)[0]) for kind in (STRINGS, WINDOWS))
        self.numbers: dict[tuple[bytes, bool], int] = {}
        keys, numbers, text, place = [], [], [], []
        for a, b in in_parts(texts):
            of, at, n, key, _, data, starts, whole = stretches(texts[a:b])
            raw = data.tobytes()
            for wanted, single in ((_is_in(key, by_string), False), (_is_in(key, by_window), True)):
                wanted = np.flatnonzero(wanted)
                if single:
                    many = np.repeat(wanted, n[wanted])
                    first = at[many] + np.arange(len(many)) - np.repeat(np.cumsum(n[wanted]) - n[wanted], n[wanted])
                    size, own = np.full(len(many), WINDOW), whole[first]
                else:
                    many, first = wanted, at[wanted]
                    size, own = n[wanted] + WINDOW - 1, key[wanted]
                for x, y, k in zip(first.tolist(), (first + size).tolist(), own.tolist(), strict=True):
                    i = self.numbers.setdefault((raw[x:y], single), len(keys))
                    if i == len(keys):
                        keys.append(k)
                    numbers.append(i)
                text.append(a + of[many])
                place.append(first - starts[of[many]])
        self.keys = np.array(keys, U)
        self.number = np.array(numbers, np.int64)
        self.text, self.place = (np.concatenate(c).astype(np.int64) if c else np.zeros(0, np.int64) for c in (text, place))


def _send_strings(groups: int):
    """Step 2: rows (h, g, payload, strings) of one group's strings: number, key, smallest and largest id, length."""

    def run(docs: pa.Table, messages: pa.Table) -> pa.Table:
        give_back()
        ids, texts, _ = _in_order(docs)
        found = Strings(texts, messages)
        n = len(found.keys)
        low, high = np.full(n, 2**63 - 1), np.full(n, -(2**63))
        np.minimum.at(low, found.number, ids[found.text])
        np.maximum.at(high, found.number, ids[found.text])
        parts = [x for x, _ in found.numbers]
        size = np.fromiter(map(len, parts), np.int32, n)
        h = group_of_key(found.keys, groups)
        order = np.argsort(h, kind="stable")
        edges = np.flatnonzero(_first_of(h[order]))
        together = [b"".join([parts[i] for i in order[a:b]]) for a, b in zip(edges, np.r_[edges[1:], n][: len(edges)], strict=True)]
        packed = list(_packed(h, np.arange(n, dtype=np.int32), found.keys, low, high, size))
        g = docs["g"][0].as_py() if len(docs) else 0
        return pa.table({"h": pa.array([x for x, _ in packed], pa.int64()), "g": pa.array([g] * len(packed), pa.int64()), "payload": pa.array([x for _, x in packed], pa.binary()), "strings": pa.array(together, pa.binary())})

    return run


def least_ids(parts: list[bytes], ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(part, place in it, smallest id) of every window of distinct parts held by ids, by suffix sorting."""
    sizes = np.fromiter(map(len, parts), np.int64, len(parts))
    # UTF-8 has no byte above 244, so one more fits and 0 is left to part the texts
    text = np.frombuffer(b"".join(x + b"\xff" for x in parts), np.uint8) + np.uint8(1)
    ends = np.cumsum(sizes + 1) - 1
    of = np.repeat(np.arange(len(parts)), sizes + 1)
    order = two_stage(text)
    order = order[ends[of[order]] - order >= WINDOW]
    if not len(order):
        return (np.zeros(0, np.int64),) * 3
    # suffixes without room for a window share none, so neighbours may be compared without them
    heads = np.flatnonzero(shared_with_previous(text, order) < WINDOW)
    least = np.minimum.reduceat(ids[of[order]], heads)
    found = np.full(len(text), -1)
    found[order] = np.repeat(least, np.diff(np.r_[heads, len(order)]))
    at = np.sort(order)
    return of[at], at - (ends - sizes)[of[at]], found[at]


NOTE = (np.int32, np.int16, np.int16, np.int64)  # number, low, high, smallest id


def _compare_strings(rows: pa.Table) -> pa.Table:
    """Step 2's answer: rows (g, kind, payload) of windows that are held under a smaller id."""
    give_back()
    (number, key, low, high, size), row = _unpacked(rows["payload"].to_pylist(), np.int32, U, np.int64, np.int64, np.int32)
    g = rows["g"].to_numpy()[row]
    raw = b"".join(rows["strings"].to_pylist())
    stops = np.cumsum(size, dtype=np.int64)
    order = np.argsort(key, kind="stable")
    # whole keys, about SORT_BYTES at a time
    heads = np.flatnonzero(_first_of(key[order]))
    before = np.r_[0, np.cumsum(size[order], dtype=np.int64)]
    turn = before[heads] // SORT_BYTES
    cuts = np.r_[heads[np.flatnonzero(_first_of(turn))], len(order)]
    out = []
    for a, b in zip(cuts, cuts[1:]):
        some = order[a:b]
        distinct: dict[bytes, int] = {}
        of = np.array([distinct.setdefault(raw[y - n : y], len(distinct)) for y, n in zip(stops[some].tolist(), size[some].tolist(), strict=True)], np.int64)
        least = np.full(len(distinct), 2**63 - 1)
        np.minimum.at(least, of, low[some])
        part, place, first = least_ids(list(distinct), least)
        start = np.flatnonzero(_first_of(part, first, place - np.arange(len(place))))
        part, first, from_, to = part[start], first[start], place[start], place[np.r_[start[1:], len(place)][: len(start)] - 1] + 1
        # every run goes to all groups that hold its string under an id above the run's smallest
        runs = np.searchsorted(part, np.arange(len(distinct) + 1))
        n = np.diff(runs)[of]
        holder = np.repeat(np.arange(len(some)), n)
        run = runs[of[holder]] + np.arange(len(holder)) - np.repeat(np.cumsum(n) - n, n)
        told = high[some][holder] > first[run]
        holder, run = some[holder[told]], run[told]
        out += [(to_g, RUN, x) for to_g, x in _packed(g[holder], number[holder], from_[run].astype(np.int16), to[run].astype(np.int16), first[run])]
    return _as_rows(out)


def _spans(docs: pa.Table, messages: pa.Table) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(row, starts, ends) of the maximal repeated runs of each text that has any."""
    give_back()
    ids, texts, rows = _in_order(docs)
    number, low, high, least = _of_kind(messages, RUN, *NOTE)
    if not len(number):
        return
    found = Strings(texts, messages)
    order = np.argsort(found.number, kind="stable")
    edge = np.searchsorted(found.number[order], [number, number + 1])
    n = edge[1] - edge[0]
    note = np.repeat(np.arange(len(number)), n)
    at = order[edge[0][note] + np.arange(len(note)) - np.repeat(np.cumsum(n) - n, n)]
    gone = ids[found.text[at]] > least[note]
    at, note = at[gone], note[gone]
    text, first, last = found.text[at], found.place[at] + low[note], found.place[at] + high[note] + WINDOW - 1
    order = np.lexsort((first, text))
    text, first, last = text[order], first[order], last[order]
    # ends grow with starts but for strings of unlike length, so the furthest end so far is kept, text by text
    shift = text * (2**40)
    reach = np.maximum.accumulate(last + shift)
    new = np.r_[True, (first + shift)[1:] > reach[:-1]] if len(text) else np.zeros(0, bool)
    heads = np.flatnonzero(new)
    starts, ends, owner = first[heads], (reach - shift)[np.r_[heads[1:], len(text)][: len(heads)] - 1], text[heads]
    each = np.flatnonzero(_first_of(owner))
    for x, y in zip(each, np.r_[each[1:], len(owner)][: len(each)], strict=True):
        yield int(rows[owner[x]]), starts[x:y], ends[x:y]


def _drop(text: bytes, starts: np.ndarray, ends: np.ndarray) -> bytes:
    keep = zip(np.r_[0, ends].tolist(), np.r_[starts, len(text)].tolist(), strict=True)
    return b"".join(text[a:b] for a, b in keep)


def grouped(docs: DataFrame, hot: int = HOT, group_bytes: float = GROUP_BYTES) -> tuple[DataFrame, DataFrame, int]:
    """(docs by group of ids, what they are told, number of groups); docs have doc_id, text as bytes and more."""
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    groups = groups_for(total, group_bytes)
    placed = docs.withColumn("g", F.pmod(F.xxhash64("doc_id"), F.lit(groups)))
    texts = placed.select("g", "doc_id", "text")
    keys = texts.groupBy("g").applyInArrow(_send_keys(groups), "h long, g long, kind int, payload binary")
    told = cut(keys.groupBy("h").applyInArrow(_judge_keys(hot), MESSAGE))
    release(docs.sparkSession)
    strings = texts.groupBy("g").cogroup(told.groupBy("g")).applyInArrow(_send_strings(groups), "h long, g long, payload binary, strings binary")
    runs = cut(strings.groupBy("h").applyInArrow(_compare_strings, MESSAGE))
    release(docs.sparkSession)
    return placed, told.union(runs), groups


def _own(docs: DataFrame) -> DataFrame:
    return docs.where("doc_id is not null").select("doc_id", text_bytes().alias("text"))


def repeat_spans(docs: DataFrame, hot: int = HOT, group_bytes: float = GROUP_BYTES) -> DataFrame:
    """(doc_id, n_bytes, spans array of (start, end) bytes, kept_sha256) of every document."""
    placed, told, _ = grouped(_own(docs), hot, group_bytes)

    def run(rows: pa.Table, messages: pa.Table) -> pa.Table:
        texts = rows["text"].to_pylist()
        spans: list[list] = [[] for _ in texts]
        kept = [hashlib.sha256(x).hexdigest() for x in texts]
        for i, a, b in _spans(rows, messages):
            spans[i] = [{"start": x, "end": y} for x, y in zip(a.tolist(), b.tolist(), strict=True)]
            kept[i] = hashlib.sha256(_drop(texts[i], a, b)).hexdigest()
        kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
        return pa.table({"doc_id": rows["doc_id"], "n_bytes": pa.array([len(x) for x in texts], pa.int64()), "spans": pa.array(spans, kind), "kept_sha256": pa.array(kept, pa.string())})

    schema = "doc_id long, n_bytes long, spans array<struct<start:long,end:long>>, kept_sha256 string"
    return placed.groupBy("g").cogroup(told.groupBy("g")).applyInArrow(run, schema)


def without_repeats(docs: DataFrame, text: str = "text", length: str = "n_chars") -> DataFrame:
    """The documents without their repeated bytes; a character cut in two goes as a whole."""
    from pyspark.sql.types import StringType, StructField, StructType

    names = [f"c{i}" for i in range(len(docs.columns))]  # by position, so that no name can clash
    at, wide = docs.columns.index(text), docs.toDF(*names)
    id_name = names[docs.columns.index("doc_id")]
    # rows without an id, and the columns beside the text, stay out of the exchange of bytes
    own = wide.where(F.col(id_name).isNotNull())
    rows = own.withColumn("doc_id", F.col(id_name)).withColumn("text", text_bytes(names[at]))
    placed, told, _ = grouped(rows.select("doc_id", "text", F.struct(*[c for i, c in enumerate(names) if i != at]).alias("rest")))

    def run(table_: pa.Table, messages: pa.Table) -> pa.Table:
        texts = table_["text"].to_pylist()
        for i, a, b in _spans(table_, messages):
            texts[i] = _drop(texts[i], a, b)
        new = [x.decode("utf-8", "ignore") for x in texts]
        return pa.table({"rest": table_["rest"], "text": pa.array(new, pa.string())})

    schema = StructType([placed.schema["rest"], StructField("text", StringType())])
    new = placed.groupBy("g").cogroup(told.groupBy("g")).applyInArrow(run, schema)
    columns = [F.col("text") if i == at else F.col(f"rest.{c}") for i, c in enumerate(names)]
    out = new.select(*[c.alias(n) for c, n in zip(columns, names, strict=True)])
    if length in docs.columns:
        n = names[docs.columns.index(length)]
        out = out.withColumn(n, F.length(names[at]).cast(wide.schema[n].dataType))
    return out.union(wide.where(F.col(id_name).isNull())).toDF(*docs.columns)


def op4_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = repeat_spans(table(spark, sf_dir, "documents"))
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["start"])
    return found.select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), "kept_sha256")
