"""Brute-force versions of the operators, for small inputs."""

import hashlib
import re

import xxhash

BLANK = re.compile(r"[^\x20\x09-\x0D]+")


def fingerprint(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = BLANK.findall(low)
    if not words:
        return 0
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    values = [xxhash.xxh64(x.encode(), seed=42).intdigest() for x in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(v >> b & 1 for v in values) > len(values))


def near_classes(rows):
    """(id, fingerprint, smallest reachable id) of (id, text) rows."""
    prints = [(i, fingerprint(t)) for i, t in rows if i is not None]
    distinct = sorted({f for _, f in prints})
    parent = {f: f for f in distinct}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(distinct):
        for b in distinct[i + 1 :]:
            if (a ^ b).bit_count() <= 3:
                parent[root(a)] = root(b)
    least = {}
    for i, f in prints:
        least[root(f)] = min(i, least.get(root(f), i))
    return sorted((i, f"{f:016x}", least[root(f)]) for i, f in prints)


def without_repeats(rows, width=50):
    """(id, bytes, removed, spans, digest of the rest) of (id, text) rows."""
    rows = [(i, (t or "").encode()) for i, t in rows if i is not None]
    least = {}
    for i, b in rows:
        for s in range(len(b) - width + 1):
            w = b[s : s + width]
            least[w] = min(i, least.get(w, i))
    out = []
    for i, b in rows:
        gone = bytearray(len(b))
        for s in range(len(b) - width + 1):
            if least[b[s : s + width]] < i:
                gone[s : s + width] = b"\1" * width
        kept = bytes(c for c, g in zip(b, gone) if not g)
        spans = sum(1 for j in range(len(b)) if gone[j] and (j == 0 or not gone[j - 1]))
        out.append((i, len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def kept_text(rows, width=50):
    """Text by id after removal, for rows with distinct ids."""
    least, out = {}, {}
    data = [(i, (t or "").encode()) for i, t in rows]
    for i, b in data:
        for s in range(len(b) - width + 1):
            least[b[s : s + width]] = min(i, least.get(b[s : s + width], i))
    for i, b in data:
        gone = bytearray(len(b))
        for s in range(len(b) - width + 1):
            if least[b[s : s + width]] < i:
                gone[s : s + width] = b"\1" * width
        out[i] = bytes(c for c, g in zip(b, gone) if not g).decode("utf-8", "ignore")
    return out


def shingles(text, width=5):
    words = (text or "").lower().split()
    return {" ".join(words[i : i + width]) for i in range(len(words) - width + 1)} or {" ".join(words)}


def kept_ids(rows, least=0.8):
    """The smallest id of every class of texts linked by five-word Jaccard similarity, from all pairs."""
    sets, parent = [shingles(t) for _, t in rows], list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            if len(sets[a] & sets[b]) >= least * len(sets[a] | sets[b]):
                parent[root(a)] = root(b)
    first = {}
    for a, (i, _) in enumerate(rows):
        first[root(a)] = min(i, first.get(root(a), i))
    return sorted(first.values())
