"""A minimal acyclic transducer from words to id sequences, kept in flat arrays that can be memory-mapped.

States with equal continuations are shared, so common endings are stored once. Arcs carry integers whose sum
along a word is the word's number in sorted order; the numbers index a table of id sequences. All lookups
walk many words in step.
"""

from __future__ import annotations

import numpy as np

NONE = np.uint64(2**64 - 1)
GOLDEN = np.uint64(0x9E3779B97F4A7C15)


def _slots(keys: np.ndarray, size: int) -> np.ndarray:
    return ((keys * GOLDEN) >> np.uint64(65 - size.bit_length())).astype(np.int64)


def hash_table(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Open addressing: (slot keys, slot positions in `keys`); a power of two of slots, at most a quarter full."""
    size = 1 << max(4, (4 * len(keys)).bit_length())
    table, place = np.full(size, NONE), np.zeros(size, np.int32)
    todo, at = np.arange(len(keys)), _slots(keys, size)
    while len(todo):
        free = table[at] == NONE
        slots, first = np.unique(at[free], return_index=True)
        took = todo[free][first]
        table[slots], place[slots] = keys[took], took
        stay = table[at] != keys[todo]
        todo, at = todo[stay], (at[stay] + 1) & (size - 1)
    return table, place


def find(table: np.ndarray, place: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Positions of keys, -1 for those not held."""
    size = len(table)
    out, todo, at = np.full(len(keys), -1, np.int64), np.arange(len(keys)), _slots(keys, size)
    want = keys
    while len(todo):
        have = table[at]
        hit = have == want
        out[todo[hit]] = place[at[hit]]
        go = ~hit & (have != NONE)
        todo, want, at = todo[go], want[go], (at[go] + 1) & (size - 1)
    return out


def compile_words(words: list[bytes], outputs: list[np.ndarray]) -> dict[str, np.ndarray]:
    """Arrays of the transducer for distinct sorted words; a state is frozen once no later word can enter it."""
    register: dict[tuple, int] = {}
    below: list[int] = []  # words from a frozen state
    arcs: list[tuple[int, int, int, int]] = []

    def freeze(final: bool, out: list[tuple[int, int]]) -> int:
        form = (final, *out)
        if (state := register.get(form)) is None:
            state = register[form] = len(below)
            number = int(final)
            for label, target in out:
                arcs.append((state, label, target, number))
                number += below[target]
            below.append(number)
        return state

    open_states: list[tuple[list, list]] = [([False], [])]
    labels: list[int] = []

    def close(depth: int) -> None:
        while len(open_states) > depth + 1:
            final, out = open_states.pop()
            open_states[-1][1].append((labels.pop(), freeze(final[0], out)))

    last = b""
    for word in words:
        same = 0
        for a, b in zip(word, last):
            if a != b:
                break
            same += 1
        close(same)
        for label in word[same:]:
            labels.append(label)
            open_states.append(([False], []))
        open_states[-1][0][0] = True
        last = word
    close(0)
    root = freeze(open_states[0][0][0], open_states[0][1])
    final = np.zeros(len(below), np.uint8)
    for form, state in register.items():
        final[state] = form[0]
    flat = np.array(arcs, np.int64).reshape(-1, 4)
    table, place = hash_table((flat[:, 0] * 256 + flat[:, 1]).astype(np.uint64))
    sizes = np.array([len(x) for x in outputs], np.int64)
    return {
        "arc_keys": table, "arc_places": place, "arc_target": flat[:, 2].astype(np.int32), "arc_number": flat[:, 3].astype(np.int32), "final": final,
        "out_start": np.r_[0, np.cumsum(sizes)], "out_ids": np.concatenate(outputs).astype(np.int32) if outputs else np.zeros(0, np.int32),
        "start": np.array([root, max(map(len, words), default=0)], np.int64),
    }


def numbers(lex: dict[str, np.ndarray], words: list[bytes]) -> np.ndarray:
    """The number of each word, -1 where the lexicon lacks it."""
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    joined, starts = np.frombuffer(b"".join(words), np.uint8), np.cumsum(sizes) - sizes
    root, longest = lex["start"]
    state, number, alive = np.full(len(words), root), np.zeros(len(words), np.int64), sizes <= longest
    for depth in range(int(longest)):
        on = np.flatnonzero(alive & (sizes > depth))
        if not len(on):
            break
        arc = find(lex["arc_keys"], lex["arc_places"], (state[on] * 256 + joined[starts[on] + depth]).astype(np.uint64))
        alive[on[arc < 0]] = False
        on, arc = on[arc >= 0], arc[arc >= 0]
        state[on] = lex["arc_target"][arc]
        number[on] += lex["arc_number"][arc]
    return np.where(alive & (lex["final"][state] > 0), number, -1)


def save(path: str, arrays: dict[str, np.ndarray]) -> None:
    """One file: a line of (name, type, offset, count), then the arrays at multiples of 64 bytes."""
    at, index = 0, []
    for name, x in arrays.items():
        index.append(f"{name}:{x.dtype.str}:{at}:{len(x)}")
        at += -(-x.nbytes // 64) * 64
    head = (";".join(index) + "\n").encode()
    head = head[:-1] + b" " * (-len(head) % 64) + b"\n"
    with open(path, "wb") as f:
        f.write(head)
        for x in arrays.values():
            f.write(x.tobytes() + bytes(-x.nbytes % 64))


def load(path: str) -> dict[str, np.ndarray]:
    """The arrays of `save` as views of a memory map."""
    with open(path, "rb") as f:
        head = f.readline()
    held = np.memmap(path, np.uint8, "r", offset=len(head))
    out = {}
    for part in head.decode().strip().split(";"):
        name, kind, at, count = part.split(":")
        kind = np.dtype(kind)
        out[name] = held[int(at) : int(at) + int(count) * kind.itemsize].view(np.ndarray).view(kind)
    return out
