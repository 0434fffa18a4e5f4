"""Repeated passages of fifty words lose chunks whatever stands around them."""

from listmeet.llm import chunking

from .conftest import WORDS


def test_few_passages_of_fifty_words_share_no_chunk():
    import numpy as np

    rng = np.random.default_rng(11)
    made = lambda n: " ".join("".join(rng.permutation(list(WORDS[i]))) + WORDS[j] for i, j in rng.integers(0, len(WORDS), (n, 2)))[: n * 7]
    cut = lambda b: {b[x:y] for e in chunking.chunk_ends([b]) for x, y in zip([0, *e], e)}
    missed, n = 0, 1_500
    for _ in range(n):
        passage = made(50).encode()[:317]
        a, b = (cut(f"{made(40)} ".encode() + passage + f" {made(40)}".encode()) for _ in range(2))
        missed += not a & b
    assert missed <= 0.02 * n
