import pytest

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def prose(seed, n):
    """Words drawn by a small generator, the same each time."""
    out, x = [], seed * 7919 + 13
    for _ in range(n):
        x = (x * 1103515245 + 12345) % 2**31
        out.append(WORDS[x // 65536 % len(WORDS)])
    return " ".join(out)


PASSAGE = prose(99, 60)
CLASHING = "g long, fp long, h long, size long, key long, payload string, rest string, c0 string, copies string, block long, skey string, spans string, u long, v long, id long, row string, digest long, toxicity_score double"


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Documents with nulls, empty, long and repeated texts, copies, shared passages and columns of clashing names."""
    rows = [
        (1, prose(1, 80), "en", "a", 10), (2, prose(1, 80), "en", "a", 10), (3, prose(3, 30) + " " + PASSAGE + " " + prose(4, 30), None, "b", 10),
        (4, prose(5, 20) + " " + PASSAGE + " " + prose(6, 20), "fr", None, None), (5, None, "en", "a", 0), (6, "", "en", "", 0), (7, "  \n\t", None, None, 0), (8, "one", "en", "a", 3), (9, "ONE", "en", "a", 3),
        (10, "short text", "en", "b", 10), (10, "short text", "en", "b", 10), (None, PASSAGE, "en", "a", 1), (None, None, None, None, None), (11, prose(7, 4_000), "en", "a", 9), (12, "é" * 200 + " ß " + "é" * 200, "de", "b", 9),
        (13, "x" * 5_000, "en", "b", 9), (14, "x" * 3_000 + "y", "en", "b", 9), (-15, PASSAGE, "en", "c", 9), (16, "the 🎉 of İ Σ <|endoftext|> é it's 12", "en", "c", 9), (17, "a\x00b \x1c c\x85d", "en", "c", 9),
    ]
    names = [c.split()[0] for c in CLASHING.split(", ")]
    blank = tuple(None for _ in names)
    return spark.createDataFrame([r + blank for r in rows], "doc_id long, text string, lang string, source string, n_chars long, " + CLASHING)


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.where("false")


def pairs(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
