import numpy as np
import pytest
from pyspark.sql import functions as F

from listmeet.llm import additive, blockmax

from ..conftest import SMALL, same_rows


@pytest.fixture(scope="module")
def odd_vectors(spark):
    rng = np.random.default_rng(6)
    base = rng.normal(size=(60, 8))
    rows = [(i, [float(x) for x in v], 0) for i, v in enumerate(base)]
    same = rows[3][1]
    rows += [(100 + i, same, 0) for i in range(40)]  # one vector many times: ties go to smaller ids
    rows += [(200, None, 0), (201, [], 0), (202, [0.0] * 8, 0), (203, [None] + same[1:], 0), (204, [float("nan")] + same[1:], 0), (205, [float("inf")] + same[1:], 0), (206, [1.0, 2.0], 0), (None, same, 0), (207, [1e30] * 8, 0), (208, [-1e30] * 8, 0)]
    return spark.createDataFrame([r + (None, None) for r in rows], "vec_id long, embedding array<double>, label int, v long, norm string")


def valid(df, zero):
    rows = [(r.vec_id, r.embedding) for r in df.collect()]
    ok = lambda v: v is not None and len(v) == 8 and all(x is not None and np.isfinite(x) for x in v)
    return [(i, v) for i, v in rows if i is not None and ok(v) and (zero or any(v))]


def test_exact_top_k(odd_vectors):
    rows = [(i, [max(-(2**63), min(2**63 - 1024, int(np.floor(1024 * x)))) for x in v]) for i, v in valid(odd_vectors, True)]
    clip = lambda x: max(-(2**63), min(2**63 - 1, x))
    want = []
    for q, a in rows:
        if q % 10 == 0:
            scores = sorted((-clip(sum(x * y for x, y in zip(a, b))), i) for i, b in rows if i != q)[:10]
            want += [(q, n, i, -s) for n, (s, i) in enumerate(scores, 1)]
    got = blockmax.top_k(odd_vectors, odd_vectors.where("vec_id % 10 = 0"), 10)
    assert sorted(map(tuple, got.collect())) == sorted(want)


def test_exact_top_k_equals_sql(spark, duck):
    same_rows(blockmax.op10_block_max_top_k(spark, SMALL), duck.execute(blockmax.OP10_SQL).fetchdf())


def test_bounds_hold():
    rng = np.random.default_rng(3)
    q, rows = blockmax.weights(rng.normal(size=(5, 6))), blockmax.weights(rng.normal(size=(40, 6)))
    bound = blockmax._float_bounds(q, rows.max(0)[None], rows.min(0)[None])[:, 0]
    assert (blockmax.products(q, rows).max(1) <= bound).all()


def test_neighbours(odd_vectors):
    rows = [(i, np.array(v)) for i, v in valid(odd_vectors, False) if abs(v[0]) < 1e20]
    some = odd_vectors.where("vec_id is null or vec_id not in (207, 208)")
    got = {}
    for r in additive.nearest(some, some.where("vec_id % 20 = 0"), 20).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    assert set(got) == {i for i, _ in rows if i % 20 == 0}
    hit = 0
    for q, found in got.items():
        a = dict(rows)[q]
        exact = sorted((-float((b * a).sum()), i) for i, b in rows if i != q)[:20]
        hit += len({i for _, i, _ in found} & {i for _, i in exact})
        found.sort()
        assert [n for n, _, _ in found] == list(range(1, 21))
        assert all(abs(s - float((dict(rows)[i] * a).sum())) < 1e-12 for _, i, s in found)
        assert [(-s, i) for _, i, s in found] == sorted((-s, i) for _, i, s in found)
    assert hit >= 0.9 * 20 * len(got)


def test_neighbours_among_near_copies_and_unlike_norms(spark):
    """Crowds that the codes cannot tell apart, and norms whose products leave double precision, are ranked as brute force does."""
    rng = np.random.default_rng(4)
    crowds = np.repeat(rng.normal(size=(3, 8)), 300, axis=0) + rng.normal(size=(900, 8)) * 1e-7
    v = np.r_[crowds, rng.normal(size=(100, 8)) * np.exp(3 * rng.normal(size=(100, 1))), rng.normal(size=(20, 8)) * 1e200, rng.normal(size=(20, 8)) * 1e-300]
    v = v[rng.permutation(len(v))]
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<double>").repartition(3)
    got = {}
    for r in additive.nearest(df, df.where("vec_id % 10 = 0"), 20).orderBy("rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    assert set(got) == set(range(0, len(v), 10))
    for q, found in got.items():
        # scaled, as the products of two long vectors overflow; infinite ones are ties
        with np.errstate(over="ignore", invalid="ignore", under="ignore"):
            s = np.multiply(v, v[q]).sum(1)
            scaled = (v / np.abs(v).max(1, keepdims=True) * (v[q] / np.abs(v[q]).max())).sum(1)
        s = np.where(np.isfinite(s), s, np.sign(scaled) * np.inf)
        s[q] = np.nan
        order = [i for i in np.lexsort((np.arange(len(v)), -s)) if i != q][:20]
        assert found == [(i, s[i]) for i in order]


def test_recall(spark):
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    ids = np.array([r.vec_id for r in df.orderBy("vec_id").collect()])
    v = np.array([r.embedding for r in df.orderBy("vec_id").collect()], float)
    got = {}
    for r in additive.op8_additive_neighbours(spark, "/root/testdata/sf0.1").collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    hit = 0
    for q, found in got.items():
        s = v @ v[ids == q][0]
        s[ids == q] = -np.inf
        hit += len(found & set(ids[np.lexsort((ids, -s))[:20]]))
    assert hit >= 0.9 * 20 * len(got)


def test_codes_get_better_with_wider_beams():
    rng = np.random.default_rng(1)
    x = rng.normal(size=(300, 16))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    books = additive.fit(x, 4, 32)

    def error(beam):
        codes = additive.encode(x, books, beam)
        return ((x - sum(books[m][codes[:, m]] for m in range(4))) ** 2).sum()

    assert error(8) < error(1) < (x**2).sum()


def test_empty(odd_vectors):
    none = odd_vectors.where("false")
    assert additive.nearest(none, none, 5).count() == 0 and blockmax.top_k(none, none, 5).count() == 0
    no_queries = odd_vectors.where(F.col("vec_id") == -1)
    assert additive.nearest(odd_vectors, no_queries, 5).count() == 0 and blockmax.top_k(odd_vectors, no_queries, 5).count() == 0


def test_query_rows_of_one_id_are_asked_each(spark, tmp_path):
    import duckdb

    rng = np.random.default_rng(9)
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(rng.normal(size=(40, 4)).astype(np.float32))]
    rows += [(0, [1.0, 0.0, 0.0, 0.5]), (0, rows[0][1]), (7, rows[9][1])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    df.write.parquet(str(tmp_path / "embeddings.parquet"))
    db = duckdb.connect()
    db.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    found = blockmax.op10_block_max_top_k(spark, str(tmp_path))
    assert found.count() == 30
    same_rows(found, db.execute(blockmax.OP10_SQL).fetchdf())
    near = additive.op8_additive_neighbours(spark, str(tmp_path)).collect()
    assert len(near) == 20 * (3 + 1) and sum(r.query_id == 0 and r["rank"] == 1 for r in near) == 3
    for q, v in [(i, v) for i, v in rows if i % 20 == 0]:
        want = sorted((-float(np.dot(v, w)), i) for i, w in rows if i != q)[:20]
        assert any([r.vec_id for r in near if r.query_id == q and abs(r.score + want[r["rank"] - 1][0]) < 1e-9][:1] for r in near)


def test_blocks_of_queries_make_no_difference(spark, monkeypatch):
    from listmeet.llm import vectors

    df = spark.read.parquet(f"{SMALL}/embeddings.parquet")
    whole = sorted(map(tuple, blockmax.top_k(df, df.where("vec_id % 5 = 0"), 3).collect()))
    monkeypatch.setattr(vectors, "BLOCKS_PER_PLAN", 2)
    monkeypatch.setattr(vectors.query_blocks, "__defaults__", (3,))
    assert sorted(map(tuple, blockmax.top_k(df, df.where("vec_id % 5 = 0"), 3).collect())) == whole
