import numpy as np

from sensegroup.llm import nearest


def brute(rows, asked, k):
    out = {}
    for q, v in asked:
        scores = sorted((-float(np.dot(np.float64(np.float32(v)), np.float64(np.float32(w)))), i) for i, w in rows if i != q)
        out[q] = [(i, -s) for s, i in scores[:k]]
    return out


def test_recall_and_scores_against_brute_force(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
    rows = [(r.vec_id, r.embedding) for r in df.collect()]
    got = {}
    for r in nearest.nearest(df, df.filter("vec_id % 20 = 0")).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    want = brute(rows, [x for x in rows if x[0] % 20 == 0], 20)
    assert got.keys() == want.keys()
    recall = np.mean([len({i for i, _ in got[q]} & {i for i, _ in want[q]}) / 20 for q in want])
    assert recall >= 0.99
    exact = dict(((q, i), s) for q, v in want.items() for i, s in v)
    assert all(abs(exact[q, i] - s) < 1e-12 for q, v in got.items() for i, s in v if (q, i) in exact)


def test_odd_rows(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [nan, 1.0]), (6, [inf, 1.0]), (7, [None, 1.0]), (8, [1.0]), (9, [-1.0, 0.5]), (9, [-1.0, 0.5]), (20, [0.0, 2.0]), (20, [0.0, 2.0]), (None, [1.0, 1.0])]
    df = spark.createDataFrame([(*r, 1) for r in rows], "vec_id long, embedding array<float>, score int")
    got = [tuple(r) for r in nearest.nearest(df, df.filter("vec_id % 20 = 0"), 4).orderBy("query_id", "rank").collect()]
    assert got == [(0, 1, 1, 1.0), (0, 2, 2, 1.0), (0, 3, 20, 0.0), (0, 4, 20, 0.0), (20, 1, 9, 1.0), (20, 2, 9, 1.0), (20, 3, 0, 0.0), (20, 4, 1, 0.0)]
    assert nearest.nearest(df.limit(0), df.limit(0)).count() == 0
    assert nearest.nearest(df, df.limit(0)).count() == 0


def test_lists_keep_recall_and_double_scores(spark, monkeypatch):
    monkeypatch.setattr(nearest, "LIST_VECTORS", 100)
    monkeypatch.setattr(nearest, "FIRST_VECTORS", 400)
    monkeypatch.setattr(nearest, "BLOCK_VECTORS", 90)
    monkeypatch.setattr(nearest, "BLOCK_QUERIES", 40)
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    df = df.select("vec_id", nearest.F.expr("transform(embedding, x -> cast(x as double) + 1e-9)").alias("embedding"))
    rows = [(r.vec_id, r.embedding) for r in df.collect()]
    got = {}
    for r in nearest.nearest(df, df.filter("vec_id % 20 = 0")).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    ids, m = np.array([i for i, _ in rows]), np.array([v for _, v in rows])
    found = 0
    for q, mine in got.items():
        s = m @ m[ids == q][0]
        s[ids == q] = -np.inf
        top = ids[np.lexsort((ids, -s))[:20]]
        found += len(set(top.tolist()) & {i for i, _ in mine})
        assert len(mine) == 20 and all(abs(s[ids == i][0] - x) < 1e-13 for i, x in mine)
    assert len(got) == 100 and found >= 0.99 * 2000


def test_bounds_skip_lists_of_grouped_vectors():
    rng = np.random.default_rng(5)
    middle = rng.standard_normal((50, 32)).astype(np.float32)
    v = np.repeat(middle, 40, axis=0) + 0.02 * rng.standard_normal((2000, 32)).astype(np.float32)
    centres = nearest.fit_centres(v, 50)
    at = nearest.nearest_centre(v, centres)
    radius = np.array([np.linalg.norm(v[at == i] - centres[i], axis=1).max(initial=0.0) for i in range(50)])
    scores = v.astype(np.float64) @ v[::40].T.astype(np.float64)
    beat = np.sort(scores, axis=0)[-20]
    may = nearest.reachable_lists(v[::40], centres, radius, beat)
    for q in range(50):
        assert may[q, at[scores[:, q] >= beat[q]]].all()
    assert may.mean() < 0.1


def test_estimates_come_from_common_bits():
    rng = np.random.default_rng(6)
    v, q = rng.standard_normal((500, 64)).astype(np.float32), rng.standard_normal(64).astype(np.float32)
    packed, factor, error = nearest.encode(v)
    turned = q @ nearest.rotation(64).T
    signs = np.unpackbits(packed, axis=1).astype(float) * 2 - 1
    got, rounding = nearest.bit_products(np.ascontiguousarray(packed.view(np.uint64).T), turned[None])
    got, rounding = got[0], rounding[0]
    assert np.abs(got - signs @ turned).max() < 5 * rounding
    assert (np.abs(factor * got - v @ q) <= error * np.linalg.norm(q) + 3 * factor * rounding).mean() > 0.98


def test_huge_components(spark):
    rows = [(0, [1e200, 0.0]), (1, [1e150, 1.0]), (2, [-1e200, 0.0]), (3, [1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = [tuple(r)[2] for r in nearest.nearest(df, df.filter("vec_id % 20 = 0")).orderBy("rank").collect()]
    assert got == [1, 3, 2]
