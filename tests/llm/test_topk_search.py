import numpy as np
import pytest

from vertexspark.llm import topk_search as ts


def brute(rows, queries, k):
    out = []
    for q, v in queries:
        best = sorted((-int(np.dot(v, w)), i) for i, w in rows if i != q)[:k]
        out += [(q, r, i, -s) for r, (s, i) in enumerate(best, 1)]
    return sorted(out)


@pytest.mark.parametrize("seed", [1, 2])
def test_search_equals_brute_force(spark, seed, monkeypatch):
    monkeypatch.setattr(ts, "SAMPLE", 100)
    monkeypatch.setattr(ts, "QUERY_BLOCK", 16)
    r = np.random.default_rng(seed)
    v = np.rint(r.normal(0, 30, (400, 8))).astype(int)
    v[50:120] = v[50]  # a very common vector, and ties
    rows = [(int(i), x.tolist()) for i, x in enumerate(v)]
    df = spark.createDataFrame(rows, "vec_id long, v array<long>")
    monkeypatch.setattr(ts, "ROUTER_ROWS", 40)
    monkeypatch.setattr(ts, "GROUP_ROWS", 32)  # so that routing objects have several groups
    got = ts.search(df, df.where("vec_id % 10 = 0"), 5).collect()
    assert sorted(map(tuple, got)) == brute(rows, rows[::10], 5)


def test_repeated_ids_and_equal_vectors(spark):
    rows = [(i, [1, 2]) for i in range(30)] + [(7, [1, 2])] * 12 + [(3, [5, 5])] * 3
    df = spark.createDataFrame(rows, "vec_id long, v array<long>")
    got = ts.search(df, df.where("vec_id in (0, 7)"), 5).collect()
    assert sorted(map(tuple, got)) == brute(rows, [r for r in rows if r[0] in (0, 7)], 5)


def test_most_products_are_avoided(spark):
    r = np.random.default_rng(8)
    centres = r.normal(0, 200, (40, 16))
    v = np.rint(centres[r.integers(0, 40, 12_000)] + r.normal(0, 6, (12_000, 16))).astype(int)
    rows = [(int(i), x.tolist()) for i, x in enumerate(v)]
    df = spark.createDataFrame(rows, "vec_id long, v array<long>")
    tally: list[int] = []
    got = ts.search(df, df.where("vec_id % 400 = 0"), 5, tally).collect()
    assert sorted(map(tuple, got)) == brute(rows, rows[::400], 5)
    assert 5 * tally[0] < tally[1]


def test_few_rows_and_bad_vectors(spark):
    rows = [(0, [0.5, 0.25]), (1, [1.0, None]), (2, None), (3, [float("nan"), 0.0]), (50, [-0.1, 0.3]), (None, [1.0, 1.0]), (4, [0.1])]
    q = ts.quantised(spark.createDataFrame(rows, "vec_id long, embedding array<float>"))
    assert {r.vec_id: r.v for r in q.collect()} == {0: [128, 64], 50: [-26, 76], 4: [25]}
    got = ts.search(q, q.where("vec_id % 50 = 0")).collect()
    assert sorted(map(tuple, got)) == brute([(0, [128, 64]), (50, [-26, 76]), (4, [25, 0])], [(0, [128, 64]), (50, [-26, 76])], 5)
    assert ts.search(q.limit(0), q.limit(0)).count() == 0


def test_bounds_avoid_products():
    r = np.random.default_rng(3)
    v = np.concatenate([np.rint(r.normal(c, 2, (200, 4))) for c in (-100, 0, 100)]).astype(np.int64)
    routers = np.array([[-100] * 4, [0] * 4, [100] * 4])
    pages = []
    for k in range(3):
        ids = np.arange(200 * k, 200 * k + 200)
        pages += [p | {"router": k} for p in ts.pages_of(ids, v[ids], routers[k].astype(float), 32)]
    tree = ts.Tree(routers, pages)
    got = tree.search(np.array([1, 1, 1, 1]), -1, 3, -np.inf)
    assert [s for s, _ in got] == sorted((v @ np.ones(4)).astype(int).tolist(), reverse=True)[:3]
    assert tree.computed < 300
