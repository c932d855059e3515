"""Vector operators against brute force."""

import numpy as np
import pytest

from motif_engine.llm import cross_polytope, sorted_projection

SHAPE = "vec_id long, embedding array<float>, label int, id long, rank int"
ODD = [None, [], [0.0] * 16, [float("nan")] + [1.0] * 15, [float("inf")] * 16, [None] + [1.0] * 15, [1.0, 2.0]]


def _vectors(n=300, groups=12, dim=16, seed=4):
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((n, dim))
    for g in range(groups):  # groups of growing size around one vector, some of them exact copies
        for i in range(g):
            x[(g * 19 + i * 7) % n] = x[g] + rng.standard_normal(dim) * (0 if i % 4 == 0 else 0.12)
    return x.astype(np.float32)


def _frame(spark, x, odd=()):
    rows = [(i, [float(v) for v in r], 1, 2, 3) for i, r in enumerate(x)]
    return spark.createDataFrame(rows + [(1000 + i, v, 1, 2, 3) for i, v in enumerate(odd)], SHAPE).repartition(3)


def _links(x, threshold=0.9):
    u = x.astype(float)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    hit = u @ u.T >= threshold
    np.fill_diagonal(hit, False)
    return hit


def _roots(hit):
    root = np.arange(len(hit))
    while True:
        low = np.where(hit, root[None, :], len(hit)).min(1, initial=len(hit))
        new = np.minimum(root, low)
        if (new == root).all():
            return root
        root = new


@pytest.mark.parametrize("block", [4096, 5])
def test_near_duplicates(spark, block):
    x = _vectors()
    hit = _links(x)
    root = _roots(hit)
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in sorted_projection.near_duplicates(_frame(spark, x, ODD), block=block).collect()}
    assert got == {i: (int(hit[i].sum()), int(root[i]), bool(root[i] == i)) for i in range(len(x))} | {
        1000 + i: (0, 1000 + i, True) for i in range(len(ODD))}


def test_near_duplicates_that_no_pass_brings_together(spark):
    x = _vectors()
    hit = _links(x)
    root = _roots(hit)
    got = {r.vec_id: (r.n_links, r.component_id) for r in sorted_projection.near_duplicates(_frame(spark, x), passes=1, window=1, wanted=1.0).collect()}
    assert got == {i: (int(hit[i].sum()), int(root[i])) for i in range(len(x))}


def test_passes_follow_the_number_of_vectors():
    assert sorted_projection.passes_for(200, 0.9, 256) == 1
    few, many, more = (sorted_projection.passes_for(n, 0.9, 256) for n in (10_000, 1_000_000, 100_000_000))
    assert few < many < more < 300
    rng = np.random.default_rng(3)  # planted pairs at a cosine of 0.9 among scattered vectors
    x = rng.standard_normal((20_000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    y = rng.standard_normal((300, 64))
    y -= (y * x[:300]).sum(1, keepdims=True) * x[:300]
    x[300:600] = 0.9 * x[:300] + np.sqrt(1 - 0.81) * y / np.linalg.norm(y, axis=1, keepdims=True)
    found = np.zeros(300, bool)
    for p in range(sorted_projection.passes_for(len(x), 0.9, 256)):
        place = np.empty(len(x), np.int64)
        place[np.argsort(sorted_projection._keys(x, p, 63, 11), kind="stable")] = np.arange(len(x))
        found |= abs(place[:300] - place[300:600]) <= 256
    assert found.mean() >= 0.99


def test_near_duplicates_without_rows(spark):
    assert sorted_projection.near_duplicates(_frame(spark, _vectors(5, 0)).limit(0)).count() == 0


def _exact(x, query, k):
    score = x.astype(float) @ x[query].astype(float)
    order = sorted((i for i in range(len(x)) if i != query), key=lambda i: (-score[i], i))
    return order[:k], score


@pytest.mark.parametrize("scaled", [None, "even", "long-tailed"])
def test_neighbours(spark, scaled):
    x = np.random.default_rng(1).standard_normal((800, 32)).astype(np.float32)
    x = (x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32)
    rng = np.random.default_rng(2)
    if scaled:
        x *= (rng.uniform(0.5, 2, (len(x), 1)) if scaled == "even" else rng.lognormal(0, 1, (len(x), 1))).astype(np.float32)
    got = {}
    for r in cross_polytope.neighbours(_frame(spark, x, ODD), "vec_id % 20 = 0", 20).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    assert sorted(got) == list(range(0, 800, 20))
    found = total = 0
    for q, rows in got.items():
        want, score = _exact(x, q, 20)
        assert [r for r, _, _ in rows] == list(range(1, 21))
        assert [(v, i) for _, i, v in rows] == sorted(((v, i) for _, i, v in rows), key=lambda p: (-p[0], p[1]))
        np.testing.assert_allclose([v for _, _, v in rows], score[[i for _, i, _ in rows]], rtol=1e-12, atol=1e-12)
        found += len(set(want) & {i for _, i, _ in rows})
        total += 20
    assert found >= 0.9 * total


def test_neighbours_of_few_rows_are_exact(spark):
    x = _vectors(21)
    rows = cross_polytope.neighbours(_frame(spark, x), "vec_id % 20 = 0", 20).orderBy("query_id", "rank").collect()
    for q in (0, 20):
        assert [r.vec_id for r in rows if r.query_id == q] == _exact(x, q, 20)[0]
    assert cross_polytope.neighbours(_frame(spark, x).limit(0), "vec_id % 20 = 0", 20).count() == 0


def test_queries_are_taken_without_a_list_of_their_ids(spark):
    own = spark.range(100).selectExpr("id", "cast(id as binary) as vec")
    asked = cross_polytope._asked(own, "vec_id % 20 = 0")
    assert sorted(r.id for r in asked.collect()) == [0, 20, 40, 60, 80] and asked.columns == ["id", "vec"]
    assert "Join" not in asked._jdf.queryExecution().toString()


def test_neighbours_of_repeated_ids_and_other_dimensions(spark):
    rows = [(20, [1.0, 0.0]), (20, [0.0, 1.0]), (1, [0.9, 0.1]), (1, [0.2, 0.8]), (2, [1.0, 1.0, 1.0]), (40, [1.0, 1.0, 0.0]), (60, [1.0])]
    vectors = spark.createDataFrame([(i, [float(c) for c in v], 1, 2, 3) for i, v in rows], SHAPE)
    got = [(r.query_id, r.rank, r.vec_id, round(r.score, 6)) for r in cross_polytope.neighbours(vectors, "vec_id % 20 = 0", 5).collect()]
    assert sorted(got) == [(20, 1, 1, 0.9), (40, 1, 2, 2.0)]


def test_near_duplicates_of_repeated_ids(spark):
    rows = [(5, [1.0, 0.0]), (5, [0.0, 1.0]), (6, [1.0, 0.01]), (7, [0.01, 1.0]), (8, [-1.0, 0.0]), (9, None), (9, None)]
    vectors = spark.createDataFrame([(i, v, 1, 2, 3) for i, v in rows], SHAPE)
    got = sorted((r.vec_id, r.component_id, r.kept) for r in sorted_projection.near_duplicates(vectors).collect())
    assert got == [(5, 5, True), (5, 5, True), (6, 5, False), (7, 5, False), (8, 8, True), (9, 9, True), (9, 9, True)]
