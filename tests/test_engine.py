"""Kernel, cells, decomposition and measures against brute force and closed forms."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from motif_engine.operators import cells, joins, kernel, semijoin
from motif_engine.plans import iomodel
from motif_engine.plans.patterns import CATALOGUE, TRIANGLE, Anatomy, Pattern
from motif_engine.sources.graphs import normalise_edges

ODD = {"A-B,B-C,A-C": 9, "A-B,B-C,C-D,A-D": 9, "A-B,A-C,A-D": 7, "A-B,C-D,B-C,B-D,A-C": 7}


@pytest.mark.parametrize("text", ODD)
@pytest.mark.parametrize("strip", [1, 7, 10_000])
def test_kernel_against_all_tuples(text, strip):
    edges, n, rng = Pattern.parse(text).edges, ODD[text], np.random.default_rng(3)
    names = sorted({a for e in edges for a in e})
    rel = {e: np.unique(rng.integers(0, n, (25, 2)), axis=0) for e in edges}
    held = {e: set(map(tuple, r.tolist())) for e, r in rel.items()}
    want = {t for t in itertools.product(range(n), repeat=len(names)) if all((t[names.index(x)], t[names.index(y)]) in held[x, y] for x, y in edges)}
    got = [t for c in kernel.local_join({e: (r[:, 0] * 5, r[:, 1] * 5) for e, r in rel.items()}, names, strip) for t in zip(*(x.tolist() for x in c))]
    assert len(got) == len(want) and {tuple(v // 5 for v in t) for t in got} == want
    assert not list(kernel.local_join({**{e: (r[:, 0], r[:, 1]) for e, r in rel.items()}, edges[0]: (np.zeros(0, int),) * 2}, names))


@pytest.fixture(scope="module")
def graph(spark):
    rng = random.Random(9)
    edges = [(1, v) for v in range(2, 12)] + [(2, v) for v in range(3, 12)] + [(rng.randrange(14), rng.randrange(14)) for _ in range(25)]
    g = normalise_edges(spark.createDataFrame(edges, "a long, b long")).persist()
    return g, joins.to_occurrences(joins.binary_plan_join(joins.to_join(g, TRIANGLE)), TRIANGLE).collect()


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("how", [{"inputs": "textbook"}, {"solver": "cells", "memory": 8}, {"solver": "stepwise"}, {"solver": "auto", "memory": 2}])
@pytest.mark.parametrize("name", ["triangle", "c4", "star3"])
def test_variants_of_the_decomposition_agree(graph, how, name):
    g, p = graph[0], CATALOGUE[name]
    q = joins.to_join(g, p)
    want = rows(joins.to_occurrences(joins.binary_plan_join(q), p))
    dec = joins.Decomposition(q, 5, **how)
    marked = dec.result(mark=True).persist()  # one decomposition serves the results and the counts
    assert rows(joins.to_occurrences(marked.drop("heavy_set"), p)) == want
    if name == "triangle":
        assert rows(joins.to_occurrences(joins.enumerate_join(q, **how), p)) == want
        assert rows(dec.counts()) == rows(marked.groupBy("heavy_set").agg(F.count("*")))
    marked.unpersist()


def test_triangle_listings_agree(graph):
    g, found = graph
    want = sorted(map(tuple, found))
    for m in (2, 5, 1000):
        assert rows(cells.triangles_by_colour(g, m)) == want
        assert rows(cells.triangles_by_pivot(g, m)) == want
    assert rows(joins.triangles_sorted(g)) == rows(joins.triangles_intersect(g)) == want


def test_configurations_by_all_strategies(graph):
    dec = joins.Decomposition(joins.to_join(graph[0], TRIANGLE, orient=False), 6)
    for h in (frozenset("AB"), frozenset("ABC")):
        assert rows(dec.configurations(h, "product").select(*sorted(h))) == rows(dec.configurations(h, "components").select(*sorted(h)))
    assert rows(dec.configurations(frozenset("ABC"), "small_domain")) == rows(dec.configurations(frozenset("ABC"), "product").select("A", "B", "C"))


def test_only_products_of_heavy_domains_are_bounded(graph):
    """Joins inside connected parts and interval cells make no product, so very many heavy values do not stop them."""
    dec = joins.Decomposition(joins.to_join(graph[0], TRIANGLE, orient=False), 6)
    want = rows(dec.counts())
    dec.n_heavy, dec._made = dict.fromkeys("ABC", 50_000), {}
    assert rows(dec.counts()) == want
    with pytest.raises(ValueError):
        dec.configurations(frozenset("ABC"), "product")


def test_no_heavy_attribute_has_one_empty_configuration(graph):
    dec = joins.Decomposition(joins.to_join(graph[0], TRIANGLE), 6)
    assert rows(dec.configurations(frozenset())) == [(0,)]


def test_light_relations_hold_light_tuples_only(graph):
    """With the input relation in place of its light part, results would come under several heavy sets."""
    q = joins.to_join(graph[0], TRIANGLE, orient=False)
    dec = joins.Decomposition(q, 6)
    right = sum(r.results for r in dec.counts().collect())
    assert right == joins.binary_plan_join(q).count()
    literal = sum(joins.natural(([dec.configurations(h)] if h else []) + [dec.piece(e, h) if set(e) & h else q[e] for e in dec.pattern.edges if not set(e) <= h]).count() for h in dec.subsets())
    assert literal > right


def test_overflowing_cells_are_hashed_anew(graph):
    q = joins.to_join(graph[0], TRIANGLE)
    assert rows(cells.solve_cells(q, 1, budget=10)) == rows(cells.solve_cells(q, 1))


def test_ranks_and_intervals_hold_across_range_parts(spark):
    values = spark.range(0, 500, 3).select((F.col("id") * 7 % 1001).alias("v")).distinct().repartition(6)
    got = rows(cells.ranked(values, "v"))
    assert got == [(v, i) for i, (v,) in enumerate(rows(values))]
    r = spark.createDataFrame([(i % 17, i) for i in range(200)], "x long, y long")
    w = rows(semijoin.weight_intervals(r, "x", 30))
    total = 0
    for val, deg, iid in w:
        assert iid == total // 30
        total += deg
    greedy = semijoin.greedy_intervals([d for _, d, _ in w], 30)
    assert max(greedy) <= 200 // 30 + 1 and all(sum(d for (_, d, _), i in zip(w, greedy) if i == k) <= 2 * 30 for k in set(greedy))


def test_schema_clean_and_validation(spark):
    a, b, u = (spark.createDataFrame(rows_, c) for rows_, c in (([(1, 2), (3, 4)], "X long, Y long"), ([(2, 1), (6, 5)], "Y long, X long"), ([(1,), (3,)], "X long")))
    clean = joins.make_schema_clean([a, b, u])
    assert len(clean) == 1 and rows(clean[0]) == [(1, 2)]
    joins.validate(clean)
    for bad in ([a, b], [u]):
        with pytest.raises(ValueError):
            joins.validate(bad)


def test_six_attributes_with_two_heavy():
    """The worked example: A, B and F border the heavy D and E; only F stands alone."""
    an = Anatomy(CATALOGUE["six_attributes"], frozenset("DE"))
    assert set(an.subsumed) == {("D", "E")} and an.border == set("ABF") and an.isolated == {"F"}
    assert {"".join(e) for e in an.light_edges} == {"AB", "AC", "BC"}


def test_formulas():
    assert iomodel.threshold(100, 4) == 20 and iomodel.small_domain_regime(10, 100, 3) and not iomodel.small_domain_regime(11, 100, 3)
    for name, p in CATALOGUE.items():
        k, table = len(p.vertices), dict(iomodel.table(10 ** 6, 64, 2, len(p.vertices), float(p.rho)))
        ratio = table["previous best"] / table["decomposition"]
        gap = iomodel.log_gap(10 ** 6, 64, 2)
        assert ratio == pytest.approx(1 + gap) if p.rho_class == "tight" else ratio < 1 + gap  # the factor is lost where the cover is tight
        assert table["decomposition"] >= dict(iomodel.table(10 ** 6, 256, 2, k, float(p.rho)))["decomposition"]
    assert iomodel.cover_bound({1: 100, 2: 100, 3: 100}, {1: 0.5, 2: 0.5, 3: 0.5}) == pytest.approx(1000)
    book = iomodel.Ledger(64, 2)
    book.charge("scan", 11, 3)
    book.sort("sort", 1000)
    assert book.steps[0] == ("scan", 8) and book.steps[1][1] >= 500
    with pytest.raises(ValueError):
        iomodel.Ledger(3, 2)
    assert iomodel.block_pairs([(10, 5)], 2, 4, 2) == 3 * (5 + 8) / 2


def test_join_of_one_relation_is_the_relation(spark):
    a = spark.createDataFrame([(1, 2)], "X long, Y long")
    assert rows(joins.enumerate_join({("X", "Y"): a})) == [(1, 2)]


def test_every_query_has_a_name_of_its_own():
    import __spark_entry__
    from motif_engine import catalogue_queries, method_queries, stream_queries, surface_queries

    modules = (catalogue_queries, method_queries, surface_queries, stream_queries)
    assert len({n for m in modules for n in m.QUERIES}) == sum(len(m.QUERIES) for m in modules)
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


SIZES = {("A", "B"): 15_000, ("C", "B"): 1_000, ("D", "C"): 580_000, ("A", "D"): 599_000}


def test_buckets_follow_the_sizes_of_relations():
    """Equal buckets copy each tuple of this cycle to 81 cells."""
    g = cells.shares_for(SIZES, 1 << 14)
    copies = sum(n * int(np.prod([g[a] for a in g if a not in e])) for e, n in SIZES.items())
    assert copies < 5 * sum(SIZES.values())
    assert sum(n / (g[x] * g[y]) for (x, y), n in SIZES.items()) <= 1 << 14
    assert cells.shares_for({("A", "B"): 0, ("B", "C"): 0}, 8) == {"A": 1, "B": 1, "C": 1}


def test_chains_take_the_relation_with_fewest_partners(spark):
    partners = {"AB": 600, "CB": 40, "DC": 29, "AD": 30}
    order = joins.least_growth(list(SIZES), SIZES, lambda e, a: partners["".join(e)])
    assert order == [("C", "B"), ("D", "C"), ("A", "D"), ("A", "B")]
    assert joins.least_growth(list(SIZES), SIZES, lambda e, a: partners["".join(e)], frozenset("B"))[0] == ("C", "B")
    r = lambda n, k, *c: spark.range(n).selectExpr(f"id as {c[0]}", f"id % {k} as {c[1]}")
    q = {("A", "B"): r(40, 4, "A", "B"), ("C", "B"): r(8, 4, "C", "B"), ("D", "C"): r(30, 8, "D", "C"), ("A", "D"): r(40, 30, "A", "D")}
    assert rows(joins.ordered_plan_join(q)) == rows(joins.binary_plan_join(q)) == rows(cells.solve_cells(q, cells.shares_for(joins.input_sizes(q), 16)))
    dec = joins.Decomposition(q, 8)
    assert rows(dec.result(simplify=False)) == rows(dec.result()) == rows(joins.binary_plan_join(q))


@pytest.mark.parametrize("strip", [1, 7, 10_000])
@pytest.mark.parametrize("text", ODD)
def test_kernel_counts_without_listing(text, strip):
    edges, rng = Pattern.parse(text).edges, np.random.default_rng(4)
    names = sorted({a for e in edges for a in e})
    rel = {e: tuple(np.unique(rng.integers(0, 8, (25, 2)), axis=0).T) for e in edges}
    weights = {a: (np.arange(1, 8), rng.integers(1, 2 ** 40 if a == "A" else 4, 7)) for a in names[:2]}
    of = {a: dict(zip(*(c.tolist() for c in w))) for a, w in weights.items()}
    found = [dict(zip(names, t)) for c in kernel.local_join(rel, names) for t in zip(*(x.tolist() for x in c))]
    assert found and kernel.local_count(rel, names, strip=strip) == len(found)
    assert kernel.local_count(rel, names, weights, strip) == sum(of["A"].get(t["A"], 0) * of["B"].get(t["B"], 0) for t in found)


@pytest.mark.parametrize("name", ["triangle", "c4", "diamond", "tailed", "star3"])
def test_sizes_of_a_decomposition_are_counted_as_listed(spark, monkeypatch, name):
    """The tables themselves are listed by ``Decomposition``; counting them may not make them."""
    from motif_engine.operators import counting
    from motif_engine.sources.graphs import symmetric

    rng = random.Random(2)
    g = normalise_edges(spark.createDataFrame([(1, v) for v in range(3, 9)] + [(2, v) for v in range(1, 7)] + [(rng.randrange(10), rng.randrange(10)) for _ in range(12)], "a long, b long")).persist()
    p, one = CATALOGUE[name], ("A", "B")
    dec = joins.Decomposition(joins.to_join(g, p, orient=False), 6)
    want = []
    for h in dec.subsets():
        if h and h != frozenset(p.vertices):
            an, of = Anatomy(p, h), "".join(sorted(h))
            edges, _ = dec.simplified(h)
            want += [(of, "configurations", dec.configurations(h).count()), (of, "residual", dec.residual_sizes(h).agg(F.coalesce(F.sum("n_eta"), F.lit(0))).first()[0])]
            want += [(of, f"border {x}", b.count()) for x, b in dec.borders(h).items()] + [(of, f"edge {''.join(e)}", edges[e].count()) for e in edges if set(e) & an.border]
    monkeypatch.setattr(joins.Decomposition, "simplified", lambda *a: pytest.fail("listed"))
    monkeypatch.setattr(joins.Decomposition, "borders", lambda *a: pytest.fail("listed"))
    found = counting.Sizes(joins.Decomposition({one: symmetric(g).toDF(*one)}, 6), p, dict.fromkeys(p.edges, one), symmetric=True).totals()
    assert sorted(found) == sorted(want) and max(n for *_, n in found) > 0
