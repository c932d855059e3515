import itertools
import random

import pytest

from motif_engine.operators import cells, joins, semijoin
from motif_engine.plans.patterns import CATALOGUE
from motif_engine.sources.graphs import normalise_edges


def brute(edges, pattern):
    near = {frozenset(e) for e in edges}
    names = pattern.vertices
    out = set()
    for t in itertools.permutations(sorted({v for e in edges for v in e}), len(names)):
        at = dict(zip(names, t))
        if all(at[a] < at[b] for a, b in pattern.symmetry_order) and all(frozenset((at[a], at[b])) in near for a, b in pattern.edges):
            out.add(t)
    return out


@pytest.fixture(scope="module")
def graph(spark):
    rng = random.Random(5)
    edges = [(1, v) for v in range(2, 9)] + [(rng.randrange(9), rng.randrange(9)) for _ in range(14)] + [(3, 3), (None, 2)]
    g = normalise_edges(spark.createDataFrame(edges, "a long, b long")).persist()
    return g, [(r.u, r.v) for r in g.collect()]


@pytest.mark.parametrize("name", ["triangle", "c4"])
def test_methods_agree_with_brute_force(graph, name):
    g, edges = graph
    p = CATALOGUE[name]
    q, want = joins.to_join(g, p), brute(edges, p)
    for found in (joins.enumerate_join(q, 4), joins.enumerate_join(q, 4, simplify=False), cells.solve_cells(q, 2), cells.small_domain_join(q, 16)):
        rows = [tuple(r) for r in joins.to_occurrences(found, p).collect()]
        assert len(rows) == len(want) and set(rows) == want


def test_semijoins_agree(spark):
    rng = random.Random(1)
    pairs = lambda n: list({(rng.randrange(6), rng.randrange(6)) for _ in range(n)})
    r, s, t = pairs(20), pairs(12), pairs(12)
    want = sorted((i, x, y) for x, y in r for i, a in s if a == x for j, b in t if j == i and b == y)
    R, S, T = (spark.createDataFrame(v, c) for v, c in ((r, "x long, y long"), (s, "i long, x long"), (t, "i long, y long")))
    for found in (semijoin.relational(R, S, T), semijoin.arrays(R, S, T), semijoin.naive(R, S, T), semijoin.blocks(R, S, T, 3)):
        assert sorted(tuple(x) for x in found.collect()) == want


def test_empty_graph(spark):
    g = spark.createDataFrame([], "u long, v long")
    assert joins.enumerate_join(joins.to_join(g, CATALOGUE["triangle"]), 3).count() == 0


def test_packed_tuples_keep_any_long():
    import numpy as np

    for top in (5, 2 ** 31 - 1, 2 ** 31, 2 ** 62):
        x, y = np.array([0, -3, top]), np.array([top, 1, 2])
        both = cells.bytes_to_pairs([cells.pairs_to_bytes(x, y), cells.pairs_to_bytes(y, x)])
        assert both[0].tolist() == [*x.tolist(), *y.tolist()] and both[1].tolist() == [*y.tolist(), *x.tolist()]


def test_a_tuple_is_copied_to_tasks_and_not_to_every_small_cell():
    sizes = dict.fromkeys([("A", "B"), ("A", "C"), ("B", "C")], 3_000_000)
    w = cells.gathered(dict.fromkeys("ABC", 188), sizes, cells.TASK)
    assert -(-188 // w) == 4  # 64 tasks, 4 copies a tuple instead of 188
    assert cells.gathered(dict.fromkeys("ABC", 5), sizes, 1 << 16) == 1  # tasks that are full already stay


@pytest.mark.parametrize("task", [4, 1 << 22])
def test_triangles_of_cells_larger_and_smaller_than_a_task(graph, monkeypatch, task):
    from motif_engine.functions import kernels

    g, edges = graph
    monkeypatch.setattr(cells, "TASK", task)
    monkeypatch.setattr(kernels, "TASK", task)
    want = brute(edges, CATALOGUE["triangle"])
    q = joins.to_join(g, CATALOGUE["triangle"])
    for found in (kernels.kernel_triangles(g, 16), cells.triangles_by_colour(g, 2), cells.triangles_by_pivot(g, 2),
                  joins.to_occurrences(cells.small_domain_join(q, 4), CATALOGUE["triangle"])):
        rows = [tuple(r) for r in found.select("v_a", "v_b", "v_c").collect()]
        assert len(rows) == len(want) and set(rows) == want


def test_cells_are_taken_where_a_join_would_leave_more_on_disk(graph, monkeypatch):
    d = joins.Decomposition(joins.to_join(graph[0], CATALOGUE["triangle"]), 100)
    frames = {e: d.piece(e, frozenset()) for e in d.pattern.edges}
    assert not d._cells_win(frames, [])
    monkeypatch.setattr(joins, "SHUFFLED", 1)
    monkeypatch.setattr(cells, "buckets_for", lambda n, m: 0)  # no copies
    assert d._cells_win(frames, [])


def test_open_wedges_against_brute_force(graph):
    from motif_engine import catalogue_queries

    g, edges = graph
    near = {frozenset(e) for e in edges}
    want = sum(frozenset((a, c)) not in near for a, _, c in brute(edges, CATALOGUE["wedge"]))
    found = catalogue_queries.open_wedges(g)
    assert found.first().induced == want > 0
    assert catalogue_queries.open_wedges(g.limit(0)).first().induced == 0


def test_blocks_go_to_tasks_and_not_each_by_itself(spark):
    """The sizes of 60 times sf0.1: by single blocks, S went to 71 times as many."""
    sizes, most = (35_000_000, 21_000_000, 1_500_000), (4272, 4272)
    gx, gy = semijoin.blocks_for(sizes, most, cells.TASK // 2)
    assert gy * sizes[1] + gx * sizes[2] < 6 * sum(sizes)
    assert sizes[0] / (gx * gy) + sizes[1] / gx + sizes[2] / gy <= cells.TASK // 2
    assert semijoin.blocks_for(sizes, most, 10) == most and semijoin.blocks_for((0, 0, 0), (1, 1), 10) == (1, 1)
    rng = random.Random(3)
    r, s, t = ([(rng.randrange(-9, 9), rng.randrange(2 ** 40, 2 ** 40 + 9)) for _ in range(60)], [(i, x) for i in range(5) for x in range(-12, 12) if (i + x) % 3], [(i, 2 ** 40 + y) for i in range(5) for y in range(9) if (i * y) % 4])
    R, S, T = (spark.createDataFrame(sorted(set(v)), c) for v, c in ((r, "x long, y long"), (s, "i long, x long"), (t, "i long, y long")))
    want = sorted((i, x, y) for x, y in set(r) for i, a in s if a == x for j, b in t if (j, b) == (i, y))
    for task in (1, 40, 1 << 22):
        assert sorted(map(tuple, semijoin.blocks(R, S, T, 4, task).collect())) == want and want
    assert semijoin.blocks(R.limit(0), S, T, 4).count() == 0


def test_induced_cycles_are_counted_without_listing(graph, spark, monkeypatch):
    g, edges = graph
    near, p = {frozenset(e) for e in edges}, CATALOGUE["c4"]
    want = sum(not any(frozenset(x) in near for x in itertools.combinations(t, 2) if frozenset(p.vertices[t.index(v)] for v in x) not in {frozenset(e) for e in p.edges}) for t in brute(edges, p))
    monkeypatch.setattr(joins, "binary_plan_join", lambda *a: pytest.fail("listed"))
    from motif_engine import method_queries

    monkeypatch.setitem(method_queries.GRAPHS, "odd", lambda s, d: g)
    assert method_queries.induced("odd", p)(spark, "").first().induced == want > 0
    pages = normalise_edges(spark.createDataFrame([(a, 100 + b) for a in range(40) for b in range(6) if a % 7 or b], "a long, b long"))
    assert joins.count_induced_c4(pages).first().induced == 15 * (34 * 33 // 2) + 10 * (6 * 5 // 2) + 10 * 34 * 6
    assert joins.count_induced_c4(g.limit(0)).first().induced == 0


def test_plain_chains_leave_what_only_multiplies_to_the_end():
    from motif_engine.plans.patterns import Pattern

    edges = list(Pattern.parse("A-B,A-C,A-E,C-B,B-E,E-D,D-F,E-F").edges)
    size = {"AB": (36e6, 9e5, 6e4), "AC": (36e6, 9e5, 12e5), "AE": (9e5, 9e5, 25), "CB": (36e6, 12e5, 6e4), "BE": (6e4, 6e4, 25), "ED": (25, 25, 5), "DF": (25, 5, 5), "EF": (125, 25, 5)}
    tuples, values = {e: size["".join(e)][0] for e in edges}, {(e, a): n for e in edges for a, n in zip(e, size["".join(e)][1:])}
    for bound in (frozenset(), frozenset("E")):
        order = joins.least_volume(edges, tuples, values, bound)
        assert sorted(order) == sorted(edges) and {*order[-2:]} == {("D", "F"), ("E", "F")}


def test_long_lists_stay_in_blocks_of_vertices(spark):
    """Where edges would carry many entries, no list goes through a shuffle, and triangles are the same."""
    g = spark.range(400).selectExpr("id % 20 as a", "(id * 7 + id div 20) % 23 as b")
    g = normalise_edges(g)
    few, blocks = joins.triangles_intersect(g), joins.triangles_intersect(g, carried=0)
    assert sorted(map(tuple, few.collect())) == sorted(map(tuple, blocks.collect())) != []
    assert "Exchange" in few._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in blocks._jdf.queryExecution().executedPlan().toString()


def test_many_copies_are_read_and_not_dealt_out(spark, monkeypatch):
    """Beyond a number of copies blocks are written once; results are those of dealt cells, and no cell goes through a shuffle."""
    rng = random.Random(5)
    pairs = {tuple(sorted(rng.sample(range(60), 2))) for _ in range(600)}
    g = spark.createDataFrame(sorted(pairs), "u long, v long")
    q = {e: g.toDF(*e) for e in (("A", "B"), ("A", "C"), ("B", "C"))}
    four = {e: g.toDF(*e) for e in (("A", "B"), ("B", "C"), ("A", "D"), ("C", "D"))}
    weights = {"A": g.groupBy(g.u.alias("A")).agg({"v": "count"}).toDF("A", "w")}
    rows = lambda df: sorted(map(tuple, df.collect()))
    run = lambda: (cells.triangles_by_colour(g, 40), cells.solve_cells(q, 3), cells.small_domain_join(q, 1600))
    monkeypatch.setattr(cells, "TASK", 200)
    counts = lambda: [cells.count_cells(x, w, dict.fromkeys("ABCD", 2), dict.fromkeys(x, 600)) for x, w in ((q, {}), (q, weights), (four, weights))]
    dealt, numbers = [rows(df) for df in run()], counts()
    monkeypatch.setattr(cells, "COPIES", 0)
    for df, expected in zip(run(), dealt):
        assert rows(df) == expected != []
        assert "Exchange" not in df._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(cells, "BRANCHES", 3)
    assert counts() == numbers and all(numbers)


def test_filters_that_a_relation_makes_do_not_tell_tables_apart(spark):
    """In a diamond the two ways of one light triangle below a heavy vertex are one count."""
    from motif_engine import method_queries
    from motif_engine.operators import counting

    g = spark.createDataFrame([(i, j) for i in range(3) for j in range(3, 12)] + [(i, i + 1) for i in range(3, 11)], "u long, v long")
    dec = joins.Decomposition({("A", "B"): method_queries.symmetric(g).toDF("A", "B")}, 6)
    p = CATALOGUE["diamond"]
    sizes = counting.Sizes(dec, p, dict.fromkeys(p.edges, ("A", "B")), symmetric=True)
    found = [t for h in sizes.subsets() for some in sizes.tables(h).values() for t in some]
    light = {sizes._key(t) for t in found if len(t[0]) == 3 and sorted(tag for _, tag, _ in t[0]) == ["hl", "hl", "ll"] and len({a for *_, e in t[0] for a in e}) == 3}
    assert len(light) == 1


def test_cells_that_read_their_blocks_are_tasks_of_their_own(spark, monkeypatch):
    """A union of single partitions is one partition: all cells would be solved in one task."""
    g = spark.createDataFrame([(i, j) for i in range(40) for j in range(i + 1, 40)], "u long, v long")
    monkeypatch.setattr(cells, "COPIES", 0)
    found = cells.solve_cells({e: g.toDF(*e) for e in (("A", "B"), ("A", "C"), ("B", "C"))}, 3)
    assert found.count() == 9880 and found.rdd.getNumPartitions() >= 27
    lists = joins.triangles_intersect(g, 0)
    assert lists.count() == 9880 and lists.rdd.getNumPartitions() >= 36


def test_colours_taken_as_one_spread_over_cells(spark, monkeypatch):
    """Colours are cut by the number they were drawn from: all cells get edges, not those of the first colours only."""
    seen = []
    monkeypatch.setattr(cells, "stored", lambda relations, top, rels: seen.append((relations[0].select("bx").distinct().count(), top)) or (_ for _ in ()).throw(StopIteration))
    monkeypatch.setattr(cells, "COPIES", 0)
    g = spark.range(4000).selectExpr("id as u", "id + 1 as v")
    with pytest.raises(StopIteration):
        cells.triangles_by_colour(g, 4)  # 32 colours, some taken as one
    assert seen[0][0] == seen[0][1] < 32


def test_only_cells_with_tuples_in_all_blocks_are_solved(spark, monkeypatch):
    """Four cliques of neighbouring values, dealt by intervals: the tasks are cut from cells that hold something."""
    g = spark.createDataFrame([(40 * k + i, 40 * k + j) for k in range(4) for i in range(40) for j in range(i + 1, 40)], "u long, v long")
    monkeypatch.setattr(cells, "PACK", 100)
    monkeypatch.setattr(cells, "COPIES", 0)
    found = cells.small_domain_join({e: g.toDF(*e) for e in (("A", "B"), ("A", "C"), ("B", "C"))}, 200)
    assert found.distinct().count() == found.count() == 4 * 9880 and found.rdd.getNumPartitions() >= 48
