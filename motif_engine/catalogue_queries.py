"""Registered queries of the pattern engine and their SQL: plain joins and predicates, never our plan."""

from __future__ import annotations

from functools import partial

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motif_engine.operators import cells, joins, semijoin
from motif_engine.plans import iomodel
from motif_engine.plans.patterns import CATALOGUE, TRIANGLE, Anatomy, Pattern, path
from motif_engine.sources import graphs
from motif_engine.sources.graphs import GRAPH_SQL, GRAPHS, RELATIONS, relation, symmetric, table
from motif_engine.sources.tables import at_once, written

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLE_SQL[name] = " ".join(sql.split())


# --- patterns in graphs -------------------------------------------------------------

def hub_threshold(q: dict, hubs: int) -> int:
    """The degree of the ``hubs``-th value: a threshold under which every branch of the decomposition has work."""
    top = joins.degrees(q).orderBy(F.desc("deg")).limit(hubs).collect()
    return max(2, top[-1].deg) if top else 2


#: Variants of the decomposition: ``hl`` has the threshold of the production budget; in the others the values of
#: largest degrees are heavy, whatever the budget, so that all branches are at work on small tables.
VARIANTS = {
    "hl": {}, "hl_split": {"hubs": True}, "hl_textbook": {"hubs": True, "inputs": "textbook"}, "hl_plain": {"hubs": True, "simplify": False},
    "hl_cells": {"memory": 1 << 14, "solver": "cells"}, "hl_stepwise": {"solver": "stepwise"},
}


def decomposed(variant: str, q: dict, hubs: int, scope: str = "global") -> DataFrame:
    how = dict(VARIANTS[variant])
    lam = hub_threshold(q, hubs) if how.pop("hubs", False) else None
    return joins.enumerate_join(q, lam, scope, **how)


def occurrences(method: str, graph: str, pattern: Pattern, hubs: int = 12):
    def run(spark: SparkSession, d: str) -> DataFrame:
        g = GRAPHS[graph](spark, d)
        if method not in ("binary", "acyclic"):  # several jobs read it
            g = written(g, "graph")
        if method in DIRECT:
            return DIRECT[method](g)
        q = joins.to_join(g, pattern)
        return joins.to_occurrences(decomposed(method, q, hubs) if method in VARIANTS else SOLVERS[method](q), pattern)

    return run


#: Triangle listings; a run or a set of colours has so many edges as a task would hold on small tables.
DIRECT = {
    "sorted": joins.triangles_sorted, "intersect": joins.triangles_intersect,
    "colour": lambda g: cells.triangles_by_colour(g, 1 << 14), "pivot": lambda g: cells.triangles_by_pivot(g, 1 << 14),
}
SOLVERS = {
    "binary": joins.binary_plan_join,
    "shares": lambda q: cells.solve_cells(q, cells.shares_for(joins.input_sizes(q), 1 << 14)),
    "small_domain": lambda q: cells.small_domain_join(q, 4096),
    "ram": cells.ram_generic_join,
    "acyclic": lambda q: joins.acyclic_join(q, "B"),
}


def join_sql(pattern: Pattern, sources: dict, ctes: str) -> str:
    """The natural join of ``sources[edge]`` (columns x, y) over the pattern."""
    where, first = [], {}
    for i, e in enumerate(pattern.edges):
        for a, c in zip(e, "xy"):
            here = f"e{i}.{c}"
            if a in first:
                where.append(f"{here} = {first[a]}")
            first.setdefault(a, here)
    select = ", ".join(f"{first[a]} AS v_{a.lower()}" for a in pattern.vertices)
    frm = ", ".join(f"{sources[e]} e{i}" for i, e in enumerate(pattern.edges))
    return f"WITH {ctes} SELECT {select} FROM {frm} WHERE {' AND '.join(where) or 'true'}"


def occurrence_sql(graph: str, pattern: Pattern) -> str:
    """Edges between ordered vertices are taken as u < v, others in both directions."""
    ctes = f"g AS MATERIALIZED ({GRAPH_SQL[graph]}), s AS MATERIALIZED (SELECT u AS x, v AS y FROM g UNION ALL SELECT v, u FROM g)"
    order = pattern.symmetry_order
    up, down = "(SELECT u AS x, v AS y FROM g)", "(SELECT v AS x, u AS y FROM g)"
    sources = {e: up if e in order else down if e[::-1] in order else "s" for e in pattern.edges}
    edges = {frozenset(e) for e in pattern.edges}
    rules = [f"v_{a} < v_{b}".lower() for a, b in order if frozenset((a, b)) not in edges] + [
        f"v_{a} <> v_{b}".lower() for i, a in enumerate(pattern.vertices) for b in pattern.vertices[i + 1:]
        if (a, b) not in order and (b, a) not in order and frozenset((a, b)) not in edges]
    return f"SELECT * FROM ({join_sql(pattern, sources, ctes)}) r WHERE {' AND '.join(rules) or 'true'}"


def counted(run):
    return lambda spark, d: run(spark, d).agg(F.count("*").alias("occurrences"))


def count_sql(sql: str) -> str:
    return f"SELECT count(*) AS occurrences FROM ({sql})"


for _m in (*VARIANTS, "shares", "binary", *DIRECT):
    register(f"triangle_list_skew__{_m}", occurrences(_m, "skew", TRIANGLE, 60), occurrence_sql("skew", TRIANGLE))
for _g in ("trade", "cosupp", "session", "copart"):
    register(f"triangle_list_{_g}__hl", occurrences("hl", _g, TRIANGLE), occurrence_sql(_g, TRIANGLE))
for _g in ("trade", "cosupp"):
    register(f"triangle_list_{_g}__small_domain", occurrences("small_domain", _g, TRIANGLE), occurrence_sql(_g, TRIANGLE))
register("triangle_list_trade__ram", occurrences("ram", "trade", TRIANGLE), occurrence_sql("trade", TRIANGLE))
for _m in (*VARIANTS, "shares", "binary", "small_domain", "ram"):
    register(f"c4_list_trade__{_m}", occurrences(_m, "trade", CATALOGUE["c4"]), occurrence_sql("trade", CATALOGUE["c4"]))
for _p in ("diamond", "tailed", "bull", "house", "bowtie", "c5", "k4", "k23"):
    _s = count_sql(occurrence_sql("trade", CATALOGUE[_p]))
    register(f"{_p}_count_trade__hl", counted(occurrences("hl", "trade", CATALOGUE[_p])), _s)
    register(f"{_p}_count_trade__binary", counted(occurrences("binary", "trade", CATALOGUE[_p])), _s)
for _p in ("k4", "k5"):
    register(f"{_p}_count_skew__hl", counted(occurrences("hl", "skew", CATALOGUE[_p])), count_sql(occurrence_sql("skew", CATALOGUE[_p])))
for _m in ("hl", "binary"):
    register(f"k4_list_skew__{_m}", occurrences(_m, "skew", CATALOGUE["k4"]), occurrence_sql("skew", CATALOGUE["k4"]))
for _p, _k in (("wedge", path(3)), ("path4", path(4)), ("fork", Pattern.parse("A-B,B-C,B-D,D-E"))):
    for _m in ("acyclic", "hl"):
        register(f"{_p}_list_reply__{_m}", occurrences(_m, "reply", _k), occurrence_sql("reply", _k))
# near copies, page links, similarity, attributes
for _g, _p in (("near", "triangle"), ("near", "k4"), ("near", "c4"), ("links", "wedge"), ("links", "c4"), ("links", "c6"), ("knn", "triangle"), ("knn", "c4"), ("attributes", "c4")):
    _s = count_sql(occurrence_sql(_g, CATALOGUE[_p]))
    register(f"{_p}_count_{_g}__hl", counted(occurrences("hl", _g, CATALOGUE[_p])), _s)
for _g, _p in (("near", "triangle"), ("near", "c4"), ("knn", "triangle")):
    register(f"{_p}_count_{_g}__hl_split", counted(occurrences("hl_split", _g, CATALOGUE[_p])), count_sql(occurrence_sql(_g, CATALOGUE[_p])))


# --- joins of typed relations ---------------------------------------------------------

TYPED = {
    "typed_triangle": (Pattern.parse("A-B,B-C,C-A"), ["part_supp", "supp_cust", "cust_part"]),
    "typed_c4": (Pattern.parse("A-B,C-B,D-C,A-D"), ["cust_nation", "supp_nation", "part_supp", "cust_part"]),
    "typed_six": (Pattern.parse("A-B,A-C,A-E,C-B,B-E,E-D,D-F,E-F"),
                  ["supp_cust", "cust_part", "cust_nation", "part_supp", "supp_nation", "nation_region", "region_segment", "nation_segment"]),
}
_FLIP = {("typed_six", "supp_cust")}


def typed(spark: SparkSession, d: str, name: str) -> dict:
    pattern, names = TYPED[name]
    out = {}
    for e, rel in zip(pattern.edges, names):
        df = relation(spark, d, rel)
        df = df.select(F.col("y").alias("x"), F.col("x").alias("y")) if (name, rel) in _FLIP else df
        out[e] = df.toDF(*e)
    return out


def typed_sql(name: str) -> str:
    pattern, names = TYPED[name]
    pick = lambda r: f"SELECT y AS x, x AS y FROM ({RELATIONS[r]})" if (name, r) in _FLIP else RELATIONS[r]
    return join_sql(pattern, dict(zip(pattern.edges, names)), ", ".join(f"{r} AS ({pick(r)})" for r in names))


def typed_join(method: str, name: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        q = typed(spark, d, name)
        if method != "binary":
            q = dict(zip(q, at_once(spark, [partial(written, df, "relation") for df in q.values()])))  # several jobs read them
        found = decomposed(method, q, 8 if name == "typed_six" else 40, "attribute") if method in VARIANTS else joins.ordered_plan_join(q) if method == "binary" else SOLVERS[method](q)
        return found.toDF(*[f"v_{c.lower()}" for c in found.columns])

    return run


for _n in TYPED:
    for _m in ("hl", "hl_split", "hl_textbook", "hl_plain", "hl_cells", "binary") + (("shares", "ram") if _n == "typed_c4" else ()):
        register(f"{_n}__{_m}", typed_join(_m, _n), typed_sql(_n))


# --- anatomy of the decomposition ---------------------------------------------------

LAM = 120
_HUB = f"""g AS ({GRAPH_SQL['skew']}), s AS (SELECT u AS x, v AS y FROM g UNION ALL SELECT v, u FROM g),
 heavy AS (SELECT x AS val FROM s GROUP BY x HAVING count(*) >= {LAM})"""


def _skew(spark, d):
    return joins.Decomposition(joins.to_join(graphs.skew(spark, d), TRIANGLE, orient=False), LAM)


register("heavy_values_skew", lambda s, d: _skew(s, d).heavy.select("val").distinct(), f"WITH {_HUB} SELECT val FROM heavy")


def split_counts(spark, d):
    tagged = _skew(spark, d).tagged["A", "B"]
    side = lambda k: (F.substring("tag", k, 1) == "h").cast("int")
    return tagged.groupBy(side(1).alias("heavy_x"), side(2).alias("heavy_y")).agg(F.count("*").alias("tuples"))


register("split_counts_skew", split_counts, f"""WITH {_HUB} SELECT CAST(x IN (SELECT val FROM heavy) AS INT) AS heavy_x,
 CAST(y IN (SELECT val FROM heavy) AS INT) AS heavy_y, count(*) AS tuples FROM s GROUP BY ALL""")
register("configurations_ab_skew", lambda s, d: _skew(s, d).configurations(frozenset("AB")).select(F.col("A").alias("v_a"), F.col("B").alias("v_b")),
         f"WITH {_HUB} SELECT x AS v_a, y AS v_b FROM s WHERE x IN (SELECT val FROM heavy) AND y IN (SELECT val FROM heavy)")
register("border_sets_a_skew", lambda s, d: _skew(s, d).borders(frozenset("A"))["B"].groupBy(F.col("A").alias("v_a")).agg(F.count("*").alias("size")),
         f"""WITH {_HUB} SELECT x AS v_a, count(*) AS size FROM s WHERE x IN (SELECT val FROM heavy) AND y NOT IN (SELECT val FROM heavy)
 AND EXISTS (SELECT 1 FROM s b WHERE b.x = s.y AND b.y NOT IN (SELECT val FROM heavy)) GROUP BY x""")
register("simplified_bc_skew", lambda s, d: _skew(s, d).simplified(frozenset("A"))[0]["B", "C"].select(
    F.col("A").alias("v_a"), F.col("B").alias("v_b"), F.col("C").alias("v_c")),
    f"""WITH {_HUB} SELECT p.x AS v_a, r.x AS v_b, r.y AS v_c FROM s r JOIN s p ON p.y = r.x JOIN s t ON t.x = p.x AND t.y = r.y
 WHERE p.x IN (SELECT val FROM heavy) AND r.x NOT IN (SELECT val FROM heavy) AND r.y NOT IN (SELECT val FROM heavy)""")
register("partition_counts_skew", lambda s, d: _skew(s, d).result(mark=True).groupBy("heavy_set").agg(F.count("*").alias("results")),
         f"""WITH {_HUB} SELECT concat(CASE WHEN a.x IN (SELECT val FROM heavy) THEN 'A' ELSE '' END, CASE WHEN a.y IN (SELECT val FROM heavy) THEN 'B' ELSE '' END,
 CASE WHEN b.y IN (SELECT val FROM heavy) THEN 'C' ELSE '' END) AS heavy_set, count(*) AS results
 FROM s a JOIN s b ON a.y = b.x JOIN s c ON c.x = a.x AND c.y = b.y GROUP BY 1""")
def emission_audit(spark, d):
    """Emitted triangles against the plain join: repeated, beyond, missing."""
    run = lambda m: occurrences(m, "skew", TRIANGLE, 60)(spark, d)
    found = run("hl_split")
    return joins.audit(found, run("binary")).join(found.agg(F.count("*").alias("emitted")))


register("emission_audit_skew", emission_audit, f"""SELECT CAST(0 AS BIGINT) AS repeated, CAST(0 AS BIGINT) AS beyond, CAST(0 AS BIGINT) AS missing, count(*) AS emitted
 FROM ({occurrence_sql('skew', TRIANGLE)})""")
register("partition_counts_skew__counted", lambda s, d: _skew(s, d).counts(), ORACLE_SQL["partition_counts_skew"])


def residual_sizes(spark, d):
    """For each heavy value of A the number of tuples that its residual join reads from the crossing relations."""
    dec, h = _skew(spark, d), frozenset("A")
    each = [dec.piece(e, h).select(F.col("A").alias("v_a")) for e in Anatomy(TRIANGLE, h).crossing]
    return each[0].unionByName(each[1]).groupBy("v_a").agg(F.count("*").alias("tuples"))


register("residual_sizes_a_skew", residual_sizes, f"""WITH {_HUB} SELECT x AS v_a, 2 * count(*) AS tuples FROM s
 WHERE x IN (SELECT val FROM heavy) AND y NOT IN (SELECT val FROM heavy) GROUP BY x""")


# --- batched semi-joins ---------------------------------------------------------------

_BATCH = {
    "nation": ("SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS i, CAST(l_partkey AS BIGINT) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey",
               "SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS i, CAST(s_suppkey AS BIGINT) AS y FROM supplier"),
    "lopsided": ("SELECT DISTINCT CAST(25 * c_nationkey + p_size % 25 AS BIGINT) AS i, CAST(l_partkey AS BIGINT) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey",
                 "SELECT DISTINCT CAST(25 * n_nationkey + s_nationkey AS BIGINT) AS i, CAST(s_suppkey AS BIGINT) AS y FROM supplier CROSS JOIN nation"),
}


def batch_inputs(spark, d, kind):
    r = relation(spark, d, "part_supp")
    li = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(
        table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    sup = table(spark, d, "supplier")
    if kind == "nation":
        s, t = li.select(F.col("c_nationkey").alias("i"), F.col("l_partkey").alias("x")), sup.select(F.col("s_nationkey").alias("i"), F.col("s_suppkey").alias("y"))
    else:
        li = li.join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
        s = li.select((25 * F.col("c_nationkey") + F.col("p_size") % 25).alias("i"), F.col("l_partkey").alias("x"))
        t = sup.crossJoin(F.broadcast(table(spark, d, "nation"))).select((25 * F.col("n_nationkey") + F.col("s_nationkey")).alias("i"), F.col("s_suppkey").alias("y"))
    as_long = lambda df: df.select(*[F.col(c).cast("long").alias(c) for c in df.columns]).distinct()
    return r, as_long(s), as_long(t)


_BATCHED = {"arrays": semijoin.arrays, "relational": semijoin.relational, "naive": semijoin.naive,
            "blocks": lambda r, s, t: semijoin.blocks(r, s, t, 8192)}
for _k, (_s, _t) in _BATCH.items():
    for _m in _BATCHED:
        if (_k, _m) != ("lopsided", "naive"):
            register(f"batched_semijoin_{_k}__{_m}", (lambda k, m: lambda s, d: _BATCHED[m](*batch_inputs(s, d, k)))(_k, _m),
                     f"SELECT s.i, r.x, r.y FROM ({RELATIONS['part_supp']}) r JOIN ({_s}) s ON s.x = r.x JOIN ({_t}) t ON t.i = s.i AND t.y = r.y")
register("value_intervals_supp", lambda s, d: cells.value_intervals({("P", "S"): relation(s, d, "part_supp").toDF("P", "S")}, "S", 7),
         "SELECT y AS val, CAST((row_number() OVER (ORDER BY y) - 1) // 7 AS BIGINT) AS iid FROM (SELECT DISTINCT CAST(l_suppkey AS BIGINT) AS y FROM lineitem)")
register("weight_intervals_part", lambda s, d: semijoin.weight_intervals(relation(s, d, "part_supp"), "x", 500),
         f"""SELECT val, deg, CAST((sum(deg) OVER (ORDER BY val) - deg) // 500 AS BIGINT) AS iid
 FROM (SELECT x AS val, count(*) AS deg FROM ({RELATIONS['part_supp']}) GROUP BY x)""")


# --- measures -------------------------------------------------------------------------

def bounds_table(spark: SparkSession, d: str) -> DataFrame:
    """Every published bound for some patterns over the hub-skewed graph, by memory and block size."""
    e = graphs.skew(spark, d).count()
    rows = [(p, m, b, name, float(round(x, 3))) for p in _BOUNDED for m in _MEMORIES for b in _BLOCKS
            for name, x in iomodel.table(e, m, b, len(CATALOGUE[p].vertices), float(CATALOGUE[p].rho))]
    return spark.createDataFrame(rows, "pattern string, memory long, block long, method string, transfers double")


_BOUNDED, _MEMORIES, _BLOCKS = ("triangle", "c4", "k4", "star3", "six_attributes"), (64, 256, 1024, 4096), (2, 16)
_LB = "pow(e, {r}) / (pow(m, {r} - 1) * b)"
_GAP = "greatest(1.0, ln(e / b) / ln(m / b))"
register("bounds_table_skew", bounds_table, f"""WITH p(pattern, k, rho) AS (VALUES {', '.join(f"('{p}', {len(CATALOGUE[p].vertices)}, {float(CATALOGUE[p].rho)})" for p in _BOUNDED)}),
 c AS (SELECT pattern, k, rho, mm.m::DOUBLE AS m, bb.b::DOUBLE AS b, (SELECT count(*) FROM ({GRAPH_SQL['skew']}))::DOUBLE AS e
  FROM p, (SELECT unnest([{', '.join(map(str, _MEMORIES))}]) AS m) mm, (SELECT unnest([{', '.join(map(str, _BLOCKS))}]) AS b) bb),
 r AS (SELECT *, {_LB.format(r='1.5')} AS tri, {_LB.format(r='rho')} AS best, {_LB.format(r='k / 2.0')} AS half, {_GAP} AS gap FROM c)
 SELECT pattern, m::BIGINT AS memory, b::BIGINT AS block, method, round(transfers, 3) AS transfers FROM (
 SELECT pattern, m, b, unnest(['triangle randomised', 'triangle sorted', 'triangle deterministic', 'acyclic', 'previous best', 'decomposition']) AS method,
 unnest([tri, tri * gap, tri, best * gap, best + half * gap, best]) AS transfers FROM r)""")
def pattern_facts(spark: SparkSession, d: str) -> DataFrame:
    """Facts of the patterns that orders ask for in turn, worked out on the executors, with the orders of each."""
    asked = table(spark, d, "orders").select(F.element_at(F.array(*map(F.lit, CATALOGUE)), (F.col("o_orderkey") % len(CATALOGUE) + 1).cast("int")).alias("pattern"))

    def facts(batches):
        for pdf in batches:
            each = [(n, len(p.vertices), len(p.edges), float(p.rho), p.rho_class, len(p.automorphisms), k) for n, p, k in zip(pdf["pattern"], map(CATALOGUE.get, pdf["pattern"]), pdf["orders"])]
            yield pd.DataFrame(each, columns=["pattern", "vertices", "edges", "cover", "class", "automorphisms", "orders"])

    return asked.groupBy("pattern").agg(F.count("*").alias("orders")).mapInPandas(
        facts, "pattern string, vertices long, edges long, cover double, class string, automorphisms long, orders long")


register("pattern_facts", pattern_facts,
    # fixed values, from the literature on covers and automorphisms of these graphs
    """SELECT pattern, vertices::BIGINT AS vertices, edges::BIGINT AS edges, cover::DOUBLE AS cover, class, automorphisms::BIGINT AS automorphisms, orders FROM (VALUES ('triangle', 3, 3, 1.5, 'tight', 6), ('wedge', 3, 2, 2.0, 'slack', 2), ('path4', 4, 3, 2.0, 'tight', 2), ('star3', 4, 3, 3.0, 'slack', 6),
 ('c4', 4, 4, 2.0, 'tight', 8), ('c5', 5, 5, 2.5, 'tight', 10), ('c6', 6, 6, 3.0, 'tight', 12), ('c7', 7, 7, 3.5, 'tight', 14), ('k4', 4, 6, 2.0, 'tight', 24),
 ('k5', 5, 10, 2.5, 'tight', 120), ('k6', 6, 15, 3.0, 'tight', 720), ('diamond', 4, 5, 2.0, 'tight', 4), ('tailed', 4, 4, 2.0, 'tight', 2), ('house', 5, 6, 2.5, 'tight', 2),
 ('bull', 5, 5, 3.0, 'slack', 2), ('bowtie', 5, 6, 2.5, 'tight', 8), ('k23', 5, 6, 3.0, 'slack', 12), ('six_attributes', 6, 8, 3.0, 'tight', 4)
 ) t(pattern, vertices, edges, cover, class, automorphisms) JOIN (SELECT [__NAMES__][o_orderkey % __N__ + 1] AS asked, count(*) AS orders FROM orders GROUP BY 1) ON asked = pattern""".replace(
        "__NAMES__", ", ".join(f"'{n}'" for n in CATALOGUE)).replace("__N__", str(len(CATALOGUE))))


def bounds_report(spark: SparkSession, d: str) -> DataFrame:
    """Measured sizes of the decomposition of the skewed graph over their bounds."""
    dec = _skew(spark, d)
    heavy = dec.n_heavy.get("A", 0)
    rows = [("heavy values", heavy, 2 * dec.size / LAM)]
    rows += [(f"configurations {''.join(sorted(h))}", dec.configurations(h).count(), float(heavy) ** len(h)) for h in dec.subsets() if h]
    return spark.createDataFrame([(q, m, float(b), m <= b) for q, m, b in rows], "quantity string, measured long, bound double, ok boolean")


register("bounds_report_skew", bounds_report, f"""WITH {_HUB}, n AS (SELECT count(*) AS h FROM heavy),
 hh AS (SELECT x, y FROM s WHERE x IN (SELECT val FROM heavy) AND y IN (SELECT val FROM heavy)),
 hl AS (SELECT count(*) AS n FROM s WHERE x IN (SELECT val FROM heavy) AND y NOT IN (SELECT val FROM heavy)), ll AS (SELECT count(*) AS n FROM s WHERE x NOT IN (SELECT val FROM heavy) AND y NOT IN (SELECT val FROM heavy)),
 pairs AS (SELECT count(*) AS n FROM hh), trios AS (SELECT count(*) AS n FROM hh p JOIN hh q ON p.y = q.x JOIN hh r ON r.x = p.x AND r.y = q.y),
 q(quantity, measured, bound, live) AS (
 SELECT 'heavy values', h, 2 * 3 * (SELECT count(*) FROM s)::DOUBLE / {LAM}, true FROM n
 UNION ALL SELECT 'configurations ' || x.k, n.h, n.h::DOUBLE, hl.n > 0 AND ll.n > 0 FROM n, hl, ll, (SELECT unnest(['A', 'B', 'C']) AS k) x
 UNION ALL SELECT 'configurations ' || x.k, pairs.n, pow(n.h, 2), hl.n > 0 AND pairs.n > 0 FROM n, pairs, hl, (SELECT unnest(['AB', 'AC', 'BC']) AS k) x
 UNION ALL SELECT 'configurations ABC', trios.n, pow(n.h, 3), pairs.n > 0 FROM n, trios, pairs)
 SELECT quantity, CAST(measured AS BIGINT) AS measured, bound, measured <= bound AS ok FROM q WHERE live""")

# --- operators around the methods -----------------------------------------------------

_G = f"WITH g AS ({GRAPH_SQL['skew']}), s AS (SELECT u AS x, v AS y FROM g UNION ALL SELECT v, u FROM g)"
_deg = lambda s, d: symmetric(graphs.skew(s, d)).groupBy(F.col("u").alias("vertex")).agg(F.count("*").alias("degree"))
_DEG = _G + ", deg AS (SELECT x AS vertex, count(*) AS degree FROM s GROUP BY x)"
register("agg_degree", _deg, _DEG + " SELECT * FROM deg")
register("agg_degree_histogram", lambda s, d: _deg(s, d).groupBy("degree").agg(F.count("*").alias("vertices")), _DEG + " SELECT degree, count(*) AS vertices FROM deg GROUP BY degree")
register("agg_having_heavy", lambda s, d: _deg(s, d).where("degree >= 100"), _DEG + " SELECT * FROM deg WHERE degree >= 100")
register("topk_hubs", lambda s, d: _deg(s, d).orderBy(F.desc("degree"), "vertex").limit(10), _DEG + " SELECT * FROM deg ORDER BY degree DESC, vertex LIMIT 10")
register("win_rank_degree", lambda s, d: _deg(s, d).groupBy("degree").agg(F.count("*").alias("vertices")).withColumn(
    "vertices_above", F.coalesce(F.sum("vertices").over(Window.orderBy(F.desc("degree")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))),
    _DEG + " SELECT degree, count(*) AS vertices, CAST(coalesce(sum(count(*)) OVER (ORDER BY degree DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS vertices_above FROM deg GROUP BY degree")
register("agg_domain_sizes", lambda s, d: graphs.skew(s, d).agg(F.countDistinct("u").alias("low_ends"), F.countDistinct("v").alias("high_ends"), F.count("*").alias("edges")),
         _G + " SELECT count(DISTINCT u) AS low_ends, count(DISTINCT v) AS high_ends, count(*) AS edges FROM g")
register("triangles_per_vertex", lambda s, d: occurrences("hl", "skew", TRIANGLE)(s, d).select(F.explode(F.array("v_a", "v_b", "v_c")).alias("vertex")).groupBy("vertex").agg(F.count("*").alias("triangles")),
         f"SELECT vertex, count(*) AS triangles FROM (SELECT unnest([v_a, v_b, v_c]) AS vertex FROM ({occurrence_sql('skew', TRIANGLE)})) GROUP BY vertex")
def open_wedges(g: DataFrame) -> DataFrame:
    """Wedges whose ends share no edge, counted: those of one pair of ends are one row before the anti-join."""
    ends = joins.to_occurrences(joins.binary_plan_join(joins.to_join(g, path(3))), path(3)).groupBy("v_a", "v_c").agg(F.count("*").alias("n"))
    return ends.join(symmetric(g).toDF("v_a", "v_c"), ["v_a", "v_c"], "left_anti").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("induced"))


register("anti_induced_wedge_trade", lambda s, d: open_wedges(written(graphs.cosupp(s, d), "graph")),
    f"WITH g AS ({GRAPH_SQL['cosupp']}) SELECT count(*) AS induced FROM ({occurrence_sql('cosupp', path(3))}) w WHERE NOT EXISTS (SELECT 1 FROM g WHERE u = least(v_a, v_c) AND v = greatest(v_a, v_c))")
register("win_lag_turns", lambda s, d: table(s, d, "conversations").select("conv_id", "turn", F.lag("role").over(Window.partitionBy("conv_id").orderBy("turn")).alias("before")),
         "SELECT conv_id, turn, lag(role) OVER (PARTITION BY conv_id ORDER BY turn) AS before FROM conversations")
register("agg_rollup_segment_status", lambda s, d: table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).rollup("c_mktsegment", "o_orderstatus").agg(F.count("*").alias("orders")),
         "SELECT c_mktsegment, o_orderstatus, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ROLLUP (c_mktsegment, o_orderstatus)")
register("json_user_k_edges", lambda s, d: table(s, d, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k")).distinct(),
         "SELECT DISTINCT user_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")


def entry(spark: SparkSession) -> DataFrame:
    """Triangles of the hub-skewed graph at the smallest scale."""
    return QUERIES["triangle_list_skew__hl"](spark, "/root/testdata/sf0.001")
