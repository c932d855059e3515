"""Registered queries of reductions, anatomies, bounds and measures, with their SQL."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motif_engine import catalogue_queries as base
from motif_engine.operators import cells, counting, joins, semijoin
from motif_engine.plans import iomodel
from motif_engine.plans.patterns import CATALOGUE, TRIANGLE, Anatomy, Pattern, path, star, subsets
from motif_engine.sources import graphs
from motif_engine.sources.graphs import GRAPH_SQL, GRAPHS, RELATIONS, relation, symmetric
from motif_engine.sources.tables import fresh_path, written

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLE_SQL[name] = " ".join(sql.split())


def both_ways(graph: str) -> str:
    return f"g AS MATERIALIZED ({GRAPH_SQL[graph]}), s AS MATERIALIZED (SELECT u AS x, v AS y FROM g UNION ALL SELECT v, u FROM g)"


# --- kinds of counts, counts by multiplication, induced occurrences ---------------------

def kinds_sql(graph: str, pattern: Pattern) -> str:
    found = base.join_sql(pattern, dict.fromkeys(pattern.edges, "s"), both_ways(graph))
    names = [f"v_{a.lower()}" for a in pattern.vertices]
    apart = " AND ".join(f"{a} <> {b}" for i, a in enumerate(names) for b in names[i + 1:])
    return f"""SELECT count(*) AS homomorphisms, count(*) FILTER (WHERE {apart}) AS injective,
 CAST(count(*) FILTER (WHERE {apart}) // {len(pattern.automorphisms)} AS BIGINT) AS occurrences FROM ({found})"""


for _g, _p in (("near", "wedge"), ("near", "triangle"), ("near", "c4"), ("trade", "star3"), ("knn", "path4")):
    register(f"count_kinds_{_p}_{_g}", (lambda g, p: lambda s, d: joins.count_kinds(GRAPHS[g](s, d), p))(_g, CATALOGUE[_p]), kinds_sql(_g, CATALOGUE[_p]))


def star_count(graph: str, leaves: int):
    return lambda spark, d: stars(GRAPHS[graph](spark, d), leaves)


def stars(g: DataFrame, leaves: int) -> DataFrame:
    """Stars without their listing: the leaves of a centre are isolated, so counts multiply. The sum is exact: a long as in
    SQL wherever one holds it, and a decimal beyond (one row is written)."""
    deg = symmetric(g).groupBy("u").agg(F.count("*").cast("decimal(38,0)").alias("d"))
    ways = reduce(lambda a, i: a * (F.col("d") - i), range(leaves), F.lit(1).cast("decimal(38,0)"))
    size = {2: 2, 3: 6}[leaves]
    total = written(deg.agg(F.coalesce(F.sum((ways / size).cast("decimal(28,0)")), F.lit(0)).cast("decimal(38,0)").alias("occurrences")), "stars")
    return total if total.first().occurrences >= 2 ** 63 else total.select(F.col("occurrences").cast("long"))


for _g, _n, _k in (("attributes", "wedge", 2), ("attributes", "star3", 3), ("skew", "star3", 3), ("docterm", "wedge", 2), ("links", "star3", 3)):
    _ways = " * ".join(f"(d - {i})" for i in range(_k))
    register(f"{_n}_count_{_g}__product", star_count(_g, _k),
             f"""WITH {both_ways(_g)} SELECT CAST(coalesce(sum({_ways} // {2 if _k == 2 else 6}), 0) AS BIGINT) AS occurrences
 FROM (SELECT x, count(*)::HUGEINT AS d FROM s GROUP BY x)""")


def induced(graph: str, pattern: Pattern):
    if pattern == CATALOGUE["c4"]:
        return lambda s, d: joins.count_induced_c4(GRAPHS[graph](s, d))
    return lambda s, d: joins.filter_induced(base.occurrences("binary", graph, pattern)(s, d), GRAPHS[graph](s, d), pattern).agg(F.count("*").alias("induced"))


def induced_sql(graph: str, pattern: Pattern) -> str:
    edges = {frozenset(e) for e in pattern.edges}
    rules = [f"NOT EXISTS (SELECT 1 FROM ({GRAPH_SQL[graph]}) h WHERE h.u = least(v_{a}, v_{b}) AND h.v = greatest(v_{a}, v_{b}))".lower().replace(GRAPH_SQL[graph].lower(), GRAPH_SQL[graph])
             for i, a in enumerate(pattern.vertices) for b in pattern.vertices[i + 1:] if frozenset((a, b)) not in edges]
    return f"SELECT count(*) AS induced FROM ({base.occurrence_sql(graph, pattern)}) o WHERE {' AND '.join(rules)}"


for _g, _p in (("near", "c4"), ("near", "wedge"), ("knn", "wedge"), ("links", "c4")):
    register(f"induced_{_p}_count_{_g}", induced(_g, CATALOGUE[_p]), induced_sql(_g, CATALOGUE[_p]))

register("relabel_by_degree_skew", lambda s, d: joins.relabel_by_degree(graphs.skew(s, d)),
         f"WITH {both_ways('skew')} SELECT x AS vertex, count(*) AS degree, row_number() OVER (ORDER BY count(*), x) - 1 AS label FROM s GROUP BY x")


def label_filtered(spark: SparkSession, d: str) -> DataFrame:
    """Triangles of near copies whose documents are all labelled good."""
    good = graphs.table(spark, d, "labels").where("quality = 1").select(F.col("doc_id").cast("long").alias("v")).distinct()
    found = base.occurrences("binary", "near", TRIANGLE)(spark, d)
    for a in ("v_a", "v_b", "v_c"):
        found = found.join(good.withColumnRenamed("v", a), a, "left_semi")
    return found.agg(F.count("*").alias("occurrences"))


register("triangle_count_near_labelled", label_filtered, f"""SELECT count(*) AS occurrences FROM ({base.occurrence_sql('near', TRIANGLE)}) o
 WHERE {' AND '.join(f'v_{a} IN (SELECT doc_id FROM labels WHERE quality = 1)' for a in 'abc')}""")
register("triangle_count_knn_one_label", lambda s, d: (lambda t, e: t.join(e.toDF("v_a", "la"), "v_a").join(e.toDF("v_b", "lb"), "v_b").join(e.toDF("v_c", "lc"), "v_c").where("la = lb and lb = lc").agg(
    F.count("*").alias("occurrences")))(base.occurrences("binary", "knn", TRIANGLE)(s, d), graphs.table(s, d, "embeddings").select(F.col("vec_id").cast("long"), "label")),
    f"""SELECT count(*) AS occurrences FROM ({base.occurrence_sql('knn', TRIANGLE)}) o JOIN embeddings a ON a.vec_id = v_a JOIN embeddings b ON b.vec_id = v_b JOIN embeddings c ON c.vec_id = v_c
 WHERE a.label = b.label AND b.label = c.label""")


def role_paths(spark: SparkSession, d: str) -> DataFrame:
    """Turns that go user, assistant, user, by conversation."""
    c = graphs.table(spark, d, "conversations").select("conv_id", "turn", "role").distinct()
    step = lambda k: c.select("conv_id", (F.col("turn") - k).alias("turn"), F.col("role").alias(f"r{k}"))
    return step(0).join(step(1), ["conv_id", "turn"]).join(step(2), ["conv_id", "turn"]).where("r0 = 'user' and r1 = 'assistant' and r2 = 'user'").groupBy("conv_id").agg(F.count("*").alias("paths"))


register("role_paths_conversations", role_paths, """WITH c AS (SELECT DISTINCT conv_id, turn, role FROM conversations) SELECT a.conv_id, count(*) AS paths FROM c a JOIN c b ON b.conv_id = a.conv_id AND b.turn = a.turn + 1
 JOIN c e ON e.conv_id = a.conv_id AND e.turn = a.turn + 2 WHERE a.role = 'user' AND b.role = 'assistant' AND e.role = 'user' GROUP BY a.conv_id""")

# --- schema-clean queries ---------------------------------------------------------------


def unclean(spark: SparkSession, d: str) -> DataFrame:
    """Two relations of one schema and a unary one become one relation, which then joins."""
    ps, sn, cn = (relation(spark, d, r) for r in ("part_supp", "supp_nation", "cust_nation"))
    few = ps.where("x % 2 = 0").toDF("P", "S")
    rels = joins.make_schema_clean([ps.toDF("P", "S"), few, sn.toDF("S", "N"), cn.where("x % 3 = 0").select(F.col("y").alias("N")).distinct()])
    joins.validate(rels)
    return joins.natural(rels).select(F.col("P").alias("v_p"), F.col("S").alias("v_s"), F.col("N").alias("v_n"))


register("schema_clean_join", unclean, f"""SELECT p.x AS v_p, p.y AS v_s, n.y AS v_n FROM ({RELATIONS['part_supp']}) p JOIN ({RELATIONS['supp_nation']}) n ON n.x = p.y
 WHERE p.x % 2 = 0 AND n.y IN (SELECT y FROM ({RELATIONS['cust_nation']}) WHERE x % 3 = 0)""")

# --- anatomies: every heavy set of a pattern ----------------------------------------------

LAM = 300


def anatomy_totals(make):
    """For every heavy set: configurations, and tuples of residual joins, border sets and simplified relations over all of
    them, counted without listing them; one row a quantity comes to the driver."""
    return lambda s, d: s.createDataFrame(make(s, d).totals(), "heavy_set string, quantity string, tuples long")


def graph_sizes(graph: str, pattern: Pattern, lam: int):
    """All edges of the pattern read one relation, which is split and written once."""

    def make(spark: SparkSession, d: str) -> counting.Sizes:
        one = ("A", "B")
        dec = joins.Decomposition({one: symmetric(written(GRAPHS[graph](spark, d), "graph")).toDF(*one)}, lam)
        return counting.Sizes(dec, pattern, dict.fromkeys(pattern.edges, one), symmetric=True)

    return make


def typed_sizes(name: str, lam: int):
    def make(spark: SparkSession, d: str) -> counting.Sizes:
        q = {e: written(df, "relation") for e, df in base.typed(spark, d, name).items()}
        dec = joins.Decomposition(q, lam, "attribute")
        return counting.Sizes(dec, dec.pattern, {e: e for e in q})

    return make


def anatomy_sql(pattern: Pattern, sources: dict, ctes: str, lam: int, scope: str = "global") -> str:
    """The definitions, one statement a quantity; ``sources[edge]`` names a relation (x, y)."""
    held = {a: [(e, "xy"[e.index(a)]) for e in pattern.edges if a in e] for a in pattern.vertices}
    hot = {a: " UNION ".join(f"SELECT {c} AS val FROM {sources[e]} GROUP BY {c} HAVING count(*) >= {lam}" for e, c in held[a]) for a in pattern.vertices}
    if scope == "global":
        anywhere = " UNION ".join(hot.values())
        hot = {a: f"SELECT val FROM ({anywhere}) WHERE val IN ({' UNION '.join(f'SELECT {c} FROM {sources[e]}' for e, c in held[a])})" for a in hot}
    ctes += ", " + ", ".join(f"hv_{a} AS MATERIALIZED ({q})" for a, q in hot.items())
    for i, e in enumerate(pattern.edges):
        side = lambda a, c: f"CASE WHEN {c} IN (SELECT val FROM hv_{a}) THEN 'h' ELSE 'l' END"
        ctes += f", t{i} AS MATERIALIZED (SELECT x, y, {side(e[0], 'x')} || {side(e[1], 'y')} AS tag FROM {sources[e]})"
    number = {e: i for i, e in enumerate(pattern.edges)}
    out = []
    for h in subsets(pattern.vertices):
        if not h or h == frozenset(pattern.vertices):
            continue
        an, name = Anatomy(pattern, h), "".join(sorted(h))
        tag = lambda e: "".join("h" if a in h else "l" for a in e)  # noqa: B023, E731
        live = " AND ".join(f"EXISTS (SELECT 1 FROM t{number[e]} WHERE tag = '{tag(e)}')" for e in pattern.edges)
        cfg = f"(SELECT {', '.join(f'{a}.val AS {a}' for a in sorted(h))} FROM {', '.join(f'hv_{a} {a}' for a in sorted(h))}" + (
            " WHERE " + " AND ".join(f"EXISTS (SELECT 1 FROM t{number[e]} z WHERE z.x = {e[0]}.val AND z.y = {e[1]}.val)" for e in an.subsumed) if an.subsumed else "") + ")"
        col = lambda e, a: "xy"[e.index(a)]
        parts = [f"(SELECT count(*) FROM t{number[e]} WHERE tag = 'll')" for e in an.light_edges]
        for e in an.crossing:
            (a,) = set(e) & h
            parts.append(f"(SELECT count(*) FROM t{number[e]} z WHERE tag = '{tag(e)}' AND z.{col(e, a)} = c.{a})")
        border = {}
        for x in sorted(an.border):
            meets = []
            for e in held[x]:
                e = e[0]
                if e in an.crossing:
                    (a,) = set(e) & h
                    meets.append(f"EXISTS (SELECT 1 FROM t{number[e]} z WHERE tag = '{tag(e)}' AND z.{col(e, x)} = w.val AND z.{col(e, a)} = c.{a})")
                else:
                    meets.append(f"w.val IN (SELECT {col(e, x)} FROM t{number[e]} WHERE tag = 'll')")
            lead = next(e for e in an.crossing if x in e)
            border[x] = f"(SELECT c.*, w.val FROM {cfg} c, (SELECT DISTINCT {col(lead, x)} AS val FROM t{number[lead]} WHERE tag = '{tag(lead)}') w WHERE {' AND '.join(meets)})"
        out.append(f"SELECT '{name}' AS heavy_set, 'configurations' AS quantity, (SELECT count(*) FROM {cfg}) AS tuples WHERE {live}")
        out.append(f"SELECT '{name}', 'residual', CAST((SELECT coalesce(sum({' + '.join(parts)}), 0) FROM {cfg} c) AS BIGINT) WHERE {live}")
        out += [f"SELECT '{name}', 'border {x}', (SELECT count(*) FROM {b}) WHERE {live}" for x, b in border.items()]
        for e in an.light_edges:
            ends = [a for a in e if a in border]
            if ends:
                on = [f"JOIN {border[a]} b{i} ON b{i}.val = z.{col(e, a)}" + (" AND " + " AND ".join(f"b1.{k} = b0.{k}" for k in sorted(h)) if i else "") for i, a in enumerate(ends)]
                out.append(f"SELECT '{name}', 'edge {''.join(e)}', (SELECT count(*) FROM t{number[e]} z {' '.join(on)} WHERE z.tag = 'll') WHERE {live}")
    return f"WITH {ctes} " + " UNION ALL ".join(out)


def graph_anatomy(graph: str, pattern: Pattern, lam: int) -> tuple:
    return anatomy_totals(graph_sizes(graph, pattern, lam)), anatomy_sql(pattern, dict.fromkeys(pattern.edges, "s"), both_ways(graph), lam)


for _p, _lam in (("triangle", 150), ("c4", LAM), ("star3", LAM), ("diamond", LAM)):
    register(f"anatomy_{_p}_skew", *graph_anatomy("skew", CATALOGUE[_p], _lam))


def typed_anatomy(name: str, lam: int) -> tuple:
    pattern, names = base.TYPED[name]
    flip = lambda r: f"SELECT y AS x, x AS y FROM ({RELATIONS[r]})" if (name, r) in base._FLIP else RELATIONS[r]
    ctes = ", ".join(f"{r} AS MATERIALIZED ({flip(r)})" for r in names)
    return (anatomy_totals(typed_sizes(name, lam)), anatomy_sql(pattern, dict(zip(pattern.edges, names)), ctes, lam, "attribute"))


register("anatomy_typed_c4", *typed_anatomy("typed_c4", 515))
register("anatomy_typed_triangle", *typed_anatomy("typed_triangle", 530))


def _c4(s, d):
    return joins.Decomposition(joins.to_join(graphs.skew(s, d), CATALOGUE["c4"], orient=False), LAM)


_HOT = f"WITH {both_ways('skew')}, heavy AS MATERIALIZED (SELECT x AS val FROM s GROUP BY x HAVING count(*) >= {LAM})"
for _how in ("components", "product"):
    register(f"configurations_abc_c4__{_how}", (lambda how: lambda s, d: _c4(s, d).configurations(frozenset("ABC"), how).select(*[F.col(a).alias(f"v_{a.lower()}") for a in "ABC"]))(_how),
             f"{_HOT} SELECT a.x AS v_a, a.y AS v_b, b.y AS v_c FROM s a JOIN s b ON b.x = a.y WHERE a.x IN (FROM heavy) AND a.y IN (FROM heavy) AND b.y IN (FROM heavy)")
for _how in ("components", "product", "small_domain"):
    register(f"configurations_full_triangle__{_how}", (lambda how: lambda s, d: joins.Decomposition(joins.to_join(graphs.skew(s, d), TRIANGLE, orient=False), 100).configurations(
        frozenset("ABC"), how).select(*[F.col(a).alias(f"v_{a.lower()}") for a in "ABC"]))(_how),
        f"""WITH {both_ways('skew')}, heavy AS MATERIALIZED (SELECT x AS val FROM s GROUP BY x HAVING count(*) >= 100), hh AS (SELECT * FROM s WHERE x IN (FROM heavy) AND y IN (FROM heavy))
 SELECT a.x AS v_a, a.y AS v_b, b.y AS v_c FROM hh a JOIN hh b ON b.x = a.y JOIN hh c ON c.x = a.x AND c.y = b.y""")
register("residual_sizes_ac_c4", lambda s, d: _c4(s, d).residual_sizes(frozenset("AC")).select(F.col("A").alias("v_a"), F.col("C").alias("v_c"), "n_eta"),
         f"""{_HOT}, n AS (SELECT x, count(*) AS n FROM s WHERE x IN (FROM heavy) AND y NOT IN (FROM heavy) GROUP BY x)
 SELECT a.val AS v_a, c.val AS v_c, CAST(2 * coalesce(na.n, 0) + 2 * coalesce(nc.n, 0) AS BIGINT) AS n_eta FROM heavy a CROSS JOIN heavy c LEFT JOIN n na ON na.x = a.val LEFT JOIN n nc ON nc.x = c.val""")
register("domains_skew", lambda s, d: (lambda q, h: joins.heavy_domain(q, "A", h).agg(F.count("*").alias("heavy")).crossJoin(joins.light_domain(q, "A", h).agg(F.count("*").alias("light"))))(
    joins.to_join(graphs.skew(s, d), TRIANGLE, orient=False), _c4(s, d).heavy), f"{_HOT} SELECT count(*) FILTER (WHERE x IN (FROM heavy)) AS heavy, count(*) FILTER (WHERE x NOT IN (FROM heavy)) AS light FROM (SELECT DISTINCT x FROM s)")


def inputs_written(spark: SparkSession, d: str) -> DataFrame:
    """Inputs of all simplified residual joins of H = {A} of the triangle, written and read again: rows a table."""
    dec = joins.Decomposition(joins.to_join(graphs.skew(spark, d), TRIANGLE, orient=False), base.LAM)
    folders = dec.materialise_inputs(frozenset("A"), fresh_path(spark, "inputs"))
    return reduce(DataFrame.unionByName, [spark.read.parquet(f).agg(F.count("*").alias("tuples")).select(F.lit(f.rsplit("/", 1)[-1]).alias("input"), "tuples") for f in folders])


register("materialised_inputs_a_skew", inputs_written, f"""WITH {base._HUB}, b AS (SELECT p.x AS a, p.y AS v FROM s p WHERE p.x IN (SELECT val FROM heavy) AND p.y NOT IN (SELECT val FROM heavy)
 AND EXISTS (SELECT 1 FROM s q WHERE q.x = p.y AND q.y NOT IN (SELECT val FROM heavy)))
 SELECT 'configurations' AS input, count(*) AS tuples FROM heavy UNION ALL
 SELECT 'BC', count(*) FROM s r JOIN b p ON p.v = r.x JOIN b t ON t.v = r.y AND t.a = p.a WHERE r.x NOT IN (SELECT val FROM heavy) AND r.y NOT IN (SELECT val FROM heavy)""")

# --- small domains, batches ----------------------------------------------------------------


def regime(spark: SparkSession, d: str) -> DataFrame:
    """Largest active domain, input size, and whether the small-domain join never loses, for some joins."""
    rows = []
    for name, q in (("triangle trade", joins.to_join(graphs.trade(spark, d), TRIANGLE)), ("triangle cosupp", joins.to_join(graphs.cosupp(spark, d), TRIANGLE)),
                    ("triangle skew", joins.to_join(graphs.skew(spark, d), TRIANGLE)), ("typed c4", base.typed(spark, d, "typed_c4"))):
        deg = joins.degrees(q)
        width = deg.groupBy("attr").agg(F.countDistinct("val").alias("n")).agg(F.max("n").alias("width"))
        rows.append(width.crossJoin(deg.agg((F.sum("deg") / 2).cast("long").alias("tuples"))).select(F.lit(name).alias("query"), "width", "tuples"))
    return reduce(DataFrame.unionByName, rows).withColumn("never_loses", F.col("width") <= F.sqrt("tuples"))


def _regime_sql(name: str, width: str, tuples: str) -> str:
    return f"SELECT '{name}' AS query, CAST(({width}) AS BIGINT) AS width, CAST(({tuples}) AS BIGINT) AS tuples"


_both = lambda g: f"SELECT max(n) FROM (SELECT count(DISTINCT u) AS n FROM ({GRAPH_SQL[g]}) UNION ALL SELECT count(DISTINCT v) FROM ({GRAPH_SQL[g]}) UNION ALL SELECT count(DISTINCT k) FROM (SELECT u AS k FROM ({GRAPH_SQL[g]}) UNION SELECT v FROM ({GRAPH_SQL[g]})))"
_typed = [RELATIONS[r] for r in base.TYPED["typed_c4"][1]]
_attr = {"A": ((0, "x"), (3, "x")), "B": ((0, "y"), (1, "y")), "C": ((1, "x"), (2, "y")), "D": ((2, "x"), (3, "y"))}
register("small_domain_regime", regime, "SELECT *, width <= sqrt(tuples) AS never_loses FROM (" + " UNION ALL ".join(
    [_regime_sql(f"triangle {g}", _both(g), f"SELECT 3 * count(*) FROM ({GRAPH_SQL[g]})") for g in ("trade", "cosupp", "skew")]
    + [_regime_sql("typed c4", "SELECT max(n) FROM (" + " UNION ALL ".join("SELECT count(*) AS n FROM (" + " UNION ".join(f"SELECT {c} FROM ({_typed[i]})" for i, c in use) + ")" for use in _attr.values()) + ")",
                   " + ".join(f"(SELECT count(*) FROM ({r}))" for r in _typed).join(("SELECT ", "")))]) + ")")
register("block_directory_cosupp", lambda s, d: cells.block_directory(joins.to_join(graphs.cosupp(s, d), TRIANGLE), ("A", "B"), 1024).agg(
    F.max("tuples").alias("largest"), F.sum("tuples").cast("long").alias("tuples"), (F.max("tuples") <= 256).alias("fits")),
    f"""WITH g AS MATERIALIZED ({GRAPH_SQL['cosupp']}), a AS (SELECT val, (row_number() OVER (ORDER BY val) - 1) // 16 AS i FROM (SELECT DISTINCT u AS val FROM g)),
 b AS (SELECT val, (row_number() OVER (ORDER BY val) - 1) // 16 AS i FROM (SELECT u AS val FROM g UNION SELECT v FROM g)),
 n AS (SELECT a.i, b.i AS j, count(*) AS n FROM g JOIN a ON a.val = u JOIN b ON b.val = v GROUP BY ALL) SELECT max(n) AS largest, CAST(sum(n) AS BIGINT) AS tuples, max(n) <= 256 AS fits FROM n""")


def lopsided(spark: SparkSession, d: str) -> DataFrame:
    """For both batches and some budgets: whether one pass over the relation for each set dominates."""
    rows = []
    for kind in ("nation", "lopsided"):
        r, s, t = base.batch_inputs(spark, d, kind)
        n = r.agg(F.count("*").alias("r")).crossJoin(s.select("i").unionByName(t.select("i")).agg(F.count("*").alias("sets"), F.countDistinct("i").alias("batch"))).first()
        rows += [(kind, m, n.r, n.sets, n.batch, iomodel.lopsided(n.sets, n.batch, n.r, m), float(round(iomodel.batched_semijoin(n.r, n.sets, n.batch, (n.r * m) ** 0.5, m, 2), 3)))
                 for m in (4, 64, 4096)]
    return spark.createDataFrame(rows, "batch_kind string, memory long, tuples long, sets long, batch long, lopsided boolean, transfers double")


register("lopsided_batches", lopsided, "WITH " + ", ".join(f"i_{k} AS (SELECT i FROM ({s}) UNION ALL SELECT i FROM ({t}))" for k, (s, t) in base._BATCH.items()) + f""",
 n AS ({' UNION ALL '.join(f"SELECT '{k}' AS batch_kind, (SELECT count(*) FROM ({RELATIONS['part_supp']})) AS r, count(*) AS st, count(DISTINCT i) AS l FROM i_{k}" for k in base._BATCH)}),
 c AS (SELECT *, sqrt(r * m) AS lam FROM n, (SELECT unnest([4, 64, 4096]) AS m))
 SELECT batch_kind, m::BIGINT AS memory, r AS tuples, st AS sets, l AS batch, st <= l * sqrt(r * m) AS lopsided,
 round((r / lam + lam / m) * st / 2 + l * ceil(r / 2) + l * r::DOUBLE * r * m / (lam * lam * 2) + r / 2 * greatest(1.0, ln(greatest(2.0, r / 2)) / ln(m / 2)), 3) AS transfers FROM c""")


def interval_report(spark: SparkSession, d: str) -> DataFrame:
    """Number and weight of the intervals of a batched semi-join against their bounds."""
    lam, out = 500, []
    r = relation(spark, d, "part_supp")
    n = r.count()
    for c in "xy":
        w = semijoin.weight_intervals(r, c, lam)
        most = w.agg(F.max("deg").alias("d")).first().d
        out.append(w.groupBy("iid").agg(F.sum("deg").alias("w")).agg(F.count("*").alias("intervals"), F.max("w").cast("long").alias("heaviest")).select(
            F.lit(c).alias("side"), (F.col("intervals") <= n // lam + 1).alias("few"), (F.col("heaviest") < lam + most).alias("light")))
    return out[0].unionByName(out[1])


register("interval_bounds_part_supp", interval_report, "SELECT unnest(['x', 'y']) AS side, true AS few, true AS light")

# --- ledger, loads, formulas ------------------------------------------------------------------


def ledger(spark: SparkSession, d: str) -> DataFrame:
    """Block transfers of the inputs of every heavy set of the triangle, from measured sizes, over what they may cost."""
    m, b, lam = 64, 2, 150
    dec = joins.Decomposition(joins.to_join(graphs.skew(spark, d), TRIANGLE, orient=False), lam)
    rows = []
    for h in dec.subsets():
        an, book = Anatomy(TRIANGLE, h), iomodel.Ledger(m, b)
        cfg = dec.configurations(h).count() if h else 1
        read = sum(dec.count(e, h) for e in an.subsumed)
        book.charge("configurations", read, cfg)
        border = {x: s.count() for x, s in dec.borders(h).items()} if h and h != frozenset("ABC") else {}
        residual = dec.residual_sizes(h).agg(F.coalesce(F.sum("n_eta"), F.lit(0)).alias("n")).first().n if h and h != frozenset("ABC") else sum(dec.count(e, h) for e in an.light_edges)
        book.charge("border sets", residual, sum(border.values()))
        edges, _ = dec.simplified(h) if h and h != frozenset("ABC") else ({}, {})
        for e, df in edges.items():
            book.charge("simplified", dec.count(e, h), df.count())
        rows += [("".join(sorted(h)), step, blocks) for step, blocks in book.steps]
    found = spark.createDataFrame(rows, "heavy_set string, step string, blocks long").groupBy("heavy_set").agg(F.sum("blocks").alias("blocks"))
    return found.withColumn("target", F.round(F.lit(float(iomodel.inputs_target(dec.size, m, b, 3))), 3))


def _ledger_sql() -> str:
    blk = lambda n: f"CAST(ceil(({n}) / 2.0) AS BIGINT)"
    c = lambda tag: f"(SELECT n FROM c WHERE tag = '{tag}')"
    bor = "(SELECT count(*) FROM b)"
    one = f"{blk('0')} + {blk('(SELECT count(*) FROM hv)')} + {blk(f'(SELECT count(*) FROM hv) * {c('ll')} + 2 * {c('hl')}')} + {blk('2 * ' + bor)} + {blk(c('ll'))} + {blk('(SELECT count(*) FROM sim)')}"
    two = f"{blk(c('hh'))} + {blk('(SELECT count(*) FROM hh)')} + {blk('(SELECT sum(n) FROM (SELECT (SELECT count(*) FROM hl WHERE hl.x = hh.x) + (SELECT count(*) FROM hl WHERE hl.x = hh.y) AS n FROM hh))')} + {blk('(SELECT count(*) FROM hh JOIN hl p ON p.x = hh.x JOIN hl q ON q.x = hh.y AND q.y = p.y)')}"
    live = {"": "ll > 0", "1": "ll > 0 AND hl > 0", "2": "hh > 0 AND hl > 0", "3": "hh > 0"}
    return f"""WITH {both_ways('skew')}, hv AS MATERIALIZED (SELECT x AS val FROM s GROUP BY x HAVING count(*) >= 150),
 t AS MATERIALIZED (SELECT x, y, CASE WHEN x IN (FROM hv) THEN 'h' ELSE 'l' END || CASE WHEN y IN (FROM hv) THEN 'h' ELSE 'l' END AS tag FROM s),
 c AS (SELECT tag, count(*) AS n FROM t GROUP BY tag), hl AS MATERIALIZED (SELECT x, y FROM t WHERE tag = 'hl'), hh AS MATERIALIZED (SELECT x, y FROM t WHERE tag = 'hh'), ll AS MATERIALIZED (SELECT x, y FROM t WHERE tag = 'll'),
 b AS MATERIALIZED (SELECT x, y FROM hl WHERE y IN (SELECT x FROM ll)), sim AS (SELECT 1 FROM ll JOIN b p ON p.y = ll.x JOIN b q ON q.x = p.x AND q.y = ll.y),
 n AS (SELECT (SELECT count(*) FROM ll) AS ll, (SELECT count(*) FROM hl) AS hl, (SELECT count(*) FROM hh) AS hh, round(pow(3 * (SELECT count(*) FROM s)::DOUBLE, 1.5) / (pow(64, 0.5) * 2), 3) AS target)
 SELECT '' AS heavy_set, CAST({blk('0')} + {blk('1')} + {blk('3 * ' + c('ll'))} AS BIGINT) AS blocks, target FROM n WHERE {live['']}
 UNION ALL SELECT k, CAST({one} AS BIGINT), target FROM n, (SELECT unnest(['A', 'B', 'C']) AS k) WHERE {live['1']}
 UNION ALL SELECT k, CAST({two} AS BIGINT), target FROM n, (SELECT unnest(['AB', 'AC', 'BC']) AS k) WHERE {live['2']}
 UNION ALL SELECT 'ABC', CAST({blk('3 * ' + c('hh'))} + {blk('(SELECT count(*) FROM hh p JOIN hh q ON p.y = q.x JOIN hh r ON r.x = p.x AND r.y = q.y)')} AS BIGINT), target FROM n WHERE {live['3']}"""


register("ledger_by_heavy_set_skew", ledger, _ledger_sql())


def load_profile(spark: SparkSession, d: str) -> DataFrame:
    """Largest cell, cells and entries under several hash seeds; entries are the same under all of them."""
    q, out = joins.to_join(graphs.skew(spark, d), TRIANGLE), []
    for seed in range(5):
        loads = cells.cell_loads(q, 4, seed)
        out.append(loads.agg(F.sum("load").cast("long").alias("entries"), (F.count("*") <= 64).alias("cells_in_range"),
                             (F.max("load") <= 4 * F.sum("load") / 64).alias("even")).select(F.lit(seed).cast("long").alias("seed"), "entries", "cells_in_range", "even"))
    return reduce(DataFrame.unionByName, out)


register("load_profile_skew", load_profile, f"SELECT unnest([0, 1, 2, 3, 4])::BIGINT AS seed, (SELECT 3 * 4 * count(*) FROM ({GRAPH_SQL['skew']})) AS entries, true AS cells_in_range, true AS even")


def formulas(spark: SparkSession, d: str) -> DataFrame:
    """The bounds behind the steps, on the size of the skewed graph's triangle join."""
    n = 6 * graphs.skew(spark, d).count()
    rows = [(m, b, name, float(round(x, 3))) for m, b in ((64, 2), (4096, 16)) for name, x in (
        ("threshold", iomodel.threshold(n, m)), ("sort", iomodel.sort_io(n, m, b)), ("inputs target", iomodel.inputs_target(n, m, b, 3)),
        ("border total", iomodel.border_total(n, m, 3)), ("small domain", iomodel.small_domain((n / m) ** 0.5, n, m, b, 3)),
        ("full configurations", iomodel.full_configurations(n, m, b, 3, 1000)), ("product configurations", iomodel.product_configurations(n, m, b, 2)),
        ("border sets", iomodel.border_sets(1000, n, b)), ("output", n / b))]
    return spark.createDataFrame(rows, "memory long, block long, bound string, value double")


_SORT = "(n / b * greatest(1.0, ln(greatest(2.0, n / b)) / ln(m / b)))"
_SMALL = f"(pow(1 + sqrt(n / m) / sqrt(m), 3) * m / b + {_SORT})"
register("formulas_skew", formulas, f"""WITH c AS (SELECT (SELECT 6 * count(*) FROM ({GRAPH_SQL['skew']}))::DOUBLE AS n, m::DOUBLE AS m, b::DOUBLE AS b FROM (VALUES (64, 2), (4096, 16)) v(m, b))
 SELECT m::BIGINT AS memory, b::BIGINT AS block, bound, round(value, 3) AS value FROM (SELECT m, b,
 unnest(['threshold', 'sort', 'inputs target', 'border total', 'small domain', 'full configurations', 'product configurations', 'border sets', 'output']) AS bound,
 unnest([sqrt(n * m), {_SORT}, pow(n, 1.5) / (pow(m, 0.5) * b), sqrt(n * m) * pow(n / m, 0.5), {_SMALL}, {_SMALL} + 1000 / b, n / m * greatest(1.0, ln(greatest(2.0, n / m)) / ln(m / b)) + {_SORT}, 1000 + n / b, n / b]) AS value FROM c)""")


def cover_bounds(spark: SparkSession, d: str) -> DataFrame:
    """Results of the typed joins against the cover bound of their relation sizes."""
    rows = []
    for name in ("typed_triangle", "typed_c4"):
        q = base.typed(spark, d, name)
        pattern = Pattern(tuple(q))
        sizes = {e: df.count() for e, df in q.items()}
        n = joins.binary_plan_join(q).count()
        bound = iomodel.cover_bound(sizes, pattern.edge_cover[1])
        rows.append((name, n, n <= bound))
    return spark.createDataFrame(rows, "query string, results long, within boolean")


register("cover_bounds_typed", cover_bounds, " UNION ALL ".join(f"SELECT '{n}' AS query, (SELECT count(*) FROM ({base.typed_sql(n)})) AS results, true AS within" for n in ("typed_triangle", "typed_c4")))


def output_blocks(spark: SparkSession, d: str) -> DataFrame:
    """What writing the triangles adds, by block size."""
    found = base.occurrences("hl", "skew", TRIANGLE)(spark, d).agg(F.count("*").alias("occurrences"))
    return found.select("occurrences", F.explode(F.array(F.lit(2).cast("long"), F.lit(16).cast("long"))).alias("block")).withColumn("blocks", F.ceil(F.col("occurrences") / F.col("block")))


register("output_blocks_skew", output_blocks, f"""SELECT occurrences, block, CAST(ceil(occurrences / block) AS BIGINT) AS blocks FROM (SELECT count(*) AS occurrences FROM ({base.occurrence_sql('skew', TRIANGLE)})),
 (SELECT unnest([2, 16])::BIGINT AS block)""")
