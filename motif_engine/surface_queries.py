"""Registered queries of the operators around the methods: scans, sinks, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from motif_engine import catalogue_queries as base
from motif_engine.functions import kernels, sql_functions
from motif_engine.operators import cells, joins, semijoin
from motif_engine.plans.patterns import CATALOGUE, TRIANGLE, path
from motif_engine.sources import graphs
from motif_engine.sources.graphs import GRAPH_SQL, RELATIONS, normalise_edges, relation, symmetric, table
from motif_engine.sources.tables import fresh_path

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
HEAVY = 400


def register(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLE_SQL[name] = " ".join(sql.split())


_G = f"WITH g AS MATERIALIZED ({GRAPH_SQL['skew']}), s AS MATERIALIZED (SELECT u AS x, v AS y FROM g UNION ALL SELECT v, u FROM g), deg AS MATERIALIZED (SELECT x AS vertex, count(*) AS degree FROM s GROUP BY x)"
PS, SC, CP = (RELATIONS[r] for r in ("part_supp", "supp_cust", "cust_part"))


def skew(s: SparkSession, d: str) -> DataFrame:
    return graphs.skew(s, d)


def both(s: SparkSession, d: str) -> DataFrame:
    return symmetric(skew(s, d))


def degree(s: SparkSession, d: str) -> DataFrame:
    return both(s, d).groupBy(F.col("u").alias("vertex")).agg(F.count("*").alias("degree"))


def events(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events")


def one(c: str) -> F.Column:
    return F.count("*").alias(c)


# --- scans, sinks, sources ------------------------------------------------------------------

register("scan_edges_partsupp", lambda s, d: table(s, d, "lineitem").select(F.col("l_partkey").cast("long").alias("part"), F.col("l_suppkey").cast("long").alias("supp")).distinct(),
         "SELECT DISTINCT l_partkey::BIGINT AS part, l_suppkey::BIGINT AS supp FROM lineitem")


def round_trip(kind: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        place, g = fresh_path(s, kind), skew(s, d)
        g.write.format(kind).save(place)
        return s.read.schema(g.schema).format(kind).load(place)

    return run


for _k in ("csv", "json", "orc"):
    register(f"sink_{_k}_roundtrip", round_trip(_k), f"{_G} SELECT u, v FROM g")


def blocks_written(s: SparkSession, d: str) -> DataFrame:
    """Blocks of the graph by the thousands of both ends, as a parted table; only the blocks of one row are read."""
    place = fresh_path(s, "blocks")
    skew(s, d).withColumn("bu", F.floor(F.col("u") / 100)).withColumn("bv", F.floor(F.col("v") / 100)).repartition("bu", "bv").sortWithinPartitions("u", "v").write.partitionBy("bu", "bv").parquet(place)
    return s.read.parquet(place).where("bu = 0").select("u", "v", F.col("bv").cast("long").alias("bv"))


register("blocks_partitioned_roundtrip", blocks_written, f"{_G} SELECT u, v, CAST(v // 100 AS BIGINT) AS bv FROM g WHERE u // 100 = 0")


def view_triangles(s: SparkSession, d: str) -> DataFrame:
    return s.sql("SELECT a.u AS v_a, a.v AS v_b, b.v AS v_c FROM {g} a JOIN {g} b ON a.u = b.u AND a.v < b.v JOIN {g} c ON c.u = a.v AND c.v = b.v", g=skew(s, d))


register("sql_view_triangles", view_triangles, base.occurrence_sql("skew", TRIANGLE))


def generated(s: SparkSession, d: str) -> DataFrame:
    """Triangles of complete graphs on every 4, 10 and 25 neighbouring supplier keys, against the closed form."""
    keys = table(s, d, "supplier").select(F.col("s_suppkey").cast("long").alias("u")).distinct()

    def complete(n: int) -> DataFrame:
        own = keys.withColumn("k", F.floor(F.col("u") / n))
        return own.join(own.withColumnRenamed("u", "v"), "k").where("u < v").select("u", "v")

    rows = [joins.triangles_sorted(complete(n)).agg(one("triangles")).select(F.lit(n).cast("long").alias("n"), "triangles") for n in (4, 10, 25)]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


register("gen_complete_triangles", generated, " UNION ALL ".join(
    f"SELECT {n}::BIGINT AS n, CAST(coalesce(sum(k * (k - 1) * (k - 2) // 6), 0) AS BIGINT) AS triangles FROM (SELECT count(DISTINCT s_suppkey) AS k FROM supplier GROUP BY s_suppkey // {n})" for n in (4, 10, 25)))

# --- projections, filters --------------------------------------------------------------------

register("proj_canonical_edges", lambda s, d: normalise_edges(relation(s, d, "part_supp").select(F.col("x").alias("a"), F.col("y").alias("b"))),
         f"SELECT DISTINCT least(x, y) AS u, greatest(x, y) AS v FROM ({PS}) WHERE x <> y")
register("filter_heavy_in", lambda s, d: skew(s, d).join(degree(s, d).where(F.col("degree") >= HEAVY).select(F.col("vertex").alias("u")), "u", "left_semi"),
         f"{_G} SELECT u, v FROM g WHERE u IN (SELECT vertex FROM deg WHERE degree >= {HEAVY})")
register("filter_between_degree", lambda s, d: degree(s, d).where(F.col("degree").between(40, 60) & ~F.col("vertex").isin(1, 2, 3)),
         f"{_G} SELECT * FROM deg WHERE degree BETWEEN 40 AND 60 AND vertex NOT IN (1, 2, 3)")
register("filter_exists_edge", lambda s, d: s.sql("SELECT vertex FROM {deg} q WHERE EXISTS (SELECT 1 FROM {g} e WHERE e.u = q.vertex) AND NOT EXISTS (SELECT 1 FROM {g} e WHERE e.v = q.vertex)", deg=degree(s, d), g=skew(s, d)),
         f"{_G} SELECT vertex FROM deg q WHERE EXISTS (SELECT 1 FROM g e WHERE e.u = q.vertex) AND NOT EXISTS (SELECT 1 FROM g e WHERE e.v = q.vertex)")
register("filter_regex_links", lambda s, d: graphs.hrefs(s, d).where(F.col("target").rlike("^/[a-z]+$") & ~F.col("target").like("/a%")),
         f"SELECT * FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, '{graphs.HREF}', 1)) AS target FROM pages) WHERE regexp_matches(target, '^/[a-z]+$') AND target NOT LIKE '/a%'")

# --- joins -------------------------------------------------------------------------------------

register("join_broadcast_heavy", lambda s, d: both(s, d).join(F.broadcast(degree(s, d).where(F.col("degree") >= HEAVY).withColumnRenamed("vertex", "u")), "u").groupBy("u", "degree").agg(F.min("v").alias("least_partner")),
         f"{_G} SELECT x AS u, degree, min(y) AS least_partner FROM s JOIN deg ON vertex = x WHERE degree >= {HEAVY} GROUP BY x, degree")


def wedges(s: SparkSession, d: str, hint: str) -> DataFrame:
    """Pairs of partners of each lower end: an edge meets the number of its end's edges, so no pair is made."""
    g = skew(s, d)
    n = g.groupBy("u").agg(one("n"))
    return g.hint(hint).join(n.where("n > 1").hint(hint), "u").groupBy("u").agg((F.sum(F.col("n") - 1) / 2).cast("long").alias("wedges"))


for _h, _n in (("merge", "join_smj_wedge"), ("shuffle_hash", "join_shj_wedge")):
    register(_n, (lambda h: lambda s, d: wedges(s, d, h))(_h),
             f"{_G} SELECT a.u, count(*) AS wedges FROM g a JOIN g b ON a.u = b.u AND a.v < b.v GROUP BY a.u")
register("semi_config_edge", lambda s, d: (lambda h: h.toDF("a").crossJoin(F.broadcast(h.toDF("b"))).join(both(s, d).toDF("a", "b"), ["a", "b"], "left_semi"))(
    degree(s, d).where(F.col("degree") >= HEAVY).select("vertex")),
    f"{_G}, h AS (SELECT vertex FROM deg WHERE degree >= {HEAVY}) SELECT x AS a, y AS b FROM s WHERE x IN (FROM h) AND y IN (FROM h)")
register("cross_heavy_domains", lambda s, d: (lambda h: h.toDF("a").crossJoin(F.broadcast(h.toDF("b"))))(degree(s, d).where(F.col("degree") >= HEAVY).select("vertex")),
         f"{_G}, h AS (SELECT vertex FROM deg WHERE degree >= {HEAVY}) SELECT p.vertex AS a, q.vertex AS b FROM h p, h q")
register("anti_induced_c4", lambda s, d: joins.filter_induced(base.occurrences("binary", "near", CATALOGUE["c4"])(s, d), graphs.near(s, d), CATALOGUE["c4"]),
         f"""SELECT * FROM ({base.occurrence_sql('near', CATALOGUE['c4'])}) o WHERE NOT EXISTS (SELECT 1 FROM ({GRAPH_SQL['near']}) h WHERE h.u = least(v_a, v_c) AND h.v = greatest(v_a, v_c))
 AND NOT EXISTS (SELECT 1 FROM ({GRAPH_SQL['near']}) h WHERE h.u = least(v_b, v_d) AND h.v = greatest(v_b, v_d))""")
register("theta_ordered_wedge", lambda s, d: (lambda q: q.toDF("a", "b").join(q.toDF("c", "b"), "b").where("a < c and a <> b and c - a < 50").select("a", "b", "c"))(
    symmetric(graphs.near(s, d))), f"WITH g AS ({GRAPH_SQL['near']}), q AS (SELECT u AS x, v AS y FROM g UNION ALL SELECT v, u FROM g) SELECT p.x AS a, p.y AS b, r.x AS c FROM q p JOIN q r ON p.y = r.y AND p.x < r.x AND r.x - p.x < 50")
register("range_value_to_interval", lambda s, d: (lambda cuts: degree(s, d).join(F.broadcast(cuts), (F.col("vertex") >= F.col("lo")) & (F.col("vertex") < F.col("hi"))).groupBy("iid").agg(F.sum("degree").alias("tuples")))(
    s.range(0, 8).select(F.col("id").alias("iid"), (F.col("id") * 250).alias("lo"), (F.col("id") * 250 + 250).alias("hi"))),
    f"{_G} SELECT i AS iid, CAST(sum(degree) AS BIGINT) AS tuples FROM deg, range(0, 8) t(i) WHERE vertex >= i * 250 AND vertex < i * 250 + 250 GROUP BY i")
register("outer_degree_compare", lambda s, d: (lambda a, b: a.join(b, "supp", "full").select("supp", F.coalesce("parts", F.lit(0)).alias("parts"), F.coalesce("custs", F.lit(0)).alias("custs"), F.col("custs").isNull().alias("no_cust")))(
    relation(s, d, "part_supp").where("x < 100").groupBy(F.col("y").alias("supp")).agg(one("parts")), relation(s, d, "supp_cust").where("x % 3 = 0").groupBy(F.col("x").alias("supp")).agg(one("custs"))),
    f"""SELECT coalesce(a.supp, b.supp) AS supp, coalesce(parts, 0) AS parts, coalesce(custs, 0) AS custs, custs IS NULL AS no_cust FROM (SELECT y AS supp, count(*) AS parts FROM ({PS}) WHERE x < 100 GROUP BY y) a
 FULL JOIN (SELECT x AS supp, count(*) AS custs FROM ({SC}) WHERE x % 3 = 0 GROUP BY x) b ON a.supp = b.supp""")


def as_of(s: SparkSession, d: str) -> DataFrame:
    """For each purchase the user's last click before it, by one window over both."""
    e = events(s, d).select("user_id", "event_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last_click", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "last_click")


register("asof_prev_contact", as_of, """SELECT event_id, last_click FROM (SELECT *, last_value(CASE WHEN event_type = 'click' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id
 ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_click FROM events) WHERE event_type = 'purchase'""")


def near_in_time(s: SparkSession, d: str) -> DataFrame:
    """Pairs of users with events within half an hour, met in the hour of either or the one before."""
    e = events(s, d).select(F.col("user_id").alias("a"), F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    left = e.withColumn("slot", F.floor(F.col("t") / 1_800_000_000))
    right = e.toDF("b", "r").withColumn("slot", F.explode(F.array(*(F.floor(F.col("r") / 1_800_000_000) + k for k in (-1, 0, 1)))))
    return left.join(right, "slot").where("a < b and abs(t - r) <= 1800000000").groupBy("a").agg(F.countDistinct("b").alias("partners"))


register("interval_coactive_users", near_in_time, """SELECT x.user_id AS a, count(DISTINCT y.user_id) AS partners FROM events x JOIN events y ON x.user_id < y.user_id AND y.ts BETWEEN x.ts - INTERVAL 30 MINUTE AND x.ts + INTERVAL 30 MINUTE GROUP BY x.user_id""")
register("multiway_fig1", lambda s, d: joins.natural(list(base.typed(s, d, "typed_six").values())).groupBy("D", "F").agg(one("results")).toDF("region", "segment", "results"),
         f"SELECT v_d AS region, v_f AS segment, count(*) AS results FROM ({base.typed_sql('typed_six')}) GROUP BY ALL")
register("join_nullsafe", lambda s, d: (lambda o: o.alias("l").join(o.groupBy("k").agg(one("n")).alias("r"), F.col("l.k").eqNullSafe(F.col("r.k"))).groupBy(F.col("l.k").alias("k")).agg(F.sum("n").alias("pairs")))(
    table(s, d, "orders").select(F.when(F.col("o_orderstatus") != "F", F.col("o_orderstatus")).alias("k"))),
    "WITH o AS (SELECT CASE WHEN o_orderstatus <> 'F' THEN o_orderstatus END AS k FROM orders) SELECT l.k, CAST(sum(n) AS BIGINT) AS pairs FROM o l JOIN (SELECT k, count(*) AS n FROM o GROUP BY k) r ON l.k IS NOT DISTINCT FROM r.k GROUP BY l.k")
register("lateral_topk_neighbours", lambda s, d: s.sql("""SELECT n.n_nationkey AS nation, t.c_custkey AS cust FROM {nation} n, LATERAL (SELECT c_custkey FROM {customer} c WHERE c.c_nationkey = n.n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 3) t""",
                                                   nation=table(s, d, "nation"), customer=table(s, d, "customer")).select(F.col("nation").cast("long"), "cust"),
         "SELECT c_nationkey::BIGINT AS nation, c_custkey AS cust FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3 AND c_nationkey IN (SELECT n_nationkey FROM nation)")

# --- aggregates ----------------------------------------------------------------------------------

register("agg_degree_profile", lambda s, d: degree(s, d).agg(F.sum("degree").alias("total"), F.min("degree").alias("least"), F.max("degree").alias("most"), F.round(F.avg("degree"), 6).alias("mean")),
         f"{_G} SELECT CAST(sum(degree) AS BIGINT) AS total, min(degree) AS least, max(degree) AS most, round(avg(degree), 6) AS mean FROM deg")
register("agg_multi_distinct", lambda s, d: table(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("supps"), F.countDistinct("l_orderkey", "l_partkey").alias("pairs")),
         "SELECT count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps, count(DISTINCT (l_orderkey, l_partkey)) AS pairs FROM lineitem")
register("agg_adjacency_arrays", lambda s, d: both(s, d).where("u % 50 = 0").groupBy("u").agg(F.sort_array(F.collect_set("v")).alias("n")).select("u", F.array_join("n", ",").alias("partners")),
         f"{_G} SELECT x AS u, string_agg(y::VARCHAR, ',' ORDER BY y) AS partners FROM s WHERE x % 50 = 0 GROUP BY x")


def border_by_count(s: SparkSession, d: str) -> DataFrame:
    """Common partners of two heavy vertices: values that as many edges reach as there are edges."""
    heavy = degree(s, d).where(F.col("degree") >= HEAVY).select("vertex")
    reached = both(s, d).join(F.broadcast(heavy.withColumnRenamed("vertex", "u")), "u").join(F.broadcast(heavy.withColumnRenamed("vertex", "v")), "v", "left_anti")
    return reached.groupBy("v").agg(F.countDistinct("u").alias("n")).crossJoin(F.broadcast(heavy.agg(one("all")))).where("n = all").select(F.col("v").alias("vertex"))


register("agg_border_by_count", border_by_count, f"{_G}, h AS (SELECT vertex FROM deg WHERE degree >= {HEAVY}) SELECT y AS vertex FROM s WHERE x IN (FROM h) AND y NOT IN (FROM h) GROUP BY y HAVING count(DISTINCT x) = (SELECT count(*) FROM h)")
register("agg_split_sizes", lambda s, d: (lambda h: skew(s, d).join(F.broadcast(h.toDF("u", "hu")), "u", "left").join(F.broadcast(h.toDF("v", "hv")), "v", "left").agg(
    F.count_if(F.col("hu").isNotNull() & F.col("hv").isNotNull()).alias("hh"), F.coalesce(F.sum(F.when(F.col("hu").isNotNull() & F.col("hv").isNull(), 1)), F.lit(0)).alias("hl"),
    F.count_if(F.col("hu").isNull() & F.col("hv").isNotNull()).alias("lh"), F.count_if(F.col("hu").isNull() & F.col("hv").isNull()).alias("ll")))(
    degree(s, d).where(F.col("degree") >= HEAVY).select("vertex", F.lit(1).alias("h"))),
    f"""{_G}, h AS (SELECT vertex FROM deg WHERE degree >= {HEAVY}), t AS (SELECT u IN (FROM h) AS hu, v IN (FROM h) AS hv FROM g)
 SELECT count(*) FILTER (WHERE hu AND hv) AS hh, count(*) FILTER (WHERE hu AND NOT hv) AS hl, count(*) FILTER (WHERE hv AND NOT hu) AS lh, count(*) FILTER (WHERE NOT hu AND NOT hv) AS ll FROM t""")
_ORDERS = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def sold(s: SparkSession, d: str) -> DataFrame:
    o, c, n, r = (table(s, d, t) for t in ("orders", "customer", "nation", "region"))
    return o.join(c, o.o_custkey == c.c_custkey).join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey)


register("agg_rollup_region_nation", lambda s, d: sold(s, d).rollup("r_name", "n_name").agg(one("orders"), F.grouping_id().cast("long").alias("level")),
         f"SELECT r_name, n_name, count(*) AS orders, grouping(r_name, n_name)::BIGINT AS level FROM {_ORDERS} GROUP BY ROLLUP (r_name, n_name)")
register("agg_cube_segment_status", lambda s, d: sold(s, d).cube("c_mktsegment", "o_orderstatus").agg(one("orders")), f"SELECT c_mktsegment, o_orderstatus, count(*) AS orders FROM {_ORDERS} GROUP BY CUBE (c_mktsegment, o_orderstatus)")
register("agg_grouping_sets", lambda s, d: s.sql("SELECT r_name, c_mktsegment, count(*) AS orders FROM {o} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())", o=sold(s, d)),
         f"SELECT r_name, c_mktsegment, count(*) AS orders FROM {_ORDERS} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
_STATES = ["F", "O", "P"]
register("agg_pivot_status", lambda s, d: table(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", _STATES).count().select("o_orderpriority", *[F.coalesce(F.col(x), F.lit(0)).alias(f"n_{x.lower()}") for x in _STATES]),
         "SELECT o_orderpriority, " + ", ".join(f"count(*) FILTER (WHERE o_orderstatus = '{x}') AS n_{x.lower()}" for x in _STATES) + " FROM orders GROUP BY 1")
register("agg_unpivot", lambda s, d: table(s, d, "part").select("p_partkey", F.col("p_size").cast("double").alias("size"), F.col("p_retailprice").alias("price")).unpivot("p_partkey", ["size", "price"], "measure", "value").groupBy("measure").agg(
    one("n"), F.round(F.sum("value"), 2).alias("total")), "SELECT measure, count(*) AS n, round(sum(value), 2) AS total FROM (SELECT unnest(['size', 'price']) AS measure, unnest([p_size::DOUBLE, p_retailprice]) AS value FROM part) GROUP BY 1")
register("agg_degree_percentiles", lambda s, d: degree(s, d).agg(F.percentile("degree", F.lit(0.9)).alias("p90"), F.median("degree").alias("median"), F.round(F.stddev_samp("degree"), 6).alias("spread"), F.round(F.corr("vertex", "degree"), 6).alias("by_id")),
         f"{_G} SELECT quantile_cont(degree, 0.9) AS p90, median(degree)::DOUBLE AS median, round(stddev_samp(degree), 6) AS spread, round(corr(vertex, degree), 6) AS by_id FROM deg")
register("agg_max_by_hub", lambda s, d: table(s, d, "customer").groupBy(F.col("c_nationkey").cast("long").alias("nation")).agg(F.max_by("c_custkey", F.struct("c_acctbal", "c_custkey")).alias("richest"), F.bool_or(F.col("c_acctbal") < 0).alias("some_debt"), F.bool_and(F.col("c_acctbal") > -999999).alias("all_above")),
         "SELECT c_nationkey::BIGINT AS nation, arg_max(c_custkey, (c_acctbal, c_custkey)) AS richest, bool_or(c_acctbal < 0) AS some_debt, bool_and(c_acctbal > -999999) AS all_above FROM customer GROUP BY 1")
register("agg_approx_heavy", lambda s, d: both(s, d).agg(F.approx_count_distinct("u", 0.02).alias("about_vertices")))


def per_vertex(s: SparkSession, d: str) -> DataFrame:
    found = base.occurrences("hl", "skew", TRIANGLE)(s, d)
    return found.select(F.explode(F.array("v_a", "v_b", "v_c")).alias("vertex")).groupBy("vertex").agg(one("triangles"))


_PER = f"per AS (SELECT vertex, count(*) AS triangles FROM (SELECT unnest([a.u, a.v, b.v]) AS vertex FROM g a JOIN g b ON a.u = b.u AND a.v < b.v JOIN g c ON c.u = a.v AND c.v = b.v) GROUP BY vertex)"
register("agg_triangle_per_vertex", per_vertex, f"{_G}, {_PER} SELECT * FROM per")
register("agg_clustering_coefficient", lambda s, d: degree(s, d).where("degree > 1").join(per_vertex(s, d), "vertex", "left").select("vertex", F.round(2 * F.coalesce("triangles", F.lit(0)) / (F.col("degree") * (F.col("degree") - 1)), 6).alias("clustering")),
         f"{_G}, {_PER} SELECT vertex, round(2 * coalesce(triangles, 0) / (degree * (degree - 1)), 6) AS clustering FROM deg LEFT JOIN per USING (vertex) WHERE degree > 1")
register("agg_global_transitivity", lambda s, d: degree(s, d).agg(F.sum(F.col("degree") * (F.col("degree") - 1) / 2).alias("wedges")).crossJoin(base.occurrences("hl", "skew", TRIANGLE)(s, d).agg(one("triangles"))).select(
    "triangles", F.round(3 * F.col("triangles") / F.col("wedges"), 6).alias("transitivity")),
    f"{_G}, {_PER} SELECT CAST((SELECT sum(triangles) // 3 FROM per) AS BIGINT) AS triangles, round((SELECT sum(triangles) FROM per) / (SELECT sum(degree * (degree - 1) / 2) FROM deg), 6) AS transitivity")

# --- windows -----------------------------------------------------------------------------------------

def _by():  # windows and columns need a session, which comes later
    return Window.partitionBy(F.col("vertex") % 10)


register("win_running_degree", lambda s, d: degree(s, d).select("vertex", F.sum("degree").over(_by().orderBy("vertex").rowsBetween(Window.unboundedPreceding, 0)).alias("running")),
         f"{_G} SELECT vertex, CAST(sum(degree) OVER (PARTITION BY vertex % 10 ORDER BY vertex) AS BIGINT) AS running FROM deg")
register("win_percent_rank", lambda s, d: degree(s, d).select("vertex", F.rank().over(_by().orderBy("degree")).cast("long").alias("rank"), F.dense_rank().over(_by().orderBy("degree")).cast("long").alias("dense"),
                                                             F.round(F.percent_rank().over(_by().orderBy("degree")), 6).alias("pct"), F.round(F.cume_dist().over(_by().orderBy("degree")), 6).alias("cume")),
         f"{_G} SELECT vertex, rank() OVER w AS rank, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 6) AS pct, round(cume_dist() OVER w, 6) AS cume FROM deg WINDOW w AS (PARTITION BY vertex % 10 ORDER BY degree)")
register("win_ntile_degree", lambda s, d: degree(s, d).select("vertex", F.ntile(4).over(_by().orderBy("degree", "vertex")).cast("long").alias("quarter")),
         f"{_G} SELECT vertex, ntile(4) OVER (PARTITION BY vertex % 10 ORDER BY degree, vertex) AS quarter FROM deg")


def _user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


def _micros():
    return F.unix_micros(F.col("ts").cast("timestamp"))


register("win_lead_gap", lambda s, d: events(s, d).withColumn("t", _micros()).select("event_id", (F.lead("t").over(_user()) - F.col("t")).alias("gap")),
         "SELECT event_id, lead(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) - epoch_us(ts) AS gap FROM events")


def _whole():
    return _user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


register("win_first_last", lambda s, d: events(s, d).select("user_id", F.first("event_id").over(_whole()).alias("first"), F.last("event_id").over(_whole()).alias("last"), F.nth_value("event_id", 2).over(_whole()).alias("second")).distinct(),
         "SELECT DISTINCT user_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
register("win_range_frame_value", lambda s, d: events(s, d).withColumn("t", _micros()).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("t").rangeBetween(-3_600_000_000, 0)).alias("last_hour")),
         "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
register("win_moving_avg", lambda s, d: events(s, d).select("event_id", F.round(F.avg("value").over(_user().rowsBetween(-2, 0)), 4).alias("smooth")),
         "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS smooth FROM events")
register("win_topk_neighbours", lambda s, d: (lambda e: e.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy(F.desc("degree"), "v"))).where("r <= 2").select("u", "v", F.col("r").cast("long").alias("r")))(
    both(s, d).join(degree(s, d).toDF("v", "degree"), "v")), f"{_G} SELECT u, v, r FROM (SELECT x AS u, y AS v, row_number() OVER (PARTITION BY x ORDER BY degree DESC, y) AS r FROM s JOIN deg ON vertex = y) WHERE r <= 2")


def sessions(s: SparkSession, d: str) -> DataFrame:
    e = events(s, d).withColumn("t", _micros())
    fresh = (F.col("t") - F.lag("t").over(_user()) > 6 * 3_600_000_000).cast("int")
    return e.withColumn("n", F.sum(F.coalesce(fresh, F.lit(1))).over(_user())).groupBy("user_id", F.col("n").alias("session")).agg(one("events"))


register("win_sessions", sessions, """SELECT user_id, n AS session, count(*) AS events FROM (SELECT user_id, CAST(sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS BIGINT) AS n
 FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= 21600000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY ALL""")

# --- sorts, limits, sets -------------------------------------------------------------------------------

register("sort_edges", lambda s, d: skew(s, d).orderBy(F.desc("v"), F.asc_nulls_last("u")).limit(500), f"{_G} SELECT u, v FROM g ORDER BY v DESC, u ASC NULLS LAST LIMIT 500")
register("topk_triangle_vertices", lambda s, d: per_vertex(s, d).orderBy(F.desc("triangles"), "vertex").limit(10), f"{_G}, {_PER} SELECT * FROM per ORDER BY triangles DESC, vertex LIMIT 10")
register("limit_offset_edges", lambda s, d: skew(s, d).orderBy("u", "v").offset(100).limit(50), f"{_G} SELECT u, v FROM g ORDER BY u, v LIMIT 50 OFFSET 100")
register("set_adom_union", lambda s, d: relation(s, d, "part_supp").select("y").union(relation(s, d, "supp_cust").select("x")).distinct().toDF("supp"), f"SELECT y AS supp FROM ({PS}) UNION SELECT x FROM ({SC})")
register("set_unionall_disjoint_audit", lambda s, d: (lambda f: f.groupBy("v_a", "v_b", "v_c").agg(one("times")).agg(F.count("*").alias("triangles"), F.max("times").alias("most")))(
    base.occurrences("hl_split", "skew", TRIANGLE, 60)(s, d)), f"SELECT count(*) AS triangles, CASE WHEN count(*) > 0 THEN 1::BIGINT END AS most FROM ({base.occurrence_sql('skew', TRIANGLE)})")
_HUBS = f"(SELECT vertex FROM deg ORDER BY degree DESC, vertex LIMIT 2)"


def of_hub(s: SparkSession, d: str, k: int) -> DataFrame:
    hub = degree(s, d).orderBy(F.desc("degree"), "vertex").offset(k).limit(1).select(F.col("vertex").alias("u"))
    return both(s, d).join(F.broadcast(hub), "u", "left_semi").select(F.col("v").alias("vertex"))


_OF = lambda k: f"SELECT y AS vertex FROM s WHERE x = (SELECT vertex FROM deg ORDER BY degree DESC, vertex LIMIT 1 OFFSET {k})"
register("set_intersect_border", lambda s, d: of_hub(s, d, 0).intersect(of_hub(s, d, 1)), f"{_G} {_OF(0)} INTERSECT {_OF(1)}")
register("set_intersect_all", lambda s, d: table(s, d, "lineitem").select("l_suppkey").where("l_returnflag = 'R'").intersectAll(table(s, d, "lineitem").select("l_suppkey").where("l_linestatus = 'F'")).groupBy("l_suppkey").agg(one("n")),
         "SELECT l_suppkey, count(*) AS n FROM (SELECT l_suppkey FROM lineitem WHERE l_returnflag = 'R' INTERSECT ALL SELECT l_suppkey FROM lineitem WHERE l_linestatus = 'F') GROUP BY 1")
register("set_light_values", lambda s, d: degree(s, d).select("vertex").subtract(degree(s, d).where(F.col("degree") >= HEAVY).select("vertex")), f"{_G} SELECT vertex FROM deg EXCEPT SELECT vertex FROM deg WHERE degree >= {HEAVY}")
register("set_discarded_tuples", lambda s, d: (lambda r: r.exceptAll(r.join(of_hub(s, d, 0).toDF("u"), "u", "left_semi").select("u", "v")))(skew(s, d)), f"{_G} SELECT u, v FROM g EXCEPT ALL SELECT u, v FROM g WHERE u IN ({_OF(0)})")

# --- scalar functions --------------------------------------------------------------------------------------

register("fn_math_bounds", lambda s, d: degree(s, d).select("vertex", F.floor(F.sqrt("degree")).alias("root"), F.round(F.log(2.0, F.col("degree")), 6).alias("bits"), F.round(F.pow("degree", F.lit(1.5)), 4).alias("power"),
                                                       F.pmod(F.col("vertex") - 7, F.lit(5)).alias("mod"), F.ceil(F.col("degree") / 7).alias("blocks"), F.abs(F.col("vertex") - 100).alias("off")),
         f"{_G} SELECT vertex, CAST(floor(sqrt(degree)) AS BIGINT) AS root, round(log2(degree), 6) AS bits, round(pow(degree, 1.5), 4) AS power, ((vertex - 7) % 5 + 5) % 5 AS mod, CAST(ceil(degree / 7) AS BIGINT) AS blocks, abs(vertex - 100) AS off FROM deg")
register("fn_canonical", lambda s, d: relation(s, d, "cust_part").select(F.least("x", "y").alias("low"), F.greatest("x", "y").alias("high"), (F.col("x") + F.col("y")).alias("total")), f"SELECT least(x, y) AS low, greatest(x, y) AS high, x + y AS total FROM ({CP})")
register("fn_regexp_terms", lambda s, d: graphs.terms(s, d).groupBy("term").agg(one("docs")).where("docs >= 20"),
         "SELECT term, count(*) AS docs FROM (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]{3,}')) AS term FROM documents) GROUP BY term HAVING count(*) >= 20")
register("fn_regexp_links", lambda s, d: table(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit(graphs.HREF), F.lit(1))).cast("long").alias("links"), F.regexp_replace(F.regexp_extract("html", graphs.HREF, 1), "[aeiou]", "").alias("first")),
         f"SELECT page_id, len(regexp_extract_all(html, '{graphs.HREF}', 1)) AS links, regexp_replace(regexp_extract(html, '{graphs.HREF}', 1), '[aeiou]', '', 'g') AS first FROM pages")
register("fn_ascii_codes", lambda s, d: table(s, d, "customer").select("c_custkey", F.ascii("c_mktsegment").cast("long").alias("code"), F.upper(F.trim(F.substring("c_name", 1, 4))).alias("head"), F.length("c_name").cast("long").alias("size"), F.concat(F.lower("c_mktsegment"), F.lit("-"), F.col("c_nationkey").cast("string")).alias("tag")),
         "SELECT c_custkey, ascii(c_mktsegment)::BIGINT AS code, upper(trim(substring(c_name, 1, 4))) AS head, length(c_name) AS size, lower(c_mktsegment) || '-' || c_nationkey::VARCHAR AS tag FROM customer")
register("fn_hour_bucket", lambda s, d: events(s, d).groupBy(F.unix_seconds(F.date_trunc("hour", "ts").cast("timestamp")).alias("hour")).agg(one("events"), F.countDistinct("user_id").alias("users")),
         "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour, count(*) AS events, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
register("fn_date_parts", lambda s, d: events(s, d).select("event_id", F.hour("ts").cast("long").alias("hour"), F.dayofmonth("ts").cast("long").alias("day"), F.datediff(F.col("ts"), F.to_date(F.lit("2024-01-01"))).cast("long").alias("since"), F.weekday("ts").cast("long").alias("weekday")),
         "SELECT event_id, hour(ts) AS hour, day(ts) AS day, datediff('day', DATE '2024-01-01', ts::DATE) AS since, isodow(ts) - 1 AS weekday FROM events")
register("fn_array_intersect_triangles", lambda s, d: joins.triangles_intersect(graphs.cosupp(s, d)), base.occurrence_sql("cosupp", TRIANGLE))
_MARKED = f"SELECT s.i, r.x, r.y FROM ({PS}) r JOIN ({base._BATCH['nation'][0]}) s ON s.x = r.x JOIN ({base._BATCH['nation'][1]}) t ON t.i = s.i AND t.y = r.y"
register("fn_array_two_mark", lambda s, d: semijoin.arrays(*base.batch_inputs(s, d, "nation")), _MARKED)
register("fn_array_hof", lambda s, d: both(s, d).where("u % 100 = 0").groupBy("u").agg(F.sort_array(F.collect_list("v")).alias("n")).select(
    "u", F.size(F.filter("n", lambda v: v % 2 == 0)).cast("long").alias("even"), F.aggregate("n", F.lit(0).cast("long"), lambda a, v: a + v).alias("total"), F.exists("n", lambda v: v > 1900).alias("far"),
    F.array_contains("n", F.lit(7).cast("long")).alias("seven"), F.element_at(F.transform(F.slice("n", 1, 1), lambda v: v * 10), 1).alias("first_ten")),
    f"{_G} SELECT x AS u, count(*) FILTER (WHERE y % 2 = 0) AS even, CAST(sum(y) AS BIGINT) AS total, bool_or(y > 1900) AS far, bool_or(y = 7) AS seven, min(y) * 10 AS first_ten FROM s WHERE x % 100 = 0 GROUP BY x")
register("fn_map_degree", lambda s, d: table(s, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(one("n")).groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m")).select(
    "o_custkey", F.coalesce(F.element_at("m", "F"), F.lit(0)).alias("done"), F.size(F.map_keys("m")).cast("long").alias("states"), F.array_max(F.map_values("m")).alias("most")),
    "SELECT o_custkey, coalesce(max(n) FILTER (WHERE o_orderstatus = 'F'), 0) AS done, count(*) AS states, max(n) AS most FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY ALL) GROUP BY 1")
register("fn_json_struct", lambda s, d: events(s, d).select("event_id", F.from_json("props", "k long")["k"].alias("k")).groupBy("k").agg(one("events"), F.to_json(F.struct(F.min("event_id").alias("least"))).alias("doc")),
         "SELECT k, count(*) AS events, '{\"least\":' || min(event_id)::VARCHAR || '}' AS doc FROM (SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events) GROUP BY k")


def cosine_edges(s: SparkSession, d: str) -> DataFrame:
    """Cosine of consecutive vectors by array functions."""
    e = table(s, d, "embeddings").select(F.col("vec_id").cast("long").alias("a"), F.col("embedding").cast("array<double>").alias("x"))
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda i, j: i * j), F.lit(0.0), lambda t, v: t + v)
    f = e.select((F.col("a") - 1).alias("a"), F.col("x").alias("y"))
    return e.join(f, "a").select("a", F.round(dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y")), 5).alias("cosine"))


register("fn_cosine_edges", cosine_edges, "SELECT x.vec_id AS a, round(list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 5) AS cosine FROM embeddings x JOIN embeddings y ON y.vec_id = x.vec_id + 1")
register("fn_case_split", lambda s, d: degree(s, d).select("vertex", F.when(F.col("degree") >= HEAVY, "heavy").when(F.col("degree") >= 60, "middle").otherwise("light").alias("kind"), F.nullif("degree", F.lit(52)).alias("not_52"), F.coalesce(F.nullif("degree", F.lit(52)), F.lit(0)).alias("filled")),
         f"{_G} SELECT vertex, CASE WHEN degree >= {HEAVY} THEN 'heavy' WHEN degree >= 60 THEN 'middle' ELSE 'light' END AS kind, nullif(degree, 52) AS not_52, coalesce(nullif(degree, 52), 0) AS filled FROM deg")
register("fn_casts", lambda s, d: table(s, d, "part").select(F.col("p_partkey").cast("long").alias("k"), F.col("p_size").cast("string").cast("long").alias("size"), F.col("p_retailprice").cast("decimal(12,1)").cast("double").alias("price")),
         "SELECT p_partkey AS k, p_size::VARCHAR::BIGINT AS size, p_retailprice::DECIMAL(12,1)::DOUBLE AS price FROM part")

# --- user functions ------------------------------------------------------------------------------------------

register("udf_cell_kernel_triangles", lambda s, d: kernels.kernel_triangles(skew(s, d), 16), base.occurrence_sql("skew", TRIANGLE))


def by_marks(s: SparkSession, d: str) -> DataFrame:
    r, a, b = base.batch_inputs(s, d, "nation")
    lists = lambda t, c, n: t.groupBy(c).agg(F.collect_set("i").alias(n))
    return r.join(lists(a, "x", "s"), "x").join(lists(b, "y", "t"), "y").select("x", "y", "s", "t").mapInArrow(kernels.two_marks, "i long, x long, y long")


register("udf_two_mark", by_marks, _MARKED)
register("udaf_bitset", lambda s, d: base.batch_inputs(s, d, "nation")[2].groupBy("y").agg(sql_functions.bitset("i").alias("bits")).join(table(s, d, "supplier").select(F.col("s_suppkey").cast("long").alias("y")), "y"),
         "SELECT s_suppkey::BIGINT AS y, lower(printf('%x', 1::BIGINT << s_nationkey::BIGINT)) AS bits FROM supplier")


def bounds_in_sql(s: SparkSession, d: str) -> DataFrame:
    """Bounds of the four-cycle for as many edges as parts and suppliers have, by memory."""
    sql_functions.register(s)
    return s.sql("SELECT method, transfers FROM (SELECT count(*) AS e FROM {r}) n, LATERAL pattern_bounds('A-B,B-C,C-D,A-D', n.e, 64, 2)", r=relation(s, d, "part_supp"))


register("udtf_pattern_bounds", bounds_in_sql, f"""SELECT unnest(['triangle randomised', 'triangle sorted', 'triangle deterministic', 'acyclic', 'previous best', 'decomposition']) AS method,
 unnest([round(t, 3), round(t * gap, 3), round(t, 3), round(c * gap, 3), round(c + c * gap, 3), round(c, 3)]) AS transfers FROM (
 SELECT pow(e, 1.5) / (8 * 2) AS t, pow(e, 2) / (64 * 2) AS c, greatest(1.0, ln(e / 2) / ln(32)) AS gap FROM (SELECT count(*)::DOUBLE AS e FROM ({PS})))""")


def covers_in_sql(s: SparkSession, d: str) -> DataFrame:
    """Cover numbers of the patterns that orders ask for in turn, with the orders of each."""
    sql_functions.register(s)
    return s.sql("SELECT p, edge_cover_number(p) AS cover, orders FROM (SELECT element_at(array('A-B,B-C,A-C', 'A-B,A-C,A-D', 'A-B,B-C,C-D,D-E,A-E', 'A-A'), CAST(o_orderkey % 4 AS INT) + 1) AS p, count(*) AS orders FROM {o} GROUP BY 1)",
                 o=table(s, d, "orders"))


register("udf_edge_cover", covers_in_sql, """SELECT p, cover::DOUBLE AS cover, count(*) AS orders FROM orders JOIN
 (VALUES (0, 'A-B,B-C,A-C', 1.5), (1, 'A-B,A-C,A-D', 3), (2, 'A-B,B-C,C-D,D-E,A-E', 2.5), (3, 'A-A', NULL)) t(k, p, cover) ON k = o_orderkey % 4 GROUP BY ALL""")
