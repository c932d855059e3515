"""Graphs (u < v, distinct, no loops) and binary relations (distinct) derived from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def normalise_edges(pairs: DataFrame) -> DataFrame:
    """``pairs(a, b)`` without nulls and loops, in canonical order, each once."""
    a, b = F.col("a").cast("long"), F.col("b").cast("long")
    return pairs.where(a != b).select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).distinct()


def symmetric(g: DataFrame) -> DataFrame:
    return g.select("u", "v").unionByName(g.select(F.col("v").alias("u"), F.col("u").alias("v")))


def _shared(rel: DataFrame, by: str, item: str) -> DataFrame:
    """Pairs of items under one key; the grouped items are distinct, so no pair is made twice per key."""
    one = rel.select(F.col(by).alias("k"), F.col(item).cast("long").alias("a")).distinct()
    return normalise_edges(one.join(one.withColumnRenamed("a", "b"), "k").where("a < b").select("a", "b"))


def trade(spark, d):
    li, o = table(spark, d, "lineitem"), table(spark, d, "orders")
    c, s = table(spark, d, "customer"), table(spark, d, "supplier")
    return normalise_edges(li.join(o, li.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(
        s, li.l_suppkey == s.s_suppkey).select(F.col("c_nationkey").alias("a"), F.col("s_nationkey").alias("b")))


def cosupp(spark, d):
    return _shared(table(spark, d, "lineitem"), "l_orderkey", "l_suppkey")


def copart(spark, d):
    return _shared(table(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def skew(spark, d):
    """Cubed part keys against spread ones: a few hubs among many small vertices."""
    m = table(spark, d, "part").agg(F.max("p_partkey").alias("m"))
    return normalise_edges(table(spark, d, "lineitem").crossJoin(F.broadcast(m)).selectExpr(
        "(l_partkey * l_partkey * l_partkey) div (m * m) as a", "(7919 * l_orderkey + 104729 * l_linenumber) % m as b"))


def session(spark, d):
    return _shared(table(spark, d, "events").withColumn("hour", F.date_trunc("hour", "ts")), "hour", "user_id")


def reply(spark, d):
    c = table(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("a")).distinct()
    return normalise_edges(c.join(c.select((F.col("a") - 1).alias("a"), F.col("a").alias("b")), "a"))


def near(spark, d):
    """Documents that share a line of 20 or more characters which 2 to 20 documents have."""
    line = table(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= 20).distinct()
    some = line.groupBy("line").agg(F.count("*").alias("n")).where("n between 2 and 20").select("line")
    return _shared(line.join(some, "line"), "line", "doc_id")


def hrefs(spark, d):
    """``page_id, target``: local links of pages, each once."""
    return table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(HREF), F.lit(1))).alias("target")).distinct()


def links(spark, d):
    """Pages and the local addresses they link to; addresses are numbered in order behind all pages."""
    from motif_engine.operators.cells import ranked

    pairs = hrefs(spark, d)
    places = ranked(pairs.select("target").distinct(), "target")
    return normalise_edges(pairs.join(places, "target").select(F.col("page_id").alias("a"), (F.col("place") + FAR).alias("b")))


def knn(spark, d, cosine: float = 0.3, bound: int = 50_000):
    """Vectors with at least this cosine, block against block; a graph for small tables, larger ones raise."""
    import numpy as np
    import pyarrow as pa

    vectors = table(spark, d, "embeddings").where(F.col("embedding").isNotNull()).select(F.col("vec_id").cast("long"), "embedding")
    n = vectors.count()
    if n > bound:
        raise ValueError(f"{n} vectors exceed the bound of {bound}")
    blocks = max(1, n // 2048)
    own = F.pmod(F.xxhash64("vec_id"), F.lit(blocks))
    dealt = vectors.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))).select(
        F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), "own", "vec_id", "embedding")

    def close(key, t):
        x = np.array(t.column("embedding").to_pylist(), float)
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        ids, own, (lo, hi) = t.column("vec_id").to_numpy(), t.column("own").to_numpy(), (k.as_py() for k in key)
        a, b = np.nonzero((x @ x.T >= cosine) & (ids[:, None] < ids[None, :]) & ((own[:, None] != own[None, :]) | (lo == hi)))
        return pa.table({"a": ids[a], "b": ids[b]})

    return normalise_edges(dealt.groupBy("lo", "hi").applyInArrow(close, "a long, b long"))


def attributes(spark, d):
    """Orders, customers, suppliers, nations, regions, states and priorities, linked by their columns."""
    return normalise_edges(from_sql(spark, d, ATTRIBUTE_SQL))


def terms(spark, d):
    """``doc_id, term``: words of three or more letters a to z in each document."""
    return table(spark, d, "documents").select("doc_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]{3,}"), F.lit(0))).alias("term")).distinct()


def docterm(spark, d):
    from motif_engine.operators.cells import ranked

    pairs = terms(spark, d)
    places = ranked(pairs.select("term").distinct(), "term")
    return normalise_edges(pairs.join(places, "term").select(F.col("doc_id").alias("a"), (F.col("place") + FAR).alias("b")))


#: Local addresses in a page; numbers of the second kind of vertices begin here.
HREF, FAR = 'href="(/[^"]*)"', 10 ** 10
_KIND = {k: i * FAR for i, k in enumerate(("order", "customer", "nation", "region", "supplier", "status", "priority"))}
_node = lambda kind, column: f"CAST({column} AS BIGINT) + {_KIND[kind]}"
ATTRIBUTE_SQL = " UNION ALL ".join(f"SELECT {_node(*x)} AS a, {_node(*y)} AS b FROM {t}" for x, y, t in (
    (("order", "o_orderkey"), ("status", "ascii(o_orderstatus)"), "orders"), (("order", "o_orderkey"), ("priority", "ascii(o_orderpriority)"), "orders"),
    (("order", "o_orderkey"), ("customer", "o_custkey"), "orders"), (("customer", "c_custkey"), ("nation", "c_nationkey"), "customer"),
    (("nation", "n_nationkey"), ("region", "n_regionkey"), "nation"), (("supplier", "s_suppkey"), ("nation", "s_nationkey"), "supplier")))

GRAPHS = {"trade": trade, "cosupp": cosupp, "copart": copart, "skew": skew, "session": session, "reply": reply, "near": near, "links": links, "knn": knn, "attributes": attributes,
          "docterm": docterm}

_LI = "lineitem JOIN orders ON l_orderkey = o_orderkey"
_PAIR = "SELECT least(a, b) AS u, greatest(a, b) AS v FROM ({}) WHERE a <> b"
_SHARED = "SELECT x.i AS a, y.i AS b FROM (SELECT DISTINCT {0} AS k, {1} AS i FROM {2}) x JOIN (SELECT DISTINCT {0} AS k, {1} AS i FROM {2}) y ON x.k = y.k"
#: SQL of every graph.
GRAPH_SQL = {name: "SELECT DISTINCT u::BIGINT AS u, v::BIGINT AS v FROM (" + _PAIR.format(sql) + ")" for name, sql in {
    "trade": f"SELECT c_nationkey AS a, s_nationkey AS b FROM {_LI} JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey",
    "cosupp": _SHARED.format("l_orderkey", "l_suppkey", "lineitem"),
    "copart": _SHARED.format("l_orderkey", "l_partkey", "lineitem"),
    "skew": "SELECT (l_partkey * l_partkey * l_partkey) // (m * m) AS a, (7919 * l_orderkey + 104729 * l_linenumber) % m AS b FROM lineitem, (SELECT max(p_partkey) AS m FROM part)",
    "session": _SHARED.format("date_trunc('hour', ts)", "user_id", "events"),
    "near": _SHARED.format("line", "doc_id", """(SELECT doc_id, line FROM (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 20
 AND line IN (SELECT line FROM (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) GROUP BY line HAVING count(*) BETWEEN 2 AND 20))"""),
    "links": f"SELECT page_id AS a, dense_rank() OVER (ORDER BY target) - 1 + {FAR} AS b FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, '{HREF}', 1)) AS target FROM pages)",
    "knn": "SELECT x.vec_id AS a, y.vec_id AS b FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id WHERE list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) >= 0.3",
    "attributes": ATTRIBUTE_SQL,
    "docterm": f"SELECT doc_id AS a, dense_rank() OVER (ORDER BY term) - 1 + {FAR} AS b FROM (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]{{3,}}')) AS term FROM documents)",
    "reply": "SELECT x.conv_id * 1000 + x.turn AS a, x.conv_id * 1000 + x.turn + 1 AS b FROM conversations x JOIN conversations y ON x.conv_id = y.conv_id AND y.turn = x.turn + 1",
}.items()}

#: Typed relations: two columns and their SQL, which both engines run.
RELATIONS = {
    "part_supp": f"SELECT DISTINCT CAST(l_partkey AS BIGINT) AS x, CAST(l_suppkey AS BIGINT) AS y FROM lineitem",
    "supp_cust": f"SELECT DISTINCT CAST(l_suppkey AS BIGINT) AS x, CAST(o_custkey AS BIGINT) AS y FROM {_LI}",
    "cust_part": f"SELECT DISTINCT CAST(o_custkey AS BIGINT) AS x, CAST(l_partkey AS BIGINT) AS y FROM {_LI}",
    "cust_nation": "SELECT DISTINCT CAST(c_custkey AS BIGINT) AS x, CAST(c_nationkey AS BIGINT) AS y FROM customer",
    "supp_nation": "SELECT DISTINCT CAST(s_suppkey AS BIGINT) AS x, CAST(s_nationkey AS BIGINT) AS y FROM supplier",
    "nation_region": "SELECT DISTINCT CAST(n_nationkey AS BIGINT) AS x, CAST(n_regionkey AS BIGINT) AS y FROM nation",
    "region_segment": "SELECT DISTINCT CAST(n_regionkey AS BIGINT) AS x, CAST(ascii(c_mktsegment) AS BIGINT) AS y FROM customer JOIN nation ON c_nationkey = n_nationkey",
    "nation_segment": "SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS x, CAST(ascii(c_mktsegment) AS BIGINT) AS y FROM customer",
}
_BASE = ("lineitem", "orders", "customer", "supplier", "nation")


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of ``RELATIONS`` as ``(x, y)``."""
    return from_sql(spark, sf_dir, RELATIONS[name])


def from_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """A query over given tables, which are named after FROM and JOIN."""
    return spark.sql(_braced(sql), **{t: table(spark, sf_dir, t) for t in _BASE if t in sql})


def _braced(sql: str) -> str:
    for t in _BASE:
        for word in ("FROM", "JOIN"):
            sql = sql.replace(f"{word} {t}", f"{word} {{{t}}} AS {t}")
    return sql
