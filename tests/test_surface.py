"""Surface queries whose work at size is told from small tables."""

import pytest

from motif_engine import catalogue_queries as catalogue
from motif_engine import surface_queries as surface
from motif_engine.sources.graphs import normalise_edges


def test_wedges_are_counted_without_pairs(spark, monkeypatch):
    g = normalise_edges(spark.range(3000).selectExpr("0L as a", "id as b")).unionByName(normalise_edges(spark.createDataFrame([(5, 6), (7, 8), (7, 9)], "a long, b long"))).persist()
    monkeypatch.setattr(surface, "skew", lambda s, d: g)
    for name in ("join_smj_wedge", "join_shj_wedge"):
        df = surface.QUERIES[name](spark, "")
        assert sorted(map(tuple, df.collect())) == [(0, 2999 * 2998 // 2), (7, 1)]
        assert "(v#" not in df._jdf.queryExecution().optimizedPlan().toString().split("Join")[1].split("\n")[0]  # no pair of partners is compared
    g.unpersist()


@pytest.mark.parametrize("module, name, tables", [
    (surface, "gen_complete_triangles", {"supplier"}), (catalogue, "pattern_facts", {"orders"}),
    (surface, "udf_edge_cover", {"orders"}), (surface, "udtf_pattern_bounds", {"lineitem"})])
def test_facts_and_functions_run_on_a_given_table(spark, module, name, tables):
    df = module.QUERIES[name](spark, "/root/testdata/sf0.001")
    assert {f.split(".parquet")[0].rsplit("/", 1)[1] for f in df.inputFiles()} == tables
    assert df.count()


def test_stars_beyond_a_long_are_counted_exactly(spark):
    from motif_engine import method_queries as method

    n = 3_900_000  # partners of one centre: more stars of three leaves than a long holds
    df = method.stars(normalise_edges(spark.range(1, n + 1).selectExpr("0L as a", "id as b")), 3)
    assert int(df.first().occurrences) == n * (n - 1) * (n - 2) // 6 > 2 ** 63
    few = method.stars(normalise_edges(spark.range(1, 6).selectExpr("0L as a", "id as b")), 3)
    assert few.first().occurrences == 10 and few.dtypes == [("occurrences", "bigint")]
