"""Streams against the same result over all rows."""

import random

from pyspark.sql import functions as F

from motif_engine.operators import joins
from motif_engine.plans.patterns import TRIANGLE
from motif_engine.sources.tables import fresh_path
from motif_engine.streaming import runs


def _place(spark, batches):
    place = fresh_path(spark, "test-events")
    for rows in batches:
        spark.createDataFrame([(i, t, u, "click", 0.0) for i, t, u in rows], "event_id long, ts string, user_id long, event_type string, value double").withColumn(
            "ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(place)
    return place


def test_incremental_triangles_equal_the_batch_result(spark):
    rng = random.Random(4)
    batches = [[(i, f"2024-01-0{day} {rng.randrange(6):02d}:{rng.randrange(60):02d}:00", rng.randrange(9)) for i in range(25)] for day in (1, 2, 3)]
    place = _place(spark, batches)
    found = sorted(tuple(r) for r in runs.incremental_triangles(spark, place).select("v_a", "v_b", "v_c").collect())
    g = runs.contacts(spark.read.schema(runs.SHAPE).parquet(place))
    want = sorted(tuple(r) for r in joins.to_occurrences(joins.binary_plan_join(joins.to_join(g, TRIANGLE)), TRIANGLE).collect())
    assert found == want and want


def test_state_outlives_batches(spark):
    place = _place(spark, [[(1, "2024-01-01 00:00:00", 5), (2, "2024-01-01 00:01:00", 6)], [(3, "2024-01-02 00:00:00", 5)]])
    found = runs.run(runs.counted_by_user(runs.source(spark, place)), "update")
    assert sorted((r.user_id, r.events) for r in found.collect()) == [(5, 1), (5, 2), (6, 1)]
