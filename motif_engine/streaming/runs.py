"""Bounded runs of streams: a directory is read to its end, results go to a table by batch.

Batches are written below their id, so a batch that is run again after a failure replaces
itself. Checkpoints and tables lie in the shared folder.
"""

from __future__ import annotations

import time

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motif_engine.sources.graphs import normalise_edges, table
from motif_engine.sources.tables import fresh_path

SHAPE = "event_id long, ts timestamp, user_id long, event_type string, value double"


def staged(spark: SparkSession, sf_dir: str, cuts: list[str]) -> str:
    """The events as files of a new directory, one a stretch of time between ``cuts``, which the stream reads in this order."""
    place = fresh_path(spark, "events")
    e = table(spark, sf_dir, "events").select(F.col("event_id").cast("long"), F.col("ts").cast("timestamp"), F.col("user_id").cast("long"), "event_type", "value")
    edges = [None, *cuts, None]
    for low, high in zip(edges, edges[1:]):
        part = e.where(F.col("ts") >= low) if low else e
        part = part.where(F.col("ts") < high) if high else part
        part.coalesce(1).write.mode("append").parquet(place)
        time.sleep(0.05)  # files are taken by their times
    return place


def source(spark: SparkSession, place: str, files: int = 1) -> DataFrame:
    return spark.readStream.schema(SHAPE).option("maxFilesPerTrigger", files).parquet(place)


def run(stream: DataFrame, mode: str, each=None) -> DataFrame | None:
    """Runs a stream to the end of its source. Append and update: all written rows with their ``batch``; complete: the last batch.

    ``each(batch, id)`` takes over the writing."""
    spark = stream.sparkSession
    place, seen = fresh_path(spark, "stream"), []

    def write(batch: DataFrame, i: int) -> None:
        seen.append(i)
        batch.write.mode("overwrite").parquet(f"{place}/batch={i}")

    query = stream.writeStream.outputMode(mode).foreachBatch(each or write).option("checkpointLocation", fresh_path(spark, "offsets")).trigger(availableNow=True).start()
    query.awaitTermination()
    if each is not None:
        return None
    if not seen:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{place}/batch={max(seen)}")
    return spark.read.option("basePath", place).parquet(*[f"{place}/batch={i}" for i in sorted(set(seen))])


def counted_by_user(stream: DataFrame) -> DataFrame:
    """Events of every user so far, by a state that outlives batches; one row a user and batch."""

    def step(key, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n]})

    return stream.groupBy("user_id").applyInPandasWithState(step, "user_id long, events long", "n long", "update", "NoTimeout")


def contacts(batch: DataFrame) -> DataFrame:
    """Edges between users with events in the same hour."""
    one = batch.select(F.date_trunc("hour", "ts").alias("k"), F.col("user_id").alias("a")).distinct()
    return normalise_edges(one.join(one.withColumnRenamed("a", "b"), "k").where("a < b").select("a", "b"))


def new_triangles(old: DataFrame, new: DataFrame) -> DataFrame:
    """Triangles of ``old`` and ``new`` edges together with a new edge, each once: its first new edge is one of three terms."""
    every = old.unionByName(new)
    term = lambda p, q, r: p.toDF("v_a", "v_b").join(q.toDF("v_a", "v_c"), "v_a").where("v_b < v_c").join(r.toDF("v_b", "v_c"), ["v_b", "v_c"]).select("v_a", "v_b", "v_c")
    return term(new, every, every).unionByName(term(old, new, every)).unionByName(term(old, old, new))


def incremental_triangles(spark: SparkSession, place: str) -> DataFrame:
    """Triangles of the contacts of a stream, found batch by batch from new edges alone."""
    edges, found = fresh_path(spark, "edges"), fresh_path(spark, "found")

    def each(batch: DataFrame, i: int) -> None:
        old = spark.createDataFrame([], "u long, v long") if not i else spark.read.parquet(*[f"{edges}/batch={k}" for k in range(i)]).select("u", "v")
        contacts(batch).join(old, ["u", "v"], "left_anti").write.mode("overwrite").parquet(f"{edges}/batch={i}")
        new_triangles(old, spark.read.parquet(f"{edges}/batch={i}")).write.mode("overwrite").parquet(f"{found}/batch={i}")

    run(source(spark, place), "append", each)
    return spark.read.parquet(found)
