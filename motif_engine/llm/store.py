"""Tables in the folder that driver and executors share, and components of a graph.

``materialise`` cuts lineage by a written table, so a lost executor never forces an
upstream recomputation and no copy lives on one machine only.
"""

from __future__ import annotations

import atexit
import tempfile
import threading
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Set while a table is written: its shuffle files go afterwards, and batches to Python stay small.
_WHILE_WRITTEN = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.execution.arrow.maxRecordsPerBatch": "1000"}
_WRITTEN: list[tuple[SparkSession, str]] = []
_LOCK, _DEPTH = threading.Lock(), {}


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder; a temporary one where none is configured and all runs on one machine (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
    return context.getCheckpointDir().rstrip("/")


@contextmanager
def _writing(spark: SparkSession):
    """``_WHILE_WRITTEN`` holds from the first of overlapping writes of a session to the last."""
    key = id(spark._jsparkSession)
    with _LOCK:
        depth, before = _DEPTH.get(key, (0, None))
        if not depth:
            before = {k: spark.conf.get(k, None) for k in _WHILE_WRITTEN}
            for k, v in _WHILE_WRITTEN.items():
                spark.conf.set(k, v)
        _DEPTH[key] = depth + 1, before
    try:
        yield
    finally:
        with _LOCK:
            depth, before = _DEPTH[key]
            _DEPTH[key] = depth - 1, before
            if depth == 1:
                for k, v in before.items():
                    spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    with _writing(spark):
        df.write.parquet(path)
    _WRITTEN.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete a table made by ``materialise`` that nothing lazy still reads."""
    names = {p.rsplit("/", 2)[-2] for p in df.inputFiles()}
    for item in [x for x in _WRITTEN if x[1].rsplit("/", 1)[-1] in names]:
        _delete(*item)
        _WRITTEN.remove(item)


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _cleanup() -> None:
    for spark, path in _WRITTEN:
        try:
            _delete(spark, path)
        except Exception:  # the session has gone; the folder is the cluster's to clear
            return


def forest(n: int, a, b):
    """Smallest member of the component of each of ``n`` local nodes, given links ``a[i] - b[i]``."""
    import numpy as np

    root = np.arange(n)
    while len(a):
        x, y = root[a], root[b]
        low = np.minimum(x, y)
        np.minimum.at(root, x, low)
        np.minimum.at(root, y, low)
        while True:
            up = root[root]
            if (up == root).all():
                break
            root = up
        open_ = root[a] != root[b]
        a, b = a[open_], b[open_]
    return root


def components(edges: DataFrame, tag: str, rounds: int = 40) -> DataFrame:
    """Connected components of ``edges(src, dst)`` as ``(node, component)``, component = smallest id.

    Alternates two star contractions (neighbours hooked to a smaller neighbourhood
    minimum). Each step is an aggregation with map-side combine and a join whose skewed
    keys adaptive execution splits, so a hub never gathers its neighbours in one task.
    Every round is a written table; the driver sees only two sums a round.
    """
    e = edges.where(F.col("src") != F.col("dst")).select(
        F.greatest("src", "dst").alias("hi"), F.least("src", "dst").alias("lo")).distinct()
    e = materialise(e, tag)
    before = _sums(e)
    while before[0] and rounds:
        both = e.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(
            e.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select(
            "u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where((F.col("v") > F.col("u")) & (F.col("v") != F.col("m"))).select(
            F.col("v").alias("hi"), F.col("m").alias("lo")).distinct()
        smallest = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(smallest, "hi").where(F.col("lo") != F.col("m")).select(
            F.col("lo").alias("hi"), F.col("m").alias("lo")).unionByName(
            smallest.select("hi", F.col("m").alias("lo"))).distinct()
        nxt = materialise(small, tag)
        after = _sums(nxt)
        discard(e)
        e, rounds = nxt, rounds - 1
        if after == before:
            break
        before = after
    if before[0] and not rounds:
        raise RuntimeError("components did not settle")
    return e.select(F.col("hi").alias("node"), F.col("lo").alias("component"))


def _sums(e: DataFrame) -> tuple:
    r = e.agg(F.count("*").alias("n"), F.bit_xor(F.xxhash64("hi", "lo")).alias("x"),
              F.sum(F.shiftright(F.xxhash64("lo", "hi"), 24)).alias("s")).first()
    return (r.n, r.x, r.s)
