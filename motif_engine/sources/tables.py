"""Intermediate tables in the folder that driver and executors share; deleted when the process ends."""

from __future__ import annotations

import atexit
import tempfile
import threading
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

_CLEAN, _LOCK, _DEPTH = "spark.sql.classic.shuffleDependency.fileCleanup.enabled", threading.Lock(), {}
_WRITTEN: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder; a temporary one where none is configured and all runs on one machine."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="shared-"))
    return context.getCheckpointDir().rstrip("/")


def fresh_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    _WRITTEN.append((spark, path))
    return path


@contextmanager
def _cleaning(spark: SparkSession):
    """Shuffle files of a write go at its end; held from the first of overlapping writes of a session to the last."""
    key = id(spark._jsparkSession)
    with _LOCK:
        depth, before = _DEPTH.get(key, (0, None))
        if not depth:
            before = spark.conf.get(_CLEAN, None)
            spark.conf.set(_CLEAN, "true")
        _DEPTH[key] = depth + 1, before
    try:
        yield
    finally:
        with _LOCK:
            depth, before = _DEPTH[key]
            _DEPTH[key] = depth - 1, before
            if depth == 1:
                spark.conf.unset(_CLEAN) if before is None else spark.conf.set(_CLEAN, before)


def written(df: DataFrame, tag: str, by: list[str] | None = None) -> DataFrame:
    """``df`` as a Parquet table, parted by some columns if given: later plans read it, and only the parts they need."""
    path = fresh_path(df.sparkSession, tag)
    out = (df.write.partitionBy(*by) if by else df.write).option("compression", "zstd")  # ids are short numbers in long columns
    with _cleaning(df.sparkSession):
        out.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def cleaned(spark: SparkSession, make: Callable[[], DataFrame]):
    """First row of a frame that ``make`` plans; its shuffle files go at once."""
    with _cleaning(spark):
        return make().first()


def discard(df: DataFrame) -> None:
    """Deletes a table of ``written`` that nothing reads any more."""
    names = {part for p in df.inputFiles() for part in p.split("/")}
    for spark, path in [x for x in _WRITTEN if x[1].rsplit("/", 1)[-1] in names]:
        _delete(spark, path)
        _WRITTEN.remove((spark, path))


def _delete(spark: SparkSession, path: str) -> None:
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def together(frames: list[DataFrame]) -> DataFrame:
    """Union of many frames, two and two, so that none is analysed once for each of the others."""
    while len(frames) > 1:
        frames = [a.unionByName(b) for a, b in zip(frames[::2], frames[1::2])] + frames[len(frames) // 2 * 2:]
    return frames[0]


def at_once(spark: SparkSession, calls: list[Callable], width: int = 4) -> list:
    """Results of independent calls that start jobs of their own, in order; jobs too small for all executors run side by side."""
    if len(calls) < 2:
        return [call() for call in calls]
    with ThreadPoolExecutor(width) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(call)) for call in calls]]


@atexit.register
def _cleanup() -> None:
    for spark, path in _WRITTEN:
        try:
            _delete(spark, path)
        except Exception:  # the session has gone; the folder is the cluster's to clear
            return
