"""Batched two-way semi-joins: R(x, y) reduced by S(i, x) and T(i, y) for all i at once, as ``i, x, y``."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from math import ceil

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from motif_engine.operators import cells
from motif_engine.sources.tables import cleaned, written


def relational(r: DataFrame, s: DataFrame, t: DataFrame) -> DataFrame:
    return r.join(s, "x").join(t, ["i", "y"], "left_semi").select("i", "x", "y")


def arrays(r: DataFrame, s: DataFrame, t: DataFrame) -> DataFrame:
    """One pass over R whatever the number of sets: both ends carry their sets, which are intersected."""
    of = lambda df, c, n: df.groupBy(c).agg(F.collect_set("i").alias(n))
    return r.join(of(s, "x", "si"), "x").join(of(t, "y", "ti"), "y").select(
        F.explode(F.array_intersect("si", "ti")).alias("i"), "x", "y")


def batched(r: DataFrame, s: DataFrame, t: DataFrame) -> DataFrame:
    """All sets in one job: R meets the tuples of every S, which carry the name of their set, and what remains is
    kept where the same set of T has its other end. No list of sets is gathered, so a value in very many sets stays rows."""
    return r.join(s, "x").join(t, ["i", "y"], "left_semi").select("i", "x", "y")


def sorted_semijoins(r: DataFrame, s: DataFrame, t: DataFrame) -> DataFrame:
    """The textbook way for all sets in one plan: R is sorted against every S, what remains against every T."""
    reduced = r.hint("merge").join(s.hint("merge"), "x")
    return reduced.hint("merge").join(t.hint("merge"), ["i", "y"], "left_semi").select("i", "x", "y")


def naive(r: DataFrame, s: DataFrame, t: DataFrame, bound: int = 100) -> DataFrame:
    """The textbook way: two semi-joins for each i. For comparison only; more than ``bound`` sets raise."""
    sets = [x.i for x in s.select("i").distinct().orderBy("i").limit(bound + 1).collect()]
    if len(sets) > bound:
        raise ValueError(f"more than {bound} sets")
    one = lambda i: r.join(s.where(F.col("i") == i), "x", "left_semi").join(
        t.where(F.col("i") == i), "y", "left_semi").select(F.lit(i).cast("long").alias("i"), "x", "y")
    return reduce(DataFrame.unionByName, [one(i) for i in sets]) if sets else relational(r, s, t)


def weight_intervals(r: DataFrame, c: str, lam: int) -> DataFrame:
    """``val, deg, iid``: intervals of fewer than lam + largest degree tuples, at most |R|/lam + 1 of them.

    The running sum goes part by part of a range partitioning; what comes to the driver is one sum a partition."""
    deg = r.groupBy(F.col(c).alias("val")).agg(F.count("*").alias("deg"))
    # written once: another evaluation might cut the range parts elsewhere
    ordered = written(deg.repartitionByRange("val").sortWithinPartitions("val").withColumn("_part", F.spark_partition_id()), "weights")
    ahead, at = [], 0
    for row in ordered.groupBy("_part").agg(F.sum("deg").alias("n")).orderBy("_part").collect():
        ahead.append((row["_part"], at))
        at += row.n
    offsets = F.broadcast(r.sparkSession.createDataFrame(ahead, "_part int, _ahead long"))
    inside = F.sum("deg").over(Window.partitionBy("_part").orderBy("val")) - F.col("deg")
    return ordered.withColumn("_inside", inside).join(offsets, "_part").select(
        "val", "deg", F.floor((F.col("_ahead") + F.col("_inside")) / lam).alias("iid"))


def greedy_intervals(degrees: list[int], lam: int) -> list[int]:
    """The interval of each value when a cut follows as soon as ``lam`` tuples are collected; for tests."""
    out, seen, at = [], 0, 0
    for d in degrees:
        out.append(at)
        seen += d
        if seen >= lam:
            seen, at = 0, at + 1
    return out


def blocks_for(sizes: tuple[int, int, int], most: tuple[int, int], m: int) -> tuple[int, int]:
    """Groups of neighbouring intervals of both sides, at most the ``most`` that there are: a tuple of S is copied to every
    group of y, one of T to every group of x. The fewest copies of which a task holds its share ``m``; without one, all."""
    r, s, t = sizes
    ways = lambda n: sorted({*(2 ** k for k in range(n.bit_length()) if 2 ** k <= n), n})
    fits = [(gy * s + gx * t, gx * gy, gx, gy) for gx in ways(most[0]) for gy in ways(most[1]) if r / (gx * gy) + s / gx + t / gy <= m]
    return min(fits)[2:] if fits else most


def _grouped(cut: DataFrame, most: int, g: int) -> np.ndarray:
    """First values of ``g`` groups of neighbouring intervals; so many come to the driver."""
    width = ceil(most / g)
    found = cut.groupBy(F.floor(F.col("iid") / width).alias("g")).agg(F.min("val").alias("first")).collect()
    return np.sort(np.array([row["first"] for row in found], np.int64))


def _in_groups(starts: dict[str, np.ndarray]):
    """Rows with the group ``bx`` and ``by`` of their values, 0 for a side without one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = [np.maximum(np.searchsorted(starts[c], b.column(c).to_numpy(), "right") - 1, 0) if c in b.schema.names else np.zeros(len(b), np.int64) for c in "xy"]
            first, second = (b.column(c) for c in b.schema.names)
            yield pa.RecordBatch.from_arrays([*map(pa.array, own), first, second], names=["bx", "by", "x", "y"])

    return run


def blocks(r: DataFrame, s: DataFrame, t: DataFrame, lam: int, task: int = cells.TASK // 2) -> DataFrame:
    """Blocks of interval pairs; in each, tuples marked by S and by T are kept.

    Blocks of neighbouring intervals go to a task together, so a tuple of S or T is copied to tasks and not to every
    block that meets it, and only where R has tuples."""
    r, s, t = (written(df, name) for df, name in ((r, "r"), (s, "s"), (t, "t")))
    cut = {c: written(weight_intervals(r, c, lam), "intervals") for c in "xy"}
    most = tuple((cleaned(r.sparkSession, lambda c=c: cut[c].agg(F.max("iid").alias("n"))).n or 0) + 1 for c in "xy")
    sizes = tuple(df.count() for df in (r, s, t))
    starts = {c: _grouped(cut[c], n, g) for c, n, g in zip("xy", most, blocks_for(sizes, most, min(task, max(1 << 16, sum(sizes) // cells.TASKS))))}
    if not len(starts["x"]):
        return relational(r, s, t)
    packed = lambda df: cells.packed(df.mapInArrow(_in_groups(starts), "bx long, by long, x long, y long"))
    body = written(packed(r.select("x", "y")), "blocks")
    there = F.broadcast(body.select("bx", "by").distinct())  # no more than tasks
    left, right = packed(s.select("i", "x")).drop("by").join(there, "bx"), packed(t.select("i", "y")).drop("bx").join(there, "by")
    cell = F.col("bx") * len(starts["y"]) + F.col("by")
    placed = [df.select(cell.alias("cell"), F.lit(k).alias("rel"), "tuples") for k, df in enumerate((body, left, right))]
    return cells.solve(placed, [("x", "y"), ("i", "x"), ("i", "y")], ["x", "y", "i"]).select("i", "x", "y")
