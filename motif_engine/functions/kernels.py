"""Arrow kernels for grouped and mapped use."""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motif_engine.operators.cells import TASK, buckets_for, solve_cells


def kernel_triangles(g: DataFrame, cells: int) -> DataFrame:
    """Triangles by the kernel, in at least about so many cells of hashed vertices, and more where a task would not hold
    the edges of one; results leave a cell in batches."""
    q = {e: g.toDF(*e) for e in (("A", "B"), ("A", "C"), ("B", "C"))}
    n = g.count()
    buckets = max(ceil(cells ** (1 / 3) - 1e-9), buckets_for(len(q) * n, TASK))
    return solve_cells(q, buckets).select(F.col("A").alias("v_a"), F.col("B").alias("v_b"), F.col("C").alias("v_c"))


def two_marks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows ``(x, y, s, t)`` with the lists of sets of both ends: one row a set that marks both."""
    for b in batches:
        for i in range(0, len(b), 1024):
            part = b.slice(i, 1024)
            rows = [(k, x, y) for x, y, s, t in zip(*(part.column(c).to_pylist() for c in range(4))) for k in sorted(set(s) & set(t))]
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], pa.int64()) for j in range(3)], names=["i", "x", "y"])
