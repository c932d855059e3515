"""Functions of the pattern mathematics for SQL users: scalar, table and aggregate functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType  # no text form: that needs a session

from motif_engine.plans import iomodel
from motif_engine.plans.patterns import Pattern


@F.pandas_udf(DoubleType())
def edge_cover_number(patterns: pd.Series) -> pd.Series:
    """The fractional edge cover number of patterns such as 'A-B,B-C,A-C'; null for what is no pattern."""

    def one(text):
        try:
            return float(Pattern.parse(text).rho)
        except (ValueError, AttributeError):
            return None

    return patterns.map(one).astype(float)


@F.udtf(returnType=StructType([StructField("method", StringType()), StructField("transfers", DoubleType())]))
class PatternBounds:
    """``pattern_bounds('A-B,B-C,A-C', edges, memory, block)``: every published bound of one pattern."""

    def eval(self, pattern: str, edges: int, memory: int, block: int):
        p = Pattern.parse(pattern)
        for name, x in iomodel.table(edges, memory, block, len(p.vertices), float(p.rho)):
            yield name, float(round(x, 3))


@F.pandas_udf(StringType())
def bitset(ids: pd.Series) -> str:
    """A set of small numbers as the hexadecimal form of its bits, lowest first."""
    bits = 0
    for i in ids:
        bits |= 1 << int(i)
    return f"{bits:x}"


def register(spark: SparkSession) -> None:
    """Makes the functions known to SQL."""
    spark.udf.register("edge_cover_number", edge_cover_number)
    spark.udtf.register("pattern_bounds", PatternBounds)
