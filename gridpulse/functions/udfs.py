"""Python functions for use from SQL: a scalar, an aggregate and a table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridpulse.operators.rankindex import FenwickIndex


@F.pandas_udf(T.DoubleType())
def to_watts(v: pd.Series) -> pd.Series:
    """Hundredths of a watt as watts."""
    return v / 100.0


@F.pandas_udf(T.LongType())
def indexed_median(v: pd.Series) -> int:
    """Twice the median of a group, by rank."""
    values = v.dropna().astype("int64").tolist()
    index = FenwickIndex(values)
    for x in values:
        index.add(x)
    return index.median2()


@F.udtf(returnType=T.StructType([T.StructField("slice_id", T.LongType()), T.StructField("avg_fp", T.LongType())]))
class ExplodeRun:
    """One row for each slice of a run."""

    def eval(self, start: int, end: int, avg_fp: int):
        for s in range(start, end + 1):
            yield s, avg_fp


def register(spark: SparkSession) -> None:
    spark.udf.register("to_watts", to_watts)
    spark.udf.register("indexed_median", indexed_median)
    spark.udtf.register("explode_run", ExplodeRun)
