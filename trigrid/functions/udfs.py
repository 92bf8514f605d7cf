"""Python forms where they help: merge intersection over Arrow, a grouped aggregate, and table functions for SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, LongType, StructField, StructType


@F.pandas_udf(ArrayType(LongType()))
def intersect_sorted(a: pd.Series, b: pd.Series) -> pd.Series:
    """The common elements of two sorted lists without repeats."""
    return pd.Series([np.intersect1d(x, y, assume_unique=True) for x, y in zip(a, b, strict=True)])


@F.pandas_udf(LongType())
def run_count(values: pd.Series) -> int:
    """The number of runs of equal values in sorted order."""
    v = np.sort(values.to_numpy())
    return int(len(v) and 1 + (v[1:] != v[:-1]).sum())


@F.udtf(returnType=StructType([StructField("c", IntegerType()), StructField("lows", ArrayType(LongType()))]))
class Prefixes:
    """Of a sorted list and sorted range starts: for each colour present, the list's prefix through that colour."""

    def eval(self, nbrs, starts):
        at = np.searchsorted(np.array(starts), np.array(nbrs), side="right")
        for c in np.unique(at):
            yield int(c), [int(x) for x in nbrs[: int(np.searchsorted(at, c, side="right"))]]


def register(spark: SparkSession) -> None:
    """SQL names: prefixes(list, starts), run_count, intersect_sorted."""
    spark.udtf.register("prefixes", Prefixes)
    spark.udf.register("run_count", run_count)
    spark.udf.register("intersect_sorted", intersect_sorted)

