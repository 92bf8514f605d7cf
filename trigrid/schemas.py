"""Table kinds and their columns."""

from __future__ import annotations

from pyspark.sql import DataFrame

ARC = ("hi", "lo")
NODE = ("key", "id", "deg")
ADJACENCY = ("hi", "nbrs")
BOUNDS = ("k", "lo_id", "hi_id", "load")
REMOTE = ("ell", "hi", "lo")
TRIANGLE = ("hi", "mid", "lo")


def assert_schema(df: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"columns {missing} are missing; there are {df.columns}")
    return df.select(*columns)
