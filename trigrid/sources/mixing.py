"""Pseudo-random numbers of ids that Spark and DuckDB agree on."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def color_sql(column: str, c: int) -> str:
    """A pseudo-random colour 0..c-1 of a 64-bit id, as SQL that Spark and DuckDB share.

    Two multiplications mix the id's 31-bit parts, the high bits of each product going on, and the last 31 bits are scaled to c: no power of two
    sees the id's own low bits, and no product passes 62 bits. An exclusive or is written as (a | b) - (a & b).
    """
    low, ones = f"({column} & 2147483647)", 2147483647
    high = f"(({column} >> 31) & {ones})"
    x = f"({low} * 1103515245 + {high} * 12345701 + 40503)"
    folded = lambda v, n: f"(((({v} >> {n}) | {v}) - (({v} >> {n}) & {v})) & {ones})"
    y = f"({folded(x, 29)} * 1597334677)"
    return f"CAST((({folded(y, 27)} * {c}) >> 31) AS BIGINT)"


def mixed_color(column: str | Column, c: int) -> Column:
    """The colour of color_sql() as a column."""
    x = (F.col(column) if isinstance(column, str) else column).cast("long")
    ones = F.lit(2147483647)
    fold = lambda v, n: F.shiftright(v, n).bitwiseXOR(v).bitwiseAND(ones)
    y = fold(x.bitwiseAND(ones) * F.lit(1103515245).cast("long") + F.shiftright(x, 31).bitwiseAND(ones) * F.lit(12345701).cast("long") + F.lit(40503).cast("long"), 29)
    return F.shiftright(fold(y * F.lit(1597334677).cast("long"), 27) * F.lit(c).cast("long"), 31).cast("long")
