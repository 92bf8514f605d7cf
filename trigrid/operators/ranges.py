"""Sequential colours: ranges of ids of like load.

One rule for every partition: ids in order with weights w, total W, t colours; an id's colour is
min(t, 1 + before * t div W), before being the weight of smaller ids. Colours without a weighted id are dropped; a range
starts after the last weighted id of the one before, the first at 1.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

END = (1 << 62) - 1


def before(weights: DataFrame, group: list[str], block: int = 4096, sums: dict[str, str] | None = None) -> DataFrame:
    """``weights`` (group..., id, w) with ``before``, the weight of smaller ids in the group; or with the sums of other expressions over these.

    Two levels: sums of id blocks are added up over blocks, and within a block over its ids. No window holds all ids.
    """
    sums = sums or {"before": "w"}
    blocked = weights.withColumn("_b", F.expr(f"id DIV {block}"))
    outer = Window.partitionBy(*group).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    whole = blocked.groupBy(*group, "_b").agg(*(F.sum(F.expr(e)).alias(f"_s_{k}") for k, e in sums.items()))
    whole = whole.select(*group, "_b", *(F.coalesce(F.sum(f"_s_{k}").over(outer), F.lit(0)).alias(f"_base_{k}") for k in sums))
    inner = Window.partitionBy(*group, "_b").orderBy("id").rowsBetween(Window.unboundedPreceding, -1)
    own = blocked.select("*", *(F.coalesce(F.sum(F.expr(e)).over(inner), F.lit(0)).alias(f"_in_{k}") for k, e in sums.items()))
    joined = own.join(whole, [*group, "_b"]).withColumns({k: F.col(f"_base_{k}") + F.col(f"_in_{k}") for k in sums})
    return joined.drop("_b", *(f"_base_{k}" for k in sums), *(f"_in_{k}" for k in sums))


def cut(weights: DataFrame, total: DataFrame | int, colors: int, group: list[str] | None = None, out: str = "k") -> DataFrame:
    """Bounds (group..., k, lo_id, hi_id, load): colour k has ids lo_id <= id < hi_id. At most colors rows for each group."""
    group = group or []
    own = before(weights.where("w > 0"), group)
    own = own.join(total, group) if group else own.withColumn("whole", F.lit(max(1, total)))
    return bounds_of(own, colors, group, out)


def bounds_of(own: DataFrame, colors: int, group: list[str], out: str = "k") -> DataFrame:
    """The bounds from weights with ``before`` and ``whole``."""
    colored = own.withColumn("c", F.least(F.lit(colors), F.expr(f"1 + (before * {colors}) DIV whole")))
    ends = colored.groupBy(*group, "c").agg(F.max("id").alias("last"), F.sum("w").cast("long").alias("load"))
    w = Window.partitionBy(*group).orderBy("c")
    return ends.select(
        *group, F.row_number().over(w).alias(out), F.coalesce(F.lag("last").over(w) + 1, F.lit(1)).cast("long").alias("lo_id"),
        F.when(F.lead("last").over(w).isNull(), F.lit(END)).otherwise(F.col("last") + 1).cast("long").alias("hi_id"), "load",
    )


def prefixed(arcs: DataFrame, end: str, m: int) -> DataFrame:
    """(id, w, before, whole): arcs at each id as ``end``, and at smaller ids."""
    weights = arcs.groupBy(F.col(end).alias("id")).agg(F.count(F.lit(1)).alias("w"))
    return before(weights, []).withColumn("whole", F.lit(max(1, m)).cast("long"))


def by_out(g, p: int) -> DataFrame:
    return bounds_of(g.out_sums, p, [])


def by_in(g, p: int) -> DataFrame:
    return bounds_of(g.in_sums, p, [])


def assign(df: DataFrame, bounds: DataFrame, column: str, out: str, n: int, group: list[str] | None = None, key: str = "k") -> DataFrame:
    """``df`` with the colour of ``column``. A range join made an equi-join: bounds are dealt to id blocks and broadcast.

    Bounds have at most as many rows as there are RAM loads, and blocks are at most 1024 more for each group.
    """
    group = group or []
    block = max(1, -(-max(1, n) // 1024))
    dealt = bounds.where(F.col("lo_id") <= n).select(
        *group, F.col(key).alias(out), F.col("lo_id").alias("_lo"), F.col("hi_id").alias("_hi"), F.explode(F.sequence(F.expr(f"lo_id DIV {block}"), F.expr(f"greatest(lo_id, least(hi_id - 1, {n})) DIV {block}"))).alias("_b")
    )
    keyed = df.withColumn("_b", F.expr(f"`{column}` DIV {block}"))
    joined = keyed.join(F.broadcast(dealt), [*group, "_b"])
    return joined.where((F.col(column) >= F.col("_lo")) & (F.col(column) < F.col("_hi"))).drop("_b", "_lo", "_hi")


def balance(bounds: DataFrame) -> DataFrame:
    """How even the loads are: colours, smallest, largest and total load, and the largest by the mean in per mille."""
    return bounds.agg(
        F.count(F.lit(1)).alias("colors"), F.min("load").alias("least"), F.max("load").alias("most"), F.sum("load").alias("total"),
        F.expr("max(load) * count(1) * 1000 DIV sum(load)").alias("skew_per_mille"),
    )
