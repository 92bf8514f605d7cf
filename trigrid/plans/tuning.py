"""Choosing the grid's shape and the method: exact models, bounds over the degree digest, device speeds."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import models


def digest(g) -> DataFrame:
    """Runs of nodes of equal (od, ind); most of a large graph's nodes lie in long runs."""
    return g.spark.sql(models.DIGEST, d=g.degrees)


def od_classes(dig: DataFrame) -> DataFrame:
    """The digest by od alone: (od, nodes). At most sqrt(2m) rows under descending degrees."""
    return dig.groupBy("od").agg(F.sum("run_len").alias("nodes"))


def bound_curve(dig: DataFrame, p: int, candidates: list[int]) -> DataFrame:
    """(c1, bound) from the digest alone."""
    c = dig.sparkSession.createDataFrame([(x,) for x in candidates], "c1 int")
    h = F.least(F.col("od") / 2, F.col("c1")) + F.least(F.col("od") / 2, F.ceil(F.lit(p) / F.col("c1")) - 1)
    return od_classes(dig).crossJoin(F.broadcast(c)).groupBy("c1").agg(F.round(F.sum(F.col("nodes") * F.col("od") * h), 4).alias("bound"))


def choose_c1(dig: DataFrame, p: int, objective: str = "io", speeds: dict | None = None) -> int:
    """From the digest alone, without the arcs (partition.best_c1 counts on them). For I/O the ends and the root compete; for time powers of two
    do, by the larger of the disk's time and that of comparisons and lookups."""
    if objective == "io":
        rows = bound_curve(dig, p, sorted({1, max(1, math.isqrt(p)), p})).collect()
        return min(rows, key=lambda r: (r["bound"], r["c1"]))["c1"]
    s = speeds or models.SPEEDS
    rows = {r["c1"]: r["bound"] for r in bound_curve(dig, p, models.powers(p)).collect()}
    probes = {r["c1"]: r["x"] for r in od_classes(dig).crossJoin(F.broadcast(dig.sparkSession.createDataFrame([(x,) for x in rows], "c1 int"))).groupBy("c1").agg(F.sum(F.col("nodes") * F.col("od") * F.least(F.col("od") / 2, F.col("c1"))).alias("x")).collect()}
    compared = dig.agg(F.sum(F.col("run_len") * F.expr("od * (od - 1) DIV 2 + od * ind"))).first()[0] or 0
    return min(rows, key=lambda c: (max(rows[c] / s["disk"], compared / s["intersect"] + probes[c] / s["hash"]), c))


def calibrate(spark: SparkSession, rows: int = 2_000_000) -> dict[str, float]:
    """Edges a second that this session scans, compares and looks up."""
    out = {}
    base = spark.range(rows).select(F.col("id").alias("hi"), (F.col("id") * 7919 % rows).alias("lo"))
    lists = spark.range(rows // 100).select(F.sequence(F.col("id"), F.col("id") + 99).alias("x"), F.sequence(F.col("id") + 50, F.col("id") + 149).alias("y"))
    for name, df in (
        ("disk", base.agg(F.sum("lo"))), ("intersect", lists.agg(F.sum(F.size(F.array_intersect("x", "y"))))),
        ("hash", base.join(base.select(F.col("hi").alias("lo"), F.lit(1).alias("one")).hint("shuffle_hash"), "lo").agg(F.sum("one"))),
    ):
        t = time.perf_counter()
        df.collect()
        out[name] = rows / (time.perf_counter() - t)
    return out


def advise(g, memory: int) -> DataFrame:
    """The methods, their counted I/O at p = m / memory (the grid's at its best shape), whether they fit the memory, and each by the best that fits."""
    from ..operators import partition

    p = g.p_of(memory)
    d = g.degrees.agg(F.max("od").alias("od"), F.max("ind").alias("ind")).first()
    fits = {"rand_grid": True, "dest_range": (d["ind"] or 0) <= memory, "source_range": (d["od"] or 0) <= memory, "seq_grid": (d["od"] or 0) <= memory}
    found = partition.best_c1(g, p)[1]
    own = g.spark.createDataFrame([("seq_grid", found["io"], found["io"] + g.m, found["lookups"])], "method string, io_companion long, io_total long, lookups long")
    out = own.withColumn("fits", F.lit(fits["seq_grid"]))
    for name, make in (("rand_grid", partition.rand_grid), ("dest_range", partition.dest_range), ("source_range", partition.source_range)):
        row = make(g, p=p).cost(store=False).select("method", "io_companion", "io_total", "lookups").withColumn("fits", F.lit(fits[name]))
        out = out.unionByName(row)
    best = F.min(F.when(F.col("fits"), F.col("io_total"))).over(Window.partitionBy(F.lit(1)))  # four rows
    return out.withColumn("by_best", F.round(F.col("io_total") / best, 4))
