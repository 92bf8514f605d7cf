"""What is done with triangles: lists, counts, counts by node and edge, sinks, and measures built on them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..io import materialize
from .orient import Graph
from .search import list_e1


def consume(tri: DataFrame, how: str = "list", path: str | None = None) -> DataFrame:
    if how == "list":
        return tri
    if how == "count":
        return tri.agg(F.count(F.lit(1)).alias("triangles"))
    if how == "per_node":
        return tri.select(F.explode(F.array("hi", "mid", "lo")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("triangles"))
    if how == "per_edge":
        return support(tri)
    if how == "sink":
        tri.write.parquet(path)
        return tri.sparkSession.read.parquet(path)
    raise ValueError(how)


def support(tri: DataFrame) -> DataFrame:
    pair = lambda a, b: F.struct(F.col(a).alias("hi"), F.col(b).alias("lo"))
    edges = tri.select(F.explode(F.array(pair("hi", "mid"), pair("hi", "lo"), pair("mid", "lo"))).alias("e"))
    return edges.groupBy(F.col("e.hi").alias("hi"), F.col("e.lo").alias("lo")).agg(F.count(F.lit(1)).alias("triangles"))


def digest(tri: DataFrame) -> DataFrame:
    """A row for each hi that fixes its triangles' number and sums."""
    return tri.groupBy("hi").agg(F.count(F.lit(1)).alias("triangles"), F.sum("mid").alias("mids"), F.sum("lo").alias("lows"), F.sum(F.col("mid") * F.col("lo")).alias("products"))


def clustering(g, tri: DataFrame) -> DataFrame:
    """(id, deg, triangles, pairs): the local coefficient is triangles / pairs; integers, so that engines agree."""
    t = consume(tri, "per_node")
    return g.nodes.select("id", "deg").join(t, "id", "left").select("id", "deg", F.coalesce("triangles", F.lit(0)).alias("triangles"), F.expr("deg * (deg - 1) DIV 2").alias("pairs"))


def transitivity(g, tri: DataFrame) -> DataFrame:
    w = g.nodes.agg(F.sum(F.expr("deg * (deg - 1) DIV 2")).alias("wedges"))
    return consume(tri, "count").join(F.broadcast(w)).select("triangles", "wedges", F.round(3 * F.col("triangles") / F.col("wedges"), 6).alias("transitivity"))


def truss_step(arcs: DataFrame, k: int) -> DataFrame:
    """Arcs in at least k - 2 triangles of ``arcs``."""
    return support(list_e1(Graph.of(arcs))).where(F.col("triangles") >= k - 2).select("hi", "lo")


def truss(g, k: int, most: int = 1000) -> DataFrame:
    """The k-truss: peeled until nothing goes; each round is written, so that the plan doesn't grow."""
    arcs, n = g.arcs, g.m
    for _ in range(most):
        arcs = materialize(truss_step(arcs, k), "truss")
        left = arcs.count()
        if left == n or not left:
            return arcs
        n = left
    raise RuntimeError("the truss has not settled")
