"""In-memory search: the edge iterators, the vertex iterator, plain joins and brute force. All give (hi, mid, lo) once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .load import SUMS, TRIANGLES, search_gaps


def _seen(g, load: int) -> DataFrame:
    """What each load sees of the lists, cut by the sequential grid in loads of about ``load`` arcs and sent once; not written."""
    from .partition import cut_lists

    loads = max(4 * g.spark.sparkContext.defaultParallelism, -(-g.m // load))
    rows = cut_lists(g, loads).select("ell", "own", "hi", "hit", "lows")
    return rows.repartition(loads, "ell").sortWithinPartitions("ell", F.col("own").desc(), "hi")


def list_e1(g, load: int = 1 << 20) -> DataFrame:
    """Each hit (hi, mid): the list of hi meets the list of mid.

    Lists of mid are cut into loads by both their ends; a list of hi is sent to a load with its hits there and the ends it may share with them, so some
    2 sqrt(loads) of its copies are sent at most, as gaps, and not one for each load.
    """
    return _seen(g, load).mapInArrow(search_gaps(), TRIANGLES)


def sums(g, method: str = "e1", load: int = 1 << 20) -> DataFrame:
    """(hi, triangles, mids, lows, products) by a search that goes through loads and adds up there: no pair, wedge or triangle is shuffled or written.

    T1 checks the pairs of hi's list and E1 meets it with those of its hits, both from hi; E2 and the joins go from mid, whose list meets the lists it is a
    hit of; E6 goes from lo, where in-lists meet. Cliques that nothing else meets (``Groups.cliques``) are added up without a search by all of them.
    """
    by = {"e1": "hi", "t1": "hi", "e2": "mid", "sql": "mid", "e6": "lo"}[method]
    known, rest = g.cliques()
    if rest is None:
        return known
    found = _seen(rest, load).mapInArrow(search_gaps(by), SUMS)
    found = found if known is None else found.unionByName(known)
    return found.groupBy("hi").agg(*(F.sum(c).alias(c) for c in ("triangles", "mids", "lows", "products")))


def list_t1(g) -> DataFrame:
    """Each pair of a list, checked for the arc between its ends."""
    a = g.arcs
    pairs = a.select("hi", F.col("lo").alias("mid")).join(a, "hi").where("lo < mid").select("hi", "mid", "lo")
    return pairs.join(a.select(F.col("hi").alias("mid"), "lo").hint("shuffle_hash"), ["mid", "lo"], "left_semi").select("hi", "mid", "lo")


def list_e2(g) -> DataFrame:
    """Each hit (hi, mid) seen from mid: the list of mid meets the part of hi's list below mid."""
    own, far = g.adj.select(F.col("hi").alias("mid"), F.col("nbrs").alias("lows")), g.adj
    into = g.arcs.select("hi", F.col("lo").alias("mid"))
    hits = own.join(into, "mid")
    both = hits.join(far.hint("shuffle_hash"), "hi")
    below = F.array_intersect("lows", F.filter("nbrs", lambda w: w < F.col("mid")))
    return both.select("hi", "mid", F.explode(below).alias("lo"))


def list_e6(g) -> DataFrame:
    """Each hit seen from lo: the in-list of lo meets the in-list of mid."""
    into = g.arcs.groupBy(F.col("lo").alias("id")).agg(F.array_sort(F.collect_list("hi")).alias("above"))
    low, mid = into.select(F.col("id").alias("lo"), F.col("above").alias("of_lo")), into.select(F.col("id").alias("mid"), F.col("above").alias("of_mid"))
    hits = low.select("lo", "of_lo", F.explode("of_lo").alias("mid"))
    return hits.join(mid.hint("shuffle_hash"), "mid").select("lo", "mid", F.explode(F.array_intersect("of_lo", "of_mid")).alias("hi")).select("hi", "mid", "lo")


def list_sql(g) -> DataFrame:
    """Wedges closed by a join."""
    a = g.arcs
    wedges = a.select("hi", F.col("lo").alias("mid")).join(a.select(F.col("hi").alias("mid"), "lo"), "mid")
    return wedges.join(a, ["hi", "lo"]).select("hi", "mid", "lo")


def count_bruteforce(edges: DataFrame) -> DataFrame:
    """Closed walks of three edges in the symmetric graph, by six."""
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    x, y, z = both.toDF("u", "v"), both.toDF("v", "w"), both.toDF("w", "u")
    return x.join(y, "v").join(z, ["w", "u"]).agg((F.count(F.lit(1)) / 6).cast("long").alias("triangles"))


def rho(g) -> DataFrame:
    """Elements compared by the first edge iterator: within lists, across lists, and in all."""
    d = g.degrees
    local, remote = F.sum(F.expr("od * (od - 1) DIV 2")), F.sum(F.expr("od * ind"))
    return d.agg(local.cast("long").alias("local"), remote.cast("long").alias("remote"), (local + remote).cast("long").alias("rho"))


SEARCHES = {"e1": list_e1, "t1": list_t1, "e2": list_e2, "e6": list_e6, "sql": list_sql}
