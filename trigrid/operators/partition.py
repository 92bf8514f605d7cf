"""Partitioned listing.

A plan is one table of lists: the arcs out of ``hi`` that each RAM load ``ell`` sees (their ends in ``lows``), whether they are resident there (``own``;
every arc is in exactly one load) or shipped to it, and whether they serve as a hit (``hit``, a probe of the load's sources) or as a local
(``local``); arcs of one list that differ in these are rows of their own. Where the remote edge is (hi, mid), lists are those of arcs into ``lo``, with
``highs``. The table is written once, at first use: that is the preprocessing,
and costs and searches read it. A triangle is found in the load where its remote edge is resident, from the two other edges seen there at the driver
node; since the loads' arcs are disjoint and cover all, it is found once.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..io import materialize
from ..sources.mixing import color_sql, mixed_color  # noqa: F401
from . import ranges
from .load import SUMS, TRIANGLES, _inside, gaps, search_into, search_lists, search_sums

WIDE = 1_000_000  # a grid cell (k, j) is the load k * WIDE + j
SEEN = "ell long, own boolean, hi long, hit boolean, local boolean, lows array<long>"
SEEN_INTO = "ell long, own boolean, lo long, hit boolean, local boolean, highs array<long>"


@dataclass
class Plan:
    name: str
    g: object
    made: DataFrame  # ell, own, hi, hit, local, lows; role hm: lo and highs
    role: str = "ml"
    facts: dict = field(default_factory=dict)
    bounds: DataFrame | None = None
    probes: DataFrame | None = None  # for the roles whose probes aren't arcs of a list: one row, lookups
    stored: DataFrame | None = None
    counted: Callable[[], DataFrame] | None = None  # one row, io and lookups of a table that isn't written

    def store(self) -> DataFrame:
        """The plan's table, computed and written at the first call."""
        if self.stored is None:
            self.stored = materialize(self.made, "plan")
        return self.stored

    @property
    def ends(self) -> str:
        return "highs" if self.role == "hm" else "lows"

    def arcs(self) -> DataFrame:
        """The table by arcs: ell, own, hi, lo, hit, local."""
        if self.role == "hm":
            return self.store().select("ell", "own", F.explode("highs").alias("hi"), "lo", "hit", "local")
        return self.store().select("ell", "own", "hi", F.explode("lows").alias("lo"), "hit", "local")

    @property
    def remote(self) -> DataFrame:
        return self.arcs().where("own").select("ell", "hi", "lo")

    @property
    def shipped(self) -> DataFrame:
        return self.arcs().where("NOT own").select("ell", "hi", "lo")

    def seen(self) -> DataFrame:
        every = self.arcs().select("ell", "hi", "lo")
        return every.distinct() if self.facts.get("again") else every

    def companion(self) -> DataFrame:
        """A row for each companion list, with its size in edges."""
        if self.role == "hl":
            return self.shipped.groupBy("ell", F.col("lo").alias("owner")).agg(F.count(F.lit(1)).alias("edges"))
        owner = F.col("lo" if self.role == "hm" else "hi").alias("owner")
        return self.store().where("NOT own").groupBy("ell", owner).agg(F.sum(F.size(self.ends)).alias("edges"))

    def loads(self) -> DataFrame:
        return self.store().where("own").groupBy("ell").agg(F.sum(F.size(self.ends)).alias("load"))

    def cost(self, store: bool = True) -> DataFrame:
        """One row: edges moved (companions; with the m resident ones), and hash probes, counted in the plan's table if that is written; else list by list, or,
        for plans that can't be counted so, in the table, which is written first if it is to be stored."""
        total = lambda which: F.coalesce(F.sum(F.when(which, F.size(self.ends))), F.lit(0)).cast("long")
        if self.stored is None and self.counted is not None:
            counted = self.counted().select(F.coalesce("io", F.lit(0)).cast("long").alias("io_companion"), F.coalesce("lookups", F.lit(0)).alias("lookups"))
        else:
            rows = self.store() if store or self.stored is not None else self.made
            counted = rows.agg(total(~F.col("own")).alias("io_companion"), total(F.col("hit")).alias("lookups"))
        if self.probes is not None:
            counted = counted.drop("lookups").join(F.broadcast(self.probes))
        facts = [F.lit(v).cast("long").alias(k) for k, v in self.facts.items() if k != "again"]
        return counted.select(F.lit(self.name).alias("method"), *facts, "io_companion", (F.col("io_companion") + self.g.m).alias("io_total"), F.col("lookups").cast("long").alias("lookups"))

    def intersection(self) -> DataFrame:
        """One row: list elements compared in all loads, locals below each hit, and resident ends of it."""
        w = Window.partitionBy("ell", "hi").orderBy("lo").rowsBetween(Window.unboundedPreceding, -1)
        below = self.arcs().withColumn("below", F.coalesce(F.count_if("local").over(w), F.lit(0))).where("hit")
        ends = self.remote.groupBy("ell", F.col("hi").alias("lo")).agg(F.count(F.lit(1)).alias("far"))
        # Hits of one load share its sources: salting isn't called for, as a load's companions bound them.
        both = below.select("ell", "lo", "below").join(ends, ["ell", "lo"], "left")
        return both.agg(F.coalesce(F.sum("below"), F.lit(0)).alias("local"), F.coalesce(F.sum("far"), F.lit(0)).alias("remote"))

    def triangles(self, engine: str | None = None) -> DataFrame:
        """(hi, mid, lo). Engines: ``cell`` (a RAM load at a time, lists streamed past it, Arrow), ``join`` and ``lists`` (JVM only)."""
        engine = engine or ("join" if self.role == "hl" else "cell")
        if engine != "join" and self.role != "ml" and (engine, self.role) != ("cell", "hm"):
            raise ValueError(f"engine {engine} doesn't take plans whose remote edge is {tuple(self.role)}")
        return {"lists": self._lists, "join": self._join, "cell": self._cell}[engine]()

    def _cell(self) -> DataFrame:
        """What each load sees is shuffled once, by load, and nothing else is."""
        if self.role == "hm":
            rows = self.store().select("ell", "own", F.col("lo").alias("hi"), F.col("highs").alias("lows")).repartition("ell")
            return rows.sortWithinPartitions("ell", F.col("own").desc(), "hi").mapInArrow(search_into, TRIANGLES)
        rows = self.store().select("ell", "own", "hi", "hit", "lows").repartition("ell")
        return rows.sortWithinPartitions("ell", F.col("own").desc(), "hi").mapInArrow(search_lists, TRIANGLES)

    def sums(self) -> DataFrame:
        """(hi, triangles, mids, lows, products) of each load, added up there: a row for each list and load, and none for a triangle."""
        if self.role != "ml":
            raise ValueError("sums are of plans whose remote edge is (mid, lo)")
        rows = self.store().select("ell", "own", "hi", "hit", "lows").repartition("ell")
        return rows.sortWithinPartitions("ell", F.col("own").desc(), "hi").mapInArrow(search_sums, SUMS)

    def _lists(self) -> DataFrame:
        """The same by arrays: every hit takes its whole list along, so the shuffle is as large as the pairs of each list. For comparison."""
        own = self.seen().groupBy("ell", "hi").agg(F.collect_list("lo").alias("own")).where(F.size("own") > 1)
        lows = self.remote.groupBy("ell", F.col("hi").alias("mid")).agg(F.collect_list("lo").alias("lows"))
        hits = own.select("ell", "hi", F.explode("own").alias("mid"), "own")
        # The resident side is the build side: a load's share of it is what memory has to hold.
        return hits.join(lows.hint("shuffle_hash"), ["ell", "mid"]).select("hi", "mid", F.explode(F.array_intersect("own", "lows")).alias("lo"))

    def _join(self) -> DataFrame:
        seen = self.seen()
        x, y = {
            "ml": (seen.select("ell", "hi", F.col("lo").alias("mid")), seen.select("ell", "hi", "lo")),
            "hl": (seen.select("ell", "hi", F.col("lo").alias("mid")), seen.select("ell", F.col("hi").alias("mid"), "lo")),
            "hm": (seen.select("ell", "hi", "lo"), seen.select("ell", F.col("hi").alias("mid"), "lo")),
        }[self.role]
        driver = {"ml": "hi", "hl": "mid", "hm": "lo"}[self.role]
        wedges = x.join(y, ["ell", driver]).where("lo < mid AND mid < hi")
        a, b = {"ml": ("mid", "lo"), "hl": ("hi", "lo"), "hm": ("hi", "mid")}[self.role]
        far = self.remote.select("ell", F.col("hi").alias(a), F.col("lo").alias(b))
        return wedges.join(far.hint("shuffle_hash"), ["ell", a, b]).select("hi", "mid", "lo")


def table_of(resident: DataFrame, shipped: DataFrame) -> DataFrame:
    """A plan's table from resident and shipped arcs (ell, hi, lo, hit, local)."""
    cols = lambda own: [F.col("ell").cast("long").alias("ell"), F.lit(own).alias("own"), "hi", "lo", "hit", "local"]
    return packed(resident.select(*cols(True)).unionByName(shipped.select(*cols(False))))


def packed(arcs: DataFrame) -> DataFrame:
    return arcs.groupBy("ell", "own", "hi", "hit", "local").agg(F.array_sort(F.collect_list("lo")).alias("lows"))


# -- random colours ----------------------------------------------------------------------------------------------


def hashed_color(seed: int) -> Callable[[str, int], Column]:
    return lambda column, c: F.pmod(F.xxhash64(F.lit(seed), column), F.lit(c))


def side(p: int) -> int:
    return max(1, math.isqrt(p - 1) + 1)


def rand_grid(g, p: int | None = None, memory: int | None = None, color: Callable[[str, int], Column] = mixed_color) -> Plan:
    """c x c random colours; bucket (j, k) is resident, and every list's part in colours j and k is read with it."""
    p = p or g.p_of(memory)
    c = side(p)
    # Lists are cut by colour first, so that whole parts are copied to their loads.
    colored = g.arcs.select("hi", "lo", color("hi", c).cast("long").alias("i"), color("lo", c).cast("long").alias("a"))
    parts = colored.groupBy("hi", "i", "a").agg(F.array_sort(F.collect_list("lo")).alias("lows"))
    line = F.sequence(F.lit(0).cast("long"), F.lit(c - 1).cast("long"))
    # A part serves as hits in the loads (a, .) and as locals in the loads (., a); where both are one, it is read once.
    cells = F.array_distinct(F.concat(F.transform(line, lambda k: F.col("a") * WIDE + k), F.transform(line, lambda j: j * WIDE + F.col("a"))))
    hit, local = F.expr(f"ell DIV {WIDE} = a").alias("hit"), F.expr(f"ell % {WIDE} = a").alias("local")
    dealt = lambda df: df.withColumn("ell", F.explode(cells)).withColumn("own", F.col("ell") == F.col("i") * WIDE + F.col("a"))
    every = dealt(parts).select("ell", "own", "hi", hit, local, "lows")

    def counted() -> DataFrame:
        """All arcs of two colours go to the same loads: they are counted together, c^2 rows at most."""
        alike = dealt(colored.groupBy("i", "a").agg(F.count(F.lit(1)).alias("n"))).select("own", hit, "n")
        return alike.agg(F.sum(F.when(~F.col("own"), F.col("n"))).alias("io"), F.sum(F.when(F.col("hit"), F.col("n"))).alias("lookups"))

    return Plan("rand_grid", g, every, facts={"p": p, "c1": c, "c2": c}, counted=counted)


def rand_grid_chunked(g, p: int) -> DataFrame:
    """The same split searched by pairs of each list, colour triple by colour triple: (i, j, k, hi, mid, lo)."""
    c = side(p)
    a = g.arcs.select("hi", "lo", mixed_color("lo", c).alias("k"))
    pairs = a.select("hi", F.col("lo").alias("mid"), F.col("k").alias("j")).join(a, "hi").where("lo < mid")
    bucket = a.select(F.col("hi").alias("mid"), "lo", "k")
    return pairs.join(bucket.hint("shuffle_hash"), ["mid", "lo", "k"]).select(mixed_color("hi", c).alias("i"), "j", "k", "hi", "mid", "lo")


def chunked_cost(g, p: int) -> DataFrame:
    """One row: edges that rand_grid_chunked reads. A colour triple loads its remote bucket by chunks of m / p edges, and each chunk rescans
    the two other buckets; a triple with an empty bucket is left out. Buckets are c^2 rows, triples c^3."""
    c, memory = side(p), max(1, -(-g.m // p))
    sizes = g.arcs.groupBy(mixed_color("hi", c).alias("x"), mixed_color("lo", c).alias("y")).agg(F.count(F.lit(1)).alias("n"))
    hit = sizes.select(F.col("x").alias("i"), F.col("y").alias("j"), F.col("n").alias("hits"))
    far = sizes.select(F.col("x").alias("j"), F.col("y").alias("k"), F.col("n").alias("far"))
    local = sizes.select(F.col("x").alias("i"), F.col("y").alias("k"), F.col("n").alias("locals"))
    triples = hit.join(far, "j").join(local, ["i", "k"])
    io = F.expr(f"far + ((far + {memory - 1}) DIV {memory}) * (hits + locals)")
    return triples.agg(F.coalesce(F.sum(io), F.lit(0)).alias("io_total"))


def heavy_nodes(g, memory: int) -> DataFrame:
    """Nodes of degree over sqrt(memory * m): fewer than 2 sqrt(m / memory) of them, since degrees sum to 2m."""
    return g.nodes.where(F.col("deg") * F.col("deg") > memory * g.m).select("id", "deg")


def rand_grid_heavy(g, memory: int) -> DataFrame:
    """Triangles of heavy nodes apart, each at its highest heavy node; those of the others by the random grid."""
    heavy = F.broadcast(heavy_nodes(g, memory).select("id"))
    marks = g.arcs.join(heavy.withColumnRenamed("id", "hi").withColumn("x", F.lit(True)), "hi", "left").join(heavy.withColumnRenamed("id", "lo").withColumn("y", F.lit(True)), "lo", "left")
    light = marks.where("x IS NULL AND y IS NULL").select("hi", "lo")
    near = marks.where("x").select(F.col("hi").alias("h"), F.col("lo").alias("v")).unionByName(marks.where("y").select(F.col("lo").alias("h"), F.col("hi").alias("v")))
    # An arc closes a triangle with h if both its ends are near h; a heavy end above h owns the triangle instead.
    closed = near.select("h", F.col("v").alias("hi")).join(marks, "hi").join(near.select("h", F.col("v").alias("lo")), ["h", "lo"])
    own = closed.where("(x IS NULL OR hi < h) AND (y IS NULL OR lo < h)")
    three = F.array_sort(F.array("h", "hi", "lo"))
    found = own.select(three.alias("t")).select(F.col("t")[2].alias("hi"), F.col("t")[1].alias("mid"), F.col("t")[0].alias("lo"))

    class Light:
        spark, arcs, m = g.spark, light, g.m

    return found.unionByName(rand_grid(Light, p=g.p_of(memory)).triangles())


def _directed(g, memory: int) -> tuple[DataFrame, DataFrame, DataFrame, int]:
    c = max(1, math.isqrt(max(0, 5 * g.m // memory - 1)) + 1)
    e = g.arcs.select(F.col("hi").alias("u"), F.col("lo").alias("v"), mixed_color("hi", c).alias("x"), mixed_color("lo", c).alias("y"))
    up = (F.col("x") < F.col("y")) | ((F.col("x") == F.col("y")) & (F.col("u") < F.col("v")))
    pick = lambda a, b: F.when(up, F.col(a)).otherwise(F.col(b))
    d = e.select(pick("u", "v").alias("s"), pick("v", "u").alias("t"), F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"))
    one = lambda i, j, k: ((i * WIDE + j) * WIDE + k)
    # From the first colour to the second the third varies, and so on: about c cells hold an edge in each of its places.
    first = d.select(F.explode(F.transform(F.sequence(F.col("y"), F.lit(c - 1).cast("long")), lambda z: one(F.col("x"), F.col("y"), z))).alias("cell"), F.col("s").alias("a"), F.col("t").alias("b"))
    second = d.select(F.explode(F.transform(F.sequence(F.lit(0).cast("long"), F.col("x")), lambda z: one(z, F.col("x"), F.col("y")))).alias("cell"), F.col("s").alias("b"), F.col("t").alias("c"))
    third = d.select(F.explode(F.transform(F.sequence(F.col("x"), F.col("y")), lambda z: one(F.col("x"), z, F.col("y")))).alias("cell"), F.col("s").alias("a"), F.col("t").alias("c"))
    return first, second, third, c


def color_directed(g, memory: int) -> tuple[DataFrame, int]:
    """Undirected edges, directed by colours: (cell, hi, mid, lo), every triangle in the cell of its sorted colours; and c."""
    first, second, third, c = _directed(g, memory)
    t = first.join(second, ["cell", "b"]).join(third.hint("shuffle_hash"), ["cell", "a", "c"])
    three = t.select("cell", F.array_sort(F.array("a", "b", "c")).alias("t"))
    return three.select("cell", F.col("t")[2].alias("hi"), F.col("t")[1].alias("mid"), F.col("t")[0].alias("lo")), c


def directed_cost(g, memory: int) -> DataFrame:
    """One row: edges that color_directed brings into its cells; an edge in two places of a cell is read once."""
    first, second, third, _ = _directed(g, memory)
    ends = lambda df, x, y: df.select("cell", F.col(x).alias("s"), F.col(y).alias("t"))
    every = ends(first, "a", "b").unionByName(ends(second, "b", "c")).unionByName(ends(third, "a", "c")).distinct()
    return every.agg(F.count(F.lit(1)).alias("io_total"))


def chunk_scan(g, p: int) -> DataFrame:
    """Arcs in (hi, lo) order cut into p chunks; each closes pairs of the whole graph's lists: (ell, hi, mid, lo)."""
    size = max(1, -(-g.m // p))
    lists = ranges.before(g.arcs.groupBy(F.col("hi").alias("id")).agg(F.count(F.lit(1)).alias("w")), [])
    ranked = g.placed.join(lists.select(F.col("id").alias("hi"), "before"), "hi")
    chunk = ranked.select(F.expr(f"(before + pos - 1) DIV {size}").alias("ell"), F.col("hi").alias("mid"), "lo")
    pairs = g.arcs.select("hi", F.col("lo").alias("mid")).join(g.arcs, "hi").where("lo < mid")
    return pairs.join(chunk.hint("shuffle_hash"), ["mid", "lo"]).select("ell", "hi", "mid", "lo")


# -- sequential ranges -------------------------------------------------------------------------------------------


def _memory_check(memory: int | None, needed: int, what: str) -> None:
    if memory is not None and needed > memory:
        raise ValueError(f"{what} needs {needed} edges of memory at least; there are {memory}")


def range1d(g, remote: str = "ml", side_: str = "source", p: int | None = None, memory: int | None = None) -> Plan:
    """The one-dimensional family: which edge is resident, and which of its ends is cut into ranges.

    The driver node x keeps two lists, ``up`` (arcs into x) and ``down`` (arcs out of x), as its role needs. Shipped is what a
    load doesn't already hold.
    """
    p = p or g.p_of(memory)
    if memory is not None:
        worst = g.degrees.agg(F.max("ind" if side_ == "dest" else "od")).first()[0] or 0
        _memory_check(memory, worst, f"{remote} by {side_}")
    bounds = ranges.by_in(g, p) if side_ == "dest" else ranges.by_out(g, p)
    if remote == "hm":
        lows = [r["lo_id"] for r in bounds.orderBy("k").collect()]  # at most p rows
        probes = g.into.agg(F.coalesce(F.sum(F.size("nbrs") - 1), F.lit(0)).alias("lookups"))
        return Plan(f"range1d_hm_{side_}", g, g.into.mapInArrow(_cut_into(lows, side_), SEEN_INTO), role="hm", facts={"p": p}, bounds=bounds, probes=probes)
    end = "lo" if side_ == "dest" else "hi"
    cell = lambda df, column, out: ranges.assign(df, bounds, column, out, g.n)
    a, no = g.arcs, F.lit(False)
    home = cell(a, end, "ell").select("ell", "hi", "lo", no.alias("hit"), no.alias("local"))
    probes = None
    if remote == "ml":
        dest = cell(a, "lo", "c")
        if side_ == "dest":
            first = F.min("lo").over(Window.partitionBy("hi", "c"))
            home = dest.select(F.col("c").alias("ell"), "hi", "lo", (F.col("lo") > first).alias("hit"), F.lit(True).alias("local"))
            last = dest.groupBy("hi", "c").agg(F.max("lo").alias("last"))
            shipped = last.join(a, "hi").where("lo > last").select(F.col("c").alias("ell"), "hi", "lo", F.lit(True).alias("hit"), no.alias("local"))
        else:
            least = a.groupBy("hi").agg(F.min("lo").alias("least"))
            lists = cell(dest.join(least, "hi"), "hi", "own")
            home = lists.select(F.col("own").alias("ell"), "hi", "lo", ((F.col("c") == F.col("own")) & (F.col("lo") > F.col("least"))).alias("hit"), F.lit(True).alias("local"))
            need = lists.where("c <> own").groupBy("hi", F.col("c").alias("ell")).agg(F.max("lo").alias("last"), F.min("least").alias("least")).where("last > least")
            shipped = need.join(dest, "hi").where("lo <= last").select("ell", "hi", "lo", ((F.col("c") == F.col("ell")) & (F.col("lo") > F.col("least"))).alias("hit"), F.lit(True).alias("local"))
    else:
        x = a.select(F.col("hi").alias("x"), F.col("lo"))  # out of x
        up = a.select(F.col("lo").alias("x"), F.col("hi"))  # into x
        if side_ == "dest":
            need = cell(cell(x, "lo", "c").select("x", "c").distinct(), "x", "own").where("c <> own")
            shipped = need.join(up, "x").select(F.col("c").alias("ell"), "hi", F.col("x").alias("lo"))
        else:
            need = cell(cell(up, "hi", "c").select("x", "c").distinct(), "x", "own").where("c <> own")
            shipped = need.join(x, "x").select(F.col("c").alias("ell"), F.col("x").alias("hi"), "lo")
        probes = a.join(x.select("x").distinct(), a["lo"] == F.col("x"), "left_semi").agg(F.count(F.lit(1)).alias("lookups"))
        shipped = shipped.select("ell", "hi", "lo", no.alias("hit"), no.alias("local"))
    return Plan(f"range1d_{remote}_{side_}", g, table_of(home, shipped), role=remote, facts={"p": p}, bounds=bounds, probes=probes)


def _cut_into(starts: list[int], side_: str, steps: int = 1_000_000) -> Callable:
    """In-lists cut by the colour of their ends (``source``) or their node's (``dest``), all lists of a batch together, without joins.

    By sources a load has the ends of its own colour, and gets all below the least of them. By destinations the node's load has the whole list, and another
    gets all from the least end of its own colour on, if that isn't the last.
    """
    lows = np.array(starts, dtype=np.int64)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("nbrs")
            count, node, up = np.diff(lists.offsets.to_numpy()).astype(np.int64), batch.column("lo").to_numpy(), lists.flatten().to_numpy()
            if not len(up):
                continue
            stop = np.cumsum(count)
            row, k = np.repeat(np.arange(len(count)), count), np.searchsorted(lows, up, side="right")
            first = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (k[1:] != k[:-1]))))
            last, at = np.append(first[1:], len(up)), row[first]
            begin, end, k = (stop - count)[at], stop[at], k[first]
            if side_ == "source":
                sent = first > begin
                yield from pieces(node, up, k, at, first, last, True)
                yield from pieces(node, up, k[sent], at[sent], begin[sent], first[sent], False)
            else:
                home = np.searchsorted(lows, node, side="right")
                sent = (k != home[at]) & (first < end - 1)
                yield from pieces(node, up, home, np.arange(len(node)), stop - count, stop, True)
                yield from pieces(node, up, k[sent], at[sent], first[sent], end[sent], False)

    def pieces(node: np.ndarray, up: np.ndarray, ell: np.ndarray, at: np.ndarray, begin: np.ndarray, end: np.ndarray, own: bool) -> Iterator[pa.RecordBatch]:
        size = end - begin
        for some in np.split(np.arange(len(ell)), np.flatnonzero(np.diff(np.cumsum(size) // steps)) + 1):
            if not len(some):
                continue
            highs = up[np.repeat(begin[some], size[some]) + _inside(size[some])]
            ends = pa.array(np.append(0, np.cumsum(size[some])).astype(np.int32))
            flag = lambda x: pa.array(np.full(len(some), x))  # noqa: B023, E731
            columns = pa.array(ell[some].astype(np.int64)), flag(own), pa.array(node[at[some]]), flag(False), flag(False), pa.ListArray.from_arrays(ends, pa.array(highs))
            yield pa.RecordBatch.from_arrays([*columns], names=["ell", "own", "lo", "hit", "local", "highs"])

    return rows


def dest_range(g, p: int | None = None, memory: int | None = None) -> Plan:
    """Ranges of destinations alone; range1d(g, "ml", "dest") by array cuts instead of joins."""
    p = _range_loads(g, p, memory, "ind", "ranges of destinations")
    bounds = ranges.by_in(g, p)
    lows = [r["lo_id"] for r in bounds.orderBy("k").collect()]  # at most p rows
    cutter = Cutter(lows, [(k + 1, 1) for k in range(len(lows))], g.n, one="k")
    return Plan("dest_range", g, g.adj.mapInArrow(cutter.rows, SEEN), facts={"p": p}, bounds=bounds, counted=lambda: cutter.counted(g))


def source_range(g, p: int | None = None, memory: int | None = None) -> Plan:
    """Ranges of sources alone; range1d(g, "ml", "source") by array cuts instead of joins."""
    p = _range_loads(g, p, memory, "od", "ranges of sources")
    bounds = ranges.by_out(g, p)
    cutter = Cutter([1], [(1, r["lo_id"]) for r in bounds.orderBy("k").collect()], g.n, one="j")
    return Plan("source_range", g, g.adj.mapInArrow(cutter.rows, SEEN), facts={"p": p}, bounds=bounds, counted=lambda: cutter.counted(g))


def _range_loads(g, p: int | None, memory: int | None, degree: str, what: str) -> int:
    if memory is not None:
        _memory_check(memory, g.degrees.agg(F.max(degree)).first()[0] or 0, what)
    return p or g.p_of(memory)


# -- the sequential grid -----------------------------------------------------------------------------------------


def primary_colors(p: int, c1: int | str) -> int:
    return {"one": 1, "all": p, "sqrt": max(1, math.isqrt(p))}[c1] if isinstance(c1, str) else max(1, min(p, c1))


def grid_bounds(g, p: int, c1: int | str = "sqrt") -> tuple[DataFrame, DataFrame, int, int]:
    """Primary bounds over destinations, secondary bounds over sources within each, and how many of both.

    Where hubs swallow colours, as many primary ones are used as there are, and more secondary ones.
    """
    primary = ranges.by_in(g, primary_colors(p, c1))
    rows = primary.orderBy("k").collect()  # at most p rows
    primary = g.spark.createDataFrame(rows, primary.schema)
    c1_eff = max(1, len(rows))
    c2 = -(-p // c1_eff)
    clipped = g.adj.mapInArrow(_clipped([r["lo_id"] for r in rows]), "k int, id long, w long")
    totals = clipped.groupBy("k").agg(F.sum("w").alias("whole"))
    # The rule calls its own colour k, which is the secondary one here.
    fixed = ranges.cut(clipped, totals, c2, group=["k"], out="j")
    return primary, g.spark.createDataFrame(fixed.collect(), fixed.schema), c1_eff, c2


def _clipped(starts: list[int]) -> Callable:
    """From lists to (k, id, w): how many arcs of a list end in each primary colour that it has."""
    lows = np.array(starts, dtype=np.int64)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column("nbrs")
            count = np.diff(lists.offsets.to_numpy())
            row, k = np.repeat(np.arange(len(count)), count), np.searchsorted(lows, lists.flatten().to_numpy(), side="right")
            first = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (k[1:] != k[:-1])))) if len(k) else np.zeros(0, np.int64)
            columns = pa.array(k[first].astype(np.int32)), pa.array(batch.column("hi").to_numpy()[row[first]]), pa.array(np.diff(np.append(first, len(k))))
            yield pa.RecordBatch.from_arrays([*columns], names=["k", "id", "w"])

    return rows


class Cutter:
    """Cuts sorted lists by a grid's bounds (as many numbers as there are loads), all lists of a batch together.

    The part of a list in a primary colour k holds its locals there; list elements above the least local are hits, each in the load of its own
    secondary colour j. A load gets a list's hits, and its locals up to the largest hit unless they are resident. ``one`` names the colour that counts
    the loads where the other has one value only.
    """

    def __init__(self, primary: list[int], secondary: list[tuple[int, int]], n: int, prune: bool = True, reuse: bool = True, one: str = "") -> None:
        self.primary, self.wide, self.prune, self.reuse, self.one = np.array(primary, dtype=np.int64), n + 2, prune, reuse, one
        pairs = sorted(secondary)
        k = np.array([x for x, _ in pairs], dtype=np.int64)
        self.keys = k * self.wide + np.array([x for _, x in pairs], dtype=np.int64)
        self.first = np.searchsorted(k, np.arange(len(primary) + 2))

    def j(self, ids: np.ndarray, k: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.keys, k * self.wide + ids, side="right") - self.first[k]

    def cut(self, hi: np.ndarray, count: np.ndarray, lo: np.ndarray, steps: int = 1_000_000) -> Iterator[tuple[np.ndarray, ...]]:
        """(ell, own, hi, lo, hit, local) of all arcs that loads see of these lists, some lists at a time."""
        ends = np.cumsum(count)
        k = np.searchsorted(self.primary, lo, side="right")
        row = np.repeat(np.arange(len(hi)), count)
        fresh = np.concatenate(([True], (row[1:] != row[:-1]) | (k[1:] != k[:-1]))) if len(lo) else np.zeros(0, bool)
        start = np.flatnonzero(fresh)
        stop = np.append(start[1:], len(lo))
        k, at = k[start], row[start]
        own = self.j(hi[at], k)
        whole = ends[at] - start  # the part's first arc and all above it
        for part in np.split(np.arange(len(start)), np.flatnonzero(np.diff(np.cumsum(whole) // steps)) + 1):
            if not len(part):
                continue
            n = whole[part]
            inside = _inside(n)
            g = np.repeat(part, n)
            v = np.repeat(start[part], n) + inside
            j = self.j(lo[v], k[g])
            here, local, hit = own[g] == j, v < stop[g], inside > 0
            # Resident arcs: the part itself, each a hit if it is one in its own load.
            home = np.flatnonzero(local)
            yield self._rows(k[g[home]], own[g[home]], True, hi[at[g[home]]], lo[v[home]], hit[home] & here[home], True)
            sent = np.flatnonzero(hit & ~(here & local) if self.reuse else hit)
            yield self._rows(k[g[sent]], j[sent], False, hi[at[g[sent]]], lo[v[sent]], True, local[sent])
            # Locals for each load that a part has hits in: those that aren't themselves hits there.
            hits = np.flatnonzero(hit)
            if not len(hits):
                continue
            last = np.flatnonzero(np.concatenate(((g[hits][1:] != g[hits][:-1]) | (j[hits][1:] != j[hits][:-1]), [True])))
            run_g, run_j, run_top = g[hits[last]], j[hits[last]], v[hits[last]]
            away = (run_j != own[run_g]) if self.reuse else np.ones(len(run_g), dtype=bool)
            run_g, run_j, run_top = run_g[away], run_j[away], run_top[away]
            top = np.minimum(stop[run_g], run_top + 1) if self.prune else stop[run_g]
            m = top - start[run_g]
            for some in np.split(np.arange(len(m)), np.flatnonzero(np.diff(np.cumsum(m) // steps)) + 1):
                inner = _inside(m[some])
                rg, rj = np.repeat(run_g[some], m[some]), np.repeat(run_j[some], m[some])
                w = start[rg] + inner
                mine = (inner == 0) | (self.j(lo[w], k[rg]) != rj)
                yield self._rows(k[rg[mine]], rj[mine], False, hi[at[rg[mine]]], lo[w[mine]], False, True)

    def _rows(self, k: np.ndarray, j: np.ndarray, own: bool, hi: np.ndarray, lo: np.ndarray, hit, local) -> tuple[np.ndarray, ...]:
        flag = lambda x: np.full(len(hi), x) if isinstance(x, bool) else x
        return {"k": k, "j": j}.get(self.one, k * WIDE + j), flag(own), hi, lo, flag(hit), flag(local)

    def packed(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return self.rows(batches, packed=True)

    def rows(self, batches: Iterator[pa.RecordBatch], packed: bool = False) -> Iterator[pa.RecordBatch]:
        """Arcs that stand together (one list, one load) and are alike, as one row; ``packed``, with the gaps of its ends."""
        for cols in self._cuts(batches):
            for hit in (False, True):
                for local in (False, True):
                    some = np.flatnonzero((cols[4] == hit) & (cols[5] == local))
                    if not len(some):
                        continue
                    ell, own, hi, lo = (c[some] for c in cols[:4])
                    first = np.flatnonzero(np.concatenate(([True], (ell[1:] != ell[:-1]) | (hi[1:] != hi[:-1]))))
                    lo = gaps(lo, first).astype(np.int32 if self.wide < 1 << 31 else np.int64) if packed else lo
                    lists = pa.ListArray.from_arrays(pa.array(np.append(first, len(lo)), pa.int32()), pa.array(lo))
                    flags = [pa.array(np.full(len(first), x)) for x in (hit, local)]
                    yield pa.RecordBatch.from_arrays([pa.array(ell[first]), pa.array(own[first]), pa.array(hi[first]), *flags, lists], names=["ell", "own", "hi", "hit", "local", "lows"])

    def counted(self, g) -> DataFrame:
        return g.adj.mapInArrow(self.counts, "io long, lookups long").agg(F.sum("io").alias("io"), F.sum("lookups").alias("lookups"))

    def counts(self, batches: Iterator[pa.RecordBatch], steps: int = 1_000_000) -> Iterator[pa.RecordBatch]:
        """One row: arcs shipped, and hits, as cut() gives them, without making them: hits of one part in one load stand together in its list."""
        io = lookups = 0
        for batch in batches:
            lists = batch.column("nbrs")
            hi, offsets, lo = batch.column("hi").to_numpy(), lists.offsets.to_numpy().astype(np.int64), lists.flatten().to_numpy()
            offsets = offsets - offsets[:1]
            cuts = [0, *(np.flatnonzero(np.diff(offsets[1:] // steps)) + 1).tolist(), len(hi)]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if b > a:
                    x, y = self._count(hi[a:b], np.diff(offsets[a : b + 1]), lo[offsets[a] : offsets[b]])
                    io, lookups = io + x, lookups + y
        yield pa.RecordBatch.from_arrays([pa.array([io]), pa.array([lookups])], names=["io", "lookups"])

    def _count(self, hi: np.ndarray, count: np.ndarray, lo: np.ndarray) -> tuple[int, int]:
        if not len(lo):
            return 0, 0
        ends, row = np.cumsum(count), np.repeat(np.arange(len(hi)), count)
        k = np.searchsorted(self.primary, lo, side="right")
        start = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (k[1:] != k[:-1]))))
        stop, k, at = np.append(start[1:], len(lo)), k[start], row[start]
        own, whole, colors = self.j(hi[at], k), ends[at] - start, self.first[k + 1] - self.first[k]
        # Hits of a part by their load: between its bounds where these are fewer than the arcs, else arc by arc.
        many = np.flatnonzero(whole > colors)
        g, j = np.repeat(many, colors[many]), _inside(colors[many]) + 1
        begin = np.searchsorted(row * self.wide + lo, at[g] * self.wide + self.keys[self.first[k[g]] + j - 1] - k[g] * self.wide)
        end = np.where(j == colors[g], ends[at[g]], np.append(begin[1:], 0))
        begin = np.maximum(begin, start[g] + 1)
        runs = [(g, j, begin, end)]
        few = np.flatnonzero((whole <= colors) & (whole > 1))
        g = np.repeat(few, whole[few] - 1)
        v = start[g] + 1 + _inside(whole[few] - 1)
        j = self.j(lo[v], k[g])
        fresh = np.concatenate(([True], (g[1:] != g[:-1]) | (j[1:] != j[:-1]))) if len(g) else np.zeros(0, bool)
        runs.append((g[fresh], j[fresh], v[fresh], v[np.append(fresh[1:], True)[: len(v)]] + 1))
        g, j, begin, end = (np.concatenate(x) for x in zip(*runs, strict=True))
        g, j, begin, end = (x[end > begin] for x in (g, j, begin, end))
        home = j == own[g]
        kept = int(np.maximum(0, np.minimum(end, stop[g]) - begin)[home].sum())  # hits that are resident where they serve
        hits = int((end - begin).sum())
        away = ~home if self.reuse else np.ones(len(g), bool)
        g, begin, end = g[away], begin[away], end[away]
        top = np.minimum(stop[g], end) if self.prune else stop[g]
        locals_ = int((top - start[g] - np.maximum(0, np.minimum(end, top) - begin)).sum())
        return (hits - kept if self.reuse else hits) + locals_, hits if self.reuse else hits + kept

    def _cuts(self, batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, ...]]:
        for batch in batches:
            lists = batch.column("nbrs")
            yield from self.cut(batch.column("hi").to_numpy(), np.diff(lists.offsets.to_numpy()).astype(np.int64), lists.flatten().to_numpy())


def _cutter(g, primary: DataFrame, secondary: DataFrame, prune: bool = True, reuse: bool = True) -> Cutter:
    lows = [r["lo_id"] for r in primary.orderBy("k").collect()]
    return Cutter(lows, [(r["k"], r["lo_id"]) for r in secondary.collect()], g.n, prune, reuse)


def price(g, p: int, candidates: list[int]) -> dict[int, dict]:
    """For each number of primary colours: its bounds, and the I/O and lookups that the grid has, counted list by list and not written.

    A graph keeps what has been counted: it is a row of two numbers, and bounds, for each."""

    def one(c1: int) -> dict:
        primary, secondary, c1_eff, c2 = grid_bounds(g, p, c1)
        cutter = _cutter(g, primary, secondary)
        r = cutter.counted(g).first()
        return {"bounds": (primary, secondary, c1_eff, c2), "io": r["io"] or 0, "lookups": r["lookups"] or 0}

    missing = [c for c in candidates if (p, c) not in g.priced]
    if missing:
        _ = g.adj, g.in_sums, g.n  # written before several ask for them at once
        with ThreadPoolExecutor(4) as pool:
            g.priced.update({(p, c): r for c, r in zip(missing, pool.map(one, missing), strict=True)})
    return {c: g.priced[p, c] for c in candidates}


def best_c1(g, p: int, objective: str = "io", speeds: dict | None = None) -> tuple[int, dict]:
    """The number of primary colours of least I/O (one, the root, or all: no other can be least but in odd cases), or of least time
    (powers of two up to p), by counting; and what was counted for it. Ties go to fewer colours."""
    from ..plans import models

    if objective == "io":
        priced = price(g, p, sorted({1, max(1, math.isqrt(p)), p}))
        key = lambda c: (priced[c]["io"], c)
    else:
        from .search import rho

        priced, s = price(g, p, models.powers(p)), speeds or models.SPEEDS
        compared = rho(g).first()["rho"] or 0
        key = lambda c: (max(priced[c]["io"] / s["disk"], compared / s["intersect"] + priced[c]["lookups"] / s["hash"]), c)
    best = min(priced, key=key)
    return best, priced[best]


def seq_grid(g, p: int | None = None, memory: int | None = None, c1: int | str = "sqrt", prune_locals: bool = True, reuse_resident: bool = True, speeds: dict | None = None) -> Plan:
    """c1 ranges of destinations, within each c2 ranges of sources. A load (k, j) gets, of each list, the hits in its
    sources and the locals in its destinations up to the largest hit; locals that are resident aren't sent again.

    c1: a number, ``one``, ``all``, ``sqrt``, or ``auto-io`` and ``auto-time``, which count the costs of several.
    """
    p = p or g.p_of(memory)
    if c1 in ("auto-io", "auto-time"):
        _, found = best_c1(g, p, c1[5:], speeds)
        primary, secondary, c1_eff, c2 = found["bounds"]
    else:
        primary, secondary, c1_eff, c2 = grid_bounds(g, p, c1)
    if memory is not None:
        single = ranges.assign(g.arcs, primary, "lo", "k", g.n).groupBy("k", "hi").count().agg(F.max("count")).first()[0] or 0
        _memory_check(memory, single, "seq_grid")
    cutter = _cutter(g, primary, secondary, prune_locals, reuse_resident)
    facts = {"p": p, "c1": c1_eff, "c2": c2} | ({} if reuse_resident else {"again": 1})
    return Plan("seq_grid", g, g.adj.mapInArrow(cutter.rows, SEEN), facts=facts, bounds=secondary, counted=lambda: cutter.counted(g))


def cut_lists(g, p: int) -> DataFrame:
    """The table of seq_grid() with gaps for lows, for a search that reads it once."""
    primary, secondary, _, _ = grid_bounds(g, p)
    return g.adj.mapInArrow(_cutter(g, primary, secondary).packed, SEEN.replace("lows array<long>", f"lows array<{'int' if g.n + 2 < 1 << 31 else 'long'}>"))


def source_first_grid(g, p: int, c1: int | str = "sqrt") -> Plan:
    """The grid the other way round: c1 ranges of sources first, and within each ranges of destinations. It saves no I/O over seq_grid
    and can't take fewer sources' ranges where hubs swallow them; for comparison."""
    primary = ranges.by_out(g, primary_colors(p, c1))
    primary = g.spark.createDataFrame(primary.orderBy("k").collect(), primary.schema)  # at most p rows
    c1_eff = max(1, primary.count())
    c2 = -(-p // c1_eff)
    held = ranges.assign(g.arcs, primary, "hi", "k", g.n)
    weights = held.groupBy("k", F.col("lo").alias("id")).agg(F.count(F.lit(1)).alias("w"))
    secondary = ranges.cut(weights, weights.groupBy("k").agg(F.sum("w").alias("whole")), c2, group=["k"], out="j")
    secondary = g.spark.createDataFrame(secondary.collect(), secondary.schema)
    second = lambda df, column, out: ranges.assign(df, secondary, column, out, g.n, group=["k"], key="j")
    ell = (F.col("k") * WIDE + F.col("j")).cast("long").alias("ell")
    hits = ranges.assign(g.arcs, primary, "lo", "k", g.n)  # an arc is a hit where its end is a source
    tops = hits.groupBy("hi", "k").agg(F.max("lo").alias("top"))
    locals_ = second(tops.join(g.arcs, "hi").where("lo < top"), "lo", "j")
    least = locals_.groupBy("hi", "k", "j").agg(F.min("lo").alias("least"))
    used = least.join(hits, ["hi", "k"]).where("lo > least").select("hi", "k", "j", "lo", F.lit(True).alias("hit"), F.lit(False).alias("local"))
    both = used.unionByName(locals_.select("hi", "k", "j", "lo", F.lit(False).alias("hit"), F.lit(True).alias("local")))
    seen = both.groupBy("hi", "k", "j", "lo").agg(F.max("hit").alias("hit"), F.max("local").alias("local"))
    resident = second(held, "lo", "j").select(ell, "hi", "lo", F.lit(True).alias("own"))
    joined = seen.select(ell, "hi", "lo", "hit", "local").join(resident, ["ell", "hi", "lo"], "full_outer")
    flag = lambda c: F.coalesce(c, F.lit(False)).alias(c)
    return Plan("source_first_grid", g, packed(joined.select("ell", flag("own"), "hi", "lo", flag("hit"), flag("local"))), facts={"p": p, "c1": c1_eff, "c2": c2}, bounds=secondary)


# -- any cover ---------------------------------------------------------------------------------------------------


@dataclass
class Cover:
    """Any disjoint cover of the id pairs, given as a column expression of (hi, lo)."""

    g: object
    ell: Callable[[Column, Column], Column]

    def remote(self) -> DataFrame:
        return self.g.arcs.select(self.ell(F.col("hi"), F.col("lo")).cast("long").alias("ell"), "hi", "lo")

    def companion(self) -> DataFrame:
        """(ell, hi, mid, locals, edges): locals of the hit in the load; edges shipped, as those resident aren't."""
        a = self.g.adj
        pairs = a.select("hi", F.explode("nbrs").alias("mid"), "nbrs").select("hi", "mid", F.explode(F.filter("nbrs", lambda w: w < F.col("mid"))).alias("lo"))
        own = pairs.select(self.ell(F.col("mid"), F.col("lo")).cast("long").alias("ell"), "hi", "mid", "lo")
        here = own.withColumn("hit_in", self.ell(F.col("hi"), F.col("mid")) == F.col("ell")).withColumn("low_in", self.ell(F.col("hi"), F.col("lo")) == F.col("ell"))
        return here.groupBy("ell", "hi", "mid").agg(
            F.collect_list("lo").alias("locals"), (F.when(F.first("hit_in"), 0).otherwise(1) + F.sum(F.when(F.col("low_in"), 0).otherwise(1))).cast("long").alias("edges")
        )

    def triangles(self) -> DataFrame:
        lows = self.remote().groupBy("ell", F.col("hi").alias("mid")).agg(F.collect_list("lo").alias("lows"))
        return self.companion().join(lows.hint("shuffle_hash"), ["ell", "mid"]).select("hi", "mid", F.explode(F.array_intersect("locals", "lows")).alias("lo"))

    def admissible(self) -> DataFrame:
        """Loads: their number, least, most, and the largest by the mean in per mille."""
        return ranges.balance(self.remote().groupBy("ell").agg(F.count(F.lit(1)).alias("load")))


def range_color(lows: list[int]) -> Callable[[Column], Column]:
    """The number of range starts at or below an id; for a bounded list of starts."""
    starts = F.array(*(F.lit(x).cast("long") for x in lows))
    return lambda c: F.size(F.filter(starts, lambda s: s <= c))


def covers(g, p: int) -> dict[str, Cover]:
    """Presets: a sequential c x c grid, a random c x c product, one column, one row, and a cover that is no product."""
    c = side(p)
    even = [1 + k * g.n // c for k in range(c)]
    grid, line = range_color(even), range_color([1 + k * g.n // p for k in range(p)])
    return {
        "grid": Cover(g, lambda h, w: grid(h) * 1000 + grid(w)),
        "random": Cover(g, lambda h, w: mixed_color(h, c) * 1000 + mixed_color(w, c)),
        "onecol": Cover(g, lambda h, w: line(h)),
        "onerow": Cover(g, lambda h, w: line(w)),
        "custom": Cover(g, lambda h, w: F.pmod(h * 7 + w * 3, F.lit(p))),
    }


def lattice_example(spark) -> DataFrame:
    """Three loads over the pairs of five ids, sources {2, 5} in the third: the pairs and their load."""
    ids = spark.range(1, 6).select("id")
    pairs = ids.where("id > 1").select(F.col("id").alias("hi"), F.explode(F.sequence(F.lit(1).cast("long"), F.col("id") - 1)).alias("lo"))
    return pairs.select("hi", "lo", F.when(F.col("hi").isin(2, 5), 3).when(F.col("lo") == 1, 1).otherwise(2).alias("ell"))

