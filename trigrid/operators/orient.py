"""From pairs to the oriented graph: simple edges, degrees, ids by a node order, arcs from high to low id, lists."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..io import materialize
from . import ranges


def simplify(pairs: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Undirected simple edges a < b: no loops, nulls, duplicates or reversed pairs."""
    x, y = F.col(a), F.col(b)
    return pairs.where(x.isNotNull() & y.isNotNull() & (x != y)).select(F.least(x, y).alias("a"), F.greatest(x, y).alias("b")).distinct()


def degrees(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("a", "b")).alias("key")).groupBy("key").agg(F.count(F.lit(1)).alias("deg"))


def orders(order: str) -> list[Column]:
    return {
        "desc": [F.col("deg").desc(), F.col("key").asc()], "asc": [F.col("deg").asc(), F.col("key").asc()],
        "key": [F.col("key").asc()], "hash": [F.xxhash64("key").asc(), F.col("key").asc()],
    }[order]


def relabel(edges: DataFrame, order: str = "desc") -> DataFrame:
    """(key, deg, id): ids 1..n in the order asked for.

    Range partitions are numbered locally and shifted by the sizes of those before: no window over all nodes. What
    the driver sees is one number for each partition. The result is written, as a range exchange run again might cut elsewhere.
    """
    return place(degrees(edges), order)


def place(degree: DataFrame, order: str = "desc") -> DataFrame:
    """relabel() of (key, deg)."""
    spark = degree.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    by = orders(order)
    placed = degree.repartitionByRange(parts, *by).sortWithinPartitions(*by).withColumn("_at", F.monotonically_increasing_id())
    placed = materialize(placed, "nodes")
    low = F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    part = F.shiftright("_at", 33).cast("int")
    sizes = {r["p"]: r["n"] for r in placed.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()}
    before, total = [0] * (max(sizes, default=0) + 1), 0
    for p in sorted(sizes):
        before[p] = total
        total += sizes[p]
    shift = F.get(F.array(*(F.lit(x).cast("long") for x in before)), part)
    return placed.select("key", "deg", (shift + low + 1).alias("id"))


def orient(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    x = nodes.select(F.col("key").alias("a"), F.col("id").alias("i"))
    y = nodes.select(F.col("key").alias("b"), F.col("id").alias("j"))
    return edges.join(x, "a").join(y, "b").select(F.greatest("i", "j").alias("hi"), F.least("i", "j").alias("lo"))


def in_out(arcs: DataFrame) -> DataFrame:
    """(id, od, ind) of every node that has an arc."""
    out = arcs.groupBy(F.col("hi").alias("id")).agg(F.count(F.lit(1)).alias("od"))
    into = arcs.groupBy(F.col("lo").alias("id")).agg(F.count(F.lit(1)).alias("ind"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return out.join(into, "id", "full_outer").select("id", zero("od"), zero("ind"))


def adjacency(arcs: DataFrame) -> DataFrame:
    """Sorted out-lists. Under descending degrees a list has at most sqrt(2m) ids."""
    return arcs.groupBy("hi").agg(F.array_sort(F.collect_list("lo")).alias("nbrs"))


class Graph:
    """The oriented graph of some pairs. Edges, nodes, arcs and lists are each made and written once, when first asked for, since ids must not change."""

    def __init__(self, pairs: DataFrame, order: str = "desc") -> None:
        self.spark = pairs.sparkSession
        self.pairs, self.order = pairs, order
        self._kept: dict[str, DataFrame] = {}
        self._size: tuple[int, int] | None = None
        self._sums: dict[str, DataFrame] = {}
        self.priced: dict[tuple[int, int], dict] = {}  # the grid's costs counted so far, by loads and primary colours

    @classmethod
    def of(cls, arcs: DataFrame) -> Graph:
        """A graph of given arcs, without edges and nodes."""
        g = cls(arcs)
        g._kept["arcs"] = arcs
        return g

    def _once(self, name: str, make: Callable[[], DataFrame]) -> DataFrame:
        if name not in self._kept:
            self._kept[name] = make()
        return self._kept[name]

    @property
    def edges(self) -> DataFrame:
        return self._once("edges", lambda: materialize(simplify(self.pairs), "edges"))

    @property
    def nodes(self) -> DataFrame:
        return self._once("nodes", lambda: relabel(self.edges, self.order))

    @property
    def arcs(self) -> DataFrame:
        return self._once("arcs", lambda: materialize(orient(self.edges, self.nodes), "arcs"))

    @property
    def size(self) -> tuple[int, int]:
        """n and m."""
        if self._size is None:
            r = self.adj.agg(F.max("hi").alias("n"), F.sum(F.size("nbrs")).alias("m")).first()
            self._size = (r["n"] or 0, r["m"] or 0)
        return self._size

    @property
    def n(self) -> int:
        return self.size[0]

    @property
    def m(self) -> int:
        return self.size[1]

    @property
    def adj(self) -> DataFrame:
        """Sorted lists, grouped and written once."""
        return self._once("lists", lambda: materialize(adjacency(self.arcs), "lists"))

    @property
    def into(self) -> DataFrame:
        """Sorted in-lists (lo, nbrs), grouped and written once."""
        lists = lambda: self.arcs.groupBy("lo").agg(F.array_sort(F.collect_list("hi")).alias("nbrs"))
        return self._once("into", lambda: materialize(lists(), "into"))

    def cliques(self) -> tuple[DataFrame | None, Graph | None]:
        """Sums of the triangles that need no search, and the graph of all others; a graph of groups knows some."""
        return None, self

    def _prefixed(self, end: str) -> DataFrame:
        if end not in self._sums:
            self._sums[end] = materialize(ranges.prefixed(self.arcs, end, self.m), f"sums-{end}")
        return self._sums[end]

    @property
    def in_sums(self) -> DataFrame:
        """In-degrees with the sums of those before, written once: every number of colours cuts the same sums."""
        return self._prefixed("lo")

    @property
    def out_sums(self) -> DataFrame:
        return self._prefixed("hi")

    @property
    def degrees(self) -> DataFrame:
        return in_out(self.arcs)

    @property
    def placed(self) -> DataFrame:
        """Arcs with pos (1.. in the sorted list of hi) and od."""
        return self.adj.select("hi", F.size("nbrs").cast("long").alias("od"), F.posexplode("nbrs").alias("pos", "lo")).select("hi", "lo", (F.col("pos") + 1).cast("long").alias("pos"), "od")

    def p_of(self, memory: int) -> int:
        return max(1, -(-self.m // memory))


def profile(g: Graph, triangles: DataFrame | None = None) -> DataFrame:
    """One row: n, m, bytes at four for each arc, mean degree, largest od and ind, triangles."""
    from .search import sums

    d = g.degrees.agg(F.max("od").alias("max_od"), F.max("ind").alias("max_ind"))
    t = sums(g).agg(F.coalesce(F.sum("triangles"), F.lit(0)).alias("triangles")) if triangles is None else triangles.agg(F.count(F.lit(1)).alias("triangles"))
    m, n = g.m, g.n
    return d.join(F.broadcast(t)).select(
        F.lit(n).cast("long").alias("n"), F.lit(m).cast("long").alias("m"), F.lit(4 * m).cast("long").alias("bytes"),
        F.lit(2 * m // max(1, n)).cast("long").alias("mean_degree"), F.col("max_od").cast("long").alias("max_od"), F.col("max_ind").cast("long").alias("max_ind"), "triangles",
    )
