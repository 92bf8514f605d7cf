"""Graphs whose edges join the members of one group, where groups overlap so much that pairs would outnumber all else.

Pairs are neither shuffled nor sorted there. Members are dealt to blocks, each group's members in two blocks are sent to the cell of these blocks, and
a cell marks them in a 0/1 matrix: a pair that many groups hold is marked again and read once.

A group whose members have no other group is a clique without arcs to the rest. Degrees and triangles there are prefix sums of its sorted ids.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..io import materialize
from . import orient, ranges

#: Members in a block, members of groups that a cell takes, and marks read at once.
SIDE, HELD, READ = 6_000, 4_000_000, 4_000_000


def graph(rows: DataFrame, group: list[str], member: str, pairs: Callable[[], DataFrame]) -> orient.Graph:
    """The graph of members (64-bit) that share a group: by matrices if these are smaller than the pairs, else of ``pairs``."""
    one = rows.select(*group, F.col(member).cast("long").alias("a")).dropna().distinct()
    one = materialize(one, "members")
    sizes = one.groupBy(*group).agg(F.count(F.lit(1)).alias("n")).agg(F.sum("n").alias("rows"), F.sum(F.expr("n * (n - 1) DIV 2")).alias("pairs")).first()
    n = one.select("a").distinct().count()
    held, many = sizes["rows"] or 0, sizes["pairs"] or 0
    c = max(4 if n > 1000 else 1, -(-n // SIDE), -(-2 * held // HELD))
    return Groups(one, group, n, c) if many >= 4 * held * c and many >= n * n // 64 else orient.Graph(pairs())


class Groups(orient.Graph):
    """Edges are made anew at each use, arcs are read from the lists, and only these are written."""

    def __init__(self, one: DataFrame, group: list[str], members: int, blocks: int) -> None:
        super().__init__(one)
        self.one, self.group, self.members, self.blocks = one, group, members, blocks
        self.span = max(8, -(-(-(-members // blocks)) // 8) * 8)

    @property
    def alone(self) -> DataFrame:
        """Members of the groups that share none of them with another group."""
        return self._once("alone", lambda: self._split()[0])

    @property
    def others(self) -> DataFrame:
        return self._once("others", lambda: self._split()[1])

    def _split(self) -> tuple[DataFrame, DataFrame]:
        held = self.one.groupBy("a").agg(F.count(F.lit(1)).alias("_k"))
        apart = self.one.join(held, "a").groupBy(*self.group).agg((F.max("_k") == 1).alias("apart"))
        marks = materialize(self.one.join(apart, self.group), "apart")
        return marks.where("apart").drop("apart"), marks.where("NOT apart").drop("apart")

    @property
    def mixed(self) -> bool:
        """Do any groups share a member?"""
        if "mixed" not in self._kept:
            self._kept["mixed"] = bool(self.others.head(1))
        return self._kept["mixed"]

    def _ranked(self) -> DataFrame:
        """(g, deg, id, c, s): a group as one value, and of the members of groups alone, the number of smaller ids in the group and their sum."""
        ids = self.alone.join(self.nodes.select(F.col("key").alias("a"), "deg", "id"), "a").select(F.struct(*self.group).alias("g"), "deg", "id")
        return ranges.before(ids, ["g"], sums={"c": "1L", "s": "id"})

    def cliques(self) -> tuple[DataFrame, orient.Graph | None]:
        """(hi, triangles, mids, lows, products) of the groups alone, and the graph of the others if there are any, under the same ids.

        Of members in the order of ids each two below a third make a triangle with it: a mid closes one with each smaller id."""
        x = ranges.before(self._ranked(), ["g"], sums={"mids": "id * c", "lows": "s", "products": "id * s"})
        found = x.where("c > 1").select(F.col("id").alias("hi"), F.expr("c * (c - 1) DIV 2").alias("triangles"), "mids", "lows", "products")
        return found, self._once("rest", lambda: Rest(self)) if self.mixed else None

    @property
    def degrees(self) -> DataFrame:
        own = self._ranked().select("id", F.col("c").alias("od"), (F.col("deg") - F.col("c")).cast("long").alias("ind"))
        return own.unionByName(orient.in_out(self.cliques()[1].arcs)) if self.mixed else own

    @property
    def size(self) -> tuple[int, int]:
        """n and m, from the nodes; each has an edge."""
        if self._size is None:
            r = self.nodes.agg(F.count(F.lit(1)).alias("n"), F.sum("deg").alias("ends")).first()
            self._size = (r["n"], (r["ends"] or 0) // 2)
        return self._size

    def _cells(self, one: DataFrame, block: Column) -> DataFrame:
        lists = one.withColumn("x_in", block.cast("int")).groupBy(*self.group, "x_in").agg(F.collect_list("a").alias("x"))
        other = lists.toDF(*self.group, "y_in", "y")
        cells = max(self.blocks * (self.blocks + 1) // 2, 1)
        return lists.join(other, self.group).where("x_in <= y_in").select("x_in", "y_in", "x", "y").repartition(cells, "x_in", "y_in").sortWithinPartitions("x_in", "y_in")

    def _by_key(self, one: DataFrame) -> DataFrame:
        return self._cells(one, F.pmod(F.xxhash64("a"), F.lit(self.blocks)))

    @property
    def edges(self) -> DataFrame:
        return self._by_key(self.one).mapInArrow(marked(_edges), "a long, b long")

    @property
    def nodes(self) -> DataFrame:
        return self._once("nodes", lambda: orient.place(self._degree(), self.order))

    def _degree(self) -> DataFrame:
        sizes = self.alone.groupBy(*self.group).agg((F.count(F.lit(1)) - 1).alias("deg")).where("deg > 0")
        own = self.alone.join(sizes, self.group).select(F.col("a").alias("key"), "deg")
        if not self.mixed:
            return own
        marks = self._by_key(self.others).mapInArrow(marked(_degrees), "key long, deg long")
        return own.unionByName(marks.groupBy("key").agg(F.sum("deg").alias("deg")))

    @property
    def adj(self) -> DataFrame:
        return self._once("lists", lambda: materialize(self._lists(self.one), "lists"))

    @property
    def arcs(self) -> DataFrame:
        return self.adj.select("hi", F.explode("nbrs").alias("lo"))

    def _lists(self, one: DataFrame) -> DataFrame:
        ids = one.join(self.nodes.select(F.col("key").alias("a"), "id"), "a").select(*self.group, F.col("id").alias("a"))
        bits = self._cells(ids, F.expr(f"(a - 1) DIV {self.span}")).mapInArrow(marked(_bits, self.span), "hi long, at int, bits binary")
        parts = max(4 * self.spark.sparkContext.defaultParallelism, -(-self.members // 1000))
        return bits.repartition(parts, "hi").sortWithinPartitions("hi", "at").mapInArrow(unpacked(self.span), "hi long, nbrs array<long>")


class Rest(orient.Graph):
    """The part of a graph whose groups share members, under the ids of the whole."""

    def __init__(self, whole: Groups) -> None:
        super().__init__(whole.others)
        self.whole = whole

    @property
    def adj(self) -> DataFrame:
        return self._once("lists", lambda: materialize(self.whole._lists(self.whole.others), "lists"))

    @property
    def arcs(self) -> DataFrame:
        return self.adj.select("hi", F.explode("nbrs").alias("lo"))


def marked(give: Callable, span: int = 0) -> Callable:
    """What ``give`` reads from the matrix of each cell, from rows (x_in, y_in, x, y) sorted by the first two. Rows of a matrix are y, columns x."""

    def cell(key: tuple[int, int], xs: list[np.ndarray], ys: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        x, at_x = np.unique(np.concatenate(xs), return_inverse=True)
        y, at_y = np.unique(np.concatenate(ys), return_inverse=True)
        if span:
            base = 1 + key[0] * span
            x, at_x = np.arange(base, base + span), np.concatenate(xs) - base
        m = np.zeros((len(y), len(x)), dtype=bool)
        for c, r in zip(np.split(at_x, np.cumsum([len(v) for v in xs])[:-1]), np.split(at_y, np.cumsum([len(v) for v in ys])[:-1]), strict=True):
            m[r[:, None], c] = True
        if key[0] == key[1]:
            m &= x[None, :] < y[:, None]
        step = max(1, READ // len(x))
        for a in range(0, len(y), step):
            yield give(m[a : a + step], x, y[a : a + step], key[0])

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now: tuple[int, int] | None = None
        xs: list[np.ndarray] = []
        ys: list[np.ndarray] = []
        for batch in batches:
            keys = list(zip(batch.column("x_in").to_pylist(), batch.column("y_in").to_pylist(), strict=True))
            flat = []
            for name in ("x", "y"):
                lists = batch.column(name)
                offsets = lists.offsets.to_numpy()
                flat.append((offsets - offsets[0] if len(offsets) else offsets, lists.flatten().to_numpy()))
            for i, key in enumerate(keys):
                if key != now:
                    if now is not None:
                        yield from cell(now, xs, ys)
                    now, xs, ys = key, [], []
                for held, (o, v) in zip((xs, ys), flat, strict=True):
                    held.append(v[o[i] : o[i + 1]])
        if now is not None:
            yield from cell(now, xs, ys)

    return rows


def _edges(m: np.ndarray, x: np.ndarray, y: np.ndarray, at: int) -> pa.RecordBatch:
    r, c = np.nonzero(m)
    u, v = x[c], y[r]
    return pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v))], names=["a", "b"])


def _degrees(m: np.ndarray, x: np.ndarray, y: np.ndarray, at: int) -> pa.RecordBatch:
    key, deg = np.concatenate([x, y]), np.concatenate([m.sum(0), m.sum(1)])
    return pa.RecordBatch.from_arrays([pa.array(key[deg > 0]), pa.array(deg[deg > 0])], names=["key", "deg"])


def _bits(m: np.ndarray, x: np.ndarray, y: np.ndarray, at: int) -> pa.RecordBatch:
    some = m.any(axis=1)
    bits = np.packbits(m[some], axis=1)
    columns = [pa.array(y[some]), pa.array(np.full(len(bits), at, dtype=np.int32)), pa.array([r.tobytes() for r in bits], pa.binary())]
    return pa.RecordBatch.from_arrays(columns, names=["hi", "at", "bits"])


def unpacked(span: int) -> Callable:
    """Whole lists from rows (hi, at, bits) sorted by hi and at."""

    def lists(hi: np.ndarray, lo: np.ndarray) -> pa.RecordBatch:
        first = np.flatnonzero(np.concatenate(([True], hi[1:] != hi[:-1])))
        ends = pa.array(np.append(first, len(lo)).astype(np.int32))
        return pa.RecordBatch.from_arrays([pa.array(hi[first]), pa.ListArray.from_arrays(ends, pa.array(lo))], names=["hi", "nbrs"])

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hi = lo = np.zeros(0, dtype=np.int64)
        for batch in batches:
            his, at = batch.column("hi").to_numpy(), batch.column("at").to_numpy().astype(np.int64)
            step = max(1, READ // span)
            for a in range(0, len(his), step):
                bits = np.frombuffer(b"".join(batch.column("bits").slice(a, step).to_pylist()), dtype=np.uint8).reshape(-1, span // 8)
                r, off = np.nonzero(np.unpackbits(bits, axis=1))
                r += a
                hi, lo = np.concatenate([hi, his[r]]), np.concatenate([lo, 1 + at[r] * span + off])
                last = int(np.searchsorted(hi, hi[-1]))  # the last list may go on
                if last:
                    yield lists(hi[:last], lo[:last])
                    hi, lo = hi[last:], lo[last:]
        if len(hi):
            yield lists(hi, lo)

    return rows
