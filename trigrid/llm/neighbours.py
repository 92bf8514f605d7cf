"""Approximate nearest neighbours by a permutation index.

A vector is represented by its nearest pivots in order. Pivots are a bounded sample (``pivots`` vectors, by hash of the vector);
every distinct vector is indexed once, with the smallest ids that have it (as many as one query can be given). The index is dealt to blocks
of bounded size; each posts its vectors in an inverted file for every pivot, with the pivot's place in the vector's order. Queries are streamed past
the blocks: a query reads the files of its own leading pivots alone, sums up how much nearer each posted vector's order is than one that lacks the pivot
(the footrule distance but for a constant), and reranks the nearest share of the block on the vectors themselves. The best of all blocks are
its neighbours. Vectors are sent to one block each, queries to all blocks.

Defined cases: vectors that are null, zero, or hold a null or non-finite component take no part, nor do rows with a null id or
with another dimension than most vectors have (of equally common ones, the larger). Of several vectors under one id the greatest counts. Ties go to
the smaller id. A query with fewer candidates gets them all. An empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize

#: Vectors in a block, at least (when there are enough) and at most.
LEAST, ROWS = 8_192, 65_536


def usable(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    v = F.col(vector_col)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists(v, lambda x: x != 0)
    return vectors.where(F.col(id_col).isNotNull() & v.isNotNull() & fine).select(F.col(id_col).cast("long").alias("vec_id"), v.cast("array<double>").alias("v"))


def choose_pivots(own: DataFrame, pivots: int) -> np.ndarray:
    """Distinct vectors of the most common dimension, the first by hash. Those under a hash limit are looked at: some 8 * ``pivots`` of them."""
    h = F.pmod(F.xxhash64(F.lit("pivot"), "v"), F.lit(1 << 40))
    dims = own.groupBy(F.size("v").alias("dim")).agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct(F.xxhash64("v")).alias("kinds"))
    common = dims.orderBy(F.col("n").desc(), F.col("dim").desc()).first()  # as many rows as there are dimensions
    if common is None:
        return np.zeros((0, 0))
    limit = int((1 << 40) * min(1.0, 8 * pivots / max(1, common["kinds"])))
    few = own.where((F.size("v") == common["dim"]) & (h < limit)).groupBy("v").agg(F.min(h).alias("h")).toArrow().sort_by("h")
    flat = few.column("v").combine_chunks().flatten().to_numpy()
    return flat.reshape(-1, common["dim"])[:pivots]


def build_index(vectors: DataFrame, pivots: int = 256, depth: int = 64) -> tuple[DataFrame, int]:
    """(vec_id, order, v): order holds the ``depth`` nearest pivots as int16, v the vector as float64; and the dimension."""
    own = usable(vectors).groupBy("vec_id").agg(F.max("v").alias("v"))
    basis = choose_pivots(own, pivots)
    dim = basis.shape[1]
    norm = basis / np.maximum(np.linalg.norm(basis, axis=1, keepdims=True), 1e-300)

    def order(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            v = batch.column("v").flatten().to_numpy().reshape(-1, dim) + 0.0  # no negative zeros: equal vectors have equal bytes
            near = np.argsort(-(v @ norm.T), axis=1, kind="stable")[:, :depth].astype("<i2")
            yield pa.RecordBatch.from_arrays([batch.column("vec_id"), pa.array([r.tobytes() for r in near], pa.binary()), pa.array([r.tobytes() for r in v], pa.binary())], names=["vec_id", "order", "v"])

    return own.where(F.size("v") == dim).mapInArrow(order, "vec_id long, order binary, v binary"), dim


def distinct_vectors(index: DataFrame, k: int) -> DataFrame:
    """The index with one row a vector: its smallest id, and in ``members`` its k + 1 smallest, one of which may be the query."""
    first = F.row_number().over(Window.partitionBy("v").orderBy("vec_id"))
    few = index.withColumn("_n", first).where(F.col("_n") <= k + 1)
    return few.groupBy("v").agg(F.min("vec_id").alias("vec_id"), F.min("order").alias("order"), F.collect_list("vec_id").alias("members"))


def _least(x: np.ndarray, count: int, slack: float = 0) -> np.ndarray:
    """Places of the ``count`` least values and of all that tie with the last of them."""
    if count >= len(x):
        return np.arange(len(x))
    return np.flatnonzero(x <= np.partition(x, count - 1)[count - 1] + slack)


class Block:
    """Inverted files of a block's vectors: for each pivot the vectors that have it among their nearest, and its place there."""

    def __init__(self, members: np.ndarray, sizes: np.ndarray, orders: np.ndarray, rows: np.ndarray) -> None:
        self.members, self.sizes, self.rows, self.depth = members, sizes, rows, orders.shape[1]
        self.starts, self.fast = np.cumsum(sizes) - sizes, rows.astype(np.float32)
        by_pivot = np.argsort(orders.reshape(-1), kind="stable")
        self.first = np.searchsorted(orders.reshape(-1)[by_pivot], np.arange(int(orders.max(initial=0)) + 2))
        self.posted = (by_pivot // self.depth).astype(np.int32)
        self.place = (by_pivot % self.depth).astype(np.int16)

    def nearest(self, order: np.ndarray, share: float, k: int) -> np.ndarray:
        """The share of the block that is nearest by footrule, and all that tie with the last."""
        rows, gains = [], []
        for at, pivot in enumerate(order.tolist()):
            if pivot + 1 < len(self.first):
                part = slice(self.first[pivot], self.first[pivot + 1])
                rows.append(self.posted[part])
                gains.append(np.int16(self.depth - at) - np.abs(self.place[part] - np.int16(at)))
        n = len(self.sizes)
        gain = np.bincount(np.concatenate(rows), weights=np.concatenate(gains), minlength=n) if rows else np.zeros(n)
        return _least(-gain, min(n, max(12 * k, math.ceil(share * n))))

    def ask(self, qid: int, order: np.ndarray, q: np.ndarray, k: int, share: float) -> tuple[np.ndarray, np.ndarray]:
        near = self.nearest(order, share, k)
        rough = -(self.fast[near] @ q.astype(np.float32))
        near = near[_least(rough, 4 * k, 1e-5 * float(np.abs(rough).max(initial=0)))]
        each = self.sizes[near]
        ids = self.members[np.repeat(self.starts[near] - np.cumsum(each) + each, each) + np.arange(each.sum())]
        exact = np.repeat(self.rows[near] @ q, each)
        other = np.flatnonzero(ids != qid)
        best = other[np.lexsort((ids[other], -exact[other]))[:k]]
        return ids[best], exact[best]


def _arrays(parts: list[pa.RecordBatch], dim: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    t = pa.Table.from_batches(parts)
    ids = t.column("vec_id").to_numpy()
    orders = np.frombuffer(b"".join(t.column("order").to_pylist()), dtype="<i2").reshape(len(ids), -1)
    return ids, orders, np.frombuffer(b"".join(t.column("v").to_pylist())).reshape(len(ids), dim)


def search(vectors: DataFrame, every: int = 20, k: int = 20, pivots: int = 256, depth: int = 64, lead: int = 32, share: float = 0.3) -> DataFrame:
    """For each row whose id is divisible by ``every``: query_id, rank, vec_id, score (largest inner product first)."""
    found, dim = build_index(vectors, pivots, depth)
    index = materialize(found, "permutations")
    groups = materialize(distinct_vectors(index, k), "distinct-vectors")
    n = groups.count()
    blocks = max(1, math.ceil(n / min(ROWS, max(LEAST, n // 64))))
    rows = groups.select(F.pmod(F.xxhash64(F.lit("block"), "vec_id"), F.lit(blocks)).cast("int").alias("r"), F.lit(False).alias("asks"), "*")
    leading = F.substring("order", 1, 2 * lead).alias("order")
    asked = index.where(F.col("vec_id") % every == 0).select(
        F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("r"), F.lit(True).alias("asks"), "v", "vec_id", leading, F.lit(None).cast("array<long>").alias("members")
    )

    def answers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows by block, vectors before queries: a block is built once, and its queries pass one after another."""
        now, own, block = None, [], None
        for batch in batches:
            r, asks = batch.column("r").to_numpy(), batch.column("asks").to_numpy(zero_copy_only=False)
            if not len(r):
                continue
            cuts = [0, *(np.flatnonzero((r[1:] != r[:-1]) | (asks[1:] != asks[:-1])) + 1).tolist(), len(r)]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if r[a] != now:
                    now, own, block = r[a], [], None
                part = batch.slice(a, b - a)
                if not asks[a]:
                    own.append(part)
                    continue
                if block is None and own:
                    _, orders, v = _arrays(own, dim)
                    members = pa.Table.from_batches(own).column("members").combine_chunks()
                    block, own = Block(members.flatten().to_numpy(), pc.list_value_length(members).to_numpy(), orders, v), []
                if block is None:
                    continue
                out = [(q, *block.ask(q, order, v, k, share)) for q, order, v in zip(*_arrays([part], dim), strict=True)]
                ids = np.repeat([q for q, _, _ in out], [len(near) for _, near, _ in out])
                near, score = (np.concatenate([row[c] for row in out]) for c in (1, 2))
                yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(near, pa.int64()), pa.array(score, pa.float64())], names=["query_id", "vec_id", "score"])

    dealt = rows.unionByName(asked).repartition(blocks, "r").sortWithinPartitions("r", "asks")
    local = dealt.mapInArrow(answers, "query_id long, vec_id long, score double")
    ranked = local.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")))
    return ranked.where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def brute_force(ids: np.ndarray, rows: np.ndarray, every: int = 20, k: int = 20) -> dict[int, list[int]]:
    """The exact neighbours, for measuring recall on small tables."""
    out = {}
    for at in np.flatnonzero(ids % every == 0):
        score = rows @ rows[at]
        other = np.flatnonzero(ids != ids[at])
        out[int(ids[at])] = ids[other[np.lexsort((ids[other], -score[other]))[:k]]].tolist()
    return out
