"""Windowed graphs over the event stream.

Users active in one window are joined into edges, and triangles are found window by window. The stream is a file source; each
query runs through what there is (availableNow) into a table of the shared folder, so that a restart goes on from its checkpoint.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..io import shared_dir

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str, late: str = "1 hour") -> DataFrame:
    """The events as a stream, ts under a watermark."""
    raw = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    utc = F.to_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone())
    return raw.withColumn("ts", utc).withWatermark("ts", late)


def run(stream: DataFrame, mode: str = "append", each: Callable[[DataFrame, int], None] | None = None) -> DataFrame:
    """Runs a stream through all its present input; what it wrote."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    out = f"{base}/out"
    if each is None and mode == "append":
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def write(df: DataFrame, batch: int) -> None:
        (each or (lambda d, b: d.write.mode("overwrite" if mode == "complete" else "append").parquet(out)))(df, batch)

    q = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out) if each is None else None


def dedup(stream: DataFrame) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(["event_id"])


def tumbling(stream: DataFrame, size: str = "15 minutes", slide: str | None = None) -> DataFrame:
    """(start, users, events): distinct users and events by window."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return stream.groupBy(w.alias("w")).agg(F.approx_count_distinct("user_id", 0.01).alias("users"), F.count(F.lit(1)).alias("events")).select(F.unix_micros("w.start").alias("start"), "users", "events")


def sessions(stream: DataFrame, gap: str = "10 minutes") -> DataFrame:
    w = F.session_window("ts", gap)
    return stream.groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("events")).select("user_id", F.unix_micros("w.start").alias("start"), "events")


def window_users(stream: DataFrame, size: str = "15 minutes") -> DataFrame:
    """(start, users): each closed window's users, sorted, once each."""
    own = stream.groupBy(F.window("ts", size).alias("w")).agg(F.array_sort(F.collect_set("user_id")).alias("users"))
    return own.select(F.unix_micros("w.start").alias("start"), "users")


def edges_of(users: DataFrame) -> DataFrame:
    one = users.select("start", F.explode("users").alias("a"))
    return one.join(one.withColumnRenamed("a", "b"), "start").where("a < b")


def later_of(users: DataFrame) -> DataFrame:
    """The same edges, a node at a time: (start, a, bs) with the users after a in the window's sorted list."""
    one = users.select("start", "users", F.posexplode("users").alias("i", "a"))
    return one.select("start", "a", F.expr("slice(users, i + 2, size(users))").alias("bs")).where(F.size("bs") > 0)


class Triangles(StatefulProcessor):
    """Edges of one window in any order: each new edge gives the triangles it closes. State: the neighbours of every node."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.near = handle.getMapState("near", "u long", "vs array<long>")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        out = []
        near: dict[int, set[int]] = {}

        def of(u: int) -> set[int]:
            if u not in near:
                near[u] = set(self.near.getValue((u,))[0]) if self.near.containsKey((u,)) else set()
            return near[u]

        for df in rows:
            for a, b in df.sort_values(["a", "b"])[["a", "b"]].itertuples(index=False):
                a, b = int(a), int(b)
                if a == b or b in of(a):
                    continue
                out += [(key[0], *sorted((a, b, c), reverse=True)) for c in of(a) & of(b)]
                of(a).add(b), of(b).add(a)
        for u, vs in near.items():
            self.near.updateValue((u,), (sorted(vs),))
        yield pd.DataFrame(out, columns=["start", "hi", "mid", "lo"])

    def close(self) -> None:
        pass


def incremental_triangles(edges: DataFrame) -> DataFrame:
    """A stream of (start, a, b) to a stream of (start, hi, mid, lo); an edge sent twice counts once."""
    return edges.groupBy("start").transformWithStateInPandas(Triangles(), "start long, hi long, mid long, lo long", "append", "none")


class Counts(StatefulProcessor):
    """The same edges, some of a node in each row, and only the number of triangles that they close goes on. State, one value for each window: its nodes and
    the 0/1 matrix of its edges, in bits."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.held = handle.getValueState("held", "nodes array<long>, bits binary")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
        ends: list[tuple[np.ndarray, np.ndarray]] = []
        for df in rows:
            lists = [np.asarray(x, dtype=np.int64) for x in df["bs"]]
            if lists:
                ends.append((np.repeat(df["a"].to_numpy(dtype=np.int64), [len(x) for x in lists]), np.concatenate(lists)))
        if not ends:
            return
        a, b = (np.concatenate(x) for x in zip(*ends, strict=True))
        known, bits = self.held.get() if self.held.exists() else ([], b"")
        known = np.asarray(known, dtype=np.int64)
        nodes = np.unique(np.concatenate([known, a, b]))
        near = np.zeros((len(nodes), len(nodes)), dtype=bool)
        if len(known):
            at = np.searchsorted(nodes, known)
            near[np.ix_(at, at)] = np.unpackbits(np.frombuffer(bits, dtype=np.uint8), count=len(known) ** 2).reshape(len(known), -1)
        before = closed(near)
        i, j = np.searchsorted(nodes, a), np.searchsorted(nodes, b)
        near[i, j] = near[j, i] = True
        np.fill_diagonal(near, False)
        self.held.update((nodes.tolist(), np.packbits(near).tobytes()))
        yield pd.DataFrame({"start": [key[0]], "triangles": [closed(near) - before]})

    def close(self) -> None:
        pass


def closed(near: np.ndarray, step: int = 1024) -> int:
    """Triangles of a symmetric 0/1 matrix, some rows at a time; walks of two steps between two nodes are fewer than 2^24."""
    if not near.any():
        return 0
    m = near.astype(np.float32)
    return sum(int(((m[k : k + step] @ m) * m[k : k + step]).sum(dtype=np.float64)) for k in range(0, len(m), step)) // 6


def incremental_counts(edges: DataFrame) -> DataFrame:
    """A stream of (start, a, bs), edges from a to each of bs, to a stream of (start, triangles): those closed by each batch. An edge sent twice counts once."""
    return edges.groupBy("start").transformWithStateInPandas(Counts(), "start long, triangles long", "append", "none")
