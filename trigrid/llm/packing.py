"""Best-fit packing by minimum bin slack.

Pieces matter to packing by their length only, and a length is at most the sequence size. So the plan is
made on the driver over counts by length: the largest length left opens a bin, a bitset subset sum over the
lengths available fills it as full as can be, and the combination is used for as many bins as its counts
allow before the next search. Executors number the pieces of each length and look their places up.
The plan's size follows the sequence size alone, never the number of documents.

Defined cases: null text is empty and has the end id alone. Repeated rows and null ids are packed like others.
An empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, slices, strings, texts_of
from .tokens import words

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def fullest(counts: dict[int, int], lengths: list[int], capacity: int) -> list[tuple[int, int]]:
    """The fullest feasible bin that holds the largest length: (length, copies), largest first."""
    first = lengths[0]
    room = capacity - first
    mask, bits, steps = (1 << (room + 1)) - 1, 1, []
    for length in lengths:
        copies = min(counts[length] - (length == first), room // length)
        part = 1
        while copies > 0:
            part = min(part, copies)
            steps.append((length, part, bits))
            bits |= (bits << (length * part)) & mask
            copies -= part
            part *= 2
        if bits >> room & 1:
            break
    left, taken = bits.bit_length() - 1, {first: 1}
    for length, part, before in reversed(steps):
        if not before >> left & 1:
            left -= length * part
            taken[length] = taken.get(length, 0) + part
    return sorted(taken.items(), reverse=True)


def plan(counts: dict[int, int], capacity: int) -> tuple[np.ndarray, int]:
    """Rows (length, first rank, first sequence, offset) sorted by the first two, and the number of sequences."""
    left = {k: v for k, v in counts.items() if v > 0}
    used: dict[int, int] = dict.fromkeys(left, 0)
    lengths = sorted(left, reverse=True)
    rows, sequences = [], 0
    while lengths:
        combination = fullest(left, lengths, capacity)
        times = min(left[length] // n for length, n in combination)
        offset = 0
        for length, n in combination:
            for _ in range(n):
                rows.append((length, used[length], sequences, offset))
                used[length] += times
                offset += length
            left[length] -= times * n
        sequences += times
        lengths = [x for x in lengths if left[x]]
    return np.array(sorted(rows), dtype=np.int64).reshape(-1, 4), sequences


def pieces(docs: DataFrame, capacity: int = 2048, tokenizer: str = "word_bpe_49k.json", end_id: int = 0, with_ids: bool = False) -> DataFrame:
    """Token pieces of every document: ids by the tokenizer, then the end id; only longer documents are cut."""
    schema = PIECES + (", ids binary" if with_ids else "")
    end = np.array([end_id], dtype="<u4").tobytes()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = words(tokenizer)
        for batch in slices(batches):
            rows: list[list] = [[] for _ in range(6 if with_ids else 5)]
            for doc, ids in zip(batch.column("doc_id").to_pylist(), tok.ids(strings(batch)), strict=True):
                ids += end
                for k, at in enumerate(range(0, len(ids), 4 * capacity)):
                    own = ids[at : at + 4 * capacity]
                    row = (doc, k, at // 4, len(own) // 4, zlib.crc32(own), own)
                    for column, value in zip(rows, row, strict=False):
                        column.append(value)
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "ids"]
            n = len(rows)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, kinds[:n], strict=True)], names=names[:n])

    return texts_of(docs).mapInArrow(cut, schema)


def pack(docs: DataFrame, capacity: int = 2048, tokenizer: str = "word_bpe_49k.json", end_id: int = 0, with_ids: bool = False) -> DataFrame:
    """Pieces with sequence_id and offset; offsets of a sequence leave no gap from 0."""
    cut = materialize(pieces(docs, capacity, tokenizer, end_id, with_ids), "pieces")
    # A full piece is a sequence of its own and needs no number among its like.
    full = cut.where(F.col("length") == capacity).select(
        "*", (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset")
    )
    short = cut.where(F.col("length") < capacity)
    totals = short.groupBy("length").count()
    counts = {r["length"]: r["count"] for r in totals.collect()}  # as many rows as there are lengths below the capacity
    table, _ = plan(counts, capacity)
    # The groups of one length grow in number with the rows, so that no task gets more than its share of a hot length.
    groups = 64 * (1 + sum(counts.values()) // 50_000_000)
    spread = short.withColumn("_group", F.pmod(F.xxhash64("doc_id", "piece", "start", "ids_crc32"), F.lit(groups)).cast("int"))
    before = Window.partitionBy("length").orderBy("_group").rowsBetween(Window.unboundedPreceding, -1)
    offsets = (
        spread.groupBy("length", "_group")
        .agg(F.count(F.lit(1)).alias("_n"))
        .select("length", "_group", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    )
    within = Window.partitionBy("length", "_group").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = (
        spread.withColumn("_rank", F.row_number().over(within) - 1)
        .join(offsets, ["length", "_group"])
        .withColumn("_rank", (F.col("_rank") + F.col("_before")).cast("long"))
        .drop("_before", "_group")
        .select(*cut.columns, "_rank")
    )
    shift, names = np.int64(1) << 44, list(cut.columns)
    keys, first, sequence, offset = (table[:, 0] * shift + table[:, 1], table[:, 1], table[:, 2], table[:, 3])

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rank = batch.column("_rank").to_numpy()
            at = np.searchsorted(keys, batch.column("length").to_numpy() * shift + rank, side="right") - 1
            own = [batch.column(c) for c in names]
            yield pa.RecordBatch.from_arrays(
                [*own, pa.array(sequence[at] + rank - first[at]), pa.array(offset[at])], names=[*names, "sequence_id", "offset"]
            )

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in cut.schema) + ", sequence_id long, offset long"
    return ranked.mapInArrow(place, schema).unionByName(full)
