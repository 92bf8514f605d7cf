"""Token-id output: segment files of coded blocks.

Documents are ordered by id over range partitions. Each partition writes segments of whole documents; a segment's bytes
hold a header, the documents' ids and lengths, a directory of blocks (coded bytes, checksum of the ids), and the blocks. Spark's
writer carries the segments, so that any shared store and the commit protocol serve: a row is one segment file with its
name. Reading back decodes blocks, checks their checksums and gives every document its ids. Both go through functions on the JVM
(``SegmentCoder.java``); write_segment() and read_segment() give the same bytes by numpy, several times slower.

Format, little-endian: magic "TGI1", u32 documents, u64 ids, u32 block length, u32 blocks, u32 crc32 of what follows
up to the blocks; documents' ids (i64) and lengths (u64); blocks' sizes (u32) and crc32 of their ids (u32); the blocks.

Defined cases: null text is empty and has the end id alone. Rows with a null id come first and are written as the least 64-bit number.
Repeated rows are written each. An empty table gives no segment.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import jvm
from .common import materialize, slices, strings, texts_of
from .id_coder import BLOCK, LANES, decode, encode
from .tokens import words

MAGIC = b"TGI1"
HEADER = struct.Struct("<4sIQIII")
NONE = -(1 << 63)


def _index(docs: list[int | None], ids: list[bytes]) -> tuple[bytes, bytes]:
    """Documents' ids and lengths as a segment holds them."""
    return np.array([NONE if d is None else d for d in docs], dtype="<i8").tobytes(), np.array([len(x) // 4 for x in ids], dtype="<u8").tobytes()


def write_segment(docs: list[int | None], ids: list[bytes]) -> bytes:
    """A segment of documents and their ids (little-endian uint32)."""
    flat = np.frombuffer(b"".join(ids), dtype="<u4")
    n = len(flat)
    count = -(-n // BLOCK)
    lengths = np.full(count, BLOCK, dtype=np.int64)
    if count:
        lengths[-1] = n - BLOCK * (count - 1)
    lanes = np.zeros((count, BLOCK), dtype="<u4")
    lanes.reshape(-1)[:n] = flat
    coded = []
    for k in range(0, count, LANES):
        coded += encode(lanes[k : k + LANES, : int(lengths[k])], lengths[k : k + LANES])
    crcs = [zlib.crc32(flat[k : k + BLOCK].tobytes()) for k in range(0, n, BLOCK)]
    index = b"".join((*_index(docs, ids), np.array([len(c) for c in coded], dtype="<u4").tobytes(), np.array(crcs, dtype="<u4").tobytes()))
    return HEADER.pack(MAGIC, len(docs), n, BLOCK, count, zlib.crc32(index)) + index + b"".join(coded)


def read_segment(data: bytes) -> tuple[list[int | None], list[bytes]]:
    """What write_segment() was given; ValueError if a checksum fails."""
    magic, n_docs, n, block, count, crc = HEADER.unpack_from(data)
    at = HEADER.size
    end = at + 16 * n_docs + 8 * count
    if magic != MAGIC or zlib.crc32(data[at:end]) != crc:
        raise ValueError("segment index damaged")
    docs = np.frombuffer(data, "<i8", n_docs, at)
    sizes = np.frombuffer(data, "<u8", n_docs, at + 8 * n_docs).astype(np.int64)
    bytes_of = np.frombuffer(data, "<u4", count, at + 16 * n_docs).astype(np.int64)
    crcs = np.frombuffer(data, "<u4", count, at + 16 * n_docs + 4 * count)
    ends = end + np.cumsum(bytes_of)
    flat = np.empty(count * block, dtype="<u4")
    for k in range(0, count, LANES):
        part = slice(k, min(count, k + LANES))
        lengths = np.minimum(block, n - block * np.arange(part.start, part.stop))
        own = decode([data[e - b : e] for e, b in zip(ends[part].tolist(), bytes_of[part].tolist(), strict=True)], lengths)
        for j, row in enumerate(own, k):
            if zlib.crc32(row[: int(lengths[j - k])].astype("<u4").tobytes()) != crcs[j]:
                raise ValueError(f"block {j} damaged")
            flat[j * block : j * block + len(row)] = row
    cuts = np.cumsum(sizes)
    return [None if d == NONE else d for d in docs.tolist()], [flat[e - s : e].tobytes() for e, s in zip(cuts.tolist(), sizes.tolist(), strict=True)]


def write_files(docs: DataFrame, path: str | None = None, tokenizer: str = "byte_bpe_50k.json", end_id: int = 0) -> DataFrame:
    """Writes all documents in ascending id order; the table of segments: file, part, segment, n_docs, n_ids, content."""
    end = np.array([end_id], dtype="<u4").tobytes()
    full = BLOCK * LANES

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        tok = words(tokenizer)
        held, ids, size, number = [], [], 0, 0

        def row() -> pa.RecordBatch:
            name = f"ids-{part:06d}-{number:06d}.tgi"
            values = (name, part, number, len(held), size, *_index(held, ids), b"".join(ids))
            kinds = (pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary())
            names = ["file", "part", "segment", "n_docs", "n_ids", "docs", "lengths", "ids"]
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, kinds, strict=True)], names=names)

        for batch in slices(batches):
            for doc, own in zip(batch.column("doc_id").to_pylist(), tok.ids(strings(batch)), strict=True):
                own += end
                held.append(doc), ids.append(own)
                size += len(own) // 4
                if size >= full:
                    yield row()
                    held, ids, size, number = [], [], 0, number + 1
        if held:
            yield row()

    ordered = texts_of(docs).repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    plain = ordered.mapInArrow(segments, "file string, part int, segment int, n_docs long, n_ids long, docs binary, lengths binary, ids binary")
    jvm.register(docs.sparkSession)
    files = plain.select("file", "part", "segment", "n_docs", "n_ids", F.call_udf("trigrid_write_segment", "docs", "lengths", "ids").alias("content"))
    if path is None:
        return materialize(files, "token-files")
    files.write.parquet(path)
    return docs.sparkSession.read.parquet(path)


def read_files(files: DataFrame, with_ids: bool = True) -> DataFrame:
    """doc_id, part, segment, place (in the segment), first (ids before it in the segment), n_tokens, ids_crc32 and, unless
    left out, ids (binary) of every document."""
    jvm.register(files.sparkSession)
    # Outer, as Spark would else decode once more to leave out rows without documents; no segment is without.
    read = files.select("part", "segment", F.inline_outer(F.call_udf("trigrid_read_segment", "content", F.lit(with_ids))))
    columns = ["doc_id", "part", "segment", "place", "first", "n_tokens", "ids_crc32"]
    return read.select(*columns, *(["ids"] if with_ids else []))


def starts(files: DataFrame) -> DataFrame:
    """(part, segment, before): ids in all segments before each one; a row for each segment, of some millions of ids."""
    # Totals of the parts first, then sums within each part: no window holds more than one row for each part.
    totals = files.groupBy("part").agg(F.sum("n_ids").alias("n"))
    earlier = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = totals.select("part", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("p"))
    inside = Window.partitionBy("part").orderBy("segment").rowsBetween(Window.unboundedPreceding, -1)
    own = files.select("part", "segment", F.coalesce(F.sum("n_ids").over(inside), F.lit(0)).alias("s"))
    return own.join(parts, "part").select("part", "segment", (F.col("p") + F.col("s")).alias("before"))


def file_digest(docs: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens and checksum of each document, all from the files read back."""
    files = write_files(docs)

    read = read_files(files, with_ids=False)
    placed = read.join(starts(files.select("part", "segment", "n_ids")), ["part", "segment"])
    return placed.select("doc_id", (F.col("before") + F.col("first")).alias("start"), "n_tokens", "ids_crc32")
