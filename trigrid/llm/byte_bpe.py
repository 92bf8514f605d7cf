"""Byte-level BPE by Spark's higher-order functions.

Texts are split into words by the tokenizer's pattern. Words that a task has not met before stand in one
array column; a fold over each word's bytes joins the adjacent pair of least rank until none has one. Ranks come from a rank map
that is a constant of the plan: an array of small maps, indexed by the pair's hash. Ids are decoded by concatenating their pieces.
The words' ids then go back to their texts within the same task, which keeps them in order: no text is shuffled.

Most words of a task are frequent ones that all tasks meet. So the words of a sample of documents are encoded once, by the
same fold, and every task starts with them: at most ``SEED_WORDS`` of them, some 20 MB, which are broadcast. They save work alone; without them all results
are the same.

Defined cases: null text is empty, with no ids. Null ids, repeated rows and extra columns are no matter; an empty table gives
an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import lru_cache, partial

import numpy as np
from trigrid import _tokenizer_assets
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, slices, strings, texts_of
from .splitter import Numbers, Pool, Split, in_chunks, space_words

SLOTS = 1 << 17
#: A pair without a rank, and the edge of a word: greater than every id's mark.
NONE, EDGE = chr(0x10FFFF), chr(0x10FFFE)
#: Characters of text whose new words are encoded together, and distinct words after which a task starts anew.
CHUNK, WORDS = 2 << 20, 400_000
#: Documents (about; chosen by hash) whose words are encoded beforehand, and the most words kept of them.
SEED_DOCS, SEED_WORDS = 25_000, 500_000


@lru_cache(maxsize=2)
def ranks(name: str) -> dict[bytes, int]:
    with open(_tokenizer_assets.path(name), "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}


def mark(i: int) -> str:
    """An id as one character: marks sort as ids do, and none is a surrogate."""
    return chr(i + 0x100 if i < 0xD700 else i + 0x900)


def _constants(spark: SparkSession, name: str) -> tuple[Column, Column]:
    """The rank map, as an array of small maps from two marks to their joined one, and the pieces by id: two scalar subqueries."""
    own = ranks(name)
    pairs = [(mark(own[t[:k]]) + mark(own[t[k:]]), mark(i)) for t, i in own.items() for k in range(1, len(t)) if t[:k] in own and t[k:] in own]
    known = spark.createDataFrame(pa.table({"pair": pa.array([p for p, _ in pairs]), "joined": pa.array([j for _, j in pairs])}))
    slot = F.pmod(F.hash("pair"), F.lit(SLOTS)).alias("slot")
    entries = known.groupBy(slot).agg(F.collect_list(F.struct("pair", "joined")).alias("e"))
    slots = spark.range(SLOTS).select(F.col("id").cast("int").alias("slot"))
    # A map can't be compared, so entries are put in order as arrays and made maps afterwards.
    ordered = entries.join(slots, "slot", "right").agg(F.array_sort(F.collect_list(F.struct("slot", "e"))).alias("all"))
    empty = F.array().cast("array<struct<pair:string,joined:string>>")
    rank_map = ordered.select(F.transform("all", lambda s: F.map_from_entries(F.coalesce(s["e"], empty)))).scalar()
    vocab = spark.createDataFrame(pa.table({"piece": pa.array(list(own), pa.binary()), "rank": pa.array(list(own.values()), pa.int32())}))
    ids = spark.range(max(own.values()) + 1).select(F.col("id").cast("int").alias("rank"))
    listed = vocab.join(ids, "rank", "right").agg(F.array_sort(F.collect_list(F.struct("rank", "piece"))).alias("all"))
    return rank_map, listed.select(F.transform("all", lambda s: s["piece"])).scalar()


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once: inside a lambda, Spark computes a repeated expression at each place."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def encode_words(words: Column, rank_map: Column, name: str) -> Column:
    """An array of id arrays, one for each word of ``words`` (an array of binary).

    A word's bytes become two strings: the marks of its parts between two edges, and for each adjacent pair the mark it would join
    to, with the least of them. A join lays one mark over two, and two new pairs over three. (Spark joins and cuts arrays of
    bytes many times slower than strings of marks.)
    """
    own = ranks(name)
    byte = "".join(map(chr, range(256)))
    marks = "".join(mark(own[bytes([b])]) for b in range(256))

    def rank(pair: Column) -> Column:
        return F.coalesce(F.get(rank_map, F.pmod(F.hash(pair), F.lit(SLOTS)))[pair], F.lit(NONE))

    def pairs(parts: Column) -> Column:
        return F.array_join(F.transform(F.sequence(F.lit(1), F.char_length(parts) - 1), lambda i: rank(F.substring(parts, i, F.lit(2)))), "")

    def state(parts: Column, joins: Column) -> Column:
        return let(joins, lambda s: F.struct(parts.alias("p"), s.alias("s"), F.array_min(F.split(s, "")).alias("low")))

    def step(acc: Column, _: Column) -> Column:
        def joined(at: Column) -> Column:
            before = rank(F.concat(F.substring(acc["p"], at - 1, F.lit(1)), acc["low"]))
            after = rank(F.concat(acc["low"], F.substring(acc["p"], at + 2, F.lit(1))))
            return state(F.overlay(acc["p"], acc["low"], at, F.lit(2)), F.overlay(acc["s"], F.concat(before, after), at - 1, F.lit(3)))

        return F.when(acc["low"] == NONE, acc).otherwise(let(F.instr(acc["s"], acc["low"]), joined))

    def fold(word: Column) -> Column:
        first = F.concat(F.lit(EDGE), F.translate(F.decode(word, "ISO-8859-1"), byte, marks), F.lit(EDGE))
        start = let(first, lambda parts: state(parts, pairs(parts)))
        return F.aggregate(F.sequence(F.lit(1), F.greatest(F.octet_length(word) - 1, F.lit(1))), start, step, lambda acc: ids(acc["p"]))

    def ids(parts: Column) -> Column:
        own = F.split(F.substring(parts, F.lit(2), F.char_length(parts) - 2), "")
        return F.transform(own, lambda c: let(F.ascii(c), lambda code: F.when(code < 0xD800, code - 0x100).otherwise(code - 0x900)))

    return F.transform(words, fold)


def decode_ids(ids: Column, pieces: Column) -> Column:
    """The bytes of an id array: its pieces, concatenated."""
    return F.aggregate(ids, F.lit(b""), lambda acc, i: F.concat(acc, F.get(pieces, i)))


@dataclass
class Seed:
    """Words encoded beforehand: their hashes, ids and bytes; a task gives them the first numbers."""

    token: str
    hashes: np.ndarray
    ids: tuple[np.ndarray, np.ndarray]
    decoded: tuple[np.ndarray, np.ndarray]


#: What a worker process has made of a seed, by the seed's token: one at a time of each kind.
_made: dict[str, tuple] = {}


def _numbers(token: str, seed: Broadcast) -> Numbers:
    if _made.get("numbers", ("",))[0] != token:
        known = Numbers()
        known.add(seed.value.hashes)
        _made["numbers"] = (token, known)
    return _made["numbers"][1]


def _pools(token: str, seed: Broadcast) -> tuple[Pool, Pool, int]:
    if _made.get("pools", ("",))[0] != token:
        ids, decoded = Pool(np.int32), Pool(np.uint8)
        ids.add(*seed.value.ids), decoded.add(*seed.value.decoded)
        _made["pools"] = (token, ids, decoded, ids.size)
    return _made["pools"][1:]


def _new(own: Split, unknown: np.ndarray, known: Numbers) -> list[bytes]:
    """The words at ``unknown`` that ``known`` lacks, each once; they are added to it."""
    missing = unknown[known.find(own.hashes[unknown]) < 0]
    hashes, first = np.unique(own.hashes[missing], return_index=True)
    known.add(hashes)
    return [own.word(k).encode() for k in missing[first].tolist()]


def _words(batches: Iterator[pa.RecordBatch], limit: int = WORDS) -> Iterator[pa.RecordBatch]:
    """(word, h, n): distinct words, their hashes and how often they occur."""
    known, words, hashes, counts = Numbers(), [], [], np.zeros(0, np.int64)

    def rows() -> pa.RecordBatch:
        h = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        return pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array(h.view(np.int64)), pa.array(counts)], names=["word", "h", "n"])

    for batch in slices(batches):
        for _, parts in in_chunks(strings(batch)):
            own = Split(parts, space_words, True)
            new = _new(own, np.arange(len(own.hashes)), known)
            words += new
            no = known.find(own.hashes)
            if new:
                first = np.unique(own.hashes[no >= known.size - len(new)])
                hashes.append(first)
            counts = np.concatenate([counts, np.zeros(len(new), np.int64)]) + np.bincount(no, minlength=known.size)
            if known.size > limit:
                yield rows()
                known.clear()
                words, hashes, counts = [], [], counts[:0]
    yield rows()


def make_seed(docs: DataFrame, constants: tuple[Column, Column], name: str, seed_docs: int, seed_words: int) -> Seed:
    """The words of about ``seed_docs`` documents, the most frequent if there are more than ``seed_words``, encoded once."""
    every = max(1, -(-docs.count() // max(1, seed_docs)))
    some = texts_of(docs).where(F.pmod(F.xxhash64(F.lit("seed"), "doc_id"), F.lit(every)) == 0)
    counted = materialize(some.mapInArrow(_words, "word binary, h long, n long").groupBy("word", "h").agg(F.sum("n").alias("n")), "seed-words")
    least, held = 1, 0
    for r in counted.groupBy(F.least("n", F.lit(1000)).alias("n")).count().orderBy(F.col("n").desc()).collect():  # at most 1000 rows
        held += r["count"]
        if held > seed_words:
            least, held = r["n"] + 1, held - r["count"]
            break
    chosen = counted.where(F.col("n") >= least) if least <= 1000 else counted.where("false")
    lists = chosen.groupBy(F.pmod("h", F.lit(max(1, held // 20_000))).alias("k")).agg(F.collect_list(F.struct("h", "word")).alias("all"))
    words = lists.select(F.transform("all", lambda s: s["h"]).alias("h"), F.transform("all", lambda s: s["word"]).alias("words"))
    coded = _coded(words, constants, name, ["h"]).select("h", "ids", "decoded").toArrow()
    h, ids, decoded = (coded.column(c).combine_chunks() for c in ("h", "ids", "decoded"))
    return Seed(uuid.uuid4().hex, h.flatten().to_numpy().view(np.uint64), _runs(ids.flatten()), _runs(decoded.flatten()))


def _runs(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All values of an array of lists or of binaries, and the size of each."""
    if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type):
        column = column.cast(pa.large_binary())
        offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
        data = np.frombuffer(column.buffers()[2] or b"", dtype=np.uint8)
        return data[offsets[0] : offsets[-1]], np.diff(offsets)
    return column.flatten().to_numpy(zero_copy_only=False), np.diff(column.offsets.to_numpy())


def _chunks(batches: Iterator[pa.RecordBatch], token: str, seed: Broadcast, chunk: int = CHUNK, limit: int = WORDS) -> Iterator[pa.RecordBatch]:
    """Rows: a chunk's ids and sizes, the number of each word of its texts, the words not numbered before, and whether numbers start anew."""
    first, known = _numbers(token, seed), Numbers()
    docs, sizes, places, new, held, fresh = [], [], [], [], 0, True

    def row() -> pa.RecordBatch:
        values = (docs, sizes, b"".join(places), new, fresh)
        kinds = (pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary(), pa.list_(pa.binary()), pa.bool_())
        return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(values, kinds, strict=True)], names=["docs", "sizes", "places", "words", "fresh"])

    for batch in slices(batches):
        ids = batch.column("doc_id").to_pylist()
        last = -1
        for at, parts in in_chunks(strings(batch)):
            if held > chunk and at[0] != last:  # a row ends between two texts
                yield row()
                docs, sizes, places, new, held, fresh = [], [], [], [], 0, False
                if known.size > limit:
                    known.clear()
                    fresh = True
            own = Split(parts, space_words, True)
            no = first.find(own.hashes)
            unknown = np.flatnonzero(no < 0)
            new += _new(own, unknown, known)
            no[unknown] = known.find(own.hashes[unknown]) + first.size
            places.append(no.astype("<u4").tobytes())
            for k, n in zip(at, np.diff(own.first).tolist(), strict=True):
                if k == last:
                    sizes[-1] += n
                else:
                    docs.append(ids[k]), sizes.append(n)
                last = k
            held += len(own.text)
    if docs:
        yield row()


def _coded(rows: DataFrame, constants: tuple[Column, Column], name: str, kept: list[str]) -> DataFrame:
    """``rows`` with ids and decoded bytes of each of their ``words``."""
    # Subqueries can't stand inside a higher-order function, so the constants are columns first.
    ready = rows.select("*", constants[0].alias("rank_map"), constants[1].alias("pieces"))
    ids = ready.select(*kept, "pieces", encode_words(F.col("words"), F.col("rank_map"), name).alias("ids"))
    return ids.select(*kept, "ids", F.transform("ids", lambda i: decode_ids(i, F.col("pieces"))).alias("decoded"))


def encode(docs: DataFrame, name: str = "byte_bpe_multi_50k.tiktoken", chunk: int = CHUNK, limit: int = WORDS, seed_docs: int = SEED_DOCS, seed_words: int = SEED_WORDS) -> tuple[DataFrame, str, Broadcast]:
    """One row for each chunk of texts: docs, sizes (words of each), places, fresh, and of each new word ids and decoded bytes; and
    the words that have the first numbers, with a name for them."""
    constants = _constants(docs.sparkSession, name)
    seed = make_seed(docs, constants, name, seed_docs, seed_words)
    token, sent = seed.token, docs.sparkSession.sparkContext.broadcast(seed)
    cut = partial(_chunks, token=token, seed=sent, chunk=chunk, limit=limit)
    chunks = texts_of(docs).mapInArrow(cut, "docs array<long>, sizes array<long>, places binary, words array<binary>, fresh boolean")
    return _coded(chunks, constants, name, ["docs", "sizes", "places", "fresh"]), token, sent


def _open(batches: Iterator[pa.RecordBatch], token: str, seed: Broadcast) -> Iterator[tuple]:
    """Some texts of encode()'s rows at a time: document ids, all their token ids and bytes, and where each one's begin."""
    ids, decoded, first = _pools(token, seed)
    for batch in batches:
        for k in range(batch.num_rows):
            own = batch.slice(k, 1)
            if own.column("fresh")[0].as_py():
                ids.cut(first), decoded.cut(first)
            ids.add(*_runs(own.column("ids").flatten())), decoded.add(*_runs(own.column("decoded").flatten()))
            docs, sizes = own.column("docs").flatten().to_pylist(), own.column("sizes").flatten().to_numpy()
            places = np.frombuffer(own.column("places")[0].as_buffer(), dtype="<u4")
            cuts = np.concatenate(([0], np.cumsum(sizes)))
            # Gathered for some 100,000 words at once: that is a few megabytes of bytes.
            parts = np.searchsorted(cuts, np.append(np.arange(0, cuts[-1], 100_000), cuts[-1]))
            parts = np.unique(np.concatenate(([0], parts, [len(docs)])))
            for a, b in zip(parts[:-1].tolist(), parts[1:].tolist(), strict=True):
                words, begin = places[cuts[a] : cuts[b]], cuts[a : b + 1] - cuts[a]
                (said, ends), (data, bounds) = ids.take(words), decoded.take(words)
                yield docs[a:b], said, ends[begin], data, bounds[begin]


def tokens(docs: DataFrame, name: str = "byte_bpe_multi_50k.tiktoken") -> DataFrame:
    """doc_id, ids (array) and decoded (binary) of every whole text."""
    coded, token, seed = encode(docs, name)

    def apart(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for own, ids, ends, data, bounds in _open(batches, token, seed):
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids, pa.int32()))
            decoded = [data[a:b].tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(own, pa.int64()), lists, pa.array(decoded, pa.binary())], names=["doc_id", "ids", "decoded"])

    return coded.mapInArrow(apart, "doc_id long, ids array<int>, decoded binary")


def token_digest(docs: DataFrame, name: str = "byte_bpe_multi_50k.tiktoken", **sizes: int) -> DataFrame:
    """doc_id, n_tokens, and hashes of the ids and of the decoded bytes."""
    coded, token, seed = encode(docs, name, **sizes)
    top = max(ranks(name).values()) + 1

    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        decimal = Pool(np.uint8)
        written = [b"%d," % i for i in range(top)]
        decimal.add(np.frombuffer(b"".join(written), dtype=np.uint8), np.array([len(w) for w in written]))
        for own, ids, ends, data, bounds in _open(batches, token, seed):
            said, marks = decimal.take(ids)
            marks = marks[ends]
            texts = [hashlib.sha256(said[a : max(a, b - 1)]).hexdigest() for a, b in zip(marks[:-1].tolist(), marks[1:].tolist(), strict=True)]
            decoded = [hashlib.sha256(data[a:b]).hexdigest() for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(own, pa.int64()), pa.array(np.diff(ends)), pa.array(texts), pa.array(decoded)], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            )

    return coded.mapInArrow(digest, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
