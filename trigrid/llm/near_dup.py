"""Near-duplicate documents by b-bit MinHash.

A document's set is its distinct five-word shingles. Rows with equal sets form a class, so exact copies never make pairs.
Each class keeps the low four bits of 128 minima, packed, and 32 band keys over four full minima each. Candidates meet in band
buckets; the share of equal packed minima, corrected for chance collisions, estimates a pair's similarity; what may reach the
threshold is confirmed on the full sets.

No bucket is expanded into all its pairs. First each member meets the smallest class of its bucket; confirmed links
give components. Then, only in buckets that still hold several components, the members outside the largest one are compared
with the rest, by blocks of bounded size. Packed signatures go through the blocks first, and only members of some pair that they don't rule out
come back to their blocks with their texts; there full sets decide, and one link for each member and other component leaves the block. A
link inside a component changes nothing and is not asked for.

Defined cases: no words or null text: an empty set, linked with nothing. One to four words: the whole sequence
is the one shingle. Rows of one doc_id count as one document; if their texts differ, the least one is
confirmed. A row with a null id takes no part and is kept.
An empty table gives an empty result.
"""

from __future__ import annotations

import functools
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, slices, texts_of

WORDS = 5
MINIMA, ROWS, BITS = 128, 4, 4
BANDS = MINIMA // ROWS
#: Texts hashed together, in bytes, so that the arrays stay small.
CHUNK = 1 << 18
#: Members of a bucket compared in one block.
BLOCK = 512
#: A class of more than one row in HOT is broadcast when rows meet their class: there are fewer than HOT of these.
HOT = 1000

_rng = np.random.Generator(np.random.PCG64(7))
_A = (_rng.integers(0, 1 << 32, MINIMA, dtype=np.uint32) | np.uint32(1))[:, None]
_B = _rng.integers(0, 1 << 32, MINIMA, dtype=np.uint32)[:, None]
_BASE = np.uint64(0x9E3779B97F4A7C15)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[32, *range(9, 14)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


@functools.lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
    up, down = np.full(n, _BASE), np.full(n, inverse)
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """A 64-bit hash of every word of the A-Z-lowered texts, and where each text's words begin (one place more than texts)."""
    data = np.frombuffer(b"\n".join(texts).lower() + b"\n", dtype=np.uint8)
    space = _SPACE[data]
    edge = np.flatnonzero(np.diff(np.concatenate(([True], space)).astype(np.int8)))
    starts, ends = edge[0::2], edge[1::2]
    up, down = _powers(1 << max(19, int(len(data)).bit_length()))
    total = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=total[1:])
    hashes = mix((total[ends] - total[starts]) * down[starts])
    first = np.concatenate(([0], np.cumsum([len(t) + 1 for t in texts])))
    return hashes, np.searchsorted(starts, first)


def shingle_sets(texts: list[bytes], words: int = WORDS) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    hashes, at = word_hashes(texts)
    n = len(hashes)
    whole = np.zeros(max(0, n - words + 1), dtype=np.uint64)
    for k in range(words):
        whole = mix(whole * np.uint64(31) + hashes[k : n - words + 1 + k]) if n >= words else whole
    out = []
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        if b - a >= words:
            out.append(np.unique(whole[a : b - words + 1]))
        elif b > a:
            h = np.full(1, b - a, dtype=np.uint64)
            for k in range(a, b):
                h = mix(h * np.uint64(37) + hashes[k])
            out.append(h)
        else:
            out.append(np.empty(0, dtype=np.uint64))
    return out


def in_chunks(texts: list[str | None], size: int = CHUNK) -> Iterator[list[bytes]]:
    own, held = [], 0
    for t in texts:
        b = (t or "").encode()
        if own and held + len(b) > size:
            yield own
            own, held = [], 0
        own.append(b)
        held += len(b)
    if own:
        yield own


def minima(shingles: np.ndarray) -> np.ndarray:
    low = np.full(MINIMA, 0xFFFFFFFF, dtype=np.uint32)
    short = (shingles >> np.uint64(32)).astype(np.uint32)
    for k in range(0, len(short), 2048):
        part = _A * short[None, k : k + 2048]
        part += _B
        np.minimum(low, part.min(axis=1), out=low)
    return low


def signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    salt = mix(np.arange(1, BANDS + 1, dtype=np.uint64) * _BASE)
    for batch in slices(batches):
        sizes, digests, packed, bands = [], [], [], []
        for texts in in_chunks(batch.column("text").to_pylist()):
            for s in shingle_sets(texts):
                sizes.append(len(s))
                if not len(s):
                    digests.append(None), packed.append(None), bands.append(None)
                    continue
                once = mix(s ^ _BASE)
                digests.append(np.array([once.sum(), mix(once + np.uint64(len(s))).sum()]).tobytes())
                low = minima(s)
                nibbles = (low & np.uint32(15)).astype(np.uint8)
                packed.append((nibbles[0::2] | nibbles[1::2] << 4).tobytes())
                pair = low.view("<u8").reshape(BANDS, ROWS // 2)
                bands.append(mix(mix(pair[:, 0] + salt) + pair[:, 1]).view(np.int64))
        yield pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(packed, pa.binary()), pa.array(bands, pa.list_(pa.int64()))],
            names=["doc_id", "n_shingles", "digest", "packed", "bands"],
        )


def estimate(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Collision-corrected similarity of packed signatures given as rows of uint64 words."""
    x = a ^ b
    x = x | x >> np.uint64(1)
    x |= x >> np.uint64(2)
    differ = np.bitwise_count(x & np.uint64(0x1111111111111111)).sum(axis=-1, dtype=np.int64)
    chance = 1 / (1 << BITS)
    return ((MINIMA - differ) / MINIMA - chance) / (1 - chance)


def floor_of(percent: int) -> float:
    """Six standard deviations of the estimate below the threshold."""
    j, chance = percent / 100, 1 / (1 << BITS)
    seen = j + (1 - j) * chance
    return j - 6 * (seen * (1 - seen) / MINIMA) ** 0.5 / (1 - chance)


def _words_of(batch: pa.RecordBatch, name: str) -> np.ndarray:
    return np.frombuffer(b"".join(batch.column(name).to_pylist()), dtype="<u8").reshape(-1, MINIMA * BITS // 64)


def components(edges: DataFrame) -> DataFrame:
    """(id, component): the smallest id reachable, for every id in ``edges`` (a, b). Alternating stars, all on executors."""
    edges = materialize(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "links")
    mark = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        small = large.where("a <> b").distinct()
        root = small.groupBy("a").agg(F.min("b").alias("m"))
        linked = small.join(root, "a")
        edges = materialize(
            linked.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(root.select("a", F.col("m").alias("b"))).distinct(),
            "stars",
        )
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == mark or not now[0]:
            break
        mark = now
    return edges.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(
        edges.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct()
    )


def _confirmed(pairs: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets reach the threshold; ``texts`` is (rep, text) and has both ends."""
    left = texts.select(F.col("rep").alias("a"), F.col("text").alias("_s"))
    right = texts.select(F.col("rep").alias("b"), F.col("text").alias("_t"))

    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple = (None, None)
        for batch in slices(batches, 128):
            keep = []
            for a, s, t in zip(batch.column("a").to_pylist(), batch.column("_s").to_pylist(), batch.column("_t").to_pylist(), strict=True):
                if last[0] != a:
                    last = (a, shingle_sets([s.encode()])[0])
                x, y = last[1], shingle_sets([t.encode()])[0]
                shared = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * shared >= percent * (len(x) + len(y) - shared))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    joined = pairs.join(right.hint("merge"), "b").join(left.hint("merge"), "a").select("a", "b", "_s", "_t")
    return joined.mapInArrow(confirm, "a long, b long")


def near_duplicates(docs: DataFrame, percent: int = 85) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (the smallest doc_id reachable over links), kept."""
    base = texts_of(docs)
    signed = materialize(base.mapInArrow(signatures, "doc_id long, n_shingles long, digest binary, packed binary, bands array<long>"), "signatures")
    usable = signed.where(F.col("doc_id").isNotNull() & (F.col("n_shingles") > 0))
    classes = usable.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.first("packed").alias("packed"), F.first("bands").alias("bands"), F.count(F.lit(1)).alias("rows"))
    classes = materialize(classes, "classes")
    slots = classes.select("rep", F.explode("bands").alias("key"))
    multi = slots.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("rep").alias("least")).where("n > 1")
    members = materialize(slots.join(multi.select("key", "least").hint("merge"), "key"), "members")
    bound = floor_of(percent)

    def likely(pairs: DataFrame) -> DataFrame:
        """Pairs that the packed signatures don't rule out."""

        def sift(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if batch.num_rows:
                    yield batch.select(["a", "b"]).filter(pa.array(estimate(_words_of(batch, "_p"), _words_of(batch, "_q")) >= bound))

        p, q = (classes.select(F.col("rep").alias(k), F.col("packed").alias(v)) for k, v in (("a", "_p"), ("b", "_q")))
        return pairs.join(q.hint("merge"), "b").join(p.hint("merge"), "a").mapInArrow(sift, "a long, b long")

    first = materialize(likely(members.where("rep <> least").select(F.col("least").alias("a"), F.col("rep").alias("b")).distinct()), "pairs")
    # Whole texts of classes that meet another one in a bucket; one row each.
    ends = members.select("rep").distinct()
    whole = base.join(ends.hint("merge"), base["doc_id"] == ends["rep"])
    texts = materialize(whole.groupBy("rep").agg(F.min("text").alias("text")), "texts")
    links = materialize(_confirmed(first, texts, percent), "confirmed")
    label = components(links)

    held = members.select("key", "rep").join(label.withColumnRenamed("id", "rep").hint("merge"), "rep", "left")
    held = held.select("key", "rep", F.coalesce("component", "rep").alias("component"))
    per = held.groupBy("key", "component").agg(F.count(F.lit(1)).alias("n"))
    opened = (
        per.groupBy("key")
        .agg(F.max(F.struct("n", "component")).alias("top"), F.sum("n").alias("total"), F.count(F.lit(1)).alias("kinds"))
        .where("kinds > 1")
        .select("key", F.col("top.component").alias("main"), F.ceil(F.col("top.n") / BLOCK).cast("int").alias("mains"), F.ceil((F.col("total") - F.col("top.n")) / BLOCK).cast("int").alias("others"))
    )
    rest = held.join(opened.hint("merge"), "key").join(classes.select("rep", "packed", "bands").hint("merge"), "rep")
    rest = rest.withColumn("outside", F.col("component") != F.col("main")).withColumn("h", F.xxhash64("rep"))
    # A member outside meets every block; a member of the main component meets the blocks of those outside.
    i = F.when(F.col("outside"), F.pmod("h", "others")).cast("int")
    to = F.when(
        F.col("outside"),
        F.concat(
            F.transform(F.sequence(F.lit(0), F.col("mains") - 1), lambda j: F.struct(i.alias("i"), j.alias("j"), F.lit(True).alias("query"))),
            F.transform(F.sequence(F.lit(0), F.col("others") - 1), lambda j: F.struct(i.alias("i"), (-1 - j).alias("j"), F.lit(True).alias("query"))),
            F.transform(F.sequence(F.lit(0), F.col("others") - 1), lambda j: F.struct(j.alias("i"), (-1 - i).alias("j"), F.lit(False).alias("query"))),
        ),
    ).otherwise(F.transform(F.sequence(F.lit(0), F.col("others") - 1), lambda j: F.struct(j.alias("i"), F.pmod("h", "mains").cast("int").alias("j"), F.lit(False).alias("query"))))
    columns = ["rep", "component", "packed", "bands"]
    dealt = rest.select("key", *columns, F.explode(to).alias("to")).select("key", "to.i", "to.j", "to.query", *columns)
    by_block = lambda df: df.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    schema = "key long, i int, j int, query boolean, rep long, component long, packed binary, bands array<long>"
    likely_ones = materialize(by_block(dealt).mapInArrow(functools.partial(_blocks, functools.partial(_survivors, bound)), schema), "survivors")
    with_texts = likely_ones.join(texts.hint("merge"), "rep").select("key", "i", "j", "query", *columns, "text")
    more = by_block(with_texts).mapInArrow(functools.partial(_blocks, functools.partial(_linked, bound, percent)), "a long, b long")
    label = components(links.unionByName(more))

    of_class = classes.select("digest", "rep", "rows").join(label.withColumnRenamed("id", "rep"), "rep", "left")
    of_class = of_class.select(F.col("digest").alias("own"), F.coalesce("component", "rep").alias("component"), "rows")
    mine = signed.select("doc_id", "n_shingles", "digest")
    # Rows without a class keep to themselves; rows of large classes meet them by broadcast, so that no class is a hot key.
    large = F.col("rows") > max(1, signed.count() // HOT)
    hot = mine.join(F.broadcast(of_class.where(large).select("own", F.col("component").alias("of_hot"))), F.col("digest") == F.col("own"), "left").drop("own")
    settled = hot.where(F.col("of_hot").isNotNull() | F.col("digest").isNull()).select("doc_id", "n_shingles", F.col("of_hot").alias("component"))
    others = hot.where(F.col("of_hot").isNull() & F.col("digest").isNotNull()).drop("of_hot")
    met = others.join(of_class.where(~large).hint("merge"), F.col("digest") == F.col("own"), "left").select("doc_id", "n_shingles", "component")
    # Rows of one doc_id are one document: it is reached by whatever one of them reaches.
    component = F.when(F.col("component").isNull(), F.col("doc_id")).otherwise(F.least("component", "doc_id")).alias("component_id")
    every = settled.unionByName(met).select("doc_id", "n_shingles", component)
    return every.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def shared_counts(left: list[np.ndarray], right: list[np.ndarray], width: int = 4096) -> np.ndarray:
    """How many elements each set of ``left`` has in common with each of ``right``: products of membership columns."""
    both = left + right
    row = np.repeat(np.arange(len(both)), [len(s) for s in both])
    label = np.unique(np.concatenate(both), return_inverse=True)[1] if len(row) else np.empty(0, np.int64)
    order = np.argsort(label, kind="stable")
    row, label = row[order], label[order]
    out = np.zeros((len(left), len(right)), dtype=np.float32)
    for k in range(0, int(label[-1]) + 1 if len(label) else 0, width):
        part = slice(np.searchsorted(label, k), np.searchsorted(label, k + width))
        member = np.zeros((len(both), width), dtype=np.float32)
        member[row[part], label[part] - k] = 1
        out += member[: len(left)] @ member[len(left) :].T
    return out.astype(np.int64)


def _block(batches: list[pa.RecordBatch]) -> pa.RecordBatch | None:
    """A block as one batch, unless it has queries only or none."""
    t = pa.Table.from_batches(batches)
    query = t.column("query").to_numpy()
    return None if query.all() or not query.any() else t.combine_chunks().to_batches()[0]


def _pairs(t: pa.RecordBatch, bound: float) -> tuple[np.ndarray, np.ndarray]:
    """Queries of a block and what each may be linked with: of another component, by signature, and met here first."""
    query = t.column("query").to_numpy(zero_copy_only=False)
    key, j = t.column("key")[0].as_py(), t.column("j")[0].as_py()
    sigs, rep, comp = _words_of(t, "packed"), t.column("rep").to_numpy(), t.column("component").to_numpy()
    bands = t.column("bands").flatten().to_numpy().reshape(len(rep), BANDS)
    other, asks, meets = np.flatnonzero(~query), [], []
    for k in np.flatnonzero(query):
        near = other[(comp[other] != comp[k]) & (estimate(sigs[k][None, :], sigs[other]) >= bound)]
        if j < 0:  # two members outside the main component: each is the other's query
            near = near[rep[near] > rep[k]]
        # A pair is looked at in the first bucket that it shares.
        near = near[bands[k][(bands[near] == bands[k]).argmax(axis=1)] == key]
        asks.append(np.full(len(near), k)), meets.append(near)
    return np.concatenate(asks), np.concatenate(meets)


def _survivors(bound: float, batches: list[pa.RecordBatch]) -> pa.RecordBatch | None:
    """The rows of a block that are in some pair."""
    t = _block(batches)
    if t is None:
        return None
    asks, meets = _pairs(t, bound)
    return t.take(pa.array(np.union1d(asks, meets))) if len(asks) else None


def _linked(bound: float, percent: int, batches: list[pa.RecordBatch]) -> pa.RecordBatch | None:
    """One confirmed link, if there is any, for each query and each other component of a block."""
    t = _block(batches)
    if t is None:
        return None
    asks, meets = _pairs(t, bound)
    rep, comp = t.column("rep").to_numpy(), t.column("component").to_numpy()
    if not len(asks):
        return None
    left, lk = np.unique(asks, return_inverse=True)
    right, rk = np.unique(meets, return_inverse=True)
    text = t.column("text")
    sets = {int(k): s for k in {*left.tolist(), *right.tolist()} for s in shingle_sets([text[k].as_py().encode()])}
    ls, rs = [sets[k] for k in left.tolist()], [sets[k] for k in right.tolist()]
    if len(asks) > 64:
        shared = shared_counts(ls, rs)[lk, rk]
    else:
        shared = np.array([len(np.intersect1d(ls[x], rs[y], assume_unique=True)) for x, y in zip(lk, rk, strict=True)])
    union = np.array([len(s) for s in ls])[lk] + np.array([len(s) for s in rs])[rk] - shared
    good = 100 * shared >= percent * union
    asks, meets = asks[good], meets[good]
    once = np.unique(np.stack([rep[asks], comp[meets]]), axis=1, return_index=True)[1] if len(asks) else []
    return pa.RecordBatch.from_arrays([pa.array(rep[asks[once]] if len(asks) else [], pa.int64()), pa.array(rep[meets[once]] if len(asks) else [], pa.int64())], names=["a", "b"])


def _blocks(work: Callable, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """What ``work`` makes of each block, from rows sorted by block."""
    held: list[pa.RecordBatch] = []
    now = None

    for batch in batches:
        keys = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in ("key", "i", "j")], axis=1)
        if not len(keys):
            continue
        cuts = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), len(keys)]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            key = tuple(keys[a])
            if key != now and held:
                if (found := work(held)) is not None:
                    yield found
                held = []
            now = key
            held.append(batch.slice(a, b - a))
    if held and (found := work(held)) is not None:
        yield found


def keep_one(docs: DataFrame, percent: int = 85) -> DataFrame:
    """The rows of ``docs`` whose document is the smallest of its group; columns as they are."""
    gone = near_duplicates(docs, percent).where(~F.col("kept")).select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone.hint("shuffle_hash"), docs["doc_id"].cast("long") == gone["_gone"], "left_anti")
