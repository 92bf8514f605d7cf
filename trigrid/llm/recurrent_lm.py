"""Language-model scoring with a gated recurrent network in numpy.

Words are counted over the whole corpus by a 64-bit hash: tasks count locally, partial counts meet in hash buckets as packed
arrays. The most frequent words form the network's vocabulary; its output softmax is factored into classes of words of like
frequency, and all other words share one entry within which the corpus counts decide. The network starts from the
corpus frequencies and learns by truncated backpropagation over all training documents, each in one round, in tasks whose weights
are averaged each round. Scoring carries the state across windows, so a document's log-likelihood is that of its whole text.

A document is held out if crc32(doc_id as text) mod 7 is 2. Tokens are the A-Z-lowered words and one end. ``vocabulary``, ``width`` (entries
in a class), ``hidden`` and ``rounds`` are parameters of score_documents(); work grows with the first two roots and with hidden.

Defined cases: null or empty text is the end alone. A row with a null id trains (its id reads as "null"); repeated rows count
each. An empty table gives an empty result. Without training tokens N and V are 0 and the network is uniform over one entry.
"""

from __future__ import annotations

import heapq
import io
import math
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, texts_of
from .near_dup import word_hashes

END = np.uint64(0x5851F42D4C957F2D)
FOLDS, HELD = 7, 2
VOCAB, CLASS = 1024, 32  # entries of the softmax, and entries in a class
HIDDEN, WINDOW, LANES = 16, 32, 192
RUN = 32  # entries whose gradients are added up by one product
STEP_LANES, STATES, BLOCK = 512, 1 << 15, 2048  # in scoring: documents in step, states kept at once, logits made at once
CHUNK_BYTES = 8 << 20  # text in one scoring chunk
BUCKET_BYTES = 64 << 20  # text whose words' counts stand in one bucket
LEARN_BYTES = 8 << 20  # text for one training task
PARTS = 20_000  # partitions at most; each takes its chunks one after another


def held_out(ids: Column) -> Column:
    return F.pmod(F.crc32(F.coalesce(ids.cast("string"), F.lit("null")).cast("binary")), F.lit(FOLDS)) == HELD


def tokens(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """The token hashes of all texts, an end after each, and where each text's tokens begin (one place more than texts)."""
    parts, sizes, own, held = [], [], [], 0

    def flush() -> None:
        h, at = word_hashes(own)
        n = len(own)
        out = np.empty(len(h) + n, dtype=np.uint64)
        ends = at[1:] + np.arange(n)
        word = np.ones(len(out), dtype=bool)
        word[ends] = False
        out[word], out[ends] = h, END
        parts.append(out), sizes.append(np.diff(at) + 1)

    for t in texts:
        own.append((t or "").encode())
        held += len(own[-1])
        if held > 1 << 19:
            flush()
            own, held = [], 0
    if own:
        flush()
    if not parts:
        return np.empty(0, np.uint64), np.zeros(1, np.int64)
    return np.concatenate(parts), np.concatenate(([0], np.cumsum(np.concatenate(sizes))))


# -- corpus counts -----------------------------------------------------------------------------------------------


def _split(hashes: np.ndarray, buckets: int) -> list[tuple[int, slice]]:
    """Slices of sorted hashes by bucket (the hash's leading bits, scaled)."""
    own = (hashes >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)
    cuts = np.searchsorted(own, np.arange(buckets + 1))
    return [(b, slice(int(cuts[b]), int(cuts[b + 1]))) for b in range(buckets) if cuts[b + 1] > cuts[b]]


def corpus_counts(docs: DataFrame, buckets: int) -> DataFrame:
    """One row for each bucket: its hashes (sorted u64) and their counts (i64) in the training documents, packed."""

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = np.empty(0, np.uint64), np.empty(0, np.int64)

        def rows() -> pa.RecordBatch:
            cut = _split(keys, buckets)
            return pa.RecordBatch.from_arrays(
                [pa.array([b for b, _ in cut], pa.int32()), pa.array([keys[s].tobytes() for _, s in cut], pa.binary()), pa.array([counts[s].tobytes() for _, s in cut], pa.binary())],
                names=["bucket", "hashes", "counts"],
            )

        for batch in batches:
            h, _ = tokens(batch.column("text").to_pylist())
            if not len(h):
                continue
            k, c = np.unique(h, return_counts=True)
            keys, counts = _added([keys, k], [counts, c])
            if len(keys) > 2_000_000:
                yield rows()
                keys, counts = np.empty(0, np.uint64), np.empty(0, np.int64)
        if len(keys):
            yield rows()

    def total(key: tuple, table: pa.Table) -> pa.Table:
        k, c = _added(
            [np.frombuffer(x, np.uint64) for x in table.column("hashes").to_pylist()], [np.frombuffer(x, np.int64) for x in table.column("counts").to_pylist()]
        )
        return pa.table({"bucket": pa.array([key[0].as_py()], pa.int32()), "hashes": pa.array([k.tobytes()], pa.binary()), "counts": pa.array([c.tobytes()], pa.binary()), "n": pa.array([int(c.sum())]), "v": pa.array([len(k)])})

    schema = "bucket int, hashes binary, counts binary"
    train = docs.where(~held_out(F.col("doc_id")))
    return train.mapInArrow(local, schema).groupBy("bucket").applyInArrow(total, schema + ", n long, v long")


def _added(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    k, inverse = np.unique(np.concatenate(keys), return_inverse=True)
    return k, np.bincount(inverse, weights=np.concatenate(counts), minlength=len(k)).astype(np.int64)


def _level(c: np.ndarray) -> np.ndarray:
    """Counts under 64 each have a level, larger ones eight for each doubling."""
    return np.where(c < 64, c, 64 + np.floor(8 * np.log2(np.maximum(c, 64) / 64))).astype(np.int64)


def most_frequent(counts: DataFrame, size: int) -> tuple[np.ndarray, np.ndarray]:
    """The ``size`` most frequent hashes and their counts, most frequent first, of equal ones the smaller.

    A count of words by level of frequency (some hundred rows) says from which level on words are needed, and of that level's words those
    under a hash limit, so what reaches the driver stays near ``size``.
    """

    def levels(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for y in batch.column("counts").to_pylist():
                level, n = np.unique(_level(np.frombuffer(y, np.int64)), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(level), pa.array(n)], names=["level", "n"])

    found = {r["level"]: r["n"] for r in counts.mapInArrow(levels, "level long, n long").groupBy("level").agg(F.sum("n").alias("n")).collect()}
    held, edge, limit = 0, 0, 1 << 64
    for level in sorted(found, reverse=True):
        edge, need = level, size - held
        held += found[level]
        if held >= size:
            # In a level of one count the smallest hashes are wanted; a level of several counts is taken whole.
            limit = min(1 << 64, (1 << 64) * (4 * need + 64) // found[level]) if level < 64 else 1 << 64
            break

    def top(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for x, y in zip(batch.column("hashes").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                k, c = np.frombuffer(x, np.uint64), np.frombuffer(y, np.int64)
                level = _level(c)
                good = (level > edge) | ((level == edge) & (k <= np.uint64(limit - 1)))
                yield pa.RecordBatch.from_arrays([pa.array(k[good].view(np.int64)), pa.array(c[good])], names=["h", "c"])

    t = counts.mapInArrow(top, "h long, c long").toArrow()
    k, c = t.column("h").to_numpy().view(np.uint64), t.column("c").to_numpy()
    best = np.lexsort((k, -c))[:size]
    return k[best], c[best]


# -- the network -------------------------------------------------------------------------------------------------


@dataclass
class Net:
    """Entry 0 stands for all words outside the vocabulary; entry k for hash k-1 of the frequency order. Classes are runs of entries."""

    hashes: np.ndarray  # sorted
    entries: np.ndarray  # entry of each sorted hash
    weights: dict[str, np.ndarray]
    rare: tuple[int, int]  # count and number of the words outside
    learned: int = 0  # tokens that backpropagation has seen

    @property
    def size(self) -> int:
        return len(self.weights["x"])

    def entry(self, hashes: np.ndarray) -> np.ndarray:
        if not len(self.hashes):
            return np.zeros(len(hashes), dtype=np.int64)
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.entries[at], 0)


def start_net(hashes: np.ndarray, counts: np.ndarray, n: int, v: int, hidden: int = HIDDEN, width: int = CLASS) -> Net:
    """Random small weights; the output's biases give the corpus frequencies."""
    size = len(hashes) + 1
    rare = n - int(counts.sum())
    rng = np.random.Generator(np.random.PCG64(11))
    classes = -(-size // width)
    share = np.concatenate(([rare + 1.0], counts + 1.0))
    padded = np.full(classes * width, 1e-9)
    padded[:size] = share
    by_class = padded.reshape(classes, width)
    small = lambda *s: (rng.standard_normal(s) * 0.08).astype(np.float32)
    weights = {
        "x": small(size, 3 * hidden), "u": small(hidden, 3 * hidden), "c": small(hidden, classes), "w": small(classes, hidden, width),
        "cb": np.log(by_class.sum(1) / padded.sum()).astype(np.float32), "wb": np.log(by_class / by_class.sum(1, keepdims=True)).astype(np.float32),
    }
    order = np.argsort(hashes)
    return Net(hashes[order], order + 1, weights, (rare, v - len(hashes)))


def by_gate(m: np.ndarray) -> np.ndarray:
    """Rows of three gates' values as (3, rows, hidden), each gate's own contiguous."""
    return np.ascontiguousarray(m.reshape(len(m), 3, -1).transpose(1, 0, 2))


def _scaled(m: np.ndarray) -> np.ndarray:
    """``by_gate``, times what makes each gate a reciprocal of 1 + exp: -1 for the sigmoids, -2 for tanh(a) = 2 / (1 + exp(-2a)) - 1."""
    return by_gate(m) * np.array([-1, -1, -2], dtype=m.dtype)[:, None, None]


def _advance(gx: np.ndarray, u: np.ndarray, h: np.ndarray, gates: np.ndarray, far: np.ndarray, new: np.ndarray, out: np.ndarray) -> np.ndarray:
    """One step of the gated unit from scaled (3, lanes, hidden) inputs and weights: fills gates (reset and update), far (scaled), new and the next state."""
    np.matmul(h, u[:2], out=gates)
    np.matmul(h, u[2], out=far)
    gates += gx[:2]
    np.exp(gates, out=gates)
    gates += 1
    np.reciprocal(gates, out=gates)
    np.multiply(gates[0], far, out=new)
    new += gx[2]
    np.exp(new, out=new)
    new += 1
    np.divide(2, new, out=new)
    new -= 1
    np.subtract(h, new, out=out)
    out *= gates[1]
    out += new
    return out


def cell(w: dict[str, np.ndarray], entry: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, tuple]:
    """One step of the gated unit; the new state, and the gates and the new part it was made of."""
    gates, new = np.empty((2, *h.shape), dtype=h.dtype), np.empty_like(h)
    with np.errstate(over="ignore"):
        return _advance(_scaled(w["x"][entry]), _scaled(w["u"]), h, gates, np.empty_like(h), new, np.empty_like(h)), (gates, new)


class _Room(dict):
    """Arrays by name that are made once and used again at the same size or less; what they hold is left over."""

    def take(self, name: str, shape: tuple[int, ...], dtype: np.dtype) -> np.ndarray:
        size = math.prod(shape)
        if name not in self or self[name].size < size or self[name].dtype != dtype:
            self[name] = np.empty(size, dtype=dtype)
        return self[name][:size].reshape(shape)


def _sorted_by(values: np.ndarray, size: int) -> np.ndarray:
    """The stable order of values under ``size``. Sixteen bits sort by radix."""
    return np.argsort(values.astype(np.int16 if size <= 1 << 15 else np.int64), kind="stable")


def _both(w: dict[str, np.ndarray]) -> np.ndarray:
    """For each class the weights of the logits of all classes and of its own entries, side by side, the biases as a last row."""
    classes, hidden, width = w["w"].shape
    out = np.empty((classes, hidden + 1, classes + width), dtype=w["w"].dtype)
    out[:, :hidden, :classes], out[:, hidden, :classes] = w["c"], w["cb"]
    out[:, :hidden, classes:], out[:, hidden, classes:] = w["w"], w["wb"]
    return out


def _with_one(states: np.ndarray, out: np.ndarray) -> np.ndarray:
    """States with a one behind each, which meets the biases."""
    out[:, :-1] = states
    out[:, -1] = 1
    return out


def _exp_sums(x: np.ndarray, classes: int, both: np.ndarray, own: np.ndarray) -> np.ndarray:
    """Logits become unnormalised probabilities in place; the sums over classes and over the class's entries. Logits over 60 count as 60, so no
    exponential passes its type's range; they are looked at only where the weights let one be so large."""
    highest = (np.abs(both[:, :-1]).sum(1) * max(1, float(np.abs(own).max(initial=0))) + both[:, -1]).max()
    if not highest <= 60:
        np.minimum(x, 60, out=x)
    np.exp(x, out=x)
    part = np.zeros((x.shape[1], 2), dtype=x.dtype)
    part[:classes, 0], part[classes:, 1] = 1, 1
    return x @ part


def log_probs(w: dict[str, np.ndarray], states: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Natural log probability of each target entry: its class, then the entry in its class."""
    classes, hidden, width = w["w"].shape
    both, group = _both(w), target // width
    order = _sorted_by(group, classes)
    cuts = np.searchsorted(group[order], np.arange(classes + 1)).tolist()
    out, room = np.empty(len(target), dtype=states.dtype), _Room()
    for k, (first, last) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
        for a in range(first, last, BLOCK):
            at = order[a : min(last, a + BLOCK)]
            own = _with_one(states[at], room.take("own", (len(at), hidden + 1), states.dtype))
            x = np.matmul(own, both[k], out=room.take("x", (len(at), classes + width), states.dtype))
            found = np.minimum(x[:, k], 60) + np.minimum(x[np.arange(len(at)), classes + target[at] % width], 60)
            out[at] = found - np.log(_exp_sums(x, classes, both[k : k + 1], own)).sum(1)
    return out


def _sums(index: np.ndarray, values: np.ndarray, size: int, room: _Room) -> np.ndarray:
    """The sum of the rows of ``values`` (gates, rows, hidden) that have each index: runs of ``RUN`` indices, as products with a 0/1 matrix."""
    order = _sorted_by(index, size)
    own, kind = index[order], values.dtype
    cuts = np.searchsorted(own, np.arange(0, size + RUN, RUN)).tolist()
    rows = room.take("rows", values.shape, kind)
    for k, v in enumerate(values):
        np.take(v, order, axis=0, out=rows[k], mode="clip")
    hot = room.take("hot", (len(own), RUN), kind)
    hot[:] = 0
    hot.reshape(-1)[np.arange(len(own)) * RUN + own % RUN] = 1
    out = np.zeros((len(values), (len(cuts) - 1) * RUN, values.shape[2]), dtype=kind)
    for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
        if a < b:
            np.matmul(hot[a:b].T, rows[:, a:b], out=out[:, k * RUN : (k + 1) * RUN])
    return out[:, :size].transpose(1, 0, 2).reshape(size, -1)


def gradients(
    w: dict[str, np.ndarray], inputs: np.ndarray, targets: np.ndarray, real: np.ndarray, h: np.ndarray, fresh: np.ndarray | None = None, room: _Room | None = None
) -> tuple[dict[str, np.ndarray], np.ndarray, float]:
    """Backpropagation through one window; inputs, targets, real and fresh (a document begins) are (steps, lanes). Gradients, last state, loss."""
    steps, lanes = inputs.shape
    classes, hidden, width = w["w"].shape
    kind, room = w["u"].dtype, _Room() if room is None else room
    cuts_in = [np.flatnonzero(f) for f in fresh] if fresh is not None and fresh.any() else [()] * steps
    x, u = _scaled(w["x"]), _scaled(w["u"])
    gx = room.take("gx", (3, steps, lanes, hidden), kind)
    for k in range(3):
        np.take(x[k], inputs, axis=0, out=gx[k], mode="clip")
    gates, (before, far, new, states) = room.take("gates", (2, steps, lanes, hidden), kind), room.take("kept", (4, steps, lanes, hidden), kind)
    with np.errstate(over="ignore"):
        for t in range(steps):
            before[t] = h
            if len(cuts_in[t]):
                before[t, cuts_in[t]] = 0
            h = _advance(gx[:, t], u, before[t], gates[:, t], far[t], new[t], states[t])
    h = h.copy()

    # The output's logits and its gradient, rows in the order of their target's class.
    both, live, target = _both(w), np.flatnonzero(real.reshape(-1)), targets.reshape(-1)
    live = live[_sorted_by(target[live] // width, classes)]
    target = target[live]
    group, n, wide = target // width, len(live), classes + width
    cuts = np.searchsorted(group, np.arange(classes + 1)).tolist()
    runs = [(k, a, b) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if a < b]
    own = _with_one(states.reshape(-1, hidden)[live], room.take("own", (n, hidden + 1), kind))
    d, back = room.take("d", (n, wide), kind), room.take("back", (n, hidden), kind)
    for k, a, b in runs:
        np.matmul(own[a:b], both[k], out=d[a:b])
    flat, places = d.reshape(-1), np.arange(n) * wide
    places = np.concatenate((places + group, places + classes + target % width))
    loss = -float(np.minimum(flat[places], 60).sum())
    total = _exp_sums(d, classes, both, own)
    loss += float(np.log(total).sum())
    d[:, :classes] /= total[:, :1]
    d[:, classes:] /= total[:, 1:]
    flat[places] -= 1
    of_both = np.zeros_like(both)
    for k, a, b in runs:
        np.matmul(own[a:b].T, d[a:b], out=of_both[k])
        np.matmul(d[a:b], both[k, :hidden].T, out=back[a:b])
    of_c = of_both[:, :, :classes].sum(0)
    g = {"w": of_both[:, :hidden, classes:], "wb": of_both[:, hidden, classes:], "c": of_c[:hidden], "cb": of_c[hidden]}
    ds = room.take("ds", (steps * lanes, hidden), kind)
    if n < len(ds):
        ds[:] = 0
    ds[live] = back
    ds = ds.reshape(steps, lanes, hidden)

    # All gradients at a step are that of its state times what doesn't depend on it, so those factors are made for all steps at once, and
    # each step's products take their place: of reset, of update, of the new part by its state and by its input.
    r, z = gates
    of = room.take("of", (4, steps, lanes, hidden), kind)
    np.multiply(new, new, out=of[3])
    np.subtract(1, of[3], out=of[3])
    np.subtract(1, z, out=of[1])
    of[3] *= of[1]
    of[1] *= z
    np.subtract(before, new, out=of[2])
    of[1] *= of[2]
    np.multiply(of[3], r, out=of[2])
    np.subtract(1, r, out=of[0])
    of[0] *= of[2]
    of[0] *= far
    of[0] *= -0.5  # far is scaled
    back_u, parts = np.ascontiguousarray(by_gate(w["u"]).transpose(0, 2, 1)), room.take("parts", (3, lanes, hidden), kind)
    dh = np.zeros((lanes, hidden), dtype=kind)
    for t in range(steps - 1, -1, -1):
        dh += ds[t]
        now = of[:, t]
        now *= dh
        np.matmul(now[:3], back_u, out=parts)
        dh *= z[t]
        for k in range(3):
            dh += parts[k]
        if len(cuts_in[t]):
            dh[cuts_in[t]] = 0
    of = of.reshape(4, -1, hidden)
    g["u"] = (before.reshape(-1, hidden).T @ of[:3]).transpose(1, 0, 2).reshape(hidden, -1)
    of[2] = of[3]
    g["x"] = _sums(inputs.reshape(-1), of[:3], len(w["x"]), room)
    return g, h, loss


def lanes_of(streams: list[np.ndarray], lanes: int) -> list[list[int]]:
    """Documents dealt to lanes of like length, the longest first; lanes by length."""
    heap = [(0, k) for k in range(min(lanes, len(streams)))]
    own: list[list[int]] = [[] for _ in heap]
    for i in sorted(range(len(streams)), key=lambda i: -len(streams[i])):
        size, k = heapq.heappop(heap)
        own[k].append(i)
        heapq.heappush(heap, (size + len(streams[i]), k))
    return sorted(own, key=lambda x: -sum(len(streams[i]) for i in x))


def learn(net: Net, streams: list[np.ndarray], lanes: int = LANES, rate: float = 0.02, momentum: float = 0.8, memory: float = 0.98) -> tuple[dict[str, np.ndarray], int]:
    """Truncated backpropagation over documents (arrays of entries) in lanes, one document after another in each; the weights and the tokens seen.

    Steps go by running means of gradients and of their squares, rise over the first ten windows and fall to a tenth at the end.
    """
    # All weights stand in one array, of which w holds views.
    flat = np.concatenate([v.reshape(-1) for v in net.weights.values()])
    cuts = np.cumsum([v.size for v in net.weights.values()])[:-1]
    w = {k: part.reshape(v.shape) for (k, v), part in zip(net.weights.items(), np.split(flat, cuts), strict=True)}
    mean, square, change, room = np.zeros_like(flat), np.zeros_like(flat), np.empty_like(flat), _Room()
    end, total = int(net.entry(np.array([END]))[0]), sum(map(len, streams))
    own = [i for i in lanes_of(streams, lanes) if i]
    if not own:
        return w, 0
    sizes = [sum(len(streams[i]) for i in lane) for lane in own]
    target = np.zeros((sizes[0], len(own)), dtype=np.int32)
    fresh, real = np.zeros(target.shape, dtype=bool), np.zeros(target.shape, dtype=bool)
    for j, lane in enumerate(own):
        at = 0
        for i in lane:
            fresh[at, j] = True
            target[at : at + len(streams[i]), j] = streams[i]
            at += len(streams[i])
        real[:at, j] = True
    inputs = np.concatenate([np.full((1, len(own)), end, dtype=np.int32), target[:-1]])
    inputs[fresh] = end
    h, seen = np.zeros((len(own), w["u"].shape[0]), dtype=np.float32), 0
    for step, t in enumerate(range(0, sizes[0], WINDOW), 1):
        live = max(1, int(real[t].sum()))
        part = (slice(t, t + WINDOW), slice(0, live))
        g, h, _ = gradients(w, inputs[part], target[part], real[part], h[:live], fresh[part], room)
        n = int(real[part].sum())
        size = rate * min(1, step / 10) * (1 - 0.9 * seen / total)
        seen += n
        d = np.concatenate([g[k].reshape(-1) for k in w])
        d /= n
        np.subtract(d, mean, out=change)
        change *= 1 - momentum
        mean += change
        np.multiply(d, d, out=d)
        d -= square
        d *= 1 - memory
        square += d
        np.divide(square, 1 - memory**step, out=d)
        np.sqrt(d, out=d)
        d += 1e-5
        np.divide(mean, d, out=change)
        change *= size / (1 - momentum**step)
        flat -= change
    return w, seen


def _packed(w: dict[str, np.ndarray], seen: int) -> bytes:
    out = io.BytesIO()
    np.savez(out, seen=np.int64(seen), **w)
    return out.getvalue()


def _unpacked(data: bytes) -> tuple[dict[str, np.ndarray], int]:
    with np.load(io.BytesIO(data)) as z:
        return {k: z[k] for k in z.files if k != "seen"}, int(z["seen"])


def _mean(key: tuple, table: pa.Table) -> pa.Table:
    total, all_seen = None, 0
    for data in table.column("weights").to_pylist():
        w, seen = _unpacked(data)
        all_seen += seen
        w = {k: v.astype(np.float64) * seen for k, v in w.items()}
        total = w if total is None else {k: total[k] + w[k] for k in w}
    return pa.table({"slot": pa.array([key[0].as_py() // 32], pa.int32()), "weights": pa.array([_packed({k: (v / max(1, all_seen)).astype(np.float32) for k, v in total.items()}, all_seen)], pa.binary())})


def _dealt(rows: DataFrame, key: str, n: int, *order: str) -> DataFrame:
    """Rows by a key 0..n-1, each key's in one partition of its own (or, past ``PARTS``, one after another in as many keys each as the rest)."""
    parts = min(n, PARTS)
    return rows.repartitionById(parts, F.pmod(F.col(key), F.lit(parts)).cast("int")).sortWithinPartitions(key, *order)


def _groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[int, pa.Table]]:
    """Runs of rows of one key, from batches sorted by it."""
    now, held = None, []
    for batch in batches:
        keys = batch.column(key).to_numpy()
        if not len(keys):
            continue
        cuts = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if held and keys[a] != now:
                yield int(now), pa.Table.from_batches(held)
                held = []
            now = keys[a]
            held.append(batch.slice(a, b - a))
    if held:
        yield int(now), pa.Table.from_batches(held)


def by_size(docs: DataFrame, salt: str, each: int) -> tuple[DataFrame, int]:
    """Rows with a ``chunk``: by hash among chunks of ``each`` bytes of texts of like length (of one, four, sixteen... times 8192 bytes at most), as
    documents that are scored or learned in step should end together; and the number of chunks."""
    length = F.coalesce(F.octet_length("text"), F.lit(0))
    kind = F.when(length <= 8192, F.lit(0)).otherwise(F.least(F.lit(8), F.ceil(F.log2(length / 8192) / 2).cast("int")))
    sizes = {r["kind"]: r["n"] for r in docs.groupBy(kind.alias("kind")).agg(F.sum(length).alias("n")).collect()}  # nine rows
    base, counts, total = [], [], 0
    for k in range(9):
        base.append(total), counts.append(max(1, -(-sizes.get(k, 0) // each)))
        total += counts[-1] if k in sizes else 0
    pick = lambda values: F.get(F.array(*(F.lit(v) for v in values)), kind)
    chunk = pick(base) + F.pmod(F.xxhash64(F.lit(salt), "doc_id", "text"), pick(counts)).cast("int")
    return docs.withColumn("chunk", chunk.cast("int")), max(1, total)


def train(docs: DataFrame, net: Net, rounds: int = 2) -> Net:
    """Rounds of learning in parallel tasks, each document in one round, then the mean of their weights, by tokens seen."""
    turns = docs.where(~held_out(F.col("doc_id"))).withColumn("turn", F.pmod(F.xxhash64(F.lit("learn"), "doc_id", "text"), F.lit(rounds)))
    dealt, tasks = by_size(turns, "task", rounds * LEARN_BYTES)
    for turn in range(rounds):
        own = dealt.where(F.col("turn") == turn).select("doc_id", "text", F.col("chunk").alias("slot"))

        def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for slot, table in _groups(batches, "slot"):
                h, at = tokens(table.sort_by("doc_id").column("text").to_pylist())
                e = net.entry(h)
                w, seen = learn(net, [e[a:b] for a, b in zip(at[:-1], at[1:], strict=True)])
                yield pa.RecordBatch.from_arrays([pa.array([slot // 32], pa.int32()), pa.array([_packed(w, seen)], pa.binary())], names=["slot", "weights"])

        # Serialised when the plan is made, so each round keeps the network it started from.
        found, left = _dealt(own, "slot", tasks).mapInArrow(task, "slot int, weights binary"), -(-tasks // 32)
        while True:
            found = found.groupBy("slot").applyInArrow(_mean, "slot int, weights binary")
            if left == 1:
                break
            left = -(-left // 32)
        rows = found.select("weights").toArrow().column(0).to_pylist()  # one row
        if rows:
            weights, seen = _unpacked(rows[0])
            net = Net(net.hashes, net.entries, weights, net.rare, net.learned + seen)
    return net


def score_entries(net: Net, entries: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Natural log probability of each token's entry, documents of like length in step, the state carried from window to window."""
    out = np.zeros(len(entries), dtype=np.float64)
    order = np.argsort(-np.diff(at), kind="stable")
    x, u, end = _scaled(net.weights["x"]), _scaled(net.weights["u"]), int(net.entry(np.array([END]))[0])
    hidden, kind = u.shape[1], u.dtype
    gx, gates, (far, new) = (np.empty((k, STEP_LANES, hidden), dtype=kind) for k in (3, 2, 2))
    states, places = np.empty((STATES + STEP_LANES, hidden), dtype=kind), np.empty(STATES + STEP_LANES, dtype=np.int64)
    held = 0
    for k in range(0, len(order), STEP_LANES):
        own = order[k : k + STEP_LANES]
        starts, sizes = at[own], at[own + 1] - at[own]
        live_at = len(sizes) - np.searchsorted(sizes[::-1], np.arange(sizes[0]), side="right")
        h, before = np.zeros((len(own), hidden), dtype=kind), np.full(len(own), end)
        with np.errstate(over="ignore"):
            for t, live in enumerate(live_at.tolist()):
                for gate in range(3):
                    x[gate].take(before[:live], axis=0, out=gx[gate, :live], mode="clip")
                h = _advance(gx[:, :live], u, h[:live], gates[:, :live], far[:live], new[:live], states[held : held + live])
                where = places[held : held + live]
                np.add(starts[:live], t, out=where)
                before = entries[where]
                held += live
                if held > STATES:
                    h = h.copy()
                    out[places[:held]] = log_probs(net.weights, states[:held], entries[places[:held]])
                    held = 0
    out[places[:held]] = log_probs(net.weights, states[:held], entries[places[:held]])
    return out


# -- scoring -----------------------------------------------------------------------------------------------------


def score_documents(docs: DataFrame, rounds: int = 2, vocabulary: int = VOCAB, width: int = CLASS, hidden: int = HIDDEN) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every row."""
    own = texts_of(docs)
    chunked, chunks = by_size(own.withColumn("held_out", held_out(F.col("doc_id"))), "chunk", CHUNK_BYTES)
    buckets = max(4, -(-chunks * CHUNK_BYTES // BUCKET_BYTES))
    counts = materialize(corpus_counts(own, buckets), "counts")
    n, v = (x or 0 for x in counts.agg(F.sum("n"), F.sum("v")).first())
    net = train(own, start_net(*most_frequent(counts, vocabulary - 1), n, v, hidden, width), rounds)

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk, table in _groups(batches, "chunk"):
            h = np.unique(tokens(table.column("text").to_pylist())[0])
            cut = _split(h, buckets)
            yield pa.RecordBatch.from_arrays(
                [pa.array([chunk] * len(cut), pa.int32()), pa.array([b for b, _ in cut], pa.int32()), pa.array([h[s].tobytes() for _, s in cut], pa.binary())],
                names=["chunk", "bucket", "hashes"],
            )

    def answer(key: tuple, asked: pa.Table, known: pa.Table) -> pa.Table:
        k, c = np.empty(0, np.uint64), np.empty(0, np.int64)
        if known.num_rows:
            k, c = np.frombuffer(known.column("hashes")[0].as_py(), np.uint64), np.frombuffer(known.column("counts")[0].as_py(), np.int64)
        said = []
        for x in asked.column("hashes").to_pylist():
            h = np.frombuffer(x, np.uint64)
            at = np.minimum(np.searchsorted(k, h), max(0, len(k) - 1))
            said.append((np.where(k[at] == h, c[at], 0) if len(k) else np.zeros(len(h), np.int64)).tobytes())
        return pa.table({"chunk": asked.column("chunk"), "bucket": asked.column("bucket"), "counts": pa.array(said, pa.binary())})

    asked = _dealt(chunked.select("chunk", "text"), "chunk", chunks).mapInArrow(ask, "chunk int, bucket int, hashes binary")
    known = counts.select("bucket", "hashes", "counts")
    answers = asked.groupBy("bucket").cogroup(known.groupBy("bucket")).applyInArrow(answer, "chunk int, bucket int, counts binary")

    def rate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, rows in _groups(batches, "chunk"):
            is_text = rows.column("kind").to_numpy() == 1
            table, said = rows.filter(pa.array(is_text)), rows.filter(pa.array(~is_text)).sort_by("bucket")
            if table.num_rows:
                yield rated(table, said)

    def rated(table: pa.Table, said: pa.Table) -> pa.RecordBatch:
        h, at = tokens(table.column("text").to_pylist())
        distinct, inverse = np.unique(h, return_inverse=True)
        c = np.concatenate([np.frombuffer(x, np.int64) for x in said.column("counts").to_pylist()] or [np.zeros(len(distinct), np.int64)])
        word_base = np.log10((c + 1) / (n + v + 1))
        rare_n, rare_v = net.rare
        word_rare = np.log10((c + 1) / (rare_n + rare_v + 1))
        e = net.entry(distinct)[inverse]
        lp = score_entries(net, e, at) / np.log(10) + np.where(e == 0, word_rare[inverse], 0)
        add = lambda x: np.add.reduceat(x, at[:-1])
        values = {
            "doc_id": table.column("doc_id").combine_chunks(), "held_out": table.column("held_out").combine_chunks(), "n_tokens": pa.array(np.diff(at)),
            "n_known": pa.array(add((c > 0).astype(np.int64)[inverse]), pa.int64()), "train_tokens": pa.array(np.full(table.num_rows, n, dtype=np.int64)),
            "base_score": pa.array(add(word_base[inverse])), "score": pa.array(add(lp)),
        }
        return pa.RecordBatch.from_arrays(list(values.values()), names=list(values))

    nothing = lambda name, kind: F.lit(None).cast(kind).alias(name)
    texts = chunked.select("chunk", F.lit(1).alias("kind"), "doc_id", "held_out", "text", nothing("bucket", "int"), nothing("counts", "binary"))
    said = answers.select("chunk", F.lit(0).alias("kind"), nothing("doc_id", "long"), nothing("held_out", "boolean"), nothing("text", "string"), "bucket", "counts")
    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return _dealt(texts.unionByName(said), "chunk", chunks, "kind").mapInArrow(rate, schema)


def is_held_out(doc_id: int) -> bool:
    return zlib.crc32(str(doc_id).encode()) % FOLDS == HELD
