"""One RAM load after another: resident arcs in arrays, companion lists streamed past them.

Rows come sorted by (load, resident first, hi). A load's resident arcs stay in memory; its lists are taken some at a time, each with what is
resident of it. For each hit the shorter of two sorted lists, the locals below it and the resident list of it, is looked up in the other.
Ids are replaced by ranks among the resident ones, so keys hold at most the square of a load's size.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import partial

import numpy as np
import pyarrow as pa

#: Arcs of lists looked at together, and list elements expanded together.
ARCS, STEPS = 400_000, 4_000_000

#: Cells (eight times as many bits) of the matrix of a load's arcs, of the one of the lists looked up at once, and of what is taken from them at once; pairs a list has in the mean
#: below which triangles are found one by one.
MATRIX, LOOKED, GATHER, SHORT = 160_000_000, 64_000_000, 2_000_000, 400

TRIANGLES = "hi long, mid long, lo long"
SUMS = "hi long, triangles long, mids long, lows long, products long"


def _inside(count: np.ndarray) -> np.ndarray:
    """0, 1, ..., count - 1 for each count, one after another."""
    ends = np.cumsum(count)
    return np.arange(int(ends[-1]) if len(ends) else 0) - np.repeat(ends - count, count)


def _find(keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Which of ``wanted`` are in the sorted ``keys``."""
    if not len(keys):
        return np.zeros(len(wanted), dtype=bool)
    return keys[np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)] == wanted


class Load:
    """Resident arcs (hi, lo), and whether each serves as a hit in its own load."""

    def __init__(self, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray) -> None:
        order = np.lexsort((lo, hi))
        hi, lo = hi[order], lo[order]
        self.hi, self.lo, self.hit = hi, lo, hit[order]
        self.sources, first = np.unique(hi, return_index=True)
        self.first = np.append(first, len(hi))
        self.names = np.unique(lo)
        self.rank = np.searchsorted(self.names, lo)
        self.wide = len(self.names) + 1
        self.keys = np.repeat(np.arange(len(self.sources)), np.diff(self.first)) * self.wide + self.rank
        self.done = np.zeros(len(self.sources), dtype=bool)
        self.held: Load = self  # the resident arcs as parts of lists

    def source(self, ids: np.ndarray) -> np.ndarray:
        """The place of each id among the sources, or -1."""
        at = np.minimum(np.searchsorted(self.sources, ids), max(0, len(self.sources) - 1))
        return np.where(self.sources[at] == ids, at, -1) if len(self.sources) else np.full(len(ids), -1)

    def lists(self, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Triangles of whole shipped lists, each joined with what is resident of it."""
        own = np.unique(hi)
        own = self.held.source(own)
        own = own[own >= 0]
        self.held.done[own] = True
        yield from self.close(*self.held._with(own, hi, lo, hit))

    def rest(self) -> Iterator[pa.RecordBatch]:
        """Triangles of the lists that are resident only."""
        left = np.flatnonzero(~self.held.done)
        sizes = np.diff(self.held.first)[left]
        for part in np.split(left, np.flatnonzero(np.diff(np.cumsum(sizes) // ARCS)) + 1):
            yield from self.close(*self.held._with(part, self.hi[:0], self.lo[:0], self.hit[:0]))

    def _with(self, own: np.ndarray, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        count = np.diff(self.first)[own]
        at = np.repeat(self.first[:-1][own], count) + _inside(count)
        hi, lo, hit = np.concatenate([hi, self.hi[at]]), np.concatenate([lo, self.lo[at]]), np.concatenate([hit, self.hit[at]])
        order = np.lexsort((~hit, lo, hi))
        hi, lo, hit = hi[order], lo[order], hit[order]
        if not len(hi):
            return hi, lo, hit
        # An arc that is both resident and shipped counts once.
        once = np.concatenate(([True], (hi[1:] != hi[:-1]) | (lo[1:] != lo[:-1])))
        return hi[once], lo[once], hit[once]

    def close(self, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Triangles (hi, mid, lo) whose arc (mid, lo) is resident, from whole sorted lists."""
        if not len(hi) or not len(self.sources):
            return
        row = np.cumsum(np.concatenate(([0], hi[1:] != hi[:-1])))
        # Locals: the ends that some resident arc has.
        name = np.minimum(np.searchsorted(self.names, lo), len(self.names) - 1)
        known = self.names[name] == lo
        local = row[known] * self.wide + name[known]
        at = np.flatnonzero(hit)
        mid = self.source(lo[at])
        at, mid = at[mid >= 0], mid[mid >= 0]
        begin = np.searchsorted(local, row[at] * self.wide)
        below = np.searchsorted(local, row[at] * self.wide + np.searchsorted(self.names, lo[at])) - begin
        far = np.diff(self.first)[mid]
        some = below > 0
        at, mid, begin, below, far = at[some], mid[some], begin[some], below[some], far[some]
        short = np.minimum(below, far)
        for part in np.split(np.arange(len(at)), np.flatnonzero(np.diff(np.cumsum(short) // STEPS)) + 1):
            near = below[part] <= far[part]
            for side in (near, ~near):
                pick = part[side]
                count = short[pick]
                if side is near:
                    place = np.repeat(begin[pick], count) + _inside(count)
                    rank = local[place] % self.wide
                    good = _find(self.keys, np.repeat(mid[pick], count) * self.wide + rank)
                else:
                    place = np.repeat(self.first[:-1][mid[pick]], count) + _inside(count)
                    rank = self.rank[place]
                    good = _find(local, np.repeat(row[at[pick]], count) * self.wide + rank)
                if good.any():
                    from_ = np.repeat(at[pick], count)[good]
                    yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in (hi[from_], lo[from_], self.names[rank[good]])], names=["hi", "mid", "lo"])


class Into(Load):
    """Lists of arcs into a node, (lo, hi): two of a list, the higher first, make a triangle with the resident arc between them."""

    def __init__(self, lo: np.ndarray, hi: np.ndarray, hit: np.ndarray) -> None:
        super().__init__(hi, lo, hit)
        self.held = Load(lo, hi, hit)

    def close(self, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray) -> Iterator[pa.RecordBatch]:
        for t in super().close(hi, lo, hit):
            yield pa.RecordBatch.from_arrays([t.column("mid"), t.column("lo"), t.column("hi")], names=["hi", "mid", "lo"])


class Sums(Load):
    """The same, but of each list's triangles only their number and the sums of mid, lo and mid * lo go on.

    ``by`` says from which node a triangle is looked for: from ``hi`` all pairs of its list are looked up among the resident arcs, from ``mid`` its
    resident list is looked up in each list that it is a hit of, from ``lo`` the two in-lists of a resident arc meet. Each takes a 0/1 matrix of what is
    looked up. Where pairs fill much of the cube of lists, sources and ends, the three are one product of matrices; where lists are
    short, triangles are found one by one.
    """

    def __init__(self, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray, by: str = "hi") -> None:
        super().__init__(hi, lo, hit)
        self.by = by
        self.cells = len(self.sources) * len(self.names)
        self._matrix: np.ndarray | None = None
        self._bits: np.ndarray | None = None

    @property
    def matrix(self) -> np.ndarray:
        """Sources by names: is the arc resident?"""
        if self._matrix is None:
            self._matrix = np.zeros((len(self.sources), len(self.names)), dtype=bool)
            self._matrix[np.repeat(np.arange(len(self.sources)), np.diff(self.first)), self.rank] = True
        return self._matrix

    @property
    def bits(self) -> np.ndarray:
        """The matrix at eight cells a byte, for loads whose cells are too many; made some sources at a time."""
        if self._bits is None:
            self._bits = np.zeros((len(self.sources), -(-len(self.names) // 8)), dtype=np.uint8)
            step = max(1, LOOKED // len(self.names))
            for a in range(0, len(self.sources), step):
                ends = self.first[a : a + step + 1]
                some = np.zeros((len(ends) - 1, len(self.names)), dtype=bool)
                some[np.repeat(np.arange(len(ends) - 1), np.diff(ends)), self.rank[ends[0] : ends[-1]]] = True
                self._bits[a : a + step] = np.packbits(some, axis=1, bitorder="little")
        return self._bits

    def resident(self, mids: np.ndarray, los: np.ndarray) -> np.ndarray:
        """Which arcs from each of these sources to each of these names are resident."""
        if self.cells <= MATRIX:
            return self.matrix[mids[:, None], los]
        return (self.bits[mids[:, None], los >> 3] >> (los & 7).astype(np.uint8)) & 1

    def close(self, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray) -> Iterator[pa.RecordBatch]:
        if not len(hi) or not len(self.sources):
            return
        heads = np.flatnonzero(np.concatenate(([True], hi[1:] != hi[:-1])))
        ends = np.append(heads[1:], len(hi))
        wide = max(len(self.sources), len(self.names))
        most = max(1, LOOKED // wide)
        for a in range(0, len(heads), most):
            part = slice(heads[a], ends[min(a + most, len(heads)) - 1])
            yield from self._some(hi[part], lo[part], hit[part])

    def _some(self, hi: np.ndarray, lo: np.ndarray, hit: np.ndarray) -> Iterator[pa.RecordBatch]:
        fresh = np.concatenate(([True], hi[1:] != hi[:-1]))
        row, heads = np.cumsum(fresh) - 1, hi[fresh]
        name = np.minimum(np.searchsorted(self.names, lo), len(self.names) - 1)
        known = self.names[name] == lo
        at = np.flatnonzero(hit)
        mid = self.source(lo[at])
        h = row[at[mid >= 0]], mid[mid >= 0]
        w = row[known], name[known]
        pairs = int((np.bincount(h[0], minlength=len(heads)) * np.bincount(w[0], minlength=len(heads))).sum())
        if not pairs:
            return
        out = np.zeros((4, len(heads)), dtype=np.int64)
        if self.cells <= MATRIX // 8 and 10 * pairs > self.cells * len(heads):
            self._product(h, w, out)
        elif pairs < SHORT * len(heads) or (self.by == "hi" and self.cells > 8 * MATRIX):
            for t in super().close(hi, lo, hit):
                x, m, v = (t.column(c).to_numpy() for c in range(3))
                first = np.flatnonzero(np.concatenate(([True], x[1:] != x[:-1])))
                out[:, np.searchsorted(heads, x[first])] += np.add.reduceat(np.stack([np.ones_like(m), m, v, m * v]), first, axis=1)
        else:
            {"hi": self._by_hi, "mid": self._by_mid, "lo": self._by_lo}[self.by](h, w, out)
        some = np.flatnonzero(out[0])
        if len(some):
            yield pa.RecordBatch.from_arrays([pa.array(heads[some]), *(pa.array(x[some]) for x in out)], names=["hi", "triangles", "mids", "lows", "products"])

    def _by_hi(self, h: tuple, w: tuple, out: np.ndarray) -> None:
        n = out.shape[1]
        hs, ws = np.searchsorted(h[0], np.arange(n + 1)), np.searchsorted(w[0], np.arange(n + 1))
        for i in np.flatnonzero((np.diff(hs) > 0) & (np.diff(ws) > 0)):
            los = w[1][ws[i] : ws[i + 1]]
            step = max(1, GATHER // len(los))
            for a in range(hs[i], hs[i + 1], step):
                mids = h[1][a : min(a + step, hs[i + 1])]
                ids = self.sources[mids]
                per = np.stack([np.ones(len(mids)), ids.astype(np.float64)]) @ self.resident(mids, los).astype(np.float64)
                self._add(out, i, per, self.names[los])

    def _add(self, out: np.ndarray, i: int, per: np.ndarray, ids: np.ndarray) -> None:
        """``per``: of each lo, its triangles and the sum of their mids; both are whole numbers under 2^53."""
        n, m = per.astype(np.int64)
        out[:, i] += n.sum(), m.sum(), (n * ids).sum(), (m * ids).sum()

    def _by_mid(self, h: tuple, w: tuple, out: np.ndarray) -> None:
        near = np.zeros((out.shape[1], len(self.names)), dtype=bool)
        near[w] = True
        order = np.argsort(h[1], kind="stable")
        rows, mids = h[0][order], h[1][order]
        cuts = np.flatnonzero(np.concatenate(([True], mids[1:] != mids[:-1], [True])))
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            mid = mids[a]
            los, id_ = self.rank[self.first[mid] : self.first[mid + 1]], int(self.sources[mid])
            weights = np.stack([np.ones(len(los)), self.names[los].astype(np.float64)], axis=1)
            step = max(1, GATHER // len(los))
            for c in range(a, b, step):
                some = rows[c : min(c + step, b)]
                n, v = (near[some[:, None], los].astype(np.float64) @ weights).astype(np.int64).T
                out[:, some] += np.stack([n, n * id_, v, v * id_])

    def _by_lo(self, h: tuple, w: tuple, out: np.ndarray) -> None:
        near = np.zeros((out.shape[1], len(self.sources)), dtype=bool)
        near[h] = True
        order = np.argsort(w[1], kind="stable")
        rows, los = w[0][order], w[1][order]
        cuts = np.flatnonzero(np.concatenate(([True], los[1:] != los[:-1], [True])))
        into = np.argsort(self.rank, kind="stable")
        above = np.repeat(np.arange(len(self.sources)), np.diff(self.first))[into]
        begin = np.searchsorted(self.rank[into], np.arange(len(self.names) + 1))
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            lo = los[a]
            mids, id_ = above[begin[lo] : begin[lo + 1]], int(self.names[lo])
            weights = np.stack([np.ones(len(mids)), self.sources[mids].astype(np.float64)], axis=1)
            step = max(1, GATHER // len(mids))
            for c in range(a, b, step):
                some = rows[c : min(c + step, b)]
                n, m = (near[some[:, None], mids].astype(np.float64) @ weights).astype(np.int64).T
                out[:, some] += np.stack([n, m, n * id_, m * id_])

    def _product(self, h: tuple, w: tuple, out: np.ndarray) -> None:
        """Of each list and end, the hits that have an arc to it and the sum of their ids. The first count is below 2^24."""
        n, ids = out.shape[1], self.sources.astype(np.float64)
        step = max(1, GATHER // max(len(self.sources), 1024))
        for a in range(0, n, step):
            b = min(a + step, n)
            hs, ws = (slice(*np.searchsorted(x[0], (a, b))) for x in (h, w))
            hits = np.zeros((b - a, len(self.sources)), dtype=np.float32)
            hits[h[0][hs] - a, h[1][hs]] = 1
            mids, near = hits * ids, np.zeros((b - a, len(self.names)), dtype=bool)
            near[w[0][ws] - a, w[1][ws]] = True
            for c in range(0, len(self.names), 1024):
                v, r, some = self.names[c : c + 1024], self.matrix[:, c : c + 1024], near[:, c : c + 1024]
                count = ((hits @ r.astype(np.float32)) * some).astype(np.int64)
                sums = ((mids @ r.astype(np.float64)) * some).astype(np.int64)
                out[:, a:b] += np.stack([count.sum(1), sums.sum(1), count @ v, sums @ v])


def search_loads(batches: Iterator[pa.RecordBatch], make: Callable[..., Load] = Load) -> Iterator[pa.RecordBatch]:
    """Triangles from rows (ell, own, hi, lo, hit) sorted by (ell, own descending, hi), or what ``make`` gives of them."""
    ell: int | None = None
    load: Load | None = None
    parts: list[tuple[np.ndarray, ...]] = []
    held = 0

    def joined() -> tuple[np.ndarray, ...]:
        return tuple(np.concatenate([p[k] for p in parts]) if parts else np.zeros(0, bool if k == 2 else np.int64) for k in range(3))

    def finish() -> Iterator[pa.RecordBatch]:
        nonlocal parts, held
        if load is None:  # resident arcs only
            own = make(*joined())
        else:
            own = load
            yield from own.lists(*joined())
        yield from own.rest()
        parts, held = [], 0

    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        ells, own = batch.column("ell").to_numpy(), batch.column("own").to_numpy(zero_copy_only=False)
        cols = batch.column("hi").to_numpy(), batch.column("lo").to_numpy(), batch.column("hit").to_numpy(zero_copy_only=False)
        cuts = [0, *(np.flatnonzero((ells[1:] != ells[:-1]) | (own[1:] != own[:-1])) + 1).tolist(), n]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if ells[a] != ell:
                if ell is not None:
                    yield from finish()
                ell, load = ells[a], None
            if not own[a] and load is None:
                load, parts, held = make(*joined()), [], 0
            parts.append(tuple(c[a:b] for c in cols))
            held += b - a
            if load is not None and held > ARCS:
                hi, lo, hit = joined()
                last = int(np.searchsorted(hi, hi[-1]))  # the last list may go on
                if last:
                    yield from load.lists(hi[:last], lo[:last], hit[:last])
                    parts, held = [(hi[last:], lo[last:], hit[last:])], len(hi) - last
    if ell is not None:
        yield from finish()


def gaps(lows: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Lists that begin at ``first``, as their first ids and the gaps after them; shuffled, these take a fraction of the room."""
    out = lows.copy()
    out[1:] -= lows[:-1]
    out[first] = lows[first]
    return out


def search_gaps(by: str | None = None) -> Callable:
    """search_lists() of lists given as gaps; with ``by``, sums instead of triangles."""

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return search_lists(map(_whole, batches), Load if by is None else partial(Sums, by=by))

    return search


def _whole(batch: pa.RecordBatch) -> pa.RecordBatch:
    lists = batch.column("lows")
    count = np.diff(lists.offsets.to_numpy())
    total = np.cumsum(lists.flatten().to_numpy(), dtype=np.int64)
    base = np.append(0, total)[np.cumsum(count) - count]
    ends = np.append(0, np.cumsum(count)).astype(np.int32)
    lows = pa.ListArray.from_arrays(pa.array(ends), pa.array(total - np.repeat(base, count)))
    return batch.set_column(batch.schema.get_field_index("lows"), "lows", lows)


def search_lists(batches: Iterator[pa.RecordBatch], make: Callable[..., Load] = Load) -> Iterator[pa.RecordBatch]:
    """The same for rows (ell, own, hi, lows), some arcs of a list each; with ``hit``, or every arc a hit where its end is resident."""

    def flat() -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            lows = batch.column("lows")
            count = np.diff(lows.offsets.to_numpy())
            low = lows.flatten().to_numpy()
            wide = [np.repeat(batch.column(c).to_numpy(zero_copy_only=False), count) for c in ("ell", "own", "hi")]
            hit = np.repeat(batch.column("hit").to_numpy(zero_copy_only=False), count) if "hit" in batch.schema.names else np.ones(len(low), dtype=bool)
            yield pa.RecordBatch.from_arrays([*(pa.array(w) for w in wide), pa.array(low), pa.array(hit)], names=["ell", "own", "hi", "lo", "hit"])

    return search_loads(flat(), make)


def search_into(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same for lists of arcs into a node: rows (ell, own, hi, lows) hold the node and the sources of its arcs."""
    return search_lists(batches, Into)


def search_sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of the same rows, each list's sums in each load."""
    return search_lists(batches, partial(Sums, by="hi"))
