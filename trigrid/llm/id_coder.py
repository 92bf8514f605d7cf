"""Adaptive context-mixing range coder for token ids, over many independent blocks in step.

For each id three predictions are made from the block's own past: by order 0 (the id that has kept its majority),
order 1 (what followed the last id) and order 2 (what followed the last two). How far each may be trusted is learned by its
confidence state. The mixed distribution gives each predicted id a mass by its odds, on top of an order-0 distribution over id
sizes, and drives a 64-bit range coder. Every block starts from nothing, so any block can be decoded alone.

Blocks are lanes of numpy arrays: one step codes the next id of every block.
"""

from __future__ import annotations

import numpy as np

#: Ids in a block, and blocks coded in step.
BLOCK, LANES = 2048, 1024
SLOTS_1, SLOTS_2 = 11, 12  # bits of the context tables
REFRESH = 64  # steps between renewals of the size distribution
SIZES = 33  # an id's size: the bits of id + 1
UNIT = 1 << 22

_ODDS = np.round(np.arange(256).clip(1, 252) / (256 - np.arange(256).clip(1, 252)) * UNIT).astype(np.uint64)
_FIRST = np.array([0] + [(1 << k) - 1 for k in range(SIZES)], dtype=np.uint64)  # least id of each size, from size 0 (none)


def _sizes(ids: np.ndarray) -> np.ndarray:
    """The exponent of id + 1 as a 64-bit float, which is its number of bits."""
    return ((ids + np.uint64(1)).astype(np.float64).view(np.int64) >> 52) - 1022


class _Model:
    def __init__(self, lanes: int, top: int) -> None:
        n = self.lanes = lanes
        self.classes = int(top).bit_length() + 1 if top else 1  # sizes 1..classes
        self.classes = max(1, int(_sizes(np.array([top], dtype=np.uint64))[0]))
        lane = np.arange(n, dtype=np.int64)
        self.lane = lane
        self.base1, self.base2 = lane << SLOTS_1, lane << SLOTS_2
        self.t0 = np.zeros(n, dtype=np.uint64)
        self.t1 = np.zeros(n << SLOTS_1, dtype=np.uint64)
        self.t2 = np.zeros(n << SLOTS_2, dtype=np.uint64)
        self.p = np.full((n, 3, 16), 1 << 12, dtype=np.int32)
        self.p += np.arange(16, dtype=np.int32) * 3000
        self.p = self.p.reshape(-1)
        self.pbase = (lane * 48)[None, :] + np.array([[0], [16], [32]])
        self.last1 = np.zeros(n, dtype=np.uint64)
        self.last2 = np.zeros(n, dtype=np.uint64)
        self.count = np.tile((1 << np.arange(self.classes))[:, None] + 50, (1, n))  # of each size, by lane; whole numbers, so sums are exact
        self.renew()

    def renew(self) -> None:
        """The share of each id size, spread evenly over its ids."""
        width = (1 << np.arange(self.classes)).astype(np.uint64)[:, None]
        share = self.count * UNIT // self.count.sum(axis=0)
        self.each = np.maximum(1, share).astype(np.uint64) // width + np.uint64(1)
        self.cum = np.zeros((self.classes + 1, self.lanes), dtype=np.uint64)
        np.cumsum(self.each * width, axis=0, out=self.cum[1:])

    def predict(self, n: int) -> None:
        a, b = self.last1[:n], self.last2[:n]
        k = np.uint64(0x9E3779B97F4A7C15)
        self.i1 = self.base1[:n] + ((a * k) >> np.uint64(64 - SLOTS_1)).astype(np.int64)
        self.i2 = self.base2[:n] + (((a * np.uint64(0xD1B54A32D192ED03)) ^ b) * k >> np.uint64(64 - SLOTS_2)).astype(np.int64)
        self.e = np.empty((3, n), dtype=np.uint64)
        self.e[0] = self.t0[:n]
        self.t1.take(self.i1, out=self.e[1], mode="clip")
        self.t2.take(self.i2, out=self.e[2], mode="clip")
        self.guess = self.e >> np.uint64(4)
        self.conf = (self.e & np.uint64(15)).astype(np.int64)
        self.pi = self.pbase[:, :n] + self.conf
        self.seen = self.p.take(self.pi, mode="clip")
        self.mass = _ODDS.take(self.seen >> 8, mode="clip")
        self.total = self.cum[-1, :n] + self.mass.sum(axis=0)

    def place(self, ids: np.ndarray, n: int, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where each id starts in the mixed distribution, and its share."""
        at = (size - 1) * self.lanes + self.lane[:n]
        own = self.each.reshape(-1).take(at, mode="clip")
        start = self.cum.reshape(-1).take(at, mode="clip") + (ids - _FIRST.take(size)) * own
        self.at = at
        self.hit = self.guess == ids
        return start + (self.mass * (self.guess < ids)).sum(axis=0), own + (self.mass * self.hit).sum(axis=0)

    def find(self, v: np.ndarray, n: int) -> np.ndarray:
        """The id whose share holds ``v``."""
        # Guesses in order, each with its mass below it in one number: three exchanges sort them.
        half, low = np.uint64(32), np.uint64((1 << 32) - 1)
        a, b, c = self.guess << half | self.mass
        a, b = np.minimum(a, b), np.maximum(a, b)
        b, c = np.minimum(b, c), np.maximum(b, c)
        a, b = np.minimum(a, b), np.maximum(a, b)
        both = np.stack([a, b, c])
        guess, mass = both >> half, both & low
        size = np.minimum(_sizes(guess), self.classes)
        at = (size - 1) * self.lanes + self.lane[:n]
        own = self.each.reshape(-1).take(at, mode="clip")
        start = self.cum.reshape(-1).take(at, mode="clip") + (guess - _FIRST.take(size)) * own
        passed, out = np.zeros(n, dtype=np.uint64), np.zeros(n, dtype=np.uint64)
        stop, found = np.zeros(n, dtype=bool), np.zeros(n, dtype=bool)
        for k in range(3):
            begin = start[k] + passed
            stop |= v < begin
            inside = ~stop & (v < begin + own[k] + mass[k])
            np.copyto(out, guess[k], where=inside)
            found |= inside
            stop |= inside
            passed += mass[k] * ~stop
        x = v - passed
        size = (self.cum[1:, :n] <= x).sum(axis=0).clip(0, self.classes - 1)
        at = size * self.lanes + self.lane[:n]
        plain = _FIRST.take(size + 1) + (x - self.cum.reshape(-1).take(at, mode="clip")) // self.each.reshape(-1).take(at, mode="clip")
        return np.where(found, out, plain)

    def learn(self, ids: np.ndarray, n: int, size: np.ndarray, step: int) -> None:
        hit, p = self.hit, self.seen
        self.p[self.pi] = np.where(hit, p + ((65535 - p) >> 5), p - (p >> 5))
        # A confidence under a miss is halved; at nought the id gives way to the new one.
        new = np.where(hit, self.e + (self.conf < 15), self.e - (self.conf - (self.conf >> 1)).astype(np.uint64))
        lost = ~hit & (self.conf == 0)
        np.copyto(new, (ids << np.uint64(4) | np.uint64(1))[None, :], where=lost)
        self.t0[:n], self.t1[self.i1], self.t2[self.i2] = new
        self.last2[:n] = self.last1[:n]
        self.last1[:n] = ids
        self.count.reshape(-1)[self.at] += 100
        if step % REFRESH == REFRESH - 1:
            self.renew()


_HALF = np.uint64(32)
_BOT = np.uint64(1 << 32)
_LOW = np.uint64((1 << 32) - 1)


def _renorm(low: np.ndarray, rng: np.ndarray) -> np.ndarray:
    """Lanes whose top word is settled; a range that got too small is cut back to its word's end."""
    settled = (low ^ (low + rng)) < _BOT
    small = ~settled & (rng < _BOT)
    if small.any():
        rng[small] = (~low[small] + np.uint64(1)) & _LOW
    return settled | small


def encode(ids: np.ndarray, lengths: np.ndarray) -> list[bytes]:
    """ids: (lanes, steps); lengths don't grow from lane to lane. One byte string for each lane."""
    lanes, steps = ids.shape
    ids = ids.astype(np.uint64)
    model = _Model(lanes, int(ids.max(initial=0)))
    low, rng = np.zeros(lanes, dtype=np.uint64), np.full(lanes, 2**64 - 1, dtype=np.uint64)
    out, pos = np.zeros((lanes, steps + 4), dtype="<u4"), np.zeros(lanes, dtype=np.int64)
    active = (lengths[None, :] > np.arange(steps)[:, None]).sum(axis=1)
    for t in range(steps):
        n = int(active[t])
        now = ids[:n, t]
        size = _sizes(now)
        model.predict(n)
        start, own = model.place(now, n, size)
        lo, rg = low[:n], rng[:n]
        unit = rg // model.total
        lo += unit * start
        np.multiply(unit, own, out=rg)
        ready = np.flatnonzero(_renorm(lo, rg))
        out[ready, pos[ready]] = (lo[ready] >> _HALF).astype(np.uint32)
        pos[ready] += 1
        lo[ready] <<= _HALF
        rg[ready] <<= _HALF
        model.learn(now, n, size, t)
    every = np.arange(lanes)
    out[every, pos], out[every, pos + 1] = (low >> _HALF).astype(np.uint32), (low & _LOW).astype(np.uint32)
    return [bytes([model.classes]) + out[k, : pos[k] + 2].tobytes() for k in range(lanes)]


def decode(coded: list[bytes], lengths: np.ndarray) -> np.ndarray:
    """The ids, (lanes, steps), of what encode() gave for blocks of the same largest id size."""
    lanes, steps = len(coded), int(lengths.max(initial=0))
    most = max(len(c) for c in coded) // 4 + 4
    words = np.zeros((lanes, most), dtype=np.uint64)
    for k, c in enumerate(coded):
        own = np.frombuffer(c, dtype="<u4", offset=1)
        words[k, : len(own)] = own
    model = _Model(lanes, (1 << coded[0][0]) - 2 if coded[0][0] > 1 else 0)
    low, rng = np.zeros(lanes, dtype=np.uint64), np.full(lanes, 2**64 - 1, dtype=np.uint64)
    code, pos = words[:, 0] << _HALF | words[:, 1], np.full(lanes, 2, dtype=np.int64)
    out = np.zeros((lanes, steps), dtype=np.uint32)
    active = (lengths[None, :] > np.arange(steps)[:, None]).sum(axis=1)
    for t in range(steps):
        n = int(active[t])
        model.predict(n)
        lo, rg, cd = low[:n], rng[:n], code[:n]
        unit = rg // model.total
        now = model.find(np.minimum((cd - lo) // unit, model.total - np.uint64(1)), n)
        size = _sizes(now)
        start, own = model.place(now, n, size)
        lo += unit * start
        np.multiply(unit, own, out=rg)
        ready = np.flatnonzero(_renorm(lo, rg))
        cd[ready] = cd[ready] << _HALF | words[ready, pos[ready]]
        pos[ready] += 1
        lo[ready] <<= _HALF
        rg[ready] <<= _HALF
        model.learn(now, n, size, t)
        out[:n, t] = now
    return out
