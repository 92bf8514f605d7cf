"""Words of many texts at once, and numbers for them.

Texts stand in one array of code points with a mark after each; where a word begins follows from the kinds of neighbouring characters, so a
tokenizer's word rule becomes a few comparisons of whole arrays. Words are known by a 64-bit hash (a polynomial over
their code points, and for words of more than ``LONG`` characters a cryptographic one) in an open table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import regex

SPACE, LETTER, NUMBER, OTHER, MARK = range(5)
#: Characters that are split together, and those of a word that the polynomial hash takes.
CHUNK, LONG = 1 << 18, 64

_BASE = 0x9E3779B97F4A7C15
_GAP = regex.compile(r"(?<=\S)\s")


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


@lru_cache(maxsize=1)
def kinds() -> np.ndarray:
    """The kind of every code point, as the regex library has it."""
    codes = np.r_[0:0xD800, 0xE000:0x110000].astype("<u4")
    text = codes.tobytes().decode("utf-32-le")
    out = np.full(0x110000, OTHER, dtype=np.uint8)
    for kind, rule in ((SPACE, r"\s+"), (LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+")):
        for m in regex.finditer(rule, text):
            out[codes[m.start() : m.end()]] = kind
    return out


@lru_cache(maxsize=2)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(n, _BASE, dtype=np.uint64), np.full(n, pow(_BASE, -1, 1 << 64), dtype=np.uint64)
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def _contractions(codes: np.ndarray, kind: np.ndarray, start: np.ndarray) -> None:
    """A word that begins with an apostrophe and one of the short endings is that alone."""
    at = np.flatnonzero((codes == 39) & start)
    at = at[kind[at + 1] == LETTER]
    a, b = codes[at + 1], codes[at + 2]
    one = np.isin(a, [ord(c) for c in "stmd"])
    two = ((a == ord("r")) | (a == ord("v"))) & (b == ord("e")) | (a == ord("l")) & (b == ord("l"))
    start[at[one | two] + 1] = False
    start[at[one] + 2] = True
    start[at[two] + 3] = True


def end_words(codes: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Where words begin when white space is dropped and each number character stands alone; white space begins words too."""
    start = np.ones(len(codes), dtype=bool)
    start[1:] = (kind[1:] != kind[:-1]) | (kind[1:] == NUMBER)
    _contractions(codes, kind, start)
    return start


def space_words(codes: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Where words begin when one space belongs to the word after it, and the last other white space before a word stands alone."""
    start = np.ones(len(codes), dtype=bool)
    start[1:] = kind[1:] != kind[:-1]
    first = np.flatnonzero((kind[:-1] == SPACE) & (kind[1:] != SPACE) & (kind[1:] != MARK)) + 1
    start[first - 1] = True
    start[first[codes[first - 1] == 32]] = False
    _contractions(codes, kind, start)
    return start


class Split:
    """The words of some texts: ``text`` has them at starts..ends, ``hashes`` names them, ``first`` is each text's first word."""

    def __init__(self, texts: list[str], rule, keep_space: bool) -> None:
        self.text = "\0".join(texts) + "\0"
        if self.text.isascii():
            codes = np.frombuffer(self.text.encode(), dtype=np.uint8)
        else:
            codes = np.frombuffer(self.text.encode("utf-32-le"), dtype="<u4")
        marks = np.cumsum([len(t) + 1 for t in texts]) - 1
        kind = kinds()[codes]
        kind[marks] = MARK
        begins = np.flatnonzero(rule(codes, kind))
        ends = np.append(begins[1:], len(codes))
        of = kind[begins]
        kept = of != MARK if keep_space else (of != MARK) & (of != SPACE)
        self.starts, self.ends = begins[kept], ends[kept]
        self.first = np.searchsorted(self.starts, np.concatenate(([0], marks + 1)))
        self.hashes = self._hashes(codes)

    def _hashes(self, codes: np.ndarray) -> np.ndarray:
        up, down = _powers(1 << max(19, int(len(codes)).bit_length()))
        total = np.zeros(len(codes) + 1, dtype=np.uint64)
        np.cumsum((codes.astype(np.uint64) + np.uint64(1)) * up[: len(codes)], out=total[1:])
        size = self.ends - self.starts
        out = mix((total[self.ends] - total[self.starts]) * down[self.starts] + size.astype(np.uint64))
        for k in np.flatnonzero(size > LONG):
            out[k] = int.from_bytes(hashlib.blake2b(self.word(k).encode(), digest_size=8).digest(), "little")
        return out

    def word(self, k: int) -> str:
        return self.text[self.starts[k] : self.ends[k]]


class Numbers:
    """Numbers 0, 1, ... for hashes, in an open table of numpy arrays."""

    def __init__(self, bits: int = 16) -> None:
        self.least = bits
        self.clear()

    def clear(self) -> None:
        self._empty(self.least)
        self.size = 0

    def _empty(self, bits: int) -> None:
        self.mask = np.uint64((1 << bits) - 1)
        self.hash, self.no = np.zeros(1 << bits, dtype=np.uint64), np.full(1 << bits, -1, dtype=np.int32)

    def find(self, h: np.ndarray) -> np.ndarray:
        """The number of each hash, or -1."""
        at = (h & self.mask).astype(np.int64)
        out = self.no[at]
        left = np.flatnonzero((out >= 0) & (self.hash[at] != h))
        while len(left):
            at[left] = (at[left] + 1) & int(self.mask)
            own = self.no[at[left]]
            out[left] = own
            left = left[(own >= 0) & (self.hash[at[left]] != h[left])]
        return out

    def add(self, h: np.ndarray) -> None:
        """Distinct hashes that have no number get the next ones, in order."""
        if 2 * (self.size + len(h)) > len(self.no):
            old, known = self.hash[self.no >= 0], self.no[self.no >= 0]
            self._empty(int(2 * (self.size + len(h))).bit_length())
            self._place(old, known)
        self._place(h, np.arange(self.size, self.size + len(h), dtype=np.int32))
        self.size += len(h)

    def _place(self, h: np.ndarray, no: np.ndarray) -> None:
        at = (h & self.mask).astype(np.int64)
        left = np.arange(len(h))
        while len(left):
            free = left[self.no[at[left]] < 0]
            self.no[at[free]] = no[free]  # of several at one place the last stays
            mine = self.no[at[left]] == no[left]
            self.hash[at[left[mine]]] = h[left[mine]]
            left = left[~mine]
            at[left] = (at[left] + 1) & int(self.mask)


class Pool:
    """Short runs of values, one run for each number, in one growing array."""

    def __init__(self, dtype) -> None:
        self.data, self.used = np.zeros(1 << 16, dtype=dtype), 0
        self.at, self.count, self.size = np.zeros(1 << 12, dtype=np.int64), np.zeros(1 << 12, dtype=np.int64), 0

    def cut(self, size: int) -> None:
        """Forgets all runs from number ``size`` on."""
        self.used = int(self.at[size]) if size < self.size else self.used
        self.size = min(size, self.size)

    def add(self, data: np.ndarray, count: np.ndarray) -> None:
        """The next runs: all their values, and how many each has."""
        n, end = self.size + len(count), self.used + len(data)
        if end > len(self.data):
            self.data = np.concatenate([self.data[: self.used], np.zeros(max(end, len(self.data)), dtype=self.data.dtype)])
        if n > len(self.at):
            self.at, self.count = (np.concatenate([x[: self.size], np.zeros(max(n, len(x)), dtype=np.int64)]) for x in (self.at, self.count))
        self.data[self.used : end] = data
        self.at[self.size : n] = self.used + np.cumsum(count) - count
        self.count[self.size : n] = count
        self.used, self.size = end, n

    def take(self, no: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The runs of some numbers, one after another, and where each begins (one place more than numbers)."""
        count = self.count[no]
        ends = np.concatenate(([0], np.cumsum(count)))
        spots = np.arange(ends[-1]) + np.repeat(self.at[no] - ends[:-1], count)
        return self.data[spots], ends


def _parts(text: str, size: int) -> Iterator[str]:
    """A long text cut where white space begins: no word rule here looks across that."""
    at = 0
    while len(text) - at > size:
        m = _GAP.search(text, at + size)
        if not m:
            break
        yield text[at : m.start()]
        at = m.start()
    yield text[at:] if at else text


def in_chunks(texts: Iterable[str], size: int = CHUNK) -> Iterator[tuple[list[int], list[str]]]:
    """Runs of texts, or of parts of a long one, of about ``size`` characters: each part's place in ``texts``, and the parts."""
    at, own, held = [], [], 0
    for k, text in enumerate(texts):
        for part in _parts(text, size):
            if own and held + len(part) > size:
                yield at, own
                at, own, held = [], [], 0
            at.append(k), own.append(part)
            held += len(part)
    if own:
        yield at, own
