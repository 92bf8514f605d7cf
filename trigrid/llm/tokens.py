"""Token ids of whole texts by a tokenizers file, through a bounded cache of distinct words.

The library splits a text into words before it merges; texts of a corpus share most words. So words are
split here by the file's own rule over whole arrays of characters, new words are encoded by the library, many in one call, and
ids are gathered by word number. A special token's string in a text is ordinary text.
"""

from __future__ import annotations

import unicodedata
from functools import lru_cache

import numpy as np
from trigrid import _tokenizer_assets

from .splitter import Numbers, Pool, Split, end_words, in_chunks, space_words

#: Distinct words that a cache holds before it starts anew: some 50 MB.
CACHE_WORDS = 600_000
#: New words encoded in one call of the library.
CALL_WORDS = 4_000


def _library(name: str):
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path(name))
    tok.encode_special_tokens = True
    return tok


class Words:
    """ids(texts): the little-endian uint32 ids of each text, as bytes."""

    #: Where words begin, and whether white space is a word.
    rule, keep_space = staticmethod(space_words), True

    def __init__(self, name: str) -> None:
        self.tok = _library(name)
        self.numbers = Numbers()
        self.clear()

    def clear(self) -> None:
        """Forgets all words and their ids."""
        self.numbers.clear()
        self.pool = Pool("<u4")

    def plain(self, text: str) -> str:
        """The text as its words are split."""
        return text

    def encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of some words, and how many each has: by the library, in one call."""
        raise NotImplementedError

    def apart(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        own = [self.tok.encode(w, add_special_tokens=False).ids for w in words]
        return np.array([i for ids in own for i in ids], dtype="<u4"), np.array([len(ids) for ids in own], dtype=np.int64)

    def learn(self, words: list[str], hashes: np.ndarray) -> None:
        for k in range(0, len(words), CALL_WORDS):
            self.pool.add(*self.encode(words[k : k + CALL_WORDS]))
            self.numbers.add(hashes[k : k + CALL_WORDS])

    def split(self, texts: list[str]) -> tuple[Split, np.ndarray]:
        """The words of some texts, and their numbers; new ones are learned first."""
        own = Split(texts, self.rule, self.keep_space)
        no = self.numbers.find(own.hashes)
        new = np.flatnonzero(no < 0)
        if len(new):
            hashes, first = np.unique(own.hashes[new], return_index=True)
            self.learn([own.word(k) for k in new[first].tolist()], hashes)
            no[new] = self.numbers.find(own.hashes[new])
        return own, no

    def ids(self, texts: list[str]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        for at, parts in in_chunks(self.plain(t) for t in texts):
            if self.numbers.size > CACHE_WORDS:
                self.clear()
            own, no = self.split(parts)
            flat, ends = self.pool.take(no)
            cuts = ends[own.first].tolist()
            for k, a, b in zip(at, cuts[:-1], cuts[1:], strict=True):
                ids = flat[a:b].tobytes()
                out[k] = out[k] + ids if out[k] else ids
        return out


class ByteWords(Words):
    """byte_bpe_50k.json: words of letters, numbers or other characters, a leading space belonging to its word."""

    def __init__(self, name: str = "byte_bpe_50k.json") -> None:
        super().__init__(name)
        self.gap = self.tok.encode("\n", add_special_tokens=False).ids

    def encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        # A word without white space after its first place can stand between line feeds: none is inside it.
        fits = np.array([bool(w[-1:].strip()) and "\n" not in w for w in words])
        plain = [w for w, ok in zip(words, fits.tolist(), strict=True) if ok]
        if len(plain) < len(words):
            rest = self.apart([w for w, ok in zip(words, fits.tolist(), strict=True) if not ok])
            own = self.encode(plain) if plain else (np.zeros(0, "<u4"), np.zeros(0, np.int64))
            return _merged(fits, own, rest)
        ids = np.array(self.tok.encode("\n".join(words) + "\n", add_special_tokens=False).ids, dtype="<u4")
        ends = np.flatnonzero(ids == self.gap[0])
        if len(self.gap) != 1 or len(ends) != len(words):
            return self.apart(words)
        return ids[ids != self.gap[0]], np.diff(ends, prepend=-1) - 1


class EndWords(Words):
    """word_bpe_49k.json: lower-cased words that end in a marked piece; white space is dropped."""

    rule, keep_space = staticmethod(end_words), False

    def __init__(self, name: str = "word_bpe_49k.json") -> None:
        super().__init__(name)
        vocab = self.tok.get_vocab()
        self.last = np.zeros(max(vocab.values()) + 1, dtype=bool)
        for piece, i in vocab.items():
            self.last[i] = piece.endswith("</w>")

    def plain(self, text: str) -> str:
        return lower(unicodedata.normalize("NFC", text) if not text.isascii() else text)

    def encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        ids = np.array(self.tok.encode(" ".join(words), add_special_tokens=False).ids, dtype="<u4")
        ends = np.flatnonzero(self.last[ids]) + 1
        return (ids, np.diff(ends, prepend=0)) if len(ends) == len(words) else self.apart(words)


def _merged(first: np.ndarray, a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Ids and counts of two lists of words, put in the order that ``first`` (of the first list or not) says."""
    count = np.empty(len(first), dtype=np.int64)
    count[first], count[~first] = a[1], b[1]
    out, of = np.empty(int(count.sum()), dtype="<u4"), np.repeat(first, count)
    out[of], out[~of] = a[0], b[0]
    return out, count


def lower(text: str) -> str:
    """Each character's own lower case, as the library does: no rule for a sigma at a word's end."""
    out = text.lower()
    return out if "Σ" not in text else "".join(c.lower() for c in text)


@lru_cache(maxsize=2)
def words(name: str) -> Words:
    """One cache for each worker process and file."""
    return EndWords(name) if name.startswith("word_bpe") else ByteWords(name)
