"""Personal data by anchor expansion.

One Aho-Corasick pass over a text finds at-signs, plus signs, schemes and identifier cues; local parsers grow each anchor
to its span and validate it. Numbers have no anchor: maximal digit chains are read in one linear pass.

Base kinds are email, ip, card and phone as the contract states them, leftmost and not overlapping within a kind.
The method adds url (scheme anchors), account (bank numbers with a mod-97 check, and digits behind an identifier cue)
and secret (key prefixes and assignments behind a cue). Offsets are code points, the end exclusive.

Defined cases: a null text is empty and has no spans. Null ids, repeated rows and extra columns pass through; an empty table
gives an empty result. Every parser is linear in the text's length.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import slices, strings, texts_of

KINDS = ("email", "ip", "card", "phone", "url", "account", "secret")
BASE = KINDS[:4]

#: Cues by the parser they call.
CUES = {
    "email": ["@"],
    "phone": ["+"],
    "url": ["http://", "https://", "ftp://", "mailto:"],
    "account": ["iban", "account", "acct", "ssn", "passport", "konto", "compte", "cuenta"],
    "secret": ["akia", "asia", "ghp_", "password", "passwd", "token", "secret", "api_key", "apikey", "api-key", "private key"],
}

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)+")
_CHAIN = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+")
_URL = re.compile(r"(?i:https?|ftp)://[^\s<>\"'|]+|(?i:mailto):[^\s<>\"'|]+")
_IBAN = re.compile(r"[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}")
_CUED = re.compile(r"[ \t]*(?:no|nr|number|num|id)?\.?[ \t]*[:=#]?[ \t]*([A-Z]{0,2}[0-9](?:[ -]?[0-9]){5,33})", re.I)
_KEY = re.compile(r"(?:AKIA|ASIA)[A-Z0-9]{16}(?![A-Za-z0-9])|ghp_[A-Za-z0-9]{36}")
_ASSIGNED = re.compile(r"[\"']?[ \t]*[:=][ \t]*[\"']?([A-Za-z0-9_+/.=-]{8,})")


@lru_cache(maxsize=1)
def anchors():
    import ahocorasick

    auto = ahocorasick.Automaton()
    for kind, cues in CUES.items():
        for cue in cues:
            auto.add_word(cue, (kind, len(cue)))
    auto.make_automaton()
    return auto


def luhn(digits: str) -> bool:
    total = 0
    for k, d in enumerate(reversed(digits)):
        n = int(d) * (1 + k % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def _mod97(iban: str) -> bool:
    moved = iban[4:] + iban[:4]
    return int("".join(str(int(c, 36)) for c in moved)) % 97 == 1


_LOWER = {c: c + 32 for c in range(65, 91)}


def _lowered(text: str) -> str:
    """The text in lower case, each character in its place."""
    low = text.lower()
    return low if len(low) == len(text) else text.translate(_LOWER)


def find_spans(text: str) -> list[tuple[str, int, int]]:
    """All spans of a text, by kind in the order of KINDS, then by start."""
    found: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    done = dict.fromkeys(KINDS, 0)  # the end of the last match of each kind
    hit = {"email": _email, "phone": _phone, "url": _url, "account": _account, "secret": _secret}
    for end, (kind, size) in anchors().iter(_lowered(text)):
        span, done[kind] = hit[kind](text, end + 1 - size, end + 1, done[kind])
        if span:
            found[kind].append(span)
    for m in _DOTTED.finditer(text):
        if m.group().count(".") >= 3:
            _addresses(m.group(), m.start(), found["ip"])
    for m in _CHAIN.finditer(text):
        if m.end() - m.start() >= 13:
            digits = m.group().replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                found["card"].append(m.span())
    return [(k, s, e) for k in KINDS for s, e in sorted(found[k])]


def _email(text: str, at: int, _: int, floor: int) -> tuple[tuple[int, int] | None, int]:
    # An at-sign is no local character, so a run left of one never reaches past the one before.
    start = at
    while start > floor and text[start - 1] in _LOCAL:
        start -= 1
    if start == at or not (m := _DOMAIN.match(text, at)):
        return None, floor
    return (start, m.end()), m.end()


def _phone(text: str, at: int, _: int, floor: int) -> tuple[tuple[int, int] | None, int]:
    if at < floor or not (m := _PHONE.match(text, at)):
        return None, floor
    end = m.end()
    while not "0" <= text[end - 1] <= "9":
        end -= 1
    if end - at < 4:  # the plus sign, a digit, one more place and a digit
        return None, floor
    digits = sum("0" <= c <= "9" for c in text[at:end])
    return ((at, end) if 9 <= digits <= 15 else None), end


def _url(text: str, at: int, _: int, floor: int) -> tuple[tuple[int, int] | None, int]:
    if at < floor or not (m := _URL.match(text, at)):
        return None, floor
    end = m.end()
    while end > at and text[end - 1] in ".,;:!?)]}":
        end -= 1
    return (at, end), end


def _account(text: str, at: int, past: int, floor: int) -> tuple[tuple[int, int] | None, int]:
    if at < floor:
        return None, floor
    gap = past
    while gap < len(text) and gap - past < 4 and text[gap] in " \t:=#":
        gap += 1
    if m := _IBAN.match(text, gap):
        end = m.end()
        while end - gap >= 15:  # a following upper-case word may have joined: the longest valid number counts
            plain = text[gap:end].replace(" ", "")
            if text[end - 1] != " " and 15 <= len(plain) <= 34 and _mod97(plain):
                return (gap, end), end
            end -= 1
    if m := _CUED.match(text, past):
        return m.span(1), m.end(1)
    return None, floor


def _secret(text: str, at: int, past: int, floor: int) -> tuple[tuple[int, int] | None, int]:
    if at < floor:
        return None, floor
    if m := _KEY.match(text, at):
        return m.span(), m.end()
    if (m := _ASSIGNED.match(text, past)) and any("0" <= c <= "9" for c in m.group(1)):
        return m.span(1), m.end(1)
    return None, floor


def _addresses(run: str, start: int, out: list[tuple[int, int]]) -> None:
    """Groups of four parts of a dotted digit run, from its left; parts over 255 drop a group."""
    parts = run.split(".")
    at = start
    for k in range(0, len(parts) - 3, 4):
        group = parts[k : k + 4]
        size = sum(map(len, group)) + 3
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or "0") <= 255 for p in group):
            out.append((at, at + size))
        at += size + 1


def redact(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with each span, overlapping ones merged, replaced by its first kind in angle brackets."""
    merged: list[list] = []
    for kind, s, e in sorted(spans, key=lambda x: (x[1], -x[2])):
        if merged and s < merged[-1][2]:
            merged[-1][2] = max(merged[-1][2], e)
        else:
            merged.append([kind, s, e])
    out, at = [], 0
    for kind, s, e in merged:
        out += [text[at:s], f"<{kind.upper()}>"]
        at = e
    return "".join([*out, text[at:]])


def _said(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e in spans)


def pii_spans(docs: DataFrame) -> DataFrame:
    """doc_id, a count for each base kind, the hash of the base spans, and all spans as text."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            rows = []
            for text in strings(batch):
                spans = find_spans(text)
                base = [x for x in spans if x[0] in BASE]
                rows.append((*(sum(x[0] == k for x in base) for k in BASE), hashlib.sha256(_said(base).encode()).hexdigest(), _said(spans)))
            cols = list(zip(*rows, strict=True)) or [()] * 6
            kinds = [pa.int64()] * 4 + [pa.string()] * 2
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(cols, kinds, strict=True))],
                names=["doc_id", *(f"n_{k}" for k in BASE), "base_sha256", "spans"],
            )

    return texts_of(docs).mapInArrow(
        scan, "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string"
    )


def redact_documents(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """All columns of ``docs``; every span of its text is replaced. Null texts stay null."""
    at = docs.columns.index(text_col)

    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts = [x and redact(x, find_spans(x)) for x in batch.column(at).to_pylist()]
            cols = [pa.array(texts, pa.string()) if k == at else c for k, c in enumerate(batch.columns)]
            yield pa.RecordBatch.from_arrays(cols, names=batch.schema.names)

    return docs.mapInArrow(clean, docs.schema)
