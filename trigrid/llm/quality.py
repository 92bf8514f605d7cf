"""Quality classifier by co-training.

Two logistic models see different things: one the text's content (character pairs, character classes, repetition), one
the page's metadata (source, language, length and layout). Over some rounds each labels the documents of an unlabelled pool
that it is surest of, for the other one to learn from. Then each view is calibrated on labelled rows that no model
has learned from, and the calibrated log-odds are added, weighted by a last fit, to score every document.

The models learn from a bounded sample (``sample`` labelled rows and as many of the pool, chosen by hash of the id); the scores
cover every row. A document is rejected if its score is below the threshold: 0.5, or less where that would reject
more than ``lost`` of the good calibration rows.

Defined cases: null or empty text has no content and is scored like any other; null metadata is a value of its own. Without
labels of both classes nothing can be learned: scores are 0.5 and all is kept. Of several labels of an id the best counts. Rows with a null id are
scored and not learned from; repeated rows are scored each, and in the sample each counts. An empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices

PAIRS, SOURCES, LANGS = 192, 48, 8
CONTENT, META = PAIRS + 14, SOURCES + LANGS + 8

#: Class of each byte: 0 other, 1 lower, 2 upper, 3 digit, 4 space, 5 line feed, 6 punctuation, 7 above ASCII.
_CLASS = np.zeros(256, dtype=np.uint8)
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58], _CLASS[[32, 9, 13]], _CLASS[10], _CLASS[128:] = 1, 2, 3, 4, 5, 7
_CLASS[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = 6


def content(text: str) -> np.ndarray:
    data = np.frombuffer(text.encode(), dtype=np.uint8)
    out = np.zeros(CONTENT, dtype=np.float32)
    if not len(data):
        return out
    wide = data.astype(np.uint32)
    pairs = np.bincount((wide[:-1] * 251 + wide[1:]) % PAIRS, minlength=PAIRS) if len(data) > 1 else np.zeros(PAIRS)
    kinds = np.bincount(_CLASS[data], minlength=8) / len(data)
    words, lines = text.split(), text.split("\n")
    n = max(1, len(words))
    out[:PAIRS] = np.sqrt(pairs / len(data))
    out[PAIRS : PAIRS + 8] = kinds
    out[PAIRS + 8 :] = (
        len(set(words)) / n, len(data) / n / 10, len(set(lines)) / len(lines),
        text.count("|") / n, text.count("!") / n, sum(map(str.isupper, words)) / n,
    )
    return out


def meta(text: str, source: str | None, lang: str | None) -> np.ndarray:
    out = np.zeros(META, dtype=np.float32)
    out[zlib.crc32((source or "\0").encode()) % SOURCES] = 1
    out[SOURCES + zlib.crc32((lang or "\0").encode()) % LANGS] = 1
    lines = text.count("\n") + 1
    size = np.log1p(len(text))
    out[SOURCES + LANGS :] = (size, size * size / 10, np.log1p(lines), np.log1p(len(text) / lines), not text, text.count("\n\n") / lines, size > 9, size < 5)
    return out


@dataclass
class Logistic:
    mean: np.ndarray
    scale: np.ndarray
    weight: np.ndarray

    def logit(self, x: np.ndarray) -> np.ndarray:
        return np.clip(((x - self.mean) / self.scale) @ self.weight[:-1] + self.weight[-1], -30, 30)


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 12) -> Logistic:
    """Newton steps with a ridge on standardised columns."""
    x = x.astype(np.float64)
    mean, scale = x.mean(0), x.std(0)
    scale[scale < 1e-6] = 1
    z = np.concatenate([(x - mean) / scale, np.ones((len(x), 1))], axis=1)
    w = np.zeros(z.shape[1])
    penalty = np.full(len(w), ridge)
    penalty[-1] = 1e-6
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        g = z.T @ (p - y) + penalty * w
        h = (z * (p * (1 - p) + 1e-9)[:, None]).T @ z + np.diag(penalty)
        step = np.linalg.solve(h, g)
        w -= step
        if np.abs(step).max() < 1e-6:
            break
    return Logistic(mean, scale, w)


@dataclass
class Model:
    content: Logistic
    meta: Logistic
    calibrate_content: Logistic
    calibrate_meta: Logistic
    combine: Logistic
    threshold: float

    def scores(self, c: np.ndarray, m: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        a = self.calibrate_content.logit(self.content.logit(c)[:, None])
        b = self.calibrate_meta.logit(self.meta.logit(m)[:, None])
        both = self.combine.logit(np.stack([a, b], axis=1))
        return tuple(1 / (1 + np.exp(-v)) for v in (a, b, both))


def co_train(c: np.ndarray, m: np.ndarray, y: np.ndarray, held: np.ndarray, rounds: int = 4, share: float = 0.05, lost: float = 0.002) -> Model | None:
    """y: 1, 0, or -1 for the pool; ``held``: labelled rows kept back for calibration."""
    learn, pool = (y >= 0) & ~held, np.flatnonzero(y < 0)
    if len(set(y[learn])) < 2 or len(set(y[held])) < 2:
        return None
    good = y[learn].mean()
    views, said = [c, m], [{}, {}]  # what each view was told by the other one
    models: list[Logistic] = [None, None]
    for turn in range(rounds + 1):
        for v in (0, 1):
            rows = np.array(sorted(said[v]), dtype=int)
            labels = np.array([said[v][r] for r in rows.tolist()], dtype=float)
            models[v] = fit(np.concatenate([views[v][learn], views[v][rows]]), np.concatenate([y[learn], labels]))
        if turn == rounds or not len(pool):
            break
        for v in (0, 1):
            free = np.array([r for r in pool.tolist() if r not in said[1 - v]], dtype=int)
            if not len(free):
                continue
            logits = models[v].logit(views[v][free])
            order = np.argsort(logits, kind="stable")
            sure = max(1, int(share * len(free)))
            low, high = order[: max(1, int(sure * (1 - good)))], order[-max(1, int(sure * good)) :]
            said[1 - v].update({int(free[k]): 0 for k in low if logits[k] < -2})
            said[1 - v].update({int(free[k]): 1 for k in high if logits[k] > 2})
    hy = y[held].astype(float)
    ca, cb = (fit(models[v].logit(views[v][held])[:, None], hy) for v in (0, 1))
    both = np.stack([ca.logit(models[0].logit(c[held])[:, None]), cb.logit(models[1].logit(m[held])[:, None])], axis=1)
    top = fit(both, hy)
    final = 1 / (1 + np.exp(-top.logit(both)))
    return Model(models[0], models[1], ca, cb, top, min(0.5, float(np.quantile(final[hy == 1], lost))))


def _features(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    texts = [t or "" for t in batch.column("text").to_pylist()]
    source, lang = batch.column("source").to_pylist(), batch.column("lang").to_pylist()
    c = np.stack([content(t) for t in texts]) if texts else np.zeros((0, CONTENT), np.float32)
    m = np.stack([meta(t, s, g) for t, s, g in zip(texts, source, lang, strict=True)]) if texts else np.zeros((0, META), np.float32)
    return c, m


def _inputs(docs: DataFrame) -> list:
    string = lambda c: (F.col(c).cast("string") if c in docs.columns else F.lit(None).cast("string")).alias(c)
    return [F.col("doc_id").cast("long").alias("doc_id"), string("text"), string("source"), string("lang")]


def train(docs: DataFrame, labels: DataFrame, sample: int = 12_000, rounds: int = 4, lost: float = 0.002) -> Model | None:
    """Fits on about ``sample`` labelled rows and as many of the pool (all, if there are fewer), chosen by hash of the id."""
    own = docs.select(*_inputs(docs)).where(F.col("doc_id").isNotNull())
    marks = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("quality").cast("int")).alias("y"))
    ids = own.select("doc_id").distinct().join(marks.hint("merge"), "doc_id", "left")
    # Rows under a hash limit that about ``sample`` of each kind meet: no task sees more than its share.
    h = F.pmod(F.xxhash64(F.lit("quality"), "doc_id"), F.lit(1 << 40))
    total = ids.agg(F.count("y").alias("labelled"), F.count_if(F.col("y").isNull()).alias("pool")).first()
    limit = lambda n: int((1 << 40) * min(1.0, sample / max(1, n)))
    chosen = ids.where(h < F.when(F.col("y").isNull(), limit(total["pool"])).otherwise(limit(total["labelled"])))
    # About twice the sample's rows of two numbers: a bound that doesn't grow.
    rows = own.join(F.broadcast(chosen), "doc_id")

    def describe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            c, m = _features(batch)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("y"), pa.array([r.tobytes() for r in c], pa.binary()), pa.array([r.tobytes() for r in m], pa.binary())],
                names=["doc_id", "y", "c", "m"],
            )

    t = rows.mapInArrow(describe, "doc_id long, y int, c binary, m binary").toArrow().sort_by("doc_id")
    if not t.num_rows:
        return None
    c = np.frombuffer(b"".join(t.column("c").to_pylist()), dtype=np.float32).reshape(-1, CONTENT)
    m = np.frombuffer(b"".join(t.column("m").to_pylist()), dtype=np.float32).reshape(-1, META)
    y = np.array([-1 if v is None else v for v in t.column("y").to_pylist()])
    held = np.array([zlib.crc32(str(i).encode()) % 4 == 0 for i in t.column("doc_id").to_pylist()]) & (y >= 0)
    return co_train(c, m, y, held, rounds, lost=lost)


def score(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, text_score, meta_score, score and keep for every row."""

    def rate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            n = batch.num_rows
            a = b = both = np.full(n, 0.5)
            if model and n:
                a, b, both = model.scores(*_features(batch))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), *(pa.array(np.asarray(v, dtype=np.float64)) for v in (a, b, both)), pa.array(both >= (model.threshold if model else 0))],
                names=["doc_id", "text_score", "meta_score", "score", "keep"],
            )

    return docs.select(*_inputs(docs)).mapInArrow(rate, "doc_id long, text_score double, meta_score double, score double, keep boolean")


def keep_good(docs: DataFrame, model: Model | None) -> DataFrame:
    """The rows of ``docs`` that the model doesn't reject; columns as they are. Null texts stay null."""
    if model is None:
        return docs
    names = docs.columns

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            if not batch.num_rows:
                continue
            none = pa.nulls(batch.num_rows, pa.string())
            col = lambda c: batch.column(names.index(c)).cast(pa.string()) if c in names else none  # noqa: E731, B023
            view = pa.RecordBatch.from_arrays([col("text"), col("source"), col("lang")], names=["text", "source", "lang"])
            yield batch.filter(pa.array(model.scores(*_features(view))[2] >= model.threshold))

    return docs.mapInArrow(pick, docs.schema)
