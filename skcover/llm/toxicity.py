"""Toxicity: class-conditional Kneser-Ney models of the characters of words.

Two models, of toxic and of ordinary text, predict each byte of a word from up to four bytes before
it (the word's start is one of them).  Counts of the longest history belong to the class and are
discounted; what the discount frees goes to one shorter-history model that both classes share, built
from continuation counts of both, so a rare expression that neither class knows says nothing, and
one that shares its stem with known toxic words still speaks.  An expression is scored by the
difference of its two log-likelihoods over its length.  A text is scored by its strongest
expressions and its own length-normalised difference, which a logistic curve turns into a
probability; the curve is fitted on labelled rows scored by counts that have not seen them.

Fitting takes a bounded sample of labelled rows (``most_rows`` of each class, the smallest by md5 of
their id) in one task; the curve weighs each class by all its labelled rows over the sampled ones, so
scores mean the same at every size.  Scoring covers whole texts of all rows.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import numbering, slices, trim, words_of

ORDER = 5
DISCOUNT = 0.75
#: Labelled rows of each class that the fit reads at most.
MOST_ROWS = 5000
#: Measures of a text that the logistic curve weighs.
FEATURES = 4


def _stream(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of the words, a blank before and after each, and each byte's distance to its word's blank."""
    data = np.frombuffer(b" " + b" ".join(words) + b" ", np.uint8).astype(np.int64)
    blank = np.flatnonzero(data == 32)
    since = np.arange(len(data)) - np.repeat(blank, np.diff(np.append(blank, len(data))))
    since[blank[1:]] = np.diff(blank)  # a closing blank ends the word before it
    return data, since


def _grams(data: np.ndarray, since: np.ndarray, order: int) -> np.ndarray:
    """For each byte but the first: the number of the gram that ends there, at most ``order`` bytes
    and none before the word's opening blank.  A gram's length is told apart by a leading 1."""
    codes = np.ones(len(data), np.int64)
    for back in range(order - 1, -1, -1):
        shifted = np.concatenate([np.zeros(back, np.int64), data[: len(data) - back]])
        inside = since >= back
        codes = np.where(inside, codes * 256 + shifted, codes)
    return codes[1:]


@dataclass
class Model:
    """Sorted gram numbers with their log-ratio, and the same for histories (for unseen grams)."""

    grams: np.ndarray
    ratio: np.ndarray
    histories: np.ndarray
    escape: np.ndarray
    weights: np.ndarray

    def words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """For each word: the difference of its log-likelihoods, and its length with the closing blank."""
        sizes = np.fromiter(map(len, words), np.int64, len(words)) + 1
        if not len(words):
            return np.zeros(0), sizes
        data, since = _stream(words)
        codes = _grams(data, since, ORDER)
        value = np.zeros(len(codes))
        for keys, gain in ((self.histories, self.escape), (self.grams, self.ratio)):
            wanted = codes // 256 if keys is self.histories else codes
            if len(keys):
                at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
                hit = keys[at] == wanted
                value[hit] = gain[at[hit]]
        ends = np.cumsum(sizes)
        sums = np.add.reduceat(value, ends - sizes)
        return sums, sizes

    def features(self, value: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Of one text's words: strongest and second strongest expression a byte, all evidence, mean a byte."""
        if not len(value):
            return np.zeros(FEATURES)
        rate = value / size
        top = np.sort(rate[np.argpartition(rate, -2)[-2:]])[::-1] if len(rate) > 1 else np.array([rate[0], 0.0])
        evidence = np.maximum(value - 4.0, 0).sum()
        return np.array([max(top[0], 0.0), max(top[1], 0.0), np.log1p(evidence), value.sum() / size.sum()])

    def probability(self, features: np.ndarray) -> np.ndarray:
        z = features @ self.weights[1:] + self.weights[0]
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def _summed(keys: list[np.ndarray], n: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    if not keys:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    every, at = np.unique(np.concatenate(keys), return_inverse=True)
    return every, np.bincount(at, np.concatenate(n), len(every)).astype(np.int64)


def _counts(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Different grams of the texts and their counts, summed text by text in batches."""
    keys: list[np.ndarray] = []
    n: list[np.ndarray] = []
    for t in texts:
        if w := words_of(t):
            k, c = np.unique(_grams(*_stream(w), ORDER), return_counts=True)
            keys.append(k)
            n.append(c)
            if len(keys) == 200:
                k, c = _summed(keys, n)
                keys, n = [k], [c]
    return _summed(keys, n)


def _shared(grams: np.ndarray) -> dict:
    """Continuation counts of both classes together, for every shorter history."""
    levels = []
    kinds = np.unique(grams)
    while True:
        # drop the first byte: gram 1|b1 b2 .. bn -> 1|b2 .. bn
        length = np.zeros(len(kinds), np.int64)
        for n in range(1, ORDER + 1):
            length[kinds >= 1 << (8 * n)] = n
        if not len(kinds) or length.max() <= 1:
            break
        base = np.int64(1) << (8 * np.maximum(length - 1, 0))
        short = np.where(length > 1, kinds % base + base, kinds)
        short, n = np.unique(short, return_counts=True)
        history, at = np.unique(short // 256, return_inverse=True)
        total = np.bincount(at, n)
        levels.append((short, n, history, total, np.bincount(at)))
        kinds = short
    return levels


def _p_shared(levels, grams: np.ndarray, level: int = 0) -> np.ndarray:
    if level == len(levels) or not len(grams):
        return np.full(len(grams), 1 / 256)
    length = np.zeros(len(grams), np.int64)
    for n in range(1, ORDER + 1):
        length[grams >= 1 << (8 * n)] = n
    base = np.int64(1) << (8 * np.maximum(length - 1, 0))
    short = np.where(length > 1, grams % base + base, grams)
    keys, n, history, total, kinds = levels[level]
    lower = _p_shared(levels, short, level + 1)
    h = np.minimum(np.searchsorted(history, short // 256), len(history) - 1)
    known = history[h] == short // 256
    g = np.minimum(np.searchsorted(keys, short), len(keys) - 1)
    c = np.where(keys[g] == short, n[g], 0)
    p = (np.maximum(c - DISCOUNT, 0) + DISCOUNT * kinds[h] * lower) / total[h]
    return np.where(known, p, lower)


def _ratios(texts: list[str | None], toxic: list[int]) -> Model | None:
    """The two models' log-ratios; None without texts of both classes."""
    sides = [_counts([t for t, y in zip(texts, toxic, strict=True) if y == c]) for c in (1, 0)]
    if not len(sides[0][0]) or not len(sides[1][0]):
        return None
    grams = np.union1d(sides[0][0], sides[1][0])
    levels = _shared(grams)
    histories = np.unique(grams // 256)
    lower = _p_shared(levels, grams)
    logs, escapes = [], []
    for keys, n in sides:
        h, at = np.unique(keys // 256, return_inverse=True)
        total, kinds = np.bincount(at, n), np.bincount(at)
        g = np.minimum(np.searchsorted(keys, grams), len(keys) - 1)
        c = np.where(keys[g] == grams, n[g], 0)
        i = np.minimum(np.searchsorted(h, grams // 256), len(h) - 1)
        known = h[i] == grams // 256
        p = (np.maximum(c - DISCOUNT, 0) + DISCOUNT * kinds[i] * lower) / total[i]
        logs.append(np.log(np.where(known, p, lower)))
        i = np.minimum(np.searchsorted(h, histories), len(h) - 1)
        escapes.append(np.where(h[i] == histories, np.log(DISCOUNT * kinds[i] / total[i]), 0.0))
    return Model(grams, (logs[0] - logs[1]).astype(np.float32), histories, (escapes[0] - escapes[1]).astype(np.float32), np.zeros(FEATURES + 1))


def fit_model(texts: list[str | None], toxic: list[int], weight: tuple[float, float] = (1.0, 1.0)) -> Model:
    """Counts from all rows; the logistic curve from the even rows scored by the odd ones' counts and the
    reverse.  Where a half has not both classes, a constant: the share of toxic rows.  ``weight`` says for
    how many labelled rows an ordinary and a toxic one of these stand."""
    none = np.empty(0, np.int64)
    halves = [range(i, len(texts), 2) for i in (0, 1)]
    models = [_ratios([texts[i] for i in h], [toxic[i] for i in h]) for h in halves]
    if not all(models):
        share = (weight[1] * sum(toxic) + 0.5) / (sum(weight[y] for y in toxic) + 1) if toxic else 0.0
        z = np.log(share / (1 - share)) if 0 < share < 1 else -40.0
        return Model(none, np.empty(0), none, np.empty(0), np.array([z] + [0.0] * FEATURES))
    x = np.array([m.features(*m.words(words_of(texts[i]))) for m, h in zip(models, reversed(halves), strict=True) for i in h]).reshape(-1, FEATURES)
    y = np.array([toxic[i] for h in reversed(halves) for i in h], float)
    model = _ratios(texts, toxic)
    model.weights = _logistic(x, y, np.where(y > 0, weight[1], weight[0]))
    return model


def _logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 0.1) -> np.ndarray:
    """Ridge logistic regression of weighted rows by Newton steps."""
    a = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(a.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        grad = a.T @ (weight * (p - y)) + ridge * w
        hess = (a * (weight * p * (1 - p))[:, None]).T @ a + ridge * np.eye(len(w))
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(docs: DataFrame, labels: DataFrame, usable: Column | None = None, most_rows: int = MOST_ROWS, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Model:
    """A model from labelled rows; ``usable`` restricts the labels (by their columns).

    Rows without an id, text or a 0/1 label are not used; an id with several labels counts as toxic if one is.
    An id that repeats in ``docs`` gives each of its texts.  Empty tables, and labels of one class only, give a
    model that says the share of toxic rows of every text.  Further columns are ignored.
    """
    known = labels.where(usable) if usable is not None else labels
    known = known.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("toxic")).where("id is not null and toxic in (0, 1)").groupBy("id").agg(F.max("toxic").alias("toxic"))
    labelled = dict(known.groupBy("toxic").count().collect())
    weight = tuple(max(1.0, labelled.get(side, 0) / most_rows) for side in (0, 1))
    order = F.md5(F.col("id").cast("string").cast("binary"))
    picked = None
    for side in (0, 1):
        own = known.where(F.col("toxic") == side).orderBy(order, "id").limit(most_rows)
        picked = own if picked is None else picked.union(own)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).where("text is not null")
    rows = rows.join(F.broadcast(picked), "id").withColumn("order", order)  # at most 2 * most_rows rows

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = []
        for batch in batches:
            found += zip(*(batch.column(c).to_pylist() for c in ("order", "text", "toxic")), strict=True)
        # interleave the classes so that both halves have both
        texts, toxic = [], []
        for side in (0, 1):
            own = sorted((o, t) for o, t, y in found if y == side)
            texts += [t for _, t in own]
            toxic += [side] * len(own)
        blob = pickle.dumps(fit_model(texts, toxic, weight).__dict__)
        trim()
        yield pa.record_batch([pa.array([blob], pa.binary())], names=["model"])

    # only the picked rows move to the one task that fits
    blob = rows.select("order", "text", "toxic").repartition(1).mapInArrow(run, "model binary").first()
    return Model(**pickle.loads(blob[0])) if blob else fit_model([], [])


def score(docs: DataFrame, model: Model, id_cols: list[str], text_col: str = "text") -> DataFrame:
    """``id_cols`` and ``score`` (0 to 1) for every row; null and empty texts are scored as texts without words.

    Repeated rows stay and score alike; long texts are scored whole; an empty table gives an empty one.  Columns
    that are not in ``id_cols``, one named like a column made here included, are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model.__dict__)  # bounded by the sampled rows
    schema = docs.select(*(F.col(f"`{c}`") for c in id_cols)).schema
    kept = [f"k{i}" for i in range(len(id_cols))]
    # a text column of strings that is kept anyway is not sent twice
    own_text = kept[id_cols.index(text_col)] if text_col in id_cols and dict(docs.dtypes)[text_col] == "string" else "text"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Model(**shared.value)
        for batch in slices(batches, own_text):
            index = numbering()
            texts = []
            for t in batch.column(own_text).to_pylist():
                w = words_of(t)
                texts.append(np.fromiter(map(index.__getitem__, w), np.int64, len(w)))
            value, size = own.words(list(index))
            x = np.array([own.features(value[t], size[t]) for t in texts]).reshape(-1, FEATURES)
            yield pa.record_batch([*(batch.column(c) for c in kept), pa.array(own.probability(x))], names=[*kept, "score"])

    slim = docs.select(*(F.col(f"`{c}`").alias(k) for c, k in zip(id_cols, kept, strict=True)), *([F.col(f"`{text_col}`").cast("string").alias("text")] if own_text == "text" else []))
    out = ", ".join(f"{k} {f.dataType.simpleString()}" for k, f in zip(kept, schema.fields, strict=True))
    return slim.mapInArrow(run, f"{out}, score double").withColumnsRenamed(dict(zip(kept, id_cols, strict=True)))
