"""Toxicity by a linear classifier over character n-grams that are scaled by naive Bayes log-count ratios.

Features are the hashed character n-grams (orders 2 to 6 of the lower-cased text, white space as single blanks) that occur in a text;
each has the log ratio of its smoothed document rates among toxic and other training texts. Those of at least MIN_DOCS texts with the
largest ratios enter a logistic regression on the scaled features. A text's score is the regression's probability.

Training reads a bounded sample: of each label at most MAX_EACH rows, those with the smallest hash of the id, whose
texts have at most MAX_CHARS characters in sum. The sample is fetched by its ids and fitted in one task, so that the driver holds ids and
weights only; scores are computed from every whole text.
Labels of one id must agree or the larger counts; null labels and ids are not learned from. Null and empty texts score as a text
without known features. Without both labels, the score is the rate of the label that there is. Language, source and id never enter.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import aside

ORDERS, BITS = (2, 3, 4, 5, 6), 22
MAX_EACH, MAX_CHARS, MAX_FEATURES, MIN_DOCS = 4000, 64_000_000, 2_000, 4
U = np.uint32


def gram_slots(text: str | None, orders: tuple[int, ...] = ORDERS) -> Iterator[np.ndarray]:
    """Slots of the n-grams in text, order by order, repeats included."""
    flat = " " + " ".join((text or "").lower().split()) + " "
    c = np.frombuffer(flat.encode("utf-32-le", "replace"), U)
    h = np.zeros(len(c), U)
    for n in range(1, max(orders) + 1):
        if len(c) < n:
            return
        h = (h[: len(c) - n + 1] ^ c[n - 1 :]) * U(0x01000193) + U(n)
        if n in orders:
            z = h ^ (h >> U(15))
            yield ((z * U(0x9E3779B1)) >> U(32 - BITS)).astype(np.int32)


@dataclass
class Model:
    weights: np.ndarray
    bias: float

    def score(self, text: str | None) -> float:
        held = []
        for slots in gram_slots(text):
            held.append(slots[self.weights[slots] != 0])
        slots = np.unique(np.concatenate(held)) if held else np.empty(0, np.int32)
        z = self.bias + float(self.weights[slots].sum())
        return float(1 / (1 + np.exp(-np.clip(z, -60, 60))))


def fit(texts: list[str], labels: list[int], rounds: int = 400, ridge: float = 1e-4, alpha: float = 0.5) -> Model:
    weights = np.zeros(1 << BITS, np.float32)
    y = np.array(labels, float)
    if not len(y) or y.min() == y.max():
        rate = (y.sum() + 0.5) / (len(y) + 1) if len(y) else 0.5
        return Model(weights, float(np.log(rate / (1 - rate))))
    # Texts are read twice, once to count and once for the chosen n-grams, so that no text's n-grams are kept.
    p, q = np.zeros(1 << BITS, np.float32), np.zeros(1 << BITS, np.float32)
    for t, label in zip(texts, labels, strict=True):
        (p if label else q)[np.unique(np.concatenate(list(gram_slots(t))))] += 1
    ratio = np.log((p + alpha) / (y.sum() + 2 * alpha)) - np.log((q + alpha) / ((1 - y).sum() + 2 * alpha))
    # How sure the ratio is: its size in standard errors, so that chance hits of rare n-grams don't fill the table.
    sure = np.abs(ratio) / np.sqrt(1 / (p + alpha) + 1 / (q + alpha))
    sure[p + q < MIN_DOCS] = 0
    best = np.argsort(-sure, kind="stable")[:MAX_FEATURES]
    best = np.sort(best[sure[best] > 4.0])
    if not len(best):
        return Model(weights, float(np.log(y.mean() / (1 - y.mean()))))
    place = np.full(1 << BITS, -1, np.int32)
    place[best] = np.arange(len(best))
    rows = []
    for t in texts:
        held = [x[x >= 0] for x in (place[s] for s in gram_slots(t))]
        rows.append(np.unique(np.concatenate(held)))
    of = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    at = np.concatenate(rows)
    scale = ratio[best].astype(float)
    x = scale[at]
    # Rows of unit mean square keep the step size the same for any corpus.
    size = np.sqrt(np.bincount(of, weights=x * x, minlength=len(rows)).mean() or 1.0)
    x = x / size
    w, b, m, mb = np.zeros(len(best)), 0.0, np.zeros(len(best)), 0.0
    s, sb = np.zeros(len(best)), 0.0
    balance = np.where(y > 0, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    for t in range(1, rounds + 1):
        z = np.bincount(of, weights=x * w[at], minlength=len(rows)) + b
        miss = balance * (1 / (1 + np.exp(-np.clip(z, -60, 60))) - y) / len(y)
        g, gb = np.bincount(at, weights=x * miss[of], minlength=len(best)) + ridge / len(best) * w, miss.sum()
        m, mb, s, sb = 0.9 * m + 0.1 * g, 0.9 * mb + 0.1 * gb, 0.999 * s + 0.001 * g * g, 0.999 * sb + 0.001 * gb * gb
        step = 0.05 * np.sqrt(1 - 0.999**t) / (1 - 0.9**t)
        w -= step * m / (np.sqrt(s) + 1e-8)
        b -= step * mb / (np.sqrt(sb) + 1e-8)
    weights[best] = w * scale / size
    return Model(weights, float(b))


def held_out(key: Column) -> Column:
    return F.crc32(key.cast("string").cast("binary")) % 3 == 1


def sample(docs: DataFrame, labels: DataFrame, label: str = "toxic", key: str = "doc_id", text: str = "text", each: int = MAX_EACH) -> DataFrame | None:
    """(h, k, t, y): training texts and labels with the hash of the id and the id; none without labels."""
    known = labels.where(F.col(key).isNotNull() & F.col(label).isNotNull()).where(~held_out(F.col(key))).groupBy(F.col(key).alias("k")).agg(F.max(label).alias("y"))
    picked = [r for y in (0, 1) for r in known.where(F.col("y") == y).orderBy(F.xxhash64("k"), "k").limit(each).collect()]
    if not picked:
        return None
    ids = docs.sparkSession.createDataFrame([(int(r["k"]), int(r["y"])) for r in picked], "k long, y int")
    rows = docs.select(F.col(key).cast("long").alias("k"), F.coalesce(text, F.lit("")).alias("t")).join(F.broadcast(ids), "k").withColumn("h", F.xxhash64("k"))
    sized = rows.select("k", F.length("t").cast("long").alias("n"), "h").orderBy("h", "k").limit(2 * each).collect()
    room, fit_ids = MAX_CHARS, set()
    for r in sized:
        if r["n"] <= room:
            room -= r["n"]
            fit_ids.add(r["k"])
    got = rows.where(F.col("k").isin(sorted(fit_ids))) if len(fit_ids) < len({r["k"] for r in sized}) else rows
    return got.select("h", "k", "t", "y").orderBy("h", "k", "t").limit(2 * each)


def train(docs: DataFrame, labels: DataFrame, **names) -> Model:
    """The model of the sample, fitted in one task in an order that depends on ids and texts alone."""

    def one(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values(["h", "k", "t"], kind="stable")
        model = fit(part["t"].tolist(), part["y"].tolist())
        slots = np.flatnonzero(model.weights)
        return pd.DataFrame({"slot": np.append(slots, -1), "weight": np.append(model.weights[slots].astype(float), model.bias)})

    rows = sample(docs, labels, **names)
    found = rows.groupBy().applyInPandas(one, "slot int, weight double").collect() if rows is not None else []
    if not found:
        return fit([], [])
    weights = np.zeros(1 << BITS, np.float32)
    for r in found:
        if r["slot"] >= 0:
            weights[r["slot"]] = r["weight"]
    return Model(weights, next(r["weight"] for r in found if r["slot"] < 0))


def with_scores(docs: DataFrame, model: Model, text: str = "text", column: str = "score") -> DataFrame:
    """docs plus the score of every whole text; a column of its name is kept with `_in` after it. The model, of fixed size, goes out as a
    broadcast."""
    docs = aside(docs, [column])
    slots = np.flatnonzero(model.weights)
    sent = docs.sparkSession.sparkContext.broadcast((slots.astype(np.int32), model.weights[slots], model.bias))

    @F.pandas_udf("double")
    def scores(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        at, values, bias = sent.value
        weights = np.zeros(1 << BITS, np.float32)
        weights[at] = values
        own = Model(weights, bias)
        for part in parts:
            yield pd.Series([own.score(t) for t in part], dtype=float)

    return docs.withColumn(column, scores(F.col(text)))


def without_toxic(docs: DataFrame, labels: DataFrame, limit: float = 0.7) -> DataFrame:
    """docs that score below limit."""
    return with_scores(docs, train(docs, labels), column="__toxicity").where(F.col("__toxicity") < limit).select(*docs.columns)
