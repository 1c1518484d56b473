"""Quality by positive-unlabelled learning with the non-negative risk estimator.

Trusted positives are rows labelled as good; unlabelled are web texts without a label. The class
prior is estimated from the scores of a first classifier: the smallest ratio of the shares of
unlabelled and positive texts above a threshold, each with its confidence margin. A small network
on dense features of whole texts then minimises the unbiased risk, whose part for negatives is
kept from going below zero. Scores become probabilities through a monotone fit of the density
ratio of positives to unlabelled texts, times the prior.

The network is fitted on bounded samples. Scoring is one pass over the texts without a shuffle.

Defined results: null and empty texts are scored as texts without words; without positives or
without unlabelled texts every score is the prior 0.5.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.llm.common import id_remainder, table, unit_hash
from strata_time.llm.learning import isotonic

N_FEATURES = 16
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#$%&*@^~<>={}[]\\|_+"]] = True
_UPPER, _LOWER, _DIGIT, _STOP, _MARK, _HIGH = (np.zeros(256, bool) for _ in range(6))
_UPPER[65:91] = _LOWER[97:123] = _DIGIT[48:58] = _HIGH[128:] = True
_STOP[[ord(c) for c in ".!?"]] = True
_MARK[[ord(c) for c in ",;:'\"()-"]] = True
_TABLE = np.stack([_SYMBOL, _UPPER, _LOWER, _DIGIT, _STOP, _MARK, _HIGH], 1).astype(np.int64)


def features(text: str) -> list[float]:
    words = text.split()
    lines = [x for x in text.split("\n") if x.strip()]
    counts = np.bincount(np.frombuffer(text.encode("utf-8", "replace"), np.uint8), minlength=256)
    symbol, upper, lower, digit, stop, mark, _ = counts @ _TABLE
    n, m = max(len(words), 1), max(int(counts.sum()), 1)
    distinct = len(set(words))
    sizes = np.array(list(map(len, words)) or [0])
    line_sizes = np.array(list(map(len, lines)) or [0])
    repeats = sum(map(str.__eq__, words, words[1:]))
    return [
        np.log1p(len(words)), symbol / n, upper / max(upper + lower, 1), digit / m, stop / n, mark / n, counts[33] / n, counts[124] / n,
        distinct / n, distinct / np.sqrt(n), repeats / n, 1 - len(set(lines)) / max(len(lines), 1), sizes.mean(), sizes.std(), np.log1p(line_sizes.mean()), np.log1p(len(lines)),
    ]


def estimate_prior(positive: np.ndarray, unlabelled: np.ndarray, delta: float = 0.1) -> float:
    """Share of positives among the unlabelled, from scores of both: best-bin estimate."""
    cuts = np.unique(np.quantile(np.concatenate([positive, unlabelled]), np.linspace(0.0, 0.95, 96)))
    p = 1 - np.searchsorted(np.sort(positive), cuts, side="left") / len(positive)
    u = 1 - np.searchsorted(np.sort(unlabelled), cuts, side="left") / len(unlabelled)
    margin = np.sqrt(np.log(4 / delta) / 2 / len(positive)) + np.sqrt(np.log(4 / delta) / 2 / len(unlabelled))
    use = p > 0.05
    k = np.argmin((u[use] + margin) / p[use])
    return float(np.clip(u[use][k] / p[use][k], 0.05, 0.98))


class _Network:
    """One hidden layer, trained by full-batch Adam on a gradient at the output."""

    def __init__(self, width: int, hidden: int = 24, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.p = [rng.normal(0, 0.4, (width, hidden)), np.zeros(hidden), rng.normal(0, 0.3, hidden), np.zeros(1)]

    def __call__(self, x: np.ndarray) -> np.ndarray:
        self.h = np.tanh(x @ self.p[0] + self.p[1])
        return self.h @ self.p[2] + self.p[3][0]

    def train(self, x: np.ndarray, gradient, rounds: int, rate: float = 0.02, decay: float = 1e-4) -> "_Network":
        m, v = [np.zeros_like(a) for a in self.p], [np.zeros_like(a) for a in self.p]
        for t in range(1, rounds + 1):
            d = gradient(self(x))
            back = np.outer(d, self.p[2]) * (1 - self.h**2)
            for i, g in enumerate([x.T @ back, back.sum(0), self.h.T @ d, np.array([d.sum()])]):
                g = g + decay * self.p[i]
                m[i], v[i] = 0.9 * m[i] + 0.1 * g, 0.999 * v[i] + 0.001 * g * g
                self.p[i] = self.p[i] - rate * (m[i] / (1 - 0.9**t)) / (np.sqrt(v[i] / (1 - 0.999**t)) + 1e-8)
        return self


def non_negative_gradient(is_positive: np.ndarray, prior: float):
    """Gradient by output of the non-negative positive-unlabelled risk with the sigmoid loss."""
    n_p, n_u = is_positive.sum(), (~is_positive).sum()

    def gradient(f: np.ndarray) -> np.ndarray:
        s = 1 / (1 + np.exp(-np.clip(f, -30, 30)))  # the loss of calling it positive is 1 - s, negative s
        slope = s * (1 - s)
        negative_part = s[~is_positive].mean() - prior * s[is_positive].mean()
        d_negative = np.where(is_positive, -prior * slope / n_p, slope / n_u)
        if negative_part < 0:
            return -d_negative
        return np.where(is_positive, -prior * slope / n_p, 0.0) + d_negative

    return gradient


@dataclass
class QualityModel:
    prior: float = 0.5
    centre: np.ndarray | None = None
    scale: np.ndarray | None = None
    network: _Network | None = None
    knots: tuple[np.ndarray, np.ndarray] | None = None

    def standard(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.centre) / self.scale, -6, 6)

    def score(self, texts: list[str]) -> np.ndarray:
        if self.network is None:
            return np.full(len(texts), self.prior)
        f = self.network(self.standard(np.array([features(t) for t in texts], float).reshape(-1, N_FEATURES)))
        return np.clip(np.interp(f, *self.knots), 0, 1)


def _drawn(rows: DataFrame, bound: int, seed: int) -> list:
    total = rows.count()
    if not total:
        return []

    def measured(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"x": [np.array(features(t if isinstance(t, str) else "")).tobytes() for t in b["text"]]})

    got = rows.where(unit_hash(F.col("doc_id"), seed) < bound / total).select("text").mapInPandas(measured, "x binary").collect()
    return sorted(r.x for r in got)


def fit(positives: DataFrame, unlabelled: DataFrame, sample: int = 6000, rounds: int = 400) -> QualityModel:
    """positives and unlabelled (doc_id, text); at most about ``sample`` rows of each are used."""
    p, u = _drawn(positives, sample, 31), _drawn(unlabelled, sample, 37)
    if not p or not u:
        return QualityModel()
    x = np.frombuffer(b"".join(p + u), float).reshape(-1, N_FEATURES)
    is_p = np.arange(len(x)) < len(p)
    model = QualityModel(centre=x.mean(0), scale=x.std(0) + 1e-9)
    z = model.standard(x)
    odd = np.random.default_rng(3).random(len(x)) < 0.5  # equal rows may fall on both sides
    even = ~odd
    if not all((half & kind).any() for half in (odd, even) for kind in (is_p, ~is_p)):
        odd = even = np.ones(len(x), bool)  # too few rows for two halves: both are all of them
    weight = np.where(is_p, 1 / is_p.sum(), 1 / (~is_p).sum())

    def told_apart(f: np.ndarray) -> np.ndarray:  # logistic loss, both classes of equal weight
        return weight[even] * (1 / (1 + np.exp(-np.clip(f, -30, 30))) - is_p[even])

    first = _Network(N_FEATURES).train(z[even], told_apart, 200)(z)
    model.prior = estimate_prior(first[odd & is_p], first[odd & ~is_p])
    model.network = _Network(N_FEATURES).train(z[even], non_negative_gradient(is_p[even], model.prior), rounds)
    f = model.network(z)
    at, share = isotonic(f[odd], is_p[odd].astype(float), np.where(is_p, model.prior / (odd & is_p).sum(), 1 / (odd & ~is_p).sum())[odd])
    model.knots = at, np.clip(share / np.maximum(1 - share, 1e-9), 0, 1)
    return model


def score(docs: DataFrame, model: QualityModel, limit: float = 0.7) -> DataFrame:
    """docs (doc_id, text) -> doc_id, score, predicted."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            s = model.score([t if isinstance(t, str) else "" for t in b["text"]])
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "score": s, "predicted": (s >= limit).astype(int)})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, score double, predicted int")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    labels = table(spark, sf_dir, "labels").where("quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    train = docs.where(id_remainder("doc_id", 4) != 2)
    model = fit(train.join(labels.where("quality = 1"), "doc_id", "left_semi"), train.join(labels, "doc_id", "left_anti"))
    return score(docs, model).select("doc_id", (id_remainder("doc_id", 4) == 2).alias("held_out"), "score", "predicted")
