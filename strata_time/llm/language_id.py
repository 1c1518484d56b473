"""Language identification by nearest centroid over TF-IDF character n-grams.

Texts become hashed counts of letter n-grams, damped, weighted by inverse document frequency
and normalised. Each language has several centroids, clustered by cosine, so that it may have
several registers. A text takes the language of its most similar centroid; it is rejected when
its distance from it is beyond what the language's own texts show.

Document frequencies are counted over all training rows. Centroids are fitted on at most
``sample`` training rows, drawn by the hash of their id. The model (a few hundred KB) travels in
the closure; prediction is one pass over the texts without a shuffle.

Defined results: ``und`` with score 0 for a null text or one without letters; an empty training
set gives ``und`` for all. A very long text is cut into pieces whose counts are added up.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.llm.common import id_remainder, table, unit_hash
from strata_time.llm.learning import spherical_kmeans

UNKNOWN = "und"
_PIECE = 500_000  # characters handled at once
_letters: list[np.ndarray] = []


def _is_letter() -> np.ndarray:
    if not _letters:
        _letters.append(np.array([chr(i).isalpha() for i in range(0x110000)]))
    return _letters[0]


def ngram_counts(texts: list[str], dims: int) -> np.ndarray:
    """Counts of hashed 1- to 3-grams of lower-cased letters; runs of other characters are one space."""
    out = np.zeros((len(texts), dims), np.float32)
    letter = _is_letter()
    at = 0
    while at < len(texts):
        end, chars = at, 0
        while end < len(texts) and (end == at or chars + len(texts[end]) <= _PIECE):
            chars += len(texts[end])
            end += 1
        group = [texts[at]] if end == at + 1 else texts[at:end]
        for cut in range(0, max(len(group[0]), 1), _PIECE) if len(group) == 1 else (0,):
            parts = [(group[0][max(0, cut - 2) : cut + _PIECE])] if len(group) == 1 else group
            parts = [" " + p.lower() + " " for p in parts]
            points = np.frombuffer("".join(parts).encode("utf-32-le", "replace"), np.uint32)
            row = np.repeat(np.arange(len(parts)), [len(p) for p in parts])
            is_letter = letter[points]
            points = np.where(is_letter, points, 32).astype(np.uint32)
            keep = is_letter.copy()
            keep[1:] |= is_letter[:-1] | (row[1:] != row[:-1])
            keep[0] = True
            points, row, is_letter = points[keep], row[keep], is_letter[keep]
            bits = dims.bit_length() - 1
            h = np.zeros(len(points), np.uint32)
            for n in range(1, 4):
                if len(points) < n:
                    break
                h = (h[: len(points) - n + 1] ^ (points[n - 1 :] + np.uint32(0x9E3779B9 * n & 0xFFFFFFFF))) * np.uint32(0x85EBCA6B)
                first, last = row[: len(h)], row[n - 1 :]
                useful = (first == last) & (is_letter[: len(h)] | is_letter[n - 1 :])
                key = first[useful] * dims + (h[useful] >> np.uint32(32 - bits))
                out[at:end] += np.bincount(key, minlength=len(parts) * dims).reshape(len(parts), dims)
        at = end
    return out


@dataclass
class LanguageModel:
    dims: int = 4096
    idf: np.ndarray = field(default_factory=lambda: np.zeros(0, np.float32))
    centroids: np.ndarray = field(default_factory=lambda: np.zeros((0, 0), np.float32))
    owner: np.ndarray = field(default_factory=lambda: np.zeros(0, int))
    languages: list[str] = field(default_factory=list)
    radius: np.ndarray = field(default_factory=lambda: np.zeros(0))

    def vectors(self, counts: np.ndarray) -> np.ndarray:
        x = np.log1p(counts) * self.idf
        return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Language, cosine in [0, 1], and whether the distance is beyond the language's radius."""
        counts = ngram_counts([t or "" for t in texts], self.dims)
        empty = counts.sum(1) == 0
        if not self.languages:
            return [UNKNOWN] * len(texts), np.zeros(len(texts)), np.ones(len(texts), bool)
        similar = self.vectors(counts) @ self.centroids.T
        best = similar.argmax(1)
        cosine = np.clip(similar[np.arange(len(best)), best].astype(float), 0, 1)
        lang = self.owner[best]
        names = [UNKNOWN if e else self.languages[k] for k, e in zip(lang, empty, strict=True)]
        return names, np.where(empty, 0.0, cosine), empty | (1 - cosine > self.radius[lang])


def fit(train: DataFrame, dims: int = 4096, clusters: int = 4, sample: int = 2000, quantile: float = 0.995, slack: float = 1.1) -> LanguageModel:
    """train (doc_id, text, lang), any size. ``sample`` bounds the rows that centroids are fitted on."""
    train = train.where("text is not null and lang is not null").select("doc_id", "text", "lang")

    def frequencies(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        total, rows = np.zeros(dims, np.int64), 0
        for batch in batches:
            for i in range(0, len(batch), 128):
                total += (ngram_counts(list(batch["text"].iloc[i : i + 128]), dims) > 0).sum(0)
            rows += len(batch)
        yield pd.DataFrame({"bucket": np.arange(-1, dims), "df": np.concatenate([[rows], total])})

    df = {r.bucket: r.df for r in train.select("text").mapInPandas(frequencies, "bucket int, df long").groupBy("bucket").agg(F.sum("df").alias("df")).collect()}
    n = df.get(-1, 0)
    per_language = train.groupBy("lang").agg(F.count("*").alias("n")).collect()
    if not per_language:
        return LanguageModel(dims=dims)
    model = LanguageModel(dims=dims, idf=np.array([np.log((1 + n) / (1 + df.get(i, 0))) + 0.05 for i in range(dims)], np.float32))
    quota = max(1, sample // len(per_language))
    share = F.element_at(F.create_map(*[F.lit(v) for r in per_language for v in (r.lang, quota / r.n)]), F.col("lang"))

    def features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            if len(batch):
                x = np.log1p(ngram_counts(list(batch["text"]), dims)).astype(np.float16)
                yield pd.DataFrame({"lang": batch["lang"], "x": [v.tobytes() for v in x]})

    drawn = train.where(unit_hash(F.col("doc_id"), 11) < share).select("text", "lang").mapInPandas(features, "lang string, x binary").collect()
    by: dict[str, list[bytes]] = {}
    for r in drawn:
        by.setdefault(r.lang, []).append(r.x)
    centroids, owner, radius = [], [], []
    for lang in sorted(by):
        x = np.frombuffer(b"".join(sorted(by[lang])), np.float16).reshape(-1, dims).astype(np.float32) * model.idf
        size = np.linalg.norm(x, axis=1, keepdims=True)
        x = (x / np.maximum(size, 1e-12))[size[:, 0] > 0]
        if not len(x):
            continue
        c = spherical_kmeans(x, clusters)
        radius.append(min(1.0, slack * float(np.quantile(1 - (x @ c.T).max(1), quantile))))
        owner += [len(model.languages)] * len(c)
        centroids.append(c)
        model.languages.append(lang)
    if centroids:
        model.centroids, model.owner, model.radius = np.concatenate(centroids), np.array(owner), np.array(radius)
    return model


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """docs (doc_id, text) -> doc_id, lang_pred, score, rejected."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for i in range(0, len(batch), 128):
                part = batch.iloc[i : i + 128]
                lang, score, rejected = model.predict([t if isinstance(t, str) else None for t in part["text"]])
                yield pd.DataFrame({"doc_id": part["doc_id"].astype("Int64").values, "lang_pred": lang, "score": score, "rejected": rejected})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, lang_pred string, score double, rejected boolean")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = fit(docs.where(id_remainder("doc_id", 4) != 2))
    return identify(docs, model).select("doc_id", (id_remainder("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score", "rejected")
