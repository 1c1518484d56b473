"""Toxicity by gradient-boosted trees over dense features, with isotonic calibration.

Features of a whole text: density of a seed lexicon and of a lexicon learned from labelled texts,
plain and after undoing obfuscation; how many hits stand within a few words of a second person;
rates of capitals, punctuation, exclamations, digits, symbols inside words, spaced-out letters
and repeated characters; length. The trees are fitted on two thirds of a bounded sample of
labelled rows and calibrated on the rest, so that a score is a probability.

Near copies would teach the lexicon the words of one text: of the sampled rows with the same two
longest words only one is used. Scoring is one pass over the texts without a shuffle.

Defined results: null and empty texts are scored as texts without words. Without any labelled
row every score is 0; with labels of one class alone every score is that class. Where a third of
the labelled rows would lack a class, trees are fitted and calibrated on all of them.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.llm.common import id_remainder, table, unit_hash
from strata_time.llm.learning import BoostedTrees, isotonic

#: Seed lexicon of insults, and second-person words of five languages.
SEED = frozenset("idiot idiots moron morons stupid dumb loser losers scum trash worthless pathetic disgusting clown clowns jerk creep filth vermin fool imbecile dummkopf abschaum trottel crétin imbécile ordure connard débile idiota estúpido imbécil basura asqueroso".split())
SECOND_PERSON = frozenset("you your yours yourself ur u du dich dir dein deine ihr euch tu te toi ton ta tes vous votre vos tú ti tuyo usted ustedes vosotros voi".split())
_LEET = tuple(str.maketrans("013457@$!|", f"o{one}eastasi{one}") for one in "il")  # 1 and | stand for either
_INNER = re.compile(r"[^\W\d_][0-9@$!|*._-]+[^\W\d_]")
_SPACED = re.compile(r"(?<!\w)(?:\w[ .*_-]){3,}\w(?!\w)")
_WORDS = re.compile(r"\w+")
_REPEATED = re.compile(r"([^\W\d_])\1{3,}")
N_FEATURES = 18


def _byte_classes() -> np.ndarray:
    kinds = np.zeros((256, 6), np.int64)  # upper, lower, digit, exclamation, other punctuation, space
    for i in range(128):
        c = chr(i)
        kinds[i] = c.isupper(), c.islower(), c.isdigit(), c in "!?", (not c.isalnum() and not c.isspace() and c not in "!?"), c.isspace()
    return kinds


_CLASSES = _byte_classes()
_KIND = np.where(_CLASSES[:, :2].any(1) | (np.arange(256) >= 128), 1, np.where(_CLASSES[:, 5] > 0, 2, 0)).astype(np.uint8)
_WORDLIKE = np.array([i >= 128 or chr(i).isalnum() or chr(i) == "_" for i in range(256)])
_SEPARATES = np.array([chr(i) in " .*_-" for i in range(256)])


def _marks_inside(kind: np.ndarray) -> bool:
    """Whether any run of other bytes than letters and spaces lies between two letters."""
    at = np.flatnonzero(kind)
    return bool(((np.diff(at) > 1) & (kind[at[:-1]] == 1) & (kind[at[1:]] == 1)).any())


def _spaced_out(raw: np.ndarray) -> bool:
    """Whether any four characters of words alternate with separators."""
    first = raw[(raw & 0xC0) != 0x80]  # one byte of each character
    if len(first) < 7:
        return False
    word, gap = _WORDLIKE[first], _SEPARATES[first]
    pair = word[:-1] & gap[1:]
    return bool((pair[:-5] & pair[2:-3] & pair[4:-1] & word[6:]).any())


def features(text: str, learned: dict[str, float]) -> list[float]:
    low = text.lower()
    words = _WORDS.findall(low)
    raw = np.frombuffer(text.encode("utf-8", "replace"), np.uint8)
    upper, lower, digits, shouts, marks, spaces = np.bincount(raw, minlength=256) @ _CLASSES
    kind = _KIND[raw]
    letter, space = kind == 1, kind == 2
    inside = single = 0
    if len(raw) > 2:
        inside = int((letter[:-2] & ~letter[1:-1] & ~space[1:-1] & letter[2:]).sum())
        single = int((~letter[:-2] & letter[1:-1] & ~letter[2:]).sum())
    known = [i for i, w in enumerate(words) if w in learned or w in SEED]
    seed = sum(words[i] in SEED for i in known)
    weights = [learned.get(words[i], 0.0) for i in known]
    near = 0
    if known:
        second = np.array([i for i, w in enumerate(words) if w in SECOND_PERSON])
        if len(second):
            at = np.array(known)
            right = np.searchsorted(second, at)
            gap = np.minimum(np.abs(second[np.minimum(right, len(second) - 1)] - at), np.abs(at - second[np.maximum(right - 1, 0)]))
            near = int((gap <= 5).sum())
    hidden = 0
    if _marks_inside(kind):
        for w in filter(_INNER.search, low.split()):
            for plain in {re.sub(r"[\W\d_]+", "", x) for x in (w, *map(w.translate, _LEET))}:
                hidden += (plain in SEED or plain in learned) and plain not in words
    if _spaced_out(raw):
        hidden += sum((p := re.sub(r"[\W_]+", "", w)) in SEED or p in learned for w in _SPACED.findall(low))
    repeated = sum(1 for _ in _REPEATED.finditer(low))
    n, m = max(len(words), 1), max(len(raw), 1)
    return [
        np.log1p(len(words)), seed, 100 * seed / n, len(known), 100 * len(known) / n, sum(weights), max(weights, default=0.0), len({words[i] for i in known}),
        near, hidden, upper / max(upper + lower, 1), 100 * shouts / m, 100 * marks / m, 100 * digits / m, 100 * inside / n, 100 * single / n, 100 * repeated / n, m / n,
    ]


@dataclass
class ToxicityModel:
    learned: dict[str, float]
    trees: BoostedTrees | None = None
    knots: tuple[np.ndarray, np.ndarray] | None = None
    share: float = 0.0

    def score(self, texts: list[str]) -> np.ndarray:
        if self.trees is None:
            return np.full(len(texts), self.share)
        x = np.array([features(t, self.learned) for t in texts], float).reshape(-1, N_FEATURES)
        return np.clip(np.interp(self.trees.margin(x), *self.knots), 0, 1)


def _longest_words(text: str) -> str:
    return " ".join(sorted(set(_WORDS.findall(text.lower())), key=lambda w: (-len(w), w))[:2])


def fit(labelled: DataFrame, sample: int = 12_000, lexicon_size: int = 400, least_texts: int = 4) -> ToxicityModel:
    """labelled (doc_id, text, label 0/1); at most about ``sample`` rows are used, drawn by id hash."""
    labelled = labelled.where("label is not null and text is not null").select("doc_id", "text", "label")
    total = labelled.count()
    if not total:
        return ToxicityModel({})

    def signed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "text": b["text"], "label": b["label"], "sign": [_longest_words(t) for t in b["text"]]})

    drawn = labelled.where(unit_hash(F.col("doc_id"), 23) < sample / total)
    one = drawn.mapInPandas(signed, "doc_id long, text string, label int, sign string").groupBy("sign").agg(F.min("doc_id").alias("doc_id"))
    rows = drawn.join(one.select("doc_id"), "doc_id", "left_semi").persist()
    try:
        sizes = {r.label: r.n for r in rows.groupBy("label").agg(F.count("*").alias("n")).collect()}
        bad, good = sizes.get(1, 0), sizes.get(0, 0)

        def counted(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            seen: dict[str, list[int]] = {}
            for b in batches:
                for text, label in zip(b["text"], b["label"], strict=True):
                    for w in set(_WORDS.findall(text.lower())):
                        seen.setdefault(w, [0, 0])[int(label)] += 1
            yield pd.DataFrame([(w, *c) for w, c in seen.items()], columns=["word", "good", "bad"])

        odds = F.log((F.col("bad") + 0.5) / (bad + 1.0)) - F.log((F.col("good") + 0.5) / (good + 1.0))
        words = rows.mapInPandas(counted, "word string, good long, bad long").groupBy("word").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad"))
        listed = words.where(F.col("bad") >= max(least_texts, bad / 100)).withColumn("odds", odds).where("odds > 2").orderBy(F.desc("odds"), "word").limit(lexicon_size).collect()
        learned = {r.word: r.odds for r in listed}

        def measured(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for b in batches:
                yield pd.DataFrame({"doc_id": b["doc_id"], "label": b["label"], "x": [np.array(features(t, learned)).tobytes() for t in b["text"]]})

        got = sorted(rows.mapInPandas(measured, "doc_id long, label int, x binary").collect(), key=lambda r: r.doc_id)
    finally:
        rows.unpersist()
    if not bad or not good:
        return ToxicityModel(learned, share=float(bool(bad)))
    x = np.frombuffer(b"".join(r.x for r in got), float).reshape(len(got), N_FEATURES)
    y = np.array([r.label for r in got], float)
    held = np.arange(len(y)) % 3 == 1
    if min(len(set(y[held])), len(set(y[~held]))) < 2:  # a class would be missing on one side
        trees = BoostedTrees().fit(x, y)
        return ToxicityModel(learned, trees, isotonic(trees.margin(x), y))
    trees = BoostedTrees().fit(x[~held], y[~held])
    return ToxicityModel(learned, trees, isotonic(trees.margin(x[held]), y[held]))


def score(docs: DataFrame, model: ToxicityModel, limit: float = 0.7) -> DataFrame:
    """docs (doc_id, text) -> doc_id, score, predicted."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            s = model.score([t if isinstance(t, str) else "" for t in b["text"]])
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "score": s, "predicted": (s >= limit).astype(int)})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, score double, predicted int")


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Labelled documents outside the held-out third; one row per id, conflicting labels by their maximum."""
    marks = labels.where("toxic is not null").groupBy("doc_id").agg(F.max("toxic").cast("int").alias("label"))
    return docs.select("doc_id", "text").where(id_remainder("doc_id", 3) != 1).join(marks, "doc_id")


def drop_toxic(docs: DataFrame, labels: DataFrame, limit: float = 0.7) -> DataFrame:
    """docs with the columns of documents -> those that the classifier accepts, unchanged."""
    model = fit(training_rows(docs, labels))

    def accepts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 256):  # few texts at once leave Arrow's memory
                b = whole.slice(at, 256)
                yield b.filter(pa.array(model.score([t or "" for t in b.column("text").to_pylist()]) < limit))

    return docs.mapInArrow(accepts, docs.schema)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit(training_rows(docs, table(spark, sf_dir, "labels").select("doc_id", "toxic")))
    return score(docs, model).select("doc_id", (id_remainder("doc_id", 3) == 1).alias("held_out"), "score", "predicted")
