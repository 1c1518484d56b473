"""Benchmark decontamination by spaced-seed hashing.

A seed is a window of tokens of which a fixed mask ignores some positions, so that windows still
agree when the ignored tokens were replaced. The hashes of all masked windows of the benchmark
are sorted; every window of every document is looked up among them. Around each hit, benchmark
item and document are compared along the diagonal of the hit, and the best stretch is kept in
which at most about a quarter of the tokens differ. A document leaks an item when that stretch
has enough equal tokens, or when the whole diagonal has the share of the item's tokens, however
the replaced ones lie.

The benchmark is the bounded side: it is taken in blocks of at most ``block_tokens`` tokens, and
each block is matched against all documents in one pass without a shuffle, whatever the number of
items. Items with equal tokens count as one, the smallest id. Items shorter than the short
masks' span are looked up whole: all their tokens must follow each other. Items of fewer than
``shortest`` tokens take no part, as single words occur everywhere.

Defined results: null and empty texts leak nothing; with an empty benchmark the result is empty.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.llm.common import table

#: Fixed masks: 1 is compared, 0 ignored. The short ones serve items below ``SHORT_BELOW`` tokens,
#: where replacing a fifth of the tokens can leave no long mask whole.
LONG_MASKS = ("110110011011", "111010110101", "101101101101", "111111110000")
SHORT_MASKS = ("111011", "110111", "101111")
SHORT_BELOW = 40
SHORTEST = 3
_TOKEN = re.compile(r"\w+")
_COEFFICIENTS = np.array([pow(0x9E3779B97F4A7C15, k + 3, 1 << 64) for k in range(16)], np.uint64)


def tokens(text: str) -> list[str]:
    return _TOKEN.findall(text.lower())


def _seeds(ids: np.ndarray, mask: str) -> tuple[np.ndarray, np.ndarray]:
    """Start positions and hashes of windows whose compared tokens are all known (0 or more)."""
    n = len(ids) - len(mask) + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    on = [k for k, c in enumerate(mask) if c == "1"]
    run = np.concatenate([[0], np.cumsum(ids >= 0)])
    at = np.flatnonzero(run[len(mask) :] - run[: -len(mask)] >= len(on))
    for k in on:
        at = at[ids[at + k] >= 0]
    h = np.zeros(len(at), np.uint64)
    for k in on:
        h += (ids[at + k].astype(np.uint64) + np.uint64(1)) * _COEFFICIENTS[k]
        h ^= h >> np.uint64(29)
    return at, h * np.uint64(0xD6E8FEB86659FD93)


@dataclass
class BenchmarkIndex:
    """Sorted seed hashes of one block of items."""

    items: list[tuple[int, list[str]]]
    vocabulary: dict[str, int] = field(default_factory=dict)

    def __post_init__(self):
        for _, words in self.items:
            for w in words:
                self.vocabulary.setdefault(w, len(self.vocabulary))
        self.ids = [np.array([self.vocabulary[w] for w in words], np.int64) for _, words in self.items]
        self.tables = []
        self.seen = np.zeros(1 << 20, bool)
        whole = [(("1" * k,), lambda n, k=k: n == k) for k in range(1, len(SHORT_MASKS[0]))]
        for masks, fits in (*whole, (SHORT_MASKS, lambda n: len(SHORT_MASKS[0]) <= n < SHORT_BELOW), (LONG_MASKS, lambda n: n >= len(LONG_MASKS[0]))):
            for mask in masks:
                found = [(h, np.full(len(at), i), at) for i, x in enumerate(self.ids) if fits(len(x)) for at, h in [_seeds(x, mask)]]
                if sum(len(h) for h, _, _ in found):
                    h, item, at = (np.concatenate(c) for c in zip(*found, strict=True))
                    order = np.argsort(h, kind="stable")
                    self.tables.append((mask, h[order], item[order], at[order]))
                    self.seen[h >> np.uint64(44)] = True

    def leaks(self, texts: list[str], least: int, share: float) -> list[list[tuple[int, int, int, int]]]:
        """For each text: (item_id, equal tokens, stretch, first token), the best stretch of each item."""
        get = self.vocabulary.get
        gap = [-1] * len(LONG_MASKS[0])  # no window spans two texts
        numbers: list[int] = []
        starts, sizes = [], []
        for t in texts:
            starts.append(len(numbers))
            numbers += [get(w, -1) for w in tokens(t)]
            sizes.append(len(numbers) - starts[-1])
            numbers += gap
        ids, begins = np.array(numbers, np.int64), np.array(starts, np.int64)
        diagonals: set[tuple[int, int, int]] = set()
        for mask, keys, item, where in self.tables:
            at, h = _seeds(ids, mask)
            likely = np.flatnonzero(self.seen[h >> np.uint64(44)])
            at, h = at[likely], h[likely]
            if not len(at):
                continue
            first, last = np.searchsorted(keys, h, "left"), np.searchsorted(keys, h, "right")
            hit = np.flatnonzero(last > first)
            size = (last - first)[hit]
            k = np.repeat(first[hit] - (np.cumsum(size) - size), size) + np.arange(size.sum())
            doc = np.searchsorted(begins, at[hit], "right") - 1
            pairs = np.stack([np.repeat(doc, size), item[k], np.repeat(at[hit] - begins[doc], size) - where[k]], 1)
            diagonals.update(map(tuple, np.unique(pairs, axis=0).tolist()))
        best: list[dict[int, tuple[int, int, int, int]]] = [{} for _ in texts]
        for d, i, shift in sorted(diagonals):
            x = self.ids[i]
            a, b = max(0, -shift), min(len(x), sizes[d] - shift)
            floor = min(5, len(x))  # items of five tokens or fewer count whole
            equal = x[a:b] == ids[starts[d] + a + shift : starts[d] + b + shift]
            # Best stretch: +1 for an equal token, -3 for another one.
            run = np.concatenate([[0], np.cumsum(np.where(equal, 1, -3))])
            low = np.minimum.accumulate(run)
            end = int((run - low).argmax())
            start = int(np.flatnonzero(run[: end + 1] == low[end])[0])
            same = int(equal[start:end].sum())
            if same < min(least, max(share * len(x), floor)) and equal.sum() >= max(share * len(x) - 1e-9, floor):
                # Replaced tokens cut the stretch short, but the item is there as a whole.
                on = np.flatnonzero(equal)
                start, end, same = int(on[0]), int(on[-1]) + 1, len(on)
            if same >= min(least, max(share * len(x) - 1e-9, floor)) and same > best[d].get(i, (0, 0))[1]:
                best[d][i] = (self.items[i][0], same, end - start, a + shift + start)
        return [sorted(x.values()) for x in best]


def _grouped(texts: list[str | None], chars: int = 1_000_000) -> Iterator[tuple[int, list[str]]]:
    """(first row, texts) of bounded total length; null texts are empty."""
    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end] or "") <= chars):
            size += len(texts[end] or "")
            end += 1
        yield at, [t or "" for t in texts[at:end]]
        at = end


def blocks(benchmark: DataFrame, block_tokens: int = 400_000, shortest: int = SHORTEST) -> Iterator[BenchmarkIndex]:
    """The benchmark in indexes of about ``block_tokens`` tokens at most."""
    items = benchmark.where("text is not null").select("item_id", "text")
    total = items.select(F.sum(F.size(F.split("text", r"\s+")))).first()[0] or 0
    if not total:
        return
    n = -(-total // block_tokens)
    for k in range(n):
        by: dict[tuple[str, ...], int] = {}
        for r in items.where(F.pmod(F.xxhash64("text"), F.lit(n)) == k).toLocalIterator():
            words = tuple(tokens(r.text))
            if len(words) >= shortest:
                by[words] = min(by.get(words, r.item_id), r.item_id)
        if by:
            yield BenchmarkIndex(sorted((i, list(w)) for w, i in by.items()))


def find_leaks(docs: DataFrame, benchmark: DataFrame, least: int = 12, share: float = 0.8) -> DataFrame:
    """docs (doc_id, text), benchmark (item_id, text) -> a row for each document and item it leaks:
    doc_id, item_id, n_equal, n_tokens (length of the stretch), first_token."""
    schema = "doc_id long, item_id long, n_equal int, n_tokens int, first_token int"
    found = None
    for index in blocks(benchmark):

        def run(batches: Iterator[pa.RecordBatch], index: BenchmarkIndex = index) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for at, texts in _grouped(b.column("text").to_pylist()):
                    rows = [(at + k, *x) for k, xs in enumerate(index.leaks(texts, least, share)) for x in xs]
                    row, item, *rest = zip(*rows, strict=True) if rows else [()] * 5
                    numbers = [pa.array(x, pa.int32()) for x in rest]
                    yield pa.RecordBatch.from_arrays([b.column("doc_id").take(pa.array(row, pa.int64())), pa.array(item, pa.int64()), *numbers], names=["doc_id", "item_id", "n_equal", "n_tokens", "first_token"])

        part = docs.select("doc_id", "text").mapInArrow(run, schema)
        found = part if found is None else found.unionByName(part)
    return docs.sparkSession.createDataFrame([], schema) if found is None else found


def drop_leaks(docs: DataFrame, benchmark: DataFrame, least: int = 12, share: float = 0.8) -> DataFrame:
    """docs with the columns of documents -> the rows that leak no item, unchanged."""
    for index in blocks(benchmark):

        def clean(batches: Iterator[pa.RecordBatch], index: BenchmarkIndex = index) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for at, texts in _grouped(b.column("text").to_pylist()):
                    yield b.slice(at, len(texts)).filter(pa.array([not x for x in index.leaks(texts, least, share)], pa.bool_()))

        docs = docs.mapInArrow(clean, docs.schema)
    return docs


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
