"""Exact substring deduplication with difference-cover suffix sorting.

Every byte is removed that lies in a string of ``length`` bytes which also starts elsewhere. The
suffixes are dealt out so that equal prefixes of that length always meet: of each window of
``length`` bytes, the position of the smallest hash of ``grain`` bytes inside it is its anchor,
which depends on the window's content alone. Windows with one anchor position form a *context*;
contexts with one anchor hash form a *class*. A class that occurs once holds no repeated window.
Equal contexts, counted by digest, are repeated whole, so that of a large group of copies one
context goes on. Only classes with several different contexts need their suffixes sorted.

Their texts are sorted by the difference cover of period 3: triples at two thirds of the positions
are named, names are recursed on until they are unique, the other suffixes follow from one byte
and the rank after it, the three runs are merged, and adjacent prefixes are compared. Classes are
packed into tasks of bounded size. A class too large for a task has the windows of its contexts
counted by digest instead, with partial counts before the shuffle.

Texts are shuffled twice: to fetch the contexts to sort, and to cut the result; the rest is a row
of numbers for about 180 bytes.

Defined results: null and empty texts have no bytes and nothing removed. Rows with one id and one
text count as two documents. Long texts are read in pieces that share no window.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strata_time.llm.common import durable, release, table

_BASE = 0x9E3779B97F4A7C15
_BYTES = np.random.default_rng(77).integers(1, 1 << 63, 256, dtype=np.uint64)
_PIECE = 1 << 19
_LAST = (1 << 63) - 1


@dataclass(frozen=True)
class Repeats:
    """length: of repeated strings, in bytes. task_bytes: of contexts sorted in a task.
    large: contexts of a class beyond which its windows are counted instead."""

    length: int = 400
    grain: int = 32
    task_bytes: int = 4_000_000
    large: int = 3000


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.ones(n, np.uint64), np.ones(n, np.uint64)
    up[1:], down[1:] = np.uint64(_BASE), np.uint64(pow(_BASE, -1, 1 << 64))
    return np.cumprod(up), np.cumprod(down)


_tables: list[tuple[np.ndarray, np.ndarray]] = []


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _running(b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not _tables or len(_tables[0][0]) <= len(b):
        _tables[:] = [_powers(max(len(b) + 1, _PIECE + 4096))]
    up, down = _tables[0]
    return np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTES[b] * down[: len(b)], dtype=np.uint64)]), up


def _digest(run: np.ndarray, up: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """Hashes of byte ranges, wherever they start."""
    return _mix((run[stop] - run[start]) * up[start] + (stop - start).astype(np.uint64))


def anchors(raw: bytes, r: Repeats) -> list[tuple[np.ndarray, ...]]:
    """Per piece: class hash, context digest, first and last window start, last start of a run of equal
    contexts, their number, and where the anchor lies in the context."""
    out = []
    window = r.length - r.grain + 1
    for cut in range(0, max(len(raw) - r.length + 1, 0), _PIECE):
        b = np.frombuffer(raw, np.uint8)[cut : cut + _PIECE + r.length - 1]
        run, up = _running(b)
        n = len(b) - r.grain + 1
        at = np.arange(n)
        h = _digest(run, up, at, at + r.grain)
        low = (h & np.uint64((1 << 64) - (1 << 20))) | at.astype(np.uint64)  # of equal hashes the first
        # Sliding minimum: suffix minima of one block meet prefix minima of the next.
        blocks = -(-n // window)
        padded = np.full(blocks * window, np.uint64(_LAST) * np.uint64(2) + np.uint64(1))
        padded[:n] = low
        grid = padded.reshape(blocks, window)
        ahead = np.minimum.accumulate(grid[:, ::-1], 1)[:, ::-1].ravel()
        behind = np.minimum.accumulate(grid, 1).ravel()
        starts = n - window + 1
        least = np.minimum(ahead[:starts], behind[window - 1 : window - 1 + starts])
        where = (least & np.uint64((1 << 20) - 1)).astype(np.int64)
        first = np.flatnonzero(np.concatenate([[True], where[1:] != where[:-1]]))
        last = np.concatenate([first[1:], [starts]]) - 1
        klass = h[where[first]]
        context = _digest(run, up, first, last + r.length) ^ (_mix(klass) * np.uint64(3))
        same = np.concatenate([[False], (klass[1:] == klass[:-1]) & (context[1:] == context[:-1])])
        head = np.flatnonzero(~same)
        many = np.diff(np.concatenate([head, [len(first)]]))
        final = last[np.concatenate([head[1:], [len(first)]]) - 1]
        out.append((klass[head].view(np.int64), context[head].view(np.int64), first[head] + cut, last[head] + cut, final + cut, many, (where[first] - first)[head]))
    return out


def suffix_order(t: np.ndarray) -> np.ndarray:
    """Start positions of all suffixes of non-negative numbers in order: difference cover of 3."""
    n = len(t)
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: t[i:].tolist()), np.int64)
    x = np.concatenate([t.astype(np.int64) + 1, np.zeros(4, np.int64)])
    m1, m2 = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)  # a dummy sample at n where n % 3 is 1
    sample = np.concatenate([m1, m2])
    names = _names(x, sample)
    if names.max() + 1 < len(sample):
        order = suffix_order(names)
        rank = np.empty(len(sample), np.int64)
        rank[order] = np.arange(len(sample))
    else:
        rank = names
    place = np.zeros(n + 4, np.int64)
    place[sample] = rank + 1
    place[n + (n % 3 == 1) :] = 0
    sample = sample[sample < n]
    s1, s2 = m1[m1 < n], m2
    top = len(rank) + 2
    m0 = np.arange(0, n, 3)
    m0 = m0[np.argsort(x[m0] * top + place[m0 + 1], kind="stable")]
    sample = sample[np.argsort(place[sample], kind="stable")]
    # Merge: a suffix of residue 0 against those of residue 1 by (number, rank), of 2 by (number, number, rank).
    s1, s2 = sample[sample % 3 == 1], sample[sample % 3 == 2]
    key1 = lambda i: x[i] * top + place[i + 1]
    _, pair = np.unique(np.concatenate([x[m0] * (int(x.max()) + 1) + x[m0 + 1], x[s2] * (int(x.max()) + 1) + x[s2 + 1]]), return_inverse=True)
    k0, k2 = pair[: len(m0)] * top + place[m0 + 2], pair[len(m0) :] * top + place[s2 + 2]
    below1, below2 = np.searchsorted(key1(s1), key1(m0)), np.searchsorted(k2, k0)
    out = np.empty(n, np.int64)
    at0 = np.arange(len(m0)) + below1 + below2
    out[at0] = m0
    free = np.ones(n, bool)
    free[at0] = False
    out[free] = sample
    return out


def _names(x: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Ranks of the triples at the given positions, equal for equal triples."""
    top = int(x.max()) + 1
    if top <= 1 << 20:
        key = (x[at] * top + x[at + 1]) * top + x[at + 2]
    else:
        _, pair = np.unique(x[at] * top + x[at + 1], return_inverse=True)
        key = pair * top + x[at + 2]
    return np.unique(key, return_inverse=True)[1]


def repeated_starts(parts: list[bytes], length: int) -> list[np.ndarray]:
    """For each part, the starts of windows that occur more than once among all parts' windows."""
    raw = b"\0".join(parts) + b"\0" * 8
    t = np.frombuffer(raw, np.uint8)
    sizes = np.array([len(p) for p in parts])
    begins = np.concatenate([[0], np.cumsum(sizes + 1)])[:-1]
    number = np.repeat(np.arange(len(parts)), sizes + 1)
    ok = np.zeros(len(t), bool)
    for s, n in zip(begins, sizes, strict=True):
        ok[s : s + max(n - length + 1, 0)] = True
    order = suffix_order(t)
    order = order[ok[order]]
    a, b = order[:-1], order[1:]
    live = np.arange(len(a))
    words = np.lib.stride_tricks.sliding_window_view(t, 8)
    done = 0
    while done < length and len(live):  # adjacent prefixes, eight bytes at a time
        step = min(done, length - 8) if length >= 8 else 0
        if length >= 8:
            equal = (words[a[live] + step] == words[b[live] + step]).all(1)
        else:
            equal = np.array([raw[i : i + length] == raw[j : j + length] for i, j in zip(a[live], b[live], strict=True)], bool)
        live = live[equal]
        done += 8
    hit = np.unique(np.concatenate([a[live], b[live]]))
    owner = number[hit]
    return [hit[lo:hi] - s for s, lo, hi in zip(begins, np.searchsorted(owner, np.arange(len(parts))), np.searchsorted(owner, np.arange(len(parts)), "right"), strict=True)]


def promising(classes: list[int], raws: list[bytes], anchor: list[int], r: Repeats, cuts: int = 8) -> list[tuple[int, int, int]]:
    """(row, first, end) of the stretches of contexts in which a window can be repeated.

    Windows are told apart by how many bytes lie left of their anchor. All those of one range of
    that number share a core of bytes; where no other context of the class has the same core, none
    of them is repeated. This loses no window: equal windows have equal cores.
    """
    width = -(-(r.length - r.grain + 1) // cuts)
    ranges = [(a, min(a + width, r.length - r.grain + 1)) for a in range(0, r.length - r.grain + 1, width)]
    count: dict[tuple, int] = {}
    mine: list[list[tuple[int, int, tuple]]] = []
    for k, raw, at in zip(classes, raws, anchor, strict=True):
        own = [(a, b, (k, a, raw[at - a : at + r.length - b + 1])) for a, b in ranges if at >= a and at + r.length - b + 1 <= len(raw)]
        mine.append(own)
        for _, _, core in own:
            count[core] = count.get(core, 0) + 1
    out = []
    for i, own in enumerate(mine):
        hit = [(a, b) for a, b, core in own if count[core] > 1]
        if hit:
            low, high = hit[0][0], hit[-1][1] - 1  # fewest and most bytes to the left
            out.append((i, max(0, anchor[i] - high), min(len(raws[i]), anchor[i] - low + r.length)))
    return out


def _ranges(starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last of runs of consecutive starts."""
    if not len(starts):
        return starts, starts
    cut = np.flatnonzero(np.diff(starts) > 1)
    return starts[np.concatenate([[0], cut + 1])], starts[np.concatenate([cut, [len(starts) - 1]])]


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.coalesce("doc_id", F.lit(_LAST)).alias("d"), F.xxhash64("text").alias("mark"), "text")


def removed_ranges(docs: DataFrame, r: Repeats = Repeats()) -> DataFrame:
    """docs (doc_id, text) -> d, mark (of rows with anything removed), firsts and lasts of repeated starts."""
    keyed = _keyed(docs)

    def anchored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for d, mark, text in zip(batch.column("d").to_pylist(), batch.column("mark").to_pylist(), batch.column("text").to_pylist(), strict=True):
                for klass, context, first, last, final, many, anchor in anchors((text or "").encode("utf-8", "replace"), r):
                    n = len(klass)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(n, d, np.int64)), pa.array(np.full(n, mark, np.int64)), pa.array(klass), pa.array(context), *(pa.array(x.astype(np.int32)) for x in (first, last, final, many, anchor))],
                        names=["d", "mark", "klass", "context", "lo", "hi", "final", "many", "anchor"],
                    )

    found = durable(keyed.mapInArrow(anchored, "d long, mark long, klass long, context long, lo int, hi int, final int, many int, anchor int"))
    place = F.struct("d", "mark", "lo", "hi", "anchor")
    contexts = found.groupBy("klass", "context").agg(F.sum("many").alias("n"), F.min(place).alias("one"))
    classes = contexts.groupBy("klass").agg(F.count("*").alias("different"), F.sum("n").alias("all"), F.sum(F.col("one.hi") - F.col("one.lo") + r.length).alias("bytes")).where(F.col("all") > 1)
    judged = durable(contexts.join(classes, "klass").select("klass", "context", "n", "one", "different", "bytes"))

    # Contexts to sort: one of each, with its bytes.
    wanted = judged.where("different > 1").select("klass", "context", "different", "one.*")
    by_row = wanted.groupBy("d", "mark").agg(F.collect_list(F.struct("klass", "context", "different", "lo", "hi", "anchor")).alias("xs"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for text, xs in zip(batch.column("text").to_pylist(), batch.column("xs").to_pylist(), strict=True):
                raw = text.encode("utf-8", "replace")
                yield pa.RecordBatch.from_pydict({
                    "klass": pa.array([x["klass"] for x in xs], pa.int64()), "context": pa.array([x["context"] for x in xs], pa.int64()),
                    "different": pa.array([x["different"] for x in xs], pa.int64()), "anchor": pa.array([x["anchor"] for x in xs], pa.int32()),
                    "raw": pa.array([raw[x["lo"] : x["hi"] + r.length] for x in xs], pa.binary()),
                })

    texts = keyed.select("d", "mark", "text").join(by_row, ["d", "mark"]).select("text", "xs").mapInArrow(cut, "klass long, context long, different long, anchor int, raw binary")
    texts = durable(texts.dropDuplicates(["klass", "context"]))
    total = texts.where(F.col("different") <= r.large).agg(F.sum(F.length("raw"))).first()[0] or 0
    tasks = max(1, -(-total // r.task_bytes))

    def sorted_task(g: pd.DataFrame) -> pd.DataFrame:
        kept = promising(g["klass"].tolist(), list(g["raw"]), g["anchor"].tolist(), r)
        starts = repeated_starts([g["raw"].iat[i][lo:hi] for i, lo, hi in kept], r.length) if kept else []
        rows = [(g["klass"].iat[i], g["context"].iat[i], *map(np.ndarray.tolist, _ranges(s + lo))) for (i, lo, _), s in zip(kept, starts, strict=True) if len(s)]
        return pd.DataFrame(rows, columns=["klass", "context", "firsts", "lasts"])

    out = "klass long, context long, firsts array<int>, lasts array<int>"
    small = texts.where(F.col("different") <= r.large).withColumn("task", F.pmod(F.xxhash64("klass"), F.lit(tasks))).groupBy("task").applyInPandas(sorted_task, out)

    # Classes too large for a task: count their windows by digest.
    def windows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for g in batches:
            for k, c, raw in zip(g["klass"], g["context"], g["raw"], strict=True):
                n = len(raw) - r.length + 1
                yield pd.DataFrame({"klass": np.full(n, k), "context": np.full(n, c), "start": np.arange(n, dtype=np.int32), "digest": [hashlib.blake2b(raw[i : i + r.length], digest_size=16).digest() for i in range(n)]})

    each = texts.where(F.col("different") > r.large).mapInPandas(windows, "klass long, context long, start int, digest binary")
    twice = each.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1").select("digest")
    counted = each.join(twice, "digest").groupBy("klass", "context").agg(F.array_sort(F.collect_list("start")).alias("firsts")).select("klass", "context", "firsts", F.col("firsts").alias("lasts"))

    sorted_ = durable(small.unionByName(counted))
    release(texts)
    whole = judged.where("n > 1").select("klass", "context", F.lit(True).alias("whole"))
    verdict = whole.join(sorted_, ["klass", "context"], "full")
    start = F.when(F.col("whole"), F.array("lo")).otherwise(F.transform("firsts", lambda x: x + F.col("lo")))
    stop = F.when(F.col("whole"), F.array("final")).otherwise(F.transform("lasts", lambda x: x + F.col("lo")))
    hits = found.join(verdict, ["klass", "context"]).select("d", "mark", F.explode(F.arrays_zip(start.alias("f"), stop.alias("l"))).alias("x"))
    return hits.groupBy("d", "mark").agg(F.collect_list("x").alias("xs"))


def _keep(raw: bytes, xs: list[dict], length: int) -> tuple[list[bytes], int, int]:
    """Kept pieces, removed bytes, removed runs."""
    spans: list[list[int]] = []
    for f, l in sorted((x["f"], x["l"] + length) for x in xs):
        if spans and f <= spans[-1][1]:
            spans[-1][1] = max(spans[-1][1], l)
        else:
            spans.append([f, l])
    kept, at = [], 0
    for f, l in spans:
        kept.append(raw[at:f])
        at = l
    return [*kept, raw[at:]], sum(l - f for f, l in spans), len(spans)


def deduplicate(docs: DataFrame, r: Repeats = Repeats(), with_text: bool = True) -> DataFrame:
    """docs (doc_id, text) -> doc_id, n_bytes, n_removed, n_spans, kept_sha256 (and the kept bytes), one row each."""
    keyed = _keyed(docs)
    joined = keyed.join(removed_ranges(docs, r), ["d", "mark"], "left").select("doc_id", "text", "xs")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raws = [(t or "").encode("utf-8", "replace") for t in batch.column("text").to_pylist()]
            done = [_keep(raw, xs or [], r.length) for raw, xs in zip(raws, batch.column("xs").to_pylist(), strict=True)]
            kept = [b"".join(k) for k, _, _ in done]
            columns = {
                "doc_id": batch.column("doc_id"),
                "n_bytes": pa.array([len(x) for x in raws], pa.int64()),
                "n_removed": pa.array([n for _, n, _ in done], pa.int64()),
                "n_spans": pa.array([n for _, _, n in done], pa.int64()),
                "kept_sha256": pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string()),
            }
            if with_text:
                columns["kept"] = pa.array(kept, pa.binary())
            yield pa.RecordBatch.from_pydict(columns)

    return joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_text)


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicate(table(spark, sf_dir, "documents").select("doc_id", "text"), with_text=False)
