"""SentencePiece encoding and decoding by batched Viterbi search in numpy.

Texts are cut into words (a run of space marks and what follows it); no piece crosses a word's
start. Words of equal length form a matrix and advance together: for every end position and
piece length, the hashes of the substrings are looked up among the sorted keys of the pieces, and
the running maxima store back-pointers. Long words, which come alone, get the same recurrence
word by word. Words that were seen before come from a bounded store.

The segmentation maximises the sum of the scores in the model file; of equal sums the one with
the longer last piece wins. Characters without a piece become byte pieces. A model whose scores
are merge ranks is thus segmented by score, not by replaying its merges. The model file is read
on the driver and travels in the closure. There is no shuffle.

Defined results: a null text has null ids and decoded text; an empty one has no ids. Decoding
gives the text back, except that a literal space mark (U+2581) comes back as a space, as the
format has it; ``exact`` says whether a text came back.
"""

from __future__ import annotations

import re
import struct
from array import array
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from strata_time.llm.common import table

MODEL_PATH = "/opt/tokenizers/piece_bpe_32k.model"
MARK = "▁"
_WORD = re.compile(f"{MARK}+[^{MARK}]*|[^{MARK}]+")
_BASE = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1
_STORE = 250_000  # words, for the length of a task
_LONG = 48
_GROUP_CHARS = 2_000_000


def _fields(raw: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Field numbers and values of one protocol-buffer message."""

    def varint(i: int) -> tuple[int, int]:
        value = shift = 0
        while True:
            b = raw[i]
            value |= (b & 127) << shift
            i, shift = i + 1, shift + 7
            if b < 128:
                return value, i

    i = 0
    while i < len(raw):
        key, i = varint(i)
        kind = key & 7
        if kind == 0:
            value, i = varint(i)
        elif kind == 2:
            size, i = varint(i)
            value, i = raw[i : i + size], i + size
        else:
            size = 8 if kind == 1 else 4
            value, i = raw[i : i + size], i + size
        yield key >> 3, value


def read_model(raw: bytes) -> tuple[list[str], np.ndarray, np.ndarray, bool]:
    """Pieces, scores, types (1 normal, 2 unknown, 3 control, 4 user, 6 byte), whether a mark is put first."""
    pieces, scores, types, prefix = [], [], [], True
    for number, value in _fields(raw):
        if number == 1:
            piece, score, kind = "", 0.0, 1
            for n, v in _fields(value):
                if n == 1:
                    piece = v.decode("utf-8")
                elif n == 2:
                    score = struct.unpack("<f", v)[0]
                elif n == 3:
                    kind = v
            pieces.append(piece)
            scores.append(score)
            types.append(kind)
        elif number == 3:
            prefix = next((bool(v) for n, v in _fields(value) if n == 3), True)
    return pieces, np.array(scores), np.array(types), prefix


class Codec:
    def __init__(self, raw: bytes):
        self.pieces, self.scores, types, self.prefix = read_model(raw)
        self.unknown = int(np.flatnonzero(types == 2)[0]) if (types == 2).any() else 0
        self.byte_id = {int(p[1:-1], 16): i for i, p in enumerate(self.pieces) if types[i] == 6}
        normal = [i for i in range(len(types)) if types[i] in (1, 4) and self.pieces[i]]
        self.fallback = float(self.scores[normal].min()) - 10 if normal else -10.0
        self.longest = max((len(self.pieces[i]) for i in normal), default=1)
        self.crosses = any(MARK in self.pieces[i].lstrip(MARK) for i in normal)
        # Sorted keys of all pieces and of their beginnings; the latter have no id.
        known: dict[int, int] = {}
        for i in normal:
            h = 0
            for ch in self.pieces[i]:
                h = (h * _BASE + ord(ch) + 1) & _MASK
                known.setdefault(h, -1)
            known[h] = i
        keys = np.array(list(known), np.uint64)
        order = np.argsort(keys)
        self.keys, self.key_id = keys[order], np.array(list(known.values()), np.int64)[order]
        self.text = [bytes([int(p[1:-1], 16)]) if types[i] == 6 else b"" if types[i] in (2, 3) else p.replace(MARK, " ").encode() for i, p in enumerate(self.pieces)]
        self.sizes = np.array([len(p) for p in self.pieces])
        self.seen = np.zeros(1 << 22, bool)
        self.seen[self.keys >> np.uint64(42)] = True
        self.power = np.array([pow(_BASE, k, 1 << 64) for k in range(self.longest + 1)], np.uint64)
        self.at: dict[str, int] = {}
        self.forget()

    def forget(self) -> None:
        self.at.clear()
        self.start, self.flat = array("q", [0]), array("i")

    def _prefix_hashes(self, points: np.ndarray) -> np.ndarray:
        """points (words, length) -> hashes of the first 0..length characters."""
        h = np.zeros((points.shape[0], points.shape[1] + 1), np.uint64)
        for j in range(points.shape[1]):
            h[:, j + 1] = h[:, j] * self.power[1] + points[:, j] + np.uint64(1)
        return h

    def _probe(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Which substring hashes begin some piece, and the ids of those (-1: only a beginning)."""
        likely = np.flatnonzero(self.seen[keys >> np.uint64(42)])
        some = keys[likely]
        k = np.minimum(np.searchsorted(self.keys, some), len(self.keys) - 1)
        equal = self.keys[k] == some
        return likely[equal], self.key_id[k[equal]]

    def _segment_equal(self, words: list[str], length: int) -> list[list[int]]:
        rows = np.arange(len(words))
        points = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32).reshape(len(words), length).astype(np.uint64)
        h = np.ascontiguousarray(self._prefix_hashes(points).T)
        best = np.full((length + 1, len(words)), -np.inf)
        best[0] = 0
        size, piece = np.ones((length + 1, len(words)), np.int8), np.full((length + 1, len(words)), -1, np.int32)
        for start in range(length):
            live = rows  # words whose substring from here may still grow into a piece
            for n in range(1, min(self.longest, length - start) + 1):
                end = start + n
                found, ids = self._probe(h[end, live] - h[start, live] * self.power[n])
                live = live[found]
                whole = ids >= 0
                at, ids = live[whole], ids[whole]
                total = best[start, at] + self.scores[ids]
                won = total > best[end, at]
                at = at[won]
                best[end, at], size[end, at], piece[end, at] = total[won], n, ids[won]
                if n == 1:
                    total = best[start] + self.fallback
                    at = np.flatnonzero(total > best[end])
                    best[end, at], size[end, at], piece[end, at] = total[at], 1, -1
                if not len(live):
                    break
        # All words walk back together; words with byte pieces or a hash that two strings share walk alone.
        end, steps, odd = np.full(len(words), length), [], np.zeros(len(words), bool)
        while (live := end > 0).any():
            n, i = size[end, rows], piece[end, rows]
            odd |= live & ((i < 0) | (self.sizes[i] != n))
            steps.append(np.where(live, i, -1))
            end = np.where(live, end - n, 0)
        back = np.stack(steps[::-1], 1)
        counts = (back >= 0).sum(1)
        flat, stop = back[back >= 0].tolist(), np.cumsum(counts).tolist()
        out = [flat[e - c : e] for e, c in zip(stop, counts.tolist(), strict=True)]
        for row in np.flatnonzero(odd):
            out[row] = self._walk(words[row], size[:, row], piece[:, row])
        return out

    def _segment_long(self, word: str) -> list[int]:
        best, size, piece = [0.0] + [-np.inf] * len(word), np.ones(len(word) + 1, np.int64), np.full(len(word) + 1, -1, np.int64)
        block = 4096
        for cut in range(0, len(word), block):
            part = np.frombuffer(word[max(0, cut - self.longest) : cut + block].encode("utf-32-le"), np.uint32).astype(np.uint64)[None]
            h, shift = self._prefix_hashes(part)[0], max(0, cut - self.longest)
            ids = {}
            for n in range(1, min(self.longest, part.shape[1]) + 1):
                found, which = self._probe(h[n:] - h[:-n] * self.power[n])
                ids[n] = np.full(len(h) - n, -1, np.int64)
                ids[n][found] = which
            for end in range(cut + 1, min(cut + block, len(word)) + 1):
                for n in range(min(end, self.longest), 0, -1):
                    i = int(ids[n][end - n - shift]) if end - n >= shift else -1
                    if i >= 0 or n == 1:
                        total = best[end - n] + (self.scores[i] if i >= 0 else self.fallback)
                        if total > best[end]:
                            best[end], size[end], piece[end] = total, n, i
        return self._walk(word, size, piece)

    def _walk(self, word: str, size: np.ndarray, piece: np.ndarray) -> list[int]:
        ids: list[int] = []
        end = len(word)
        while end > 0:
            n, i = int(size[end]), int(piece[end])
            text = word[end - n : end]
            if i >= 0 and self.pieces[i] == text:
                ids.append(i)
            else:
                ids += [self.byte_id.get(b, self.unknown) for b in reversed(text.encode("utf-8", "replace"))]
            end -= n
        return ids[::-1]

    def _learn(self, words: list[str]) -> None:
        """Segment words that the store lacks."""
        by: dict[int, list[str]] = {}
        for w in words:
            by.setdefault(len(w), []).append(w)
        for length, group in by.items():
            for i in range(0, len(group), 20_000):
                part = group[i : i + 20_000]
                for w, ids in zip(part, map(self._segment_long, part) if length > _LONG else self._segment_equal(part, length), strict=True):
                    self.at[w] = len(self.start) - 1
                    self.flat.extend(ids)
                    self.start.append(len(self.flat))

    def words(self, text: str) -> list[str]:
        if not text:
            return []
        text = (MARK if self.prefix else "") + text.replace(" ", MARK)
        return [text] if self.crosses else _WORD.findall(text)

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids, and where each text's ids start (one more than there are texts)."""
        cut = [self.words(t) for t in texts]
        get = self.at.__getitem__
        if len(self.at) > _STORE:
            self.forget()
        new = set().union(*cut) - self.at.keys()
        if new:
            self._learn(list(new))
        # Copies: arrays that numpy still looks into cannot grow.
        start, flat = np.array(self.start, np.int64), np.array(self.flat, np.int32)
        which = np.fromiter(map(get, chain.from_iterable(cut)), np.int64, sum(map(len, cut)))
        sizes = start[which + 1] - start[which]
        offset = np.cumsum(sizes) - sizes
        ids = flat[np.repeat(start[which] - offset, sizes) + np.arange(sizes.sum())] if len(which) else np.zeros(0, np.int32)
        bounds = np.concatenate([[0], np.cumsum(sizes)])[np.concatenate([[0], np.cumsum([len(ws) for ws in cut])])]
        return ids, bounds

    def decode(self, ids: np.ndarray) -> str:
        text = b"".join(map(self.text.__getitem__, ids.tolist())).decode("utf-8", "replace")
        return text[1:] if self.prefix and text.startswith(" ") else text


_codecs: dict[int, Codec] = {}


def shared(raw: bytes) -> Codec:
    """This process's codec of a model, with the words that it has segmented so far."""
    key = hash(raw)
    if key not in _codecs:
        _codecs.clear()
        _codecs[key] = Codec(raw)
    return _codecs[key]


def encode_frame(docs: DataFrame, raw: bytes, with_text: bool = False) -> DataFrame:
    """docs (doc_id, text) -> doc_id, token_ids, n_tokens, exact (and the decoded text on demand)."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = shared(raw)
        for batch in batches:
            texts = batch.column("text").to_pylist()
            at = 0
            while at < len(texts):
                end, chars = at, 0
                while end < len(texts) and (end == at or chars + len(texts[end] or "") <= _GROUP_CHARS):
                    chars += len(texts[end] or "")
                    end += 1
                part = texts[at:end]
                ids, bounds = codec.encode([t or "" for t in part])
                decoded = [codec.decode(ids[a:b]) for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
                null = pa.array([t is None for t in part])
                lists = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(ids, pa.int32()), mask=null)
                columns = {
                    "doc_id": batch.column("doc_id").slice(at, end - at),
                    "token_ids": lists,
                    "n_tokens": pa.array([None if t is None else int(n) for t, n in zip(part, np.diff(bounds), strict=True)], pa.int64()),
                    "exact": pa.array([None if t is None else t == d for t, d in zip(part, decoded, strict=True)], pa.bool_()),
                }
                if with_text:
                    columns["decoded"] = pa.array([None if t is None else d for t, d in zip(part, decoded, strict=True)], pa.string())
                yield pa.RecordBatch.from_pydict(columns)
                at = end
        codec.forget()  # later stages share this process

    schema = "doc_id long, token_ids array<int>, n_tokens long, exact boolean" + ", decoded string" * with_text
    return docs.select("doc_id", "text").mapInArrow(run, schema)


def decode_frame(tokens: DataFrame, raw: bytes) -> DataFrame:
    """tokens (doc_id, token_ids) -> doc_id, text."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = shared(raw)
        for batch in batches:
            texts = [None if ids is None else codec.decode(np.array(ids, np.int32)) for ids in batch.column("token_ids").to_pylist()]
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "text": pa.array(texts, pa.string())})

    return tokens.select("doc_id", "token_ids").mapInArrow(run, "doc_id long, text string")


def model_bytes(path: str = MODEL_PATH) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def op9_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_frame(table(spark, sf_dir, "documents"), model_bytes())
