"""Near-duplicates by bottom-k sketches from one hash function.

A document is the set of its distinct word shingles, each hashed once; the smallest hashes are
its sketch. Equal sets are one node from the start. Inverted lists of retained values bring nodes
together, the sketch of the union estimates their similarity, and pairs that may reach the limit
are confirmed on their full sets.

Two documents over the limit share their smallest common values almost surely. A value in more
than ``hot`` lists (a passage that many documents share) is passed over in favour of the next
retained one. Where a share h of a node's values is hot, a pair at the limit may differ in as much
as 0.2 / (1 - h) of its cool ones, so a node takes as many cool keys as bring the chance that none
of them is common below ``miss``; a node with fewer cool values than that also keeps hot keys. No
pair of a list is passed over: what is not certain is the meeting in a list alone, with ``miss``
as its bound for each pair that just reaches the limit, and far less above it.

Lists are never expanded into all their pairs. First every member is compared with three leaders
of each of its lists and confirmed against its best one: large groups of copies become one
component at the cost of one comparison each. Then lists that still hold several components are
cut into blocks by hash, pairs of blocks are compared by matrix products of sketches, and only
pairs of different components over the estimate go on. Long lists are dealt to ``split`` members a
task in every join and count, as each member knows the size of its lists; tables of finished steps
are deleted.

Defined results: a text without words, or a null one, has an empty set, is linked with nothing
and is its own component. A text with fewer words than a shingle is one shingle. Rows with one
id are nodes of their own unless their sets are equal. Null ids are kept and have no component.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strata_time.llm.common import durable, release, table, unused
from strata_time.llm.components import connected_components

_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_BYTES = np.random.default_rng(20240601).integers(1, 1 << 63, 256, dtype=np.uint64)
_BYTES[65:91] = _BYTES[97:123]  # A-Z count as a-z
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_PIECE = 1 << 20
_powers: list[np.ndarray] = []


@dataclass(frozen=True)
class NearDedup:
    """similarity: limit of the Jaccard index. sketch: retained values for estimates; listed: of
    these, how many may serve in lists; miss: chance that a pair at the limit meets in no list; hot:
    members of a list that is avoided; slack: standard deviations that an estimate may fall short
    by; block: members compared at once; split: members of a list in one task;
    warm: hot keys of a node with too few cool ones."""

    words: int = 5
    similarity: float = 0.8
    sketch: int = 160
    listed: int = 32
    miss: float = 1e-6
    hot: int = 64
    slack: float = 5.0
    block: int = 1024
    split: int = 2048
    warm: int = 10

    def least_estimate(self, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
        """Estimate that two sets of these sizes reach if they reach the limit. The smallest values
        of a union are drawn from it without replacement, so that the error goes to zero as the
        sketch nears the whole union; two values more allow for equal halves of hashes."""
        s, union = self.similarity, np.maximum((na + nb) / (1 + self.similarity), 2)
        rest = np.clip((union - self.sketch) / (union - 1), 0, 1)
        return s - self.slack * np.sqrt(s * (1 - s) / np.minimum(self.sketch, union) * rest) - 2 / self.sketch


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(n, _PIECE + 4096)
        ones = np.ones(size, np.uint64)
        up, down = ones.copy(), ones.copy()
        up[1:], down[1:] = _BASE, _INVERSE
        _powers[:] = [np.cumprod(up), np.cumprod(down)]
    return _powers[0], _powers[1]


def word_hashes(raw: bytes) -> np.ndarray:
    """64-bit hashes of the words of a UTF-8 text, in order; it is read in pieces cut at spaces."""
    out, at = [], 0
    while at < len(raw):
        end = min(at + _PIECE, len(raw))
        while end < len(raw) and not _SPACE[raw[end]]:
            end += 1
        b = np.frombuffer(raw, np.uint8, end - at, at)
        space = _SPACE[b]
        edge = np.diff(np.concatenate([[True], space, [True]]).astype(np.int8))
        start, stop = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
        up, down = _power_tables(len(b) + 1)
        run = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTES[b] * down[: len(b)], dtype=np.uint64)])
        out.append(_mix((run[stop] - run[start]) * up[start] + (stop - start).astype(np.uint64)))
        at = end
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def shingle_set(text: str | None, words: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a text."""
    h = word_hashes((text or "").encode("utf-8", "replace"))
    n = len(h) - words + 1
    if not len(h):
        return h
    if n < 1:
        n, words = 1, len(h)
    total = np.full(n, words, np.uint64)
    for k in range(words):
        total = _mix(total * _BASE + h[k : k + n])
    return np.unique(total)


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether 100 * intersection >= percent * union, for sorted sets."""
    small, large = (a, b) if len(a) <= len(b) else (b, a)
    if 100 * len(small) < percent * len(large):
        return False
    at = np.minimum(np.searchsorted(large, small), max(len(large) - 1, 0))
    same = int((large[at] == small).sum()) if len(large) else 0
    return 100 * same >= percent * (len(a) + len(b) - same)


def union_estimate(a: np.ndarray, b: np.ndarray, k: int) -> float:
    """Share of common values among the k smallest of the union of two sketches."""
    both = np.concatenate([a, b])
    both.sort()
    same = np.flatnonzero(both[1:] == both[:-1])
    distinct = len(both) - len(same)
    if distinct <= k:
        return len(same) / max(distinct, 1)
    rank = same - np.arange(len(same))  # distinct values before each common one
    return int((rank < k).sum()) / k


def _shared_counts(a: list[np.ndarray], b: list[np.ndarray], width: int = 4096) -> np.ndarray:
    """Number of common values of every left and right set, by products of narrow 0/1 matrices."""
    values, inverse = np.unique(np.concatenate(a + b), return_inverse=True)
    counts = np.bincount(inverse, minlength=len(values))
    row = np.repeat(np.arange(len(a) + len(b)), [len(x) for x in a + b])
    shared = counts[inverse] > 1  # others never meet
    column, row = (np.cumsum(counts > 1) - 1)[inverse[shared]], row[shared]
    out = np.zeros((len(a), len(b)), np.float32)
    for start in range(0, int((counts > 1).sum()), width):
        here = (column >= start) & (column < start + width)
        dense = np.zeros((len(a) + len(b), width), np.float32)
        dense[row[here], column[here] - start] = 1
        out += dense[: len(a)] @ dense[len(a) :].T
    return out


def _sketches(docs: DataFrame, c: NearDedup) -> DataFrame:
    """docs (doc_id, text) -> row_id, doc_id, mark (hash of the text), n, node (digest of the set), sketch, low."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, len(batch), 512):
                part = batch.slice(i, 512)
                sets = [shingle_set(t, c.words) for t in part.column("text").to_pylist()]
                low = [np.unique((s[: c.sketch] >> np.uint64(32)).astype(np.uint32)) for s in sets]
                yield pa.RecordBatch.from_pydict({
                    **{k: part.column(k) for k in ("row_id", "doc_id", "mark")},
                    "n": pa.array([len(s) for s in sets], pa.int64()),
                    "node": pa.array([hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets], pa.binary()),
                    "sketch": pa.array([x.tobytes() for x in low], pa.binary()),
                    "low": pa.array([x[: c.listed].astype(np.int64) for x in low], pa.list_(pa.int64())),
                })

    rows = docs.select(F.monotonically_increasing_id().alias("row_id"), "doc_id", F.xxhash64("text").alias("mark"), "text")
    return rows.mapInArrow(run, "row_id long, doc_id long, mark long, n long, node binary, sketch binary, low array<long>")


def _sifted(rows: DataFrame, wanted: DataFrame, key: str) -> tuple[DataFrame, DataFrame]:
    """rows whose ``key`` (a long) is among those of ``wanted``, and a few others (a join with ``wanted``
    must follow), and the table of bits that they are read with. One row of bits, 16 for each wanted key, goes to every task, so that other rows are not
    shuffled; a key is passed if its four places are set, and those of a wanted one always are."""
    words = max(64, wanted.count() // 4)
    place = lambda s: F.pmod(F.xxhash64(F.lit(s), F.col(key)), F.lit(words * 64))
    set_ = wanted.select(F.explode(F.array(*[place(s) for s in range(4)])).alias("p")).groupBy(F.expr("p div 64").alias("id"))
    set_ = set_.agg(F.bit_or(F.expr("shiftleft(1L, cast(p % 64 as int))")).alias("bits"))
    whole = wanted.sparkSession.range(words).join(set_, "id", "left").agg(F.array_sort(F.collect_list(F.struct("id", F.coalesce("bits", F.lit(0)).alias("bits")))).alias("x"))
    whole = durable(whole.select(F.transform("x", lambda x: x["bits"]).alias("sieve")))
    bit = lambda s: F.getbit(F.col("sieve")[(place(s) / 64).cast("int")], (place(s) % 64).cast("int")) == 1
    return rows.join(F.broadcast(whole), reduce(lambda a, b: a & b, [bit(s) for s in range(4)])).drop("sieve"), whole


def _confirmed(pairs: DataFrame, nodes: DataFrame, source: DataFrame, c: NearDedup) -> DataFrame:
    """pairs (a, b) of nodes -> those whose full sets reach the limit. nodes (node, place), source (d, mark, text)."""
    percent = round(100 * c.similarity)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: tuple[bytes | None, np.ndarray] = (None, np.zeros(0, np.uint64))
        for whole in batches:
            for at in range(0, whole.num_rows, 64):  # few texts at once leave Arrow's memory
                p = whole.slice(at, 64)
                keep = []
                for b, x, y in zip(p.column("b").to_pylist(), p.column("ta").to_pylist(), p.column("tb").to_pylist(), strict=True):
                    if b != last[0]:
                        last = (b, shingle_set(y, c.words))
                    keep.append(similar(shingle_set(x, c.words), last[1], percent))
                yield p.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    # Texts that are not asked for are left out where they are read, however many are asked for.
    asked = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    wanted = durable(asked.join(nodes.select("node", "place.d", "place.mark"), "node"))
    few, sieve = _sifted(source, wanted, "mark")
    used = few.join(wanted, ["d", "mark"]).dropDuplicates(["node"]).select("node", "text")
    with_a = pairs.join(used.select(F.col("node").alias("a"), F.col("text").alias("ta")), "a")
    out = durable(with_a.join(used.select(F.col("node").alias("b"), F.col("text").alias("tb")), "b").select("a", "b", "ta", "tb").mapInArrow(run, "a binary, b binary"))
    release(wanted, sieve)
    return out


def _spread(lists: DataFrame) -> DataFrame:
    """lists (salts, ...) -> one row for each share of a list, numbered in ``salt``."""
    return lists.withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)))


def _mixed(listed: DataFrame, keys: list[str]) -> DataFrame:
    """listed (v, salt, salts, part, ...) -> keys, salt, size of the lists that hold several parts."""
    ends = lambda a, b: [F.min(a).alias("p0"), F.max(b).alias("p1"), F.max("salts").alias("salts")]
    some = listed.groupBy(*keys, "salt").agg(F.count("*").alias("size"), *ends("part", "part"))
    whole = some.groupBy(*keys).agg(F.sum("size").alias("size"), *ends("p0", "p1")).where("p0 <> p1")
    return _spread(whole).select(*keys, "salt", "size")


def _members(nodes: DataFrame, c: NearDedup) -> DataFrame:
    """nodes (node, n, low) -> the lists of every node: node, n, v, hot, and the list's share (salt of salts)."""
    held = nodes.select("node", "n", F.explode("low").alias("v"))
    lists = durable(held.groupBy("v").agg(F.count("*").alias("size")).where("size > 1"))
    total = lists.agg(F.sum("size")).first()[0] or 0
    # At most a thousand values can hold more than a thousandth of all members, so they are broadcast.
    salts = F.when(F.col("size") * 1000 > total, F.ceil(F.col("size") / c.split)).otherwise(1).cast("int")
    sized = lists.withColumn("salts", salts)
    heavy = F.broadcast(sized.where(F.col("size") * 1000 > total).select("v", "salts"))
    salted = held.join(heavy, "v", "left").select("node", "n", "v", F.pmod(F.xxhash64("node"), F.coalesce("salts", F.lit(1))).cast("int").alias("salt"))
    known = salted.join(_spread(sized).select("v", "salt", "size"), ["v", "salt"], "left").select("node", "n", F.struct("v", F.coalesce("size", F.lit(1)).alias("size")).alias("x"))
    by_node = known.groupBy("node").agg(F.first("n").alias("n"), F.array_sort(F.collect_list("x")).alias("xs"))
    cool, warm = F.filter("xs", lambda x: x["size"] <= c.hot), F.filter("xs", lambda x: x["size"] > c.hot)
    # Cool keys needed: (share of cool values that a pair at the limit may not have in common) ** keys <= miss.
    unlike = F.least((1 - c.similarity) * F.size("xs") / F.greatest(F.size("cool"), F.lit(1)), F.lit(0.999))
    keys = F.ceil(F.lit(float(np.log(c.miss))) / F.log(unlike)).cast("int")
    chosen = F.concat(F.slice("cool", 1, F.col("keys")), F.when((F.size("cool") < F.col("keys")) & (F.size("warm") > 0), F.slice("warm", 1, c.warm)).otherwise(F.slice("warm", 1, 0)))
    picked = by_node.select("node", "n", "xs", cool.alias("cool"), warm.alias("warm")).withColumn("keys", keys).select("node", "n", F.explode(chosen).alias("x")).where("x.size > 1")
    salts = F.ceil(F.col("x.size") / c.split).cast("int")
    out = picked.select("node", "n", F.col("x.v").alias("v"), (F.col("x.size") > c.hot).alias("hot"), salts.alias("salts"), F.pmod(F.xxhash64("node"), salts).cast("int").alias("salt"))
    out = durable(out)
    release(lists)
    return out


def _links(nodes: DataFrame, source: DataFrame, c: NearDedup) -> DataFrame:
    """nodes (node, place, n, sketch, low), source (d, mark, text) -> confirmed links (a, b) that connect all that is connected."""
    member = _members(nodes, c)
    sketch = nodes.select("node", "n", "sketch")
    of = lambda side: sketch.select(F.col("node").alias(side), F.col("sketch").alias("s" + side))
    near = (F.col("na") >= c.similarity * F.col("nb")) & (F.col("nb") >= c.similarity * F.col("na"))

    def estimated(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for p in batches:
            e = [union_estimate(np.frombuffer(x, np.uint32), np.frombuffer(y, np.uint32), c.sketch) for x, y in zip(p["sa"], p["sb"], strict=True)]
            q = p[["a", "b"]].assign(estimate=e)
            yield q[q["estimate"] >= c.least_estimate(p["na"].to_numpy(float), p["nb"].to_numpy(float))]

    def stars(listed: DataFrame, seeds: tuple[int, ...], own: bool) -> DataFrame:
        """listed (node, n, v, hot, part): every member against some leaders of its lists, chosen by
        hash; sizes that rule a pair out are met before sketches are fetched, and a member's best
        leader of another part is confirmed. At first a hot list has one leader, and
        hot lists of one group mostly the same one. With ``own`` each hot list has leaders of its
        own, so that a member that is still apart from its group meets many."""
        rank = lambda s: F.xxhash64(F.lit(s), F.when(F.col("hot") & F.lit(own), F.col("v")).otherwise(0), "node")
        leaders = [f"l{s}" for s in seeds]
        some = listed.groupBy("v", "salt").agg(*[F.min(F.struct(rank(s), "node", "part", "n")).alias(f"l{s}") for s in seeds], F.count("*").alias("here"), F.max("salts").alias("salts"), F.first("hot").alias("hot"))
        led = some.groupBy("v").agg(*[F.min(x).alias(x) for x in leaders], F.sum("here").alias("here"), F.max("salts").alias("salts"), F.first("hot").alias("hot")).where("here > 1")
        most = F.when(F.col("hot") & F.lit(not own), 1).otherwise(len(seeds))
        star = listed.select("node", "part", F.col("n").alias("na"), "v", "salt").join(_spread(led).select("v", "salt", F.slice(F.array(*leaders), 1, most).alias("ls")), ["v", "salt"])
        star = star.select("node", "part", "na", F.explode("ls").alias("x")).where("part <> x.part")
        star = star.select(F.col("node").alias("a"), F.col("x.node").alias("b"), "na", F.col("x.n").alias("nb")).where(near).distinct()
        rated = star.join(of("a"), "a").join(of("b"), "b").mapInPandas(estimated, "a binary, b binary, estimate double")
        best = durable(rated.groupBy("a").agg(F.max(F.struct("estimate", "b")).alias("x")).select("a", F.col("x.b").alias("b")))
        out = _confirmed(best, nodes, source, c)
        release(best)
        return out

    first = stars(member.withColumn("part", F.col("node")), (1, 2, 3), False)
    joined = connected_components(first)
    for seeds in ((4, 5, 6), (7, 8, 9)):  # large lists again, between the parts that they still have
        warm = durable(member.where("hot").join(joined, "node", "left").select("node", "n", "v", "salt", "salts", "hot", F.coalesce("component", "node").alias("part")))
        left = durable(_mixed(warm, ["v"]).select("v", "salt"))
        if left.isEmpty():
            release(warm, left)
            break
        listed = warm.join(left, ["v", "salt"])
        more = stars(listed, seeds, True)
        few = more.count() * 5 < listed.select("node").distinct().count()
        former, first = first, durable(first.unionByName(more))
        release(joined, warm, left, more, former)
        joined = connected_components(first)
        if few:  # leaders join up little of what is left: the blocks compare it whole
            break

    # What the stars left apart: lists with several components, block against block.
    now = durable(member.join(joined, "node", "left").select("node", "n", "v", "salt", "salts", F.coalesce("component", "node").alias("part")))
    apart = _mixed(now, ["v"])
    # A list of several blocks is first split by length: similar sets lie in one band or the next.
    band = F.floor(F.log("n") / F.log(F.lit(1 / c.similarity))).cast("int")
    bands = F.when(F.col("size") > c.block, F.array("band", F.col("band") + 1)).otherwise(F.array(F.lit(-1)))
    dealt = durable(now.join(apart.select("v", "salt", "size"), ["v", "salt"]).withColumn("band", band).withColumn("cell", F.explode(bands)).drop("size"))
    release(joined, now)
    banded = _mixed(dealt, ["v", "cell"]).select("v", "cell", "salt", F.ceil(F.col("size") / c.block).cast("int").alias("blocks"))
    own = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    keys_of = member.groupBy("node").agg(F.sort_array(F.collect_list("v")).alias("ks"))
    cells = (
        dealt.join(banded, ["v", "cell", "salt"])
        .withColumn("own", own)
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        .select("node", "part", "band", "v", "cell", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
        .join(sketch, "node")
        .join(keys_of, "node")
    )

    def crossed(g: dict[str, np.ndarray], at: np.ndarray) -> list[tuple[bytes, bytes]]:
        """Pairs of one cell of one list, its rows being ``at``."""
        v, cell, i, j = (int(g[k][at[0]]) for k in ("v", "cell", "i", "j"))
        own, part, n = g["own"][at], g["part"][at], g["n"][at]
        left, right = at[own == i], at[own == j]
        if not len(left) or not len(right) or (part == part[0]).all():
            return []
        if len(at) <= 6:  # too few for matrices
            out = []
            for x, y in ((x, y) for k, x in enumerate(left) for y in (right[k + 1 :] if i == j else right)):
                if g["part"][x] != g["part"][y] and min(g["n"][x], g["n"][y]) >= c.similarity * max(g["n"][x], g["n"][y]) and (cell < 0 or max(g["band"][x], g["band"][y]) == cell):
                    common = np.intersect1d(g["ks"][x], g["ks"][y])
                    if common[0] == v and union_estimate(np.frombuffer(g["sketch"][x], np.uint32), np.frombuffer(g["sketch"][y], np.uint32), c.sketch) >= c.least_estimate(g["n"][x], g["n"][y]):
                        out.append((min(g["node"][x], g["node"][y]), max(g["node"][x], g["node"][y])))
            return out
        codes = {p: k for k, p in enumerate(set(part.tolist()))}
        code = lambda rows: np.array([codes[p] for p in g["part"][rows].tolist()])
        na, nb = g["n"][left][:, None].astype(float), g["n"][right][None].astype(float)
        open_ = (code(left)[:, None] != code(right)[None]) & (np.minimum(na, nb) >= c.similarity * np.maximum(na, nb))
        if cell >= 0:  # a pair of one band meets in two cells: one of them counts
            open_ &= np.maximum(g["band"][left][:, None], g["band"][right][None]) == cell
        if i == j:
            open_ = np.triu(open_, 1)
        if not open_.any():
            return []
        # A pair counts in the first of its common lists alone.
        lower = lambda rows: [k[: np.searchsorted(k, v)] for k in g["ks"][rows]]
        open_ &= _shared_counts(lower(left), lower(right)) == 0
        use_a, use_b = np.flatnonzero(open_.any(1)), np.flatnonzero(open_.any(0))
        if not len(use_a):
            return []
        open_ = open_[np.ix_(use_a, use_b)]
        left, right = left[use_a], right[use_b]
        a, b = ([np.frombuffer(x, np.uint32) for x in g["sketch"][rows]] for rows in (left, right))
        # Common values of two sketches are at least those among the smallest of their union.
        smaller = np.minimum(np.array([len(x) for x in a])[:, None], np.array([len(x) for x in b])[None])
        least = c.least_estimate(g["n"][left][:, None].astype(float), g["n"][right][None].astype(float))
        # A union of fewer values than a sketch holds is counted whole, and its share is of the union.
        total = np.minimum(c.sketch, np.maximum(np.array([len(x) for x in a])[:, None], np.array([len(x) for x in b])[None]))
        open_ &= _shared_counts(a, b) >= least * np.minimum(total, smaller) * 0.999
        one, two = g["node"][left], g["node"][right]
        return [(min(one[x], two[y]), max(one[x], two[y])) for x, y in zip(*np.nonzero(open_), strict=True) if union_estimate(a[x], b[y], c.sketch) >= least[x, y]]

    def bundle(rows: pd.DataFrame) -> pd.DataFrame:
        g = {k: rows[k].to_numpy() for k in rows.columns}
        order = np.lexsort([g[k] for k in ("j", "i", "cell", "v")])
        ids = np.stack([g[k][order] for k in ("v", "cell", "i", "j")])
        cuts = np.flatnonzero((ids[:, 1:] != ids[:, :-1]).any(0)) + 1
        return pd.DataFrame([p for at in np.split(order, cuts) for p in crossed(g, at)], columns=["a", "b"])

    # Many short lists share a task's call; all rows of a cell are in one bundle.
    bundles = max(64, -(-dealt.count() // 10_000))
    cells = cells.withColumn("bundle", F.pmod(F.xxhash64("v", "cell", "i", "j"), F.lit(bundles)))
    rest = durable(cells.groupBy("bundle").applyInPandas(bundle, "a binary, b binary").distinct())
    last = _confirmed(rest, nodes, source, c)
    out = durable(first.unionByName(last))
    release(member, first, dealt, rest, last)
    return out


def group(docs: DataFrame, c: NearDedup = NearDedup()) -> DataFrame:
    """docs (doc_id, text) -> one row each: doc_id, mark (hash of the text), n_shingles,
    component_id, and first (whether the row stands for its component)."""
    sketched = durable(_sketches(docs, c))
    last = F.lit((1 << 63) - 1)  # null ids come last
    place = F.struct(F.coalesce("doc_id", last).alias("d"), "mark", F.col("row_id").alias("r"))
    nodes = durable(sketched.where("n > 0").groupBy("node").agg(F.min(place).alias("place"), F.first("n").alias("n"), F.first("sketch").alias("sketch"), F.first("low").alias("low")))
    source = docs.select(F.coalesce("doc_id", last).alias("d"), F.xxhash64("text").alias("mark"), "text")
    links = _links(nodes, source, c)
    parts = connected_components(links)
    placed = nodes.select("node", "place").join(parts, "node", "left").withColumn("component", F.coalesce("component", "node"))
    firsts = placed.groupBy("component").agg(F.min("place").alias("least"))
    final = durable(placed.join(firsts, "component").select("node", "least"))
    release(links, parts, nodes)
    none = F.col("n") == 0
    return sketched.select("row_id", "doc_id", "mark", "n", "node").join(final, "node", "left").select(
        "doc_id", "mark", F.col("n").alias("n_shingles"),
        F.when(none, F.col("doc_id")).otherwise(F.nullif("least.d", last)).alias("component_id"),
        (none | (F.col("least.r") == F.col("row_id"))).alias("first"),
    )


def keep_one(docs: DataFrame, c: NearDedup = NearDedup()) -> DataFrame:
    """docs with the columns of documents -> one row of each component, unchanged."""
    d, mark, copy, place = unused(docs.columns, "d", "mark", "copy", "place")
    last = F.lit((1 << 63) - 1)
    kept = group(docs.select("doc_id", "text"), c).where("first").select(F.coalesce("doc_id", last).alias(d), F.col("mark").alias(mark)).distinct()
    # Equal rows (same id and text) are one component: the first of them stays.
    marked = docs.withColumns({d: F.coalesce("doc_id", last), mark: F.xxhash64("text"), copy: F.monotonically_increasing_id()})
    found = marked.join(kept, [d, mark], "left_semi").withColumn(place, F.row_number().over(Window.partitionBy(d, mark).orderBy(copy)))
    wordless = F.coalesce(~F.col("text").rlike("[^ \\x09-\\x0D]"), F.lit(True))
    return found.where((F.col(place) == 1) | wordless).select(*docs.columns)


def op10_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = group(table(spark, sf_dir, "documents").select("doc_id", "text"), NearDedup(words=4))
    return found.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)).alias("kept"))


def oracle() -> str:
    return r"""
    WITH RECURSIVE words AS MATERIALIZED (SELECT doc_id, list_filter(regexp_split_to_array(
          translate(coalesce("text", ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ 	-
]+'), lambda w: w <> '') w FROM documents),
    sets AS MATERIALIZED (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
          ELSE [array_to_string(w[i:i+3], ' ') for i in range(1, len(w) - 2)] END) s FROM words),
    items AS MATERIALIZED (SELECT doc_id, len(s) n, unnest(s) x FROM sets),
    links AS MATERIALIZED (SELECT a, b FROM (SELECT l.doc_id a, r.doc_id b, any_value(l.n) na, any_value(r.n) nb, count(*) c FROM items l JOIN items r USING (x) WHERE l.doc_id <> r.doc_id GROUP BY ALL)
          WHERE 100 * c >= 80 * (na + nb - c)),
    reach AS (SELECT a, b FROM links UNION SELECT r.a, l.b FROM reach r JOIN links l ON r.b = l.a),
    least AS (SELECT a, min(b) m FROM reach GROUP BY a)
    SELECT doc_id, len(s)::BIGINT n_shingles, least(doc_id, coalesce(m, doc_id)) component_id, doc_id = least(doc_id, coalesce(m, doc_id)) kept
    FROM sets LEFT JOIN least ON a = doc_id"""
