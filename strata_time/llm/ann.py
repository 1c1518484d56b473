"""Approximate nearest neighbours by largest inner product: inverted file, product-quantised
residuals, asymmetric distance tables, exact reranking.

Equal vectors are one entry that lists its smallest ids, since no answer needs more than k + 1
of them; large groups of copies thus cost one comparison. Entries belong to the coarse centroid
nearest to them, and their residual is stored as one byte per subspace, with the length of what
that leaves out. Lists are dealt into shards; shards and queries are cut into blocks by hash, so
that a task holds a bounded number of entries and queries however large a list is. In a task a
query first visits the lists whose centroids have the largest inner product with it: its table
gives their entries an estimate, and the best estimates are reranked by exact inner products in
double precision. The worst of those kept is the mark to beat. No inner product exceeds that of the
centroid plus the query's length times the list's radius, nor the estimate plus the query's length
times what the entry's code leaves out, so that lists and entries whose bound lies below the mark are
left out, and all others are visited and reranked. Nothing near is missed, whatever the vectors.

Centroids and codebooks are fitted on at most ``sample`` entries, drawn by hash; all entries are
indexed. The model's size depends on its parameters alone, and travels in the closure.

Defined results: vectors that are null, zero, or hold null or non-finite components, rows with a
null id, and vectors of another length than the commonest take no part. Rows with one id count
as the query's own when it asks.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strata_time.llm.common import durable, table, unit_hash
from strata_time.llm.learning import kmeans


@dataclass(frozen=True)
class Search:
    """probed: share of a task's lists that a query visits first. rerank: estimates reranked first, before the mark is known."""

    k: int = 20
    sample: int = 20_000
    probed: float = 0.25
    rerank: int = 64
    subspaces: int = 16
    codes: int = 256
    least_lists: int = 8
    most_lists: int = 4096
    shard_lists: int = 16
    entries: int = 8192
    queries: int = 512


@dataclass
class Index:
    centroids: np.ndarray
    books: np.ndarray  # subspace, code, dimension
    width: int  # of a vector, padded

    def padded(self, x: np.ndarray) -> np.ndarray:
        return np.pad(x, ((0, 0), (0, self.width - x.shape[1])))

    def assign(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Lists and codes of vectors, their distances from the centroid and from what the code stands for."""
        x = self.padded(x)
        near = ((self.centroids**2).sum(1)[None] - 2 * x @ self.centroids.T).argmin(1)
        rest = (x - self.centroids[near]).reshape(len(x), len(self.books), -1)
        codes = [((b**2).sum(1)[None] - 2 * rest[:, m] @ b.T).argmin(1) for m, b in enumerate(self.books)]
        left = np.stack([rest[:, m] - b[codes[m]] for m, b in enumerate(self.books)], 1)
        return near, np.stack(codes, 1).astype(np.uint8), np.sqrt((rest**2).sum((1, 2))), np.sqrt((left**2).sum((1, 2)))

    def tables(self, q: np.ndarray) -> np.ndarray:
        """query, subspace, code -> inner product."""
        parts = self.padded(q).reshape(len(q), len(self.books), -1)
        return np.einsum("qmd,mkd->qmk", parts, self.books)


def _fit(x: np.ndarray, n: int, s: Search) -> Index:
    dims = x.shape[1]
    m = min(s.subspaces, dims)
    width = -(-dims // m) * m
    x = np.pad(x, ((0, 0), (0, width - dims)))
    lists = int(np.clip(2 ** round(np.log2(max(n, 1) ** 0.5)), s.least_lists, s.most_lists))
    c = kmeans(x, lists)
    near = ((c**2).sum(1)[None] - 2 * x @ c.T).argmin(1)
    rest = (x - c[near]).reshape(len(x), m, -1)
    return Index(c, np.stack([kmeans(rest[:, j], s.codes, rounds=6) for j in range(m)]), width)


def _vectors(column: pd.Series) -> np.ndarray:
    return np.stack(column.to_numpy()).astype(np.float64)


def search(rows: DataFrame, is_query: Column, s: Search = Search()) -> DataFrame:
    """rows (vec_id, embedding); queries are those where ``is_query``, candidates all others.

    -> query_id, rank (from 1), vec_id, score, nearest first, ties to the smaller vec_id.
    """
    spark = rows.sparkSession
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    fit = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf")))) & F.exists("embedding", lambda v: v != 0)
    valid = rows.where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).where(fit)
    common = valid.groupBy(F.size("embedding").alias("d")).count().orderBy(F.desc("count"), "d").first()
    if common is None:
        return empty
    valid = valid.where(F.size("embedding") == common.d)
    keyed = valid.select("vec_id", is_query.alias("asks"), "embedding", F.md5(F.array_join(F.col("embedding").cast("array<string>"), ",")).alias("vkey"))
    copies = Window.partitionBy("vkey").orderBy("vec_id")
    listed = durable(keyed.select("vkey", "vec_id", "embedding").withColumn("nth", F.row_number().over(copies)).where(F.col("nth") <= s.k + 1))
    entries = listed.where("nth = 1").select("vkey", F.col("vec_id").alias("first"), "embedding")
    asking = keyed.where("asks").select(F.col("vec_id").alias("query_id"), "vkey")

    n = entries.count()
    drawn = sorted(entries.where(unit_hash(F.col("vkey"), 41) < s.sample / n).collect(), key=lambda r: r.vkey) or entries.limit(s.codes).collect()
    index = _fit(np.array([r.embedding for r in drawn], np.float64), n, s)
    lists = len(index.centroids)
    shards = max(1, lists // s.shard_lists)

    def assigned(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            if len(b):
                near, codes, away, left = index.assign(_vectors(b["embedding"]))
                yield pd.DataFrame({"vkey": b["vkey"].values, "first": b["first"].values, "embedding": b["embedding"].values, "list": near, "code": [c.tobytes() for c in codes], "away": away, "left": left})

    held = durable(entries.mapInPandas(assigned, "vkey string, first long, embedding array<float>, list int, code binary, away double, left double"))
    sizes = np.zeros(lists, np.int64)
    for r in held.groupBy("list").count().collect():
        sizes[r["list"]] = r["count"]
    blocks = [max(1, -(-int(sizes[i::shards].sum()) // s.entries)) for i in range(shards)]
    asked = durable(entries.join(asking.select("vkey").distinct(), "vkey", "left_semi").select(F.col("vkey").alias("qkey"), "embedding"))
    parts = max(1, -(-asked.count() // s.queries))
    used = [i for i in range(shards) if sizes[i::shards].sum()]
    of = lambda xs, shard: F.element_at(F.array(*[F.lit(x) for x in xs]), shard + 1)
    shard = F.pmod(F.col("list"), F.lit(shards))
    left = held.withColumn("shard", shard).select("vkey", "first", "embedding", "list", "code", "away", "left", "shard", F.pmod(F.xxhash64("vkey"), of(blocks, F.col("shard"))).cast("int").alias("cb"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("qb"))
    visiting = asked.withColumn("shard", F.explode(F.array(*[F.lit(i) for i in used])))
    right = visiting.select("qkey", "embedding", "shard", F.explode(F.sequence(F.lit(0), of(blocks, F.col("shard")) - 1)).alias("cb"), F.pmod(F.xxhash64("qkey"), F.lit(parts)).cast("int").alias("qb"))

    def nearest(c: pd.DataFrame, q: pd.DataFrame) -> pd.DataFrame:
        if not len(c) or not len(q):
            return pd.DataFrame({"qkey": [], "vkey": [], "first": [], "score": []})
        x, y = _vectors(c["embedding"]), _vectors(q["embedding"])
        codes = np.frombuffer(b"".join(c["code"]), np.uint8).reshape(len(c), -1)
        names, place = np.unique(c["list"].values, return_inverse=True)
        members = np.bincount(place)
        radius = np.zeros(len(names))
        np.maximum.at(radius, place, c["away"].values)
        missing, long = c["left"].values, np.sqrt((x**2).sum(1))
        base, lookup = index.padded(y) @ index.centroids[names].T, index.tables(y)
        sub, keys, firsts, out = np.arange(codes.shape[1]), c["vkey"].values, c["first"].values, []
        visits = max(1, round(s.probed * len(names)))
        for row, qkey in enumerate(q["qkey"]):
            norm = np.sqrt((y[row] ** 2).sum())
            estimated = lambda which, row=row: base[row, place[which]] + lookup[row][sub, codes[which]].sum(1)
            order = np.argsort(-base[row])
            first = order[: max(visits, int(np.searchsorted(np.cumsum(members[order]), s.rerank)) + 1)]
            near = np.zeros(len(names), bool)
            near[first] = True
            which = np.flatnonzero(near[place])
            estimate = estimated(which)
            best = np.argpartition(-estimate, s.rerank)[: s.rerank] if len(which) > s.rerank else np.arange(len(which))
            chosen, exact = which[best], (x[which[best]] * y[row]).sum(1)
            mark = np.partition(exact, len(exact) - s.k - 1)[len(exact) - s.k - 1] if len(exact) > s.k else -np.inf
            # What rounding may add to a bound is far below 1e-12 of the lengths.
            more = ~near & (base[row] + norm * radius * (1 + 1e-9) + 1e-12 * norm * long.max() >= mark)
            open_ = np.delete(which, best), np.delete(estimate, best)
            if more.any():
                others = np.flatnonzero(more[place])
                open_ = np.concatenate([open_[0], others]), np.concatenate([open_[1], estimated(others)])
            rest = open_[0][open_[1] + norm * missing[open_[0]] * (1 + 1e-9) + 1e-12 * norm * long[open_[0]] >= mark]
            if len(rest):
                chosen, exact = np.concatenate([chosen, rest]), np.concatenate([exact, (x[rest] * y[row]).sum(1)])
            kept = np.lexsort((firsts[chosen], -exact))[: s.k + 1]
            out += zip([qkey] * len(kept), keys[chosen[kept]], firsts[chosen[kept]], exact[kept], strict=True)
        return pd.DataFrame(out, columns=["qkey", "vkey", "first", "score"])

    cell = ["shard", "cb", "qb"]
    found = left.groupBy(*cell).cogroup(right.groupBy(*cell)).applyInPandas(nearest, "qkey string, vkey string, first long, score double")
    by_score = Window.partitionBy("qkey").orderBy(F.desc("score"), "first", "vkey")
    top = found.withColumn("nth", F.row_number().over(by_score)).where(F.col("nth") <= s.k + 1).drop("nth")
    # Ties are settled by id: both cuts above go by an entry's smallest id.
    named = top.join(listed.select("vkey", "vec_id"), "vkey")
    by_id = Window.partitionBy("qkey").orderBy(F.desc("score"), "vec_id")
    answers = named.withColumn("nth", F.row_number().over(by_id)).where(F.col("nth") <= s.k + 1)
    packed = answers.groupBy("qkey").agg(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("s"), "vec_id"))).alias("xs"))
    own = F.slice(F.filter("xs", lambda x: x["vec_id"] != F.col("query_id")), 1, s.k)
    ranked = asking.join(packed.withColumnRenamed("qkey", "vkey"), "vkey").select("query_id", F.posexplode(own).alias("p", "x"))
    return ranked.select("query_id", (F.col("p") + 1).alias("rank"), F.col("x.vec_id").alias("vec_id"), (-F.col("x.s")).alias("score"))


def op2_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings").select("vec_id", "embedding"), F.col("vec_id") % 20 == 0)
