"""Connected components of an edge table, without ever gathering a node's neighbours."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strata_time.llm.common import durable, release


def _at_once(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """All edges (u, v) in one task: every node points to a smaller one, up to the least of its component."""
    above: dict = {}

    def top(x):
        while (up := above.setdefault(x, x)) != x:
            above[x] = x = above[up]
        return x

    for p in batches:
        for u, v in zip(p["u"], p["v"], strict=True):
            u, v = sorted((top(u), top(v)))
            above[v] = u
    nodes = list(above)
    yield pd.DataFrame({"node": nodes, "component": [top(x) for x in nodes]})


def connected_components(edges: DataFrame, max_rounds: int = 60, few: int = 10_000) -> DataFrame:
    """edges (a, b) of any orderable type -> (node, component): the smallest node reachable.

    Alternating large and small stars: each round links every node's neighbours to the smallest
    one of them, which needs a minimum (combined before its shuffle) and a join back. Depth falls
    geometrically. Rounds end when the edges no longer change; only a count and a checksum reach
    the driver. No more than ``few`` edges, from which rounds would be mostly the starting of tasks,
    are joined up in one task. ``release`` the result when it is no longer read.
    """
    now = durable(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    if now.count() <= few:
        kind = now.schema["u"].dataType.simpleString()
        out = durable(now.coalesce(1).mapInPandas(_at_once, f"node {kind}, component {kind}"))
        release(now)
        return out
    before = None
    for _ in range(max_rounds):
        # Large star: neighbours above u go to the smallest neighbour of u.
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # Small star: neighbours below u, and u, go to the smallest of them.
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        former, now = now, durable(small.unionByName(low.select("u", F.col("m").alias("v"))).distinct())
        release(former)
        mark = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
        if mark == before:
            out = now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
            out._step = now._step
            return out
        before = mark
    raise RuntimeError("components did not settle")
