"""Coalescing: merging rows of one value whose periods meet."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E
from strata_time.operators.points import minute_of, settled, span_of


def coalesce_values(df: DataFrame, keys: list[str]) -> DataFrame:
    """Equal keys over adjacent or overlapping periods become one row; duplicates go."""
    w = Window.partitionBy(*keys).orderBy(B, E)
    reach = F.max(E).over(w.rowsBetween(Window.unboundedPreceding, -1))
    flagged = df.select(*keys, B, E).withColumn("fresh", F.when(reach >= F.col(B), 0).otherwise(1))
    numbered = flagged.withColumn("island", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy(*keys, "island").agg(F.min(B).alias(B), F.max(E).alias(E)).drop("island")


def coalesce_versions(df: DataFrame, keys: list[str]) -> DataFrame:
    """Only meeting periods merge and duplicates stay: keys must tell apart rows that overlap."""
    w = Window.partitionBy(*keys).orderBy(B, E)
    flagged = df.select(*keys, B, E).withColumn("fresh", F.when(F.lag(E).over(w) == F.col(B), 0).otherwise(1))
    numbered = flagged.withColumn("island", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy(*keys, "island").agg(F.min(B).alias(B), F.max(E).alias(E)).drop("island")


def coalesce_chains(df: DataFrame, keys: list[str]) -> DataFrame:
    """Versions that overlap without an identity: one ordered pass a key keeps the open chains."""

    def merged(g: pd.DataFrame) -> pd.DataFrame:
        chains: list[list] = []
        for b, e in sorted(zip(g[B], g[E], strict=True)):
            meeting = next((c for c in chains if c[1] == b), None)
            if meeting is None:
                chains.append([b, e])
            else:
                meeting[1] = e
        return pd.DataFrame([[*(g[k].iloc[0] for k in keys), *c] for c in chains], columns=[*keys, B, E])

    return df.select(*keys, B, E).groupBy(*keys).applyInPandas(merged, df.select(*keys, B, E).schema)


def pandas_coalesce(df: DataFrame, keys: list[str]) -> DataFrame:
    """Value coalescing outside the engine, key by key, for comparison."""

    def merged(g: pd.DataFrame) -> pd.DataFrame:
        out: list[list] = []
        for b, e in sorted(zip(g[B], g[E], strict=True)):
            if out and b <= out[-1][1]:
                out[-1][1] = max(out[-1][1], e)
            else:
                out.append([b, e])
        return pd.DataFrame([[*(g[k].iloc[0] for k in keys), *c] for c in out], columns=[*keys, B, E])

    return df.select(*keys, B, E).groupBy(*keys).applyInPandas(merged, df.select(*keys, B, E).schema)


def is_coalesced(df: DataFrame, keys: list[str]) -> DataFrame:
    """One row: rows, and how many touch or overlap the row before them of the same value."""
    w = Window.partitionBy(*keys).orderBy(B, E)
    reach = F.max(E).over(w.rowsBetween(Window.unboundedPreceding, -1))
    return df.select(F.when(reach >= F.col(B), 1).otherwise(0).alias("x")).agg(F.count("*").alias("n_rows"), F.coalesce(F.sum("x"), F.lit(0)).alias("n_touching"))


def coalesce_timeline(df: DataFrame, value: str) -> DataFrame:
    """Disjoint rows of one time line, as a history is: equal neighbours merge, without a task that
    sees all rows. Runs are found inside a minute; the first and the last of each go on to the
    seams within spans of 31 days, and theirs to the seams along the line. The rows are written once,
    as each level reads them."""
    out, left = None, settled(df.select(B, E, value))
    for level in ("minute", "span"):
        numbered = left.withColumn("minute", minute_of(B))
        left = _runs(numbered if level == "minute" else numbered.withColumn("minute", span_of("minute")), value, ["minute"])
        edge = Window.partitionBy("minute")
        left = left.withColumn("inner", (F.col("run") > F.min("run").over(edge)) & (F.col("run") < F.max("run").over(edge)))
        inner = left.where("inner").select(B, E, value)
        out = inner if out is None else out.unionByName(inner)
        left = left.where(~F.col("inner")).select(B, E, value)
    return out.unionByName(_runs(left, value, []).select(B, E, value))


def _runs(df: DataFrame, value: str, keys: list[str]) -> DataFrame:
    """Equal neighbours that meet, as one row with its number; each key on its own."""
    w = Window.partitionBy(*keys).orderBy(B)
    fresh = F.when((F.lag(E).over(w) == F.col(B)) & F.lag(value).over(w).eqNullSafe(F.col(value)), 0).otherwise(1)
    numbered = df.withColumn("fresh", fresh).withColumn("run", F.sum("fresh").over(w))
    return numbered.groupBy(*keys, "run", value).agg(F.min(B).alias(B), F.max(E).alias(E))


def coalesce_sequences(df: DataFrame, keys: list[str], order: list[str], value: str) -> DataFrame:
    """Whole answers: the items of each constant period as one ordered sequence -> keys, items, period.
    Neighbours with equal sequences merge. The items of a key in one period must fit in a row."""
    by = F.array_sort(F.collect_list(F.struct(*order, F.col(value).alias("_v"))))
    whole = df.groupBy(*keys, B, E).agg(F.transform(by, lambda x: x["_v"]).alias("items"))
    return coalesce_values(whole, [*keys, "items"]) if keys else coalesce_timeline(whole, "items")
