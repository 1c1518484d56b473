"""Aggregates of valid rows at every instant.

Sums and counts are swept: +v where a row begins, -v where it ends, and a running sum. That is
linear in the rows, whatever the number of periods they span. Minimum, maximum and collections
cannot be undone and are taken over the pieces between a key's own points.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E
from strata_time.operators.coalesce import coalesce_timeline, coalesce_values
from strata_time.operators.points import keyed_sweep, prefix_sums


def deltas(df: DataFrame, keys: list[str], columns: dict) -> DataFrame:
    """Rows -> keys, t and signed columns at both ends."""
    at = lambda c, sign: df.select(*keys, F.col(c).alias("t"), *[(sign * v).alias(k) for k, v in columns.items()])
    return at(B, 1).unionByName(at(E, -1))


def sweep_aggregate(df: DataFrame, keys: list[str], value: str | None = None) -> DataFrame:
    """keys, vt_begin, vt_end, n and s: count and sum of valid rows, where there are any."""
    columns = {"n": F.lit(1)} | ({"s": F.col(value)} if value else {})
    d = deltas(df, keys, columns)
    names = list(columns)
    if keys:
        return keyed_sweep(d, keys, names).where("n > 0")
    return prefix_sums(d.groupBy("t").agg(*[F.sum(c).alias(c) for c in names]), names).where("n > 0")


def pieces(df: DataFrame, keys: list[str]) -> DataFrame:
    """Rows cut at the points of their key: p_b, p_e."""
    points = df.select(*keys, F.explode(F.array(B, E)).alias("p_b")).distinct()
    cut = points.withColumn("p_e", F.lead("p_b").over(Window.partitionBy(*keys).orderBy("p_b"))).where(F.col("p_e").isNotNull())
    return df.join(cut, keys).where((F.col(B) <= F.col("p_b")) & (F.col(E) >= F.col("p_e")))


def piece_aggregate(df: DataFrame, keys: list[str], *aggregates) -> DataFrame:
    out = pieces(df, keys).groupBy(*keys, "p_b", "p_e").agg(*aggregates)
    return out.withColumnRenamed("p_b", B).withColumnRenamed("p_e", E)


def count_distinct_sweep(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Distinct valid values: rows of one value are merged first, then counted."""
    return sweep_aggregate(coalesce_values(df, [*keys, value]), keys)


def avg_of_counts(members: DataFrame, parts: DataFrame, key: str) -> DataFrame:
    """Average number of parts of a valid member, over time -> vt_begin, vt_end, parts, members, val.

    members and parts (key, period). A member counts once however many versions say so.
    """
    valid = coalesce_values(members, [key])
    p = parts.select(key, F.col(B).alias("pb"), F.col(E).alias("pe"))
    open_ = valid.join(p, key).where((F.col(B) < F.col("pe")) & (F.col("pb") < F.col(E))).select(F.greatest(B, "pb").alias(B), F.least(E, "pe").alias(E))
    zero, one = F.lit(0), F.lit(1)
    d = deltas(open_, [], {"parts": one, "members": zero}).unionByName(deltas(valid, [], {"parts": zero, "members": one}))
    line = prefix_sums(d.groupBy("t").agg(F.sum("parts").alias("parts"), F.sum("members").alias("members")), ["parts", "members"])
    return line.where("members > 0").withColumn("val", F.col("parts") / F.col("members"))


def history(df: DataFrame, value: str = "val") -> DataFrame:
    return coalesce_timeline(df.select(B, E, value), value)


def grouping_sweep(df: DataFrame, sets: list[list[str]], value: str) -> DataFrame:
    """Count and sum of valid rows for several groupings at once; columns left out are null."""
    columns = list(dict.fromkeys(c for s in sets for c in s))
    d = deltas(df, columns, {"n": F.lit(1), "s": F.col(value)})
    parts = []
    for i, s in enumerate(sets):
        parts.append(d.select(F.lit(i).alias("set_no"), *[F.col(c) if c in s else F.lit(None).cast(dict(d.dtypes)[c]).alias(c) for c in columns], "t", "n", "s"))
    return keyed_sweep(reduce(DataFrame.unionByName, parts), ["set_no", *columns], ["n", "s"]).where("n > 0")


def duration_weighted_avg(df: DataFrame, keys: list[str], value: str) -> DataFrame:
    days = F.expr(f"timestampdiff(SECOND, {B}, {E})") / 86400.0
    return df.groupBy(*keys).agg(F.sum(F.col(value) * days).alias("weighted"), F.sum(days).alias("days")).withColumn("avg_over_time", F.col("weighted") / F.col("days"))
