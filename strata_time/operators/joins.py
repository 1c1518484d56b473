"""Joins of periods: rows meet where keys agree and periods overlap, and keep the common part.

Keys make these equi-joins with a residual test, so that they hash or sort-merge and adaptive
execution splits skewed keys. Joins without keys deal rows to time buckets first.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E
from strata_time.operators.coalesce import coalesce_values
from strata_time.operators.points import keyed_sweep


def _right(df: DataFrame, on: list[str]) -> DataFrame:
    return df.select(*on, *[F.col(c) for c in df.columns if c not in (*on, B, E)], F.col(B).alias("r_b"), F.col(E).alias("r_e"))


#: Rows of a side that a hint may send to every task; all pass through the driver.
MOST_BROADCAST = 1_000_000


def _fitting(r: DataFrame, hint: str | None) -> str | None:
    """A hint to broadcast goes to a hash join on shuffled keys where the side is too long to be sent whole."""
    if hint != "broadcast" or r.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST:
        return hint
    return "shuffle_hash"


def seq_join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner", hint: str | None = None) -> DataFrame:
    """inner, left, full, semi or anti at every instant."""
    r = _right(right, on)
    if how in ("semi", "anti"):
        return seq_cover(left, right, on, how)
    hint = _fitting(r, hint)
    r = r.hint(hint) if hint else r
    met = left.join(r, on).where((F.col(B) < F.col("r_e")) & (F.col("r_b") < F.col(E)))
    inner = met.withColumn("n_b", F.greatest(B, "r_b")).withColumn(E, F.least(E, "r_e")).withColumn(B, F.col("n_b")).drop("n_b", "r_b", "r_e")
    if how == "inner":
        return inner
    out = inner.unionByName(seq_cover(left, right, on, "anti"), allowMissingColumns=True)
    if how == "full":
        out = out.unionByName(seq_cover(right, left, on, "anti"), allowMissingColumns=True)
    return out


def seq_cover(left: DataFrame, right: DataFrame, on: list[str], how: str) -> DataFrame:
    """The parts of left rows that some right row covers (semi) or none does (anti)."""
    cover = coalesce_values(right, on)
    if how == "semi":
        return seq_join(left, cover, on)
    gaps = F.col("g_b")
    w = Window.partitionBy(*on).orderBy(B)
    low, high = F.lit("0001-01-01").cast("timestamp_ntz"), F.lit("9999-12-31").cast("timestamp_ntz")
    before = cover.select(*on, F.coalesce(F.lag(E).over(w), low).alias("g_b"), F.col(B).alias("g_e"))
    after = cover.groupBy(*on).agg(F.max(E).alias("g_b")).withColumn("g_e", high)
    holes = before.unionByName(after).where(gaps < F.col("g_e"))
    met = left.join(holes, on, "left")
    kept = met.where(gaps.isNull() | ((F.col(B) < F.col("g_e")) & (gaps < F.col(E))))
    return kept.withColumn(B, F.greatest(B, "g_b")).withColumn(E, F.least(E, "g_e")).drop("g_b", "g_e")


def interval_join(left: DataFrame, right: DataFrame, unit: str = "month") -> DataFrame:
    """Overlap alone: rows are dealt to the buckets they touch; a pair counts in the first common one."""
    deal = lambda df, b, e: df.withColumn("bucket", F.explode(F.sequence(F.date_trunc(unit, b).cast("timestamp_ntz"), F.date_trunc(unit, F.col(e) - F.expr("interval 1 microsecond")).cast("timestamp_ntz"), F.expr(f"interval 1 {unit}"))))
    r = right.withColumnRenamed(B, "r_b").withColumnRenamed(E, "r_e")
    pairs = deal(left, B, E).join(deal(r, "r_b", "r_e"), "bucket")
    first = F.date_trunc(unit, F.greatest(B, "r_b")).cast("timestamp_ntz") == F.col("bucket")
    met = pairs.where((F.col(B) < F.col("r_e")) & (F.col("r_b") < F.col(E)) & first)
    return met.withColumn("n_b", F.greatest(B, "r_b")).withColumn(E, F.least(E, "r_e")).withColumn(B, F.col("n_b")).drop("n_b", "r_b", "r_e", "bucket")


def point_join(points: DataFrame, t: str, periods: DataFrame, on: list[str]) -> DataFrame:
    return points.join(_right(periods, on), on).where((F.col("r_b") <= F.col(t)) & (F.col("r_e") > F.col(t))).drop("r_b", "r_e")


def asof_join(left: DataFrame, right: DataFrame, on: list[str], t: str, at: str, values: list[str]) -> DataFrame:
    """The latest right row at or before each left row: one union and one window, no pairs."""
    names = [c for c in left.columns if c not in on]
    l_ = left.select(*on, F.col(t).alias("_t"), F.lit(1).alias("_side"), F.struct(*names).alias("_row"), *[F.lit(None).cast(dict(right.dtypes)[v]).alias(v) for v in values])
    r_ = right.select(*on, F.col(at).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(l_.schema["_row"].dataType).alias("_row"), *values)
    w = Window.partitionBy(*on).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = l_.unionByName(r_).select(*on, "_side", "_row", *[F.last(v, ignorenulls=True).over(w).alias(v) for v in values])
    return both.where("_side = 1").select(*on, "_row.*", *values)


def seq_setop(left: DataFrame, right: DataFrame, keys: list[str], kind: str) -> DataFrame:
    """union, intersect or except of values at every instant."""
    a, b = coalesce_values(left, keys), coalesce_values(right, keys)
    d = lambda df, at, x, y: df.select(*keys, F.col(at).alias("t"), F.lit(x).alias("x"), F.lit(y).alias("y"))
    marks = d(a, B, 1, 0).unionByName(d(a, E, -1, 0)).unionByName(d(b, B, 0, 1)).unionByName(d(b, E, 0, -1))
    test = {"union": "x + y > 0", "intersect": "x > 0 and y > 0", "except": "x > 0 and y = 0"}[kind]
    return coalesce_values(keyed_sweep(marks, keys, ["x", "y"]).where(test), keys)


def complement(df: DataFrame, keys: list[str]) -> DataFrame:
    """Gaps between the periods of a key."""
    c = coalesce_values(df, keys)
    w = Window.partitionBy(*keys).orderBy(B)
    return c.select(*keys, F.col(E).alias(B), F.lead(B).over(w).alias(E)).where(F.col(E).isNotNull())
