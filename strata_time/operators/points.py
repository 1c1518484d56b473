"""Change points, constant periods, and the slicing of rows by them.

No step sorts all points in one task. Points are numbered by minute: a count a minute and a row
number inside it give the ordinal, and the first point of the next minute closes the last period of
each. Minutes are summed up within spans of 31 days, and spans along the line. The tasks are bounded
whatever the grain of the data: a minute holds at most 60,000,000 different instants, a span 44,640
minutes, a century 1,179 spans. A row's endpoints are points themselves, so that two equi-joins give
its range of ordinals, and one ``explode`` its slices: no range join.
"""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E, clip_to_window
from strata_time.model.period import BOT, EOT, Period, instant


def settled(df: DataFrame) -> DataFrame:
    """A table that several later steps read, written once to the session's checkpoint folder.

    A local session without such a folder gets one of its own; on a cluster it must be set.
    """
    context = df.sparkSession.sparkContext
    if not context.getCheckpointDir():
        shared = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if not shared and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(shared or tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint(eager=True)


def endpoints(df: DataFrame) -> DataFrame:
    """Distinct begins and ends, without the ends of the time line."""
    both = df.select(F.explode(F.array(B, E)).alias("t"))
    return both.where((F.col("t") > instant(BOT)) & (F.col("t") < instant(EOT))).distinct()


def hull(dfs: list[DataFrame]) -> DataFrame:
    """One row: first begin and last end over all tables."""
    spans = [endpoint_range(d) for d in dfs]
    out = spans[0]
    for s in spans[1:]:
        out = out.unionByName(s)
    return out.agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))


def endpoint_range(df: DataFrame) -> DataFrame:
    b = F.when(F.col(B) > instant(BOT), F.col(B))
    e = F.when(F.col(E) < instant(EOT), F.col(E))
    return df.agg(F.least(F.min(b), F.min(e)).alias("lo"), F.greatest(F.max(b), F.max(e)).alias("hi"))


SPAN = 31 * 24 * 60  # minutes


def minute_of(column: str) -> Column:
    """Minutes since 1970, rounded down, whatever the time zone of the session."""
    day = F.datediff(F.col(column).cast("date"), F.lit("1970-01-01").cast("date")).cast("long")
    return day * 1440 + F.hour(column) * 60 + F.minute(column)


def span_of(minute: str) -> Column:
    return F.floor(F.col(minute) / SPAN)


def _carried(per: DataFrame, sums: list[str]) -> DataFrame:
    """One row a minute (bucket, t0, sums) -> bucket, the first instant after it, and what all before it add up to."""
    per = per.withColumn("span", span_of("bucket"))
    line, inside = Window.orderBy("span"), Window.partitionBy("span").orderBy("bucket")
    whole = per.groupBy("span").agg(F.min("t0").alias("t0"), *[F.sum(c).alias(c) for c in sums])
    before = whole.select("span", F.lead("t0").over(line).alias("after"), *[(F.sum(c).over(line) - F.col(c)).alias("all_" + c) for c in sums])
    rows = per.join(F.broadcast(before), "span")  # one row a span
    return rows.select("bucket", F.coalesce(F.lead("t0").over(inside), "after").alias("next"), *[(F.col("all_" + c) + F.sum(c).over(inside) - F.col(c)).alias("_" + c) for c in sums])


def periods_between(points: DataFrame) -> DataFrame:
    """Distinct points (t) -> cp_id, vt_begin, vt_end of neighbouring ones, in time order."""
    bucket = settled(points).withColumn("bucket", minute_of("t"))
    per = bucket.groupBy("bucket").agg(F.count("*").alias("n"), F.min("t").alias("t0"))
    inside = Window.partitionBy("bucket").orderBy("t")
    rows = bucket.join(_carried(per, ["n"]), "bucket").select(
        (F.col("_n") + F.row_number().over(inside) - 1).alias("cp_id"), F.col("t").alias(B), F.coalesce(F.lead("t").over(inside), "next").alias(E)
    )
    return rows.where(F.col(E).isNotNull())


def fragment(dfs: list[DataFrame], window: Period | None, edges: str = "clip") -> DataFrame:
    """Constant periods of all given rows. With edges 'clip' the ends of the domain are points too."""
    points = None
    for d in dfs:
        p = endpoints(d if window is None else clip_to_window(d, window))
        points = p if points is None else points.unionByName(p)
    if window is not None and edges == "clip":
        ends = dfs[0].sparkSession.range(1).select(F.explode(F.array(instant(window.begin), instant(window.end))).alias("t"))
        points = points.unionByName(ends)
    return periods_between(points.distinct())


def with_domain_ends(points: DataFrame, domain: DataFrame) -> DataFrame:
    return points.unionByName(domain.select(F.explode(F.array("lo", "hi")).alias("t"))).distinct()


def ordinals(df: DataFrame, cp: DataFrame) -> DataFrame:
    """Rows whose endpoints are points (or lie at an end of the time line) with their first and last cp_id: ob, oe."""
    lo = cp.agg(F.min(B).alias("lo"), F.max(E).alias("hi"))
    cut = df.join(F.broadcast(lo))  # one row
    cut = cut.withColumn(B, F.greatest(B, "lo")).withColumn(E, F.least(E, "hi")).where(F.col(B) < F.col(E))
    first = cut.join(cp.select(F.col(B), F.col("cp_id").alias("ob")), B)
    return first.join(cp.select(F.col(E), F.col("cp_id").alias("oe")), E).drop("lo", "hi")


def stamped_runs(df: DataFrame, cp: DataFrame) -> DataFrame:
    """Runs of constant periods (first number, number after the last) with the period that they make up."""
    first = df.withColumnRenamed(B, "ob").withColumn("oe", F.col(E) - 1).drop(E).join(cp.select(F.col("cp_id").alias("ob"), B), "ob")
    return first.join(cp.select(F.col("cp_id").alias("oe"), E), "oe").drop("ob", "oe")


def slice_rows(df: DataFrame, cp: DataFrame) -> DataFrame:
    """One row a constant period in which a row is valid, with its cp_id."""
    return ordinals(df, cp).withColumn("cp_id", F.explode(F.sequence("ob", "oe"))).drop(B, E, "ob", "oe")


def periods_per_tree(dfs: list[DataFrame]) -> DataFrame:
    """Constant periods of every tree on its own (rows with tree_key) -> tree_key, cp_id, vt_begin, vt_end.

    A tree of n points has n - 1 periods, and no period is cut by the points of another tree.
    """
    points = None
    for d in dfs:
        p = d.select("tree_key", F.explode(F.array(B, E)).alias("t")).where((F.col("t") > instant(BOT)) & (F.col("t") < instant(EOT)))
        points = p if points is None else points.unionByName(p)
    w = Window.partitionBy("tree_key").orderBy("t")
    rows = points.distinct().select("tree_key", (F.row_number().over(w) - 1).cast("long").alias("cp_id"), F.col("t").alias(B), F.lead("t").over(w).alias(E))
    return rows.where(F.col(E).isNotNull())


def slice_per_tree(df: DataFrame, cp: DataFrame) -> DataFrame:
    """Rows whose endpoints are points of their tree -> one row a period of the tree, with its period."""
    first = df.join(cp.select("tree_key", F.col(B), F.col("cp_id").alias("ob")), ["tree_key", B])
    last = first.join(cp.select("tree_key", F.col(E), F.col("cp_id").alias("oe")), ["tree_key", E])
    return last.withColumn("cp_id", F.explode(F.sequence("ob", "oe"))).drop(B, E, "ob", "oe").join(cp, ["tree_key", "cp_id"])


def block_of(column: str) -> Column:
    """Blocks of 1,024 numbers, for points that are numbers of constant periods."""
    return F.floor(F.col(column) / 1024)


def prefix_sums(deltas: DataFrame, columns: list[str], bucket_of: Callable[[str], Column] = minute_of) -> DataFrame:
    """Deltas (t, columns...), one row a point -> vt_begin, vt_end and running sums, by buckets."""
    bucket = settled(deltas).withColumn("bucket", bucket_of("t"))
    per = bucket.groupBy("bucket").agg(F.min("t").alias("t0"), *[F.sum(c).alias(c) for c in columns])
    inside = Window.partitionBy("bucket").orderBy("t")
    out = bucket.join(_carried(per, columns), "bucket").select(
        F.col("t").alias(B), F.coalesce(F.lead("t").over(inside), "next").alias(E), *[(F.col("_" + c) + F.sum(c).over(inside)).alias(c) for c in columns]
    )
    return out.where(F.col(E).isNotNull())


def keyed_sweep(deltas: DataFrame, keys: list[str], columns: list[str]) -> DataFrame:
    """As prefix_sums for each key on its own; deltas may repeat a point."""
    once = deltas.groupBy(*keys, "t").agg(*[F.sum(c).alias(c) for c in columns])
    w = Window.partitionBy(*keys).orderBy("t")
    out = once.select(*keys, F.col("t").alias(B), F.lead("t").over(w).alias(E), *[F.sum(c).over(w).alias(c) for c in columns])
    return out.where(F.col(E).isNotNull())
