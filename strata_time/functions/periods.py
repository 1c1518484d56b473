"""Column functions over period columns ``vt_begin`` and ``vt_end``; all stay inside code generation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strata_time.model.period import Period, instant

B, E = "vt_begin", "vt_end"


def as_period(begin: str = B, end: str = E) -> Column:
    return F.struct(F.col(begin).alias(B), F.col(end).alias(E))


def contains_instant(t: Column, begin: str | Column = B, end: str | Column = E) -> Column:
    begin, end = (F.col(x) if isinstance(x, str) else x for x in (begin, end))
    return (begin <= t) & (end > t)


def overlaps(b1: Column, e1: Column, b2: Column, e2: Column) -> Column:
    return (b1 < e2) & (b2 < e1)


def duration_days(begin: str = B, end: str = E) -> Column:
    return F.expr(f"timestampdiff(DAY, {begin}, {end})")


def relations(b1: Column, e1: Column, b2: Column, e2: Column) -> dict[str, Column]:
    """The thirteen relations of two periods; exactly one holds."""
    return {
        "before": e1 < b2,
        "meets": e1 == b2,
        "overlaps": (b1 < b2) & (e1 > b2) & (e1 < e2),
        "starts": (b1 == b2) & (e1 < e2),
        "during": (b1 > b2) & (e1 < e2),
        "finishes": (b1 > b2) & (e1 == e2),
        "equals": (b1 == b2) & (e1 == e2),
        "after": b1 > e2,
        "met_by": b1 == e2,
        "overlapped_by": (b1 > b2) & (b1 < e2) & (e1 > e2),
        "started_by": (b1 == b2) & (e1 > e2),
        "contains": (b1 < b2) & (e1 > e2),
        "finished_by": (b1 < b2) & (e1 == e2),
    }


def timeslice(df: DataFrame, t: Column) -> DataFrame:
    return df.where(contains_instant(t))


def valid_during(df: DataFrame, w: Period) -> DataFrame:
    """Rows that overlap the window, untrimmed; both tests reach the scan."""
    return df.where((F.col(B) < instant(w.end)) & (F.col(E) > instant(w.begin)))


def clip_to_window(df: DataFrame, w: Period) -> DataFrame:
    return valid_during(df, w).withColumn(B, F.greatest(B, instant(w.begin))).withColumn(E, F.least(E, instant(w.end)))


def check_periods(df: DataFrame) -> DataFrame:
    """Rows whose period is empty, reversed or missing."""
    return df.where(F.col(B).isNull() | F.col(E).isNull() | (F.col(B) >= F.col(E)))
