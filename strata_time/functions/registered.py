"""Functions for SQL text: period predicates, constant periods of one tree, union of periods."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """sqlfn_overlaps and sqlfn_intersect are inlined by the analyser; the table function makes one
    ordered pass over the points of each partition."""
    t = "TIMESTAMP_NTZ"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sqlfn_overlaps(b1 {t}, e1 {t}, b2 {t}, e2 {t}) RETURNS BOOLEAN RETURN b1 < e2 AND b2 < e1")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION sqlfn_intersect(b1 {t}, e1 {t}, b2 {t}, e2 {t}) RETURNS STRUCT<vt_begin: {t}, vt_end: {t}> RETURN named_struct('vt_begin', greatest(b1, b2), 'vt_end', least(e1, e2))")
    spark.udtf.register("udtf_constant_periods", F.udtf(ConstantPeriods, returnType="tree_key bigint, vt_begin timestamp_ntz, vt_end timestamp_ntz"))


class ConstantPeriods:
    """TABLE(t) PARTITION BY tree_key ORDER BY t -> neighbouring distinct points."""

    def __init__(self):
        self.last = None

    def eval(self, row: Row) -> Iterator[tuple]:
        if self.last is not None and row["t"] != self.last:
            yield row["tree_key"], self.last, row["t"]
        self.last = row["t"]


def udaf_covered_days():
    """Days that the union of a group's periods covers, as a grouped aggregate over two columns."""

    def covered(begin: pd.Series, end: pd.Series) -> float:
        total, reach = 0.0, None
        for b, e in sorted(zip(begin, end, strict=True)):
            total += max(0.0, (e - (b if reach is None else max(b, reach))).total_seconds())
            reach = e if reach is None else max(reach, e)
        return total / 86400

    return F.pandas_udf(covered, "double")
