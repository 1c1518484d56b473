"""Documents as XML with period markers: attribute versions and stamps as elements of their own.

A nested row is written with Spark's XML functions and read back into rows of a node table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strata_time.functions.periods import B, E

STAMP = f"STRUCT<{B}: STRING, {E}: STRING>"
ROW = f"key BIGINT, tier ARRAY<STRUCT<value: STRING, stamp: {STAMP}>>, incident ARRAY<STRUCT<key: BIGINT, stamp: {STAMP}>>"


def _stamp(x):
    return F.struct(F.date_format(x[B], "yyyy-MM-dd'T'HH:mm:ss").alias(B), F.date_format(x[E], "yyyy-MM-dd'T'HH:mm:ss").alias(E))


def to_markers(customers: DataFrame, tiers: DataFrame, incidents: DataFrame) -> DataFrame:
    """c_custkey, xml: one document a customer; a tier version is a marker element with its stamp."""
    t = tiers.groupBy("c_custkey").agg(F.array_sort(F.collect_list(F.struct(B, E, "tier"))).alias("t"))
    i = incidents.groupBy("c_custkey").agg(F.array_sort(F.collect_list(F.struct(B, E, "o_orderkey"))).alias("i"))
    row = F.struct(
        F.col("c_custkey").alias("key"),
        F.transform("t", lambda x: F.struct(x["tier"].alias("value"), _stamp(x).alias("stamp"))).alias("tier"),
        F.transform("i", lambda x: F.struct(x["o_orderkey"].alias("key"), _stamp(x).alias("stamp"))).alias("incident"),
    )
    return customers.select("c_custkey").join(t, "c_custkey", "left").join(i, "c_custkey", "left").select("c_custkey", F.to_xml(row, {"rowTag": "customer"}).alias("xml"))


def from_markers(documents: DataFrame) -> tuple[DataFrame, DataFrame]:
    """c_custkey, xml -> tier versions and incidents with their periods."""
    parsed = documents.select("c_custkey", F.from_xml("xml", ROW, {"rowTag": "customer"}).alias("x"))
    at = lambda c: (F.col(f"v.stamp.{B}").cast("timestamp_ntz").alias(B), F.col(f"v.stamp.{E}").cast("timestamp_ntz").alias(E))
    tiers = parsed.select("c_custkey", F.explode("x.tier").alias("v")).select("c_custkey", F.col("v.value").alias("tier"), *at("v"))
    incidents = parsed.select("c_custkey", F.explode("x.incident").alias("v")).select("c_custkey", F.col("v.key").alias("o_orderkey"), *at("v"))
    return tiers, incidents


def write_xml(df: DataFrame, path: str, row_tag: str = "row") -> None:
    df.write.format("xml").option("rowTag", row_tag).option("rootTag", f"{row_tag}s").mode("overwrite").save(path)


def read_xml(spark, path: str, row_tag: str, schema: str | None = None) -> DataFrame:
    reader = spark.read.format("xml").option("rowTag", row_tag)
    return (reader.schema(schema) if schema else reader).load(path)
