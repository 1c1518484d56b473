"""Writers for node tables and answers."""

from __future__ import annotations

from pyspark.sql import DataFrame

from strata_time.functions.periods import B


def write_nodes(df: DataFrame, table: str, buckets: int = 16) -> None:
    """Partitioned by name, bucketed by tree and sorted by begin: steps of one tree need no shuffle,
    and window filters skip row groups."""
    df.write.mode("overwrite").partitionBy("name").bucketBy(buckets, "tree_key").sortBy(B).saveAsTable(table)


def write_answer(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").parquet(path)
