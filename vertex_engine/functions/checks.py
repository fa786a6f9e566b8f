"""Answers held against each other."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def compare(a: DataFrame, b: DataFrame, key: str, value: str, tolerance: float = 0.0) -> DataFrame:
    """One row: keys of either, keys that only one has, keys whose values differ by more than ``tolerance`` of the larger, and the largest such share. NULL equals NULL only."""
    both = a.select(F.col(key).alias("key"), F.col(value).cast("double").alias("x"), F.lit(True).alias("in_a")).join(b.select(F.col(key).alias("key"), F.col(value).cast("double").alias("y"), F.lit(True).alias("in_b")), "key", "full")
    x, y = F.col("x"), F.col("y")
    share = F.when(x.eqNullSafe(y), 0.0).when(x.isNull() | y.isNull(), float("inf")).otherwise(F.abs(x - y) / F.greatest(F.abs(x), F.abs(y)))
    alone = F.col("in_a").isNull() | F.col("in_b").isNull()
    rows = both.select(alone.alias("alone"), F.when(~alone, share).alias("share"))
    return rows.agg(F.count("*").alias("n"), F.count_if("alone").alias("missing"), F.count_if(F.col("share") > tolerance).alias("different"), F.max("share").alias("largest"))
