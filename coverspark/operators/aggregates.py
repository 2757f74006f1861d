"""Aggregation operators over any frame."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def grouping_sets(df: DataFrame, sets: Sequence[Sequence[str]], aggs: Sequence[Column]) -> DataFrame:
    """Aggregates for several groupings in one pass, with grouping_id as gid."""
    cols = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in cols]).agg(*aggs, F.grouping_id().cast("long").alias("gid"))


def salted_counts(df: DataFrame, keys: Sequence[str], salts: int = 16) -> DataFrame:
    """Counts in two steps, for keys whose partial aggregates would still be many per task."""
    part = df.groupBy(*keys, F.pmod(F.spark_partition_id(), F.lit(salts)).alias("__salt")).agg(F.count("*").alias("n"))
    return part.groupBy(*keys).agg(F.sum("n").alias("n"))


def distinct_counts(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    return df.agg(*[F.countDistinct(c).alias(c) for c in cols])


def sketch_counts(df: DataFrame, key: str, value: str) -> DataFrame:
    """Distinct values per key by a mergeable sketch."""
    return df.groupBy(key).agg(F.hll_sketch_estimate(F.hll_sketch_agg(value)).alias("estimate"))
