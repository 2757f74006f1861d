"""Continuous columns to categories, as column expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def bucketize(col: Column | str, width: float, lo: float = 0.0) -> Column:
    """Fixed-width buckets, numbered from the one that starts at ``lo``."""
    c = F.col(col) if isinstance(col, str) else col
    return F.floor((c - F.lit(lo)) / F.lit(width)).cast("int")


def bucketize_splits(col: Column | str, splits: Sequence[float]) -> Column:
    """Bucket k holds values from ``splits[k-1]`` on and below ``splits[k]``; null stays null."""
    c = F.col(col) if isinstance(col, str) else col
    out = F.lit(len(splits))
    for k, s in reversed(list(enumerate(sorted(splits)))):
        out = F.when(c < F.lit(s), k).otherwise(out)
    return F.when(c.isNotNull(), out).cast("int")


def quantile_splits(df: DataFrame, col: str, buckets: int, accuracy: int = 10_000) -> list[float]:
    """Splits that put about equally many rows in each bucket; one sketch pass."""
    cuts = df.agg(F.percentile_approx(col, [k / buckets for k in range(1, buckets)], accuracy)).first()[0]
    return sorted(set(cuts or []))


def bucketize_quantiles(df: DataFrame, col: str, buckets: int) -> Column:
    return bucketize_splits(col, quantile_splits(df, col, buckets))
