"""Ordering operators."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def per_group(df: DataFrame, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows of each group, with their rank."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).filter(F.col("rank") <= k)


def top(df: DataFrame, order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows: each task keeps k, none are sorted as a whole."""
    return df.orderBy(*order).limit(k)


def sessions(df: DataFrame, key: str, ts: str, gap_seconds: int) -> DataFrame:
    """Adds the number of the session a row falls in."""
    w = Window.partitionBy(key).orderBy(ts)
    far = F.unix_micros(F.col(ts).cast("timestamp")) - F.unix_micros(F.lag(ts).over(w).cast("timestamp")) > gap_seconds * 1_000_000
    return df.withColumn("__new", F.when(F.coalesce(far, F.lit(True)), 1).otherwise(0)).withColumn("session", F.sum("__new").over(w)).drop("__new")
