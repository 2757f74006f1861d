"""Join operators that Spark lacks or that need a plan of their own."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _micros(c: str) -> Column:
    """Microseconds since the epoch of a timestamp with or without a zone."""
    return F.unix_micros(F.col(c).cast("timestamp"))


def asof(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, values: Sequence[str], tolerance: str | None = None) -> DataFrame:
    """Each left row with ``values`` of the latest right row of the same key
    that is not later, within ``tolerance`` (an interval) if given.

    One union, one window per key: no row pairs are made.  Rows of equal time
    count as not later; among right rows of one time the largest values win.
    """
    keep = [c for c in left.columns]
    tag = F.struct(F.col(right_ts).alias("at"), *[F.col(v) for v in values])
    a = left.select(F.col(by).alias("__k"), F.col(left_ts).alias("__t"), F.lit(1).alias("__side"), F.struct(*keep).alias("__row"), F.lit(None).cast(right.select(tag).schema[0].dataType).alias("__hit"))
    b = right.select(F.col(by).alias("__k"), F.col(right_ts).alias("__t"), F.lit(0).alias("__side"), F.lit(None).cast(left.select(F.struct(*keep)).schema[0].dataType).alias("__row"), tag.alias("__hit"))
    w = Window.partitionBy("__k").orderBy("__t", "__side", "__hit").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b).withColumn("__last", F.last("__hit", ignorenulls=True).over(w)).filter("__side = 1")
    hit = F.col("__last")
    if tolerance:
        hit = F.when(F.col("__t") - F.expr(f"interval {tolerance}") <= F.col("__last.at"), hit)
    return both.select(*[F.col("__row").getField(c).alias(c) for c in keep], *[hit.getField(v).alias(v) for v in values])


def range_bucketed(left: DataFrame, right: DataFrame, value: str, lo: str, hi: str, width: float) -> DataFrame:
    """Rows of ``left`` whose ``value`` lies in [lo, hi) of a row of ``right``.

    Intervals are cut into bins of ``width``, which turns the range into an
    equality that shuffles; the exact condition filters within a bin.
    """
    a = left.withColumn("__bin", F.floor(F.col(value) / width))
    b = right.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return a.join(b, "__bin").filter((F.col(value) >= F.col(lo)) & (F.col(value) < F.col(hi))).drop("__bin")


def interval(left: DataFrame, right: DataFrame, on: str, left_ts: str, right_ts: str, lower: int, upper: int) -> DataFrame:
    """Pairs of one key whose times differ by ``lower`` to ``upper`` seconds.
    Keys are split by time bins of the interval's length, so a hot key is
    dealt over many tasks."""
    size = max(1, upper - lower)
    a = left.withColumn("__bin", F.floor((_micros(left_ts) / 1_000_000) / size))
    base = F.floor((_micros(right_ts) / 1_000_000 - F.lit(upper)) / size)
    top = F.floor((_micros(right_ts) / 1_000_000 - F.lit(lower)) / size)
    b = right.withColumn("__bin", F.explode(F.sequence(base, top)))
    d = _micros(right_ts) - _micros(left_ts)
    return a.join(b, [on, "__bin"]).filter((d >= lower * 1_000_000) & (d <= upper * 1_000_000)).drop("__bin")


def salted(left: DataFrame, right: DataFrame, key: str, salts: int = 16, how: str = "inner", share: int = 10_000) -> DataFrame:
    """An equi-join whose left rows of a hot key are spread over ``salts`` tasks;
    the right side's rows of such keys are repeated that often.

    Hot are keys with over 1/share of the left rows, which are fewer than
    ``share`` whatever the data, so they are broadcast; all other rows move once.
    """
    if how not in ("inner", "left"):
        raise ValueError("only inner and left joins can be salted on the left")
    many = left.groupBy(key).agg(F.count("*").alias("__n"))
    total = many.agg(F.coalesce(F.sum("__n"), F.lit(0))).first()[0]
    hot = F.broadcast(many.filter(F.col("__n") > total / share).select(key, F.lit(salts).alias("__salts")))
    own = F.pmod(F.xxhash64(*left.columns), F.coalesce("__salts", F.lit(1))).cast("int")
    a = left.join(hot, key, "left").withColumn("__salt", own).drop("__salts")
    b = right.join(hot, key, "left").withColumn("__salt", F.explode(F.sequence(F.lit(0), F.coalesce("__salts", F.lit(1)) - 1))).drop("__salts")
    return a.join(b.hint("merge"), [key, "__salt"], how).drop("__salt")  # a broadcast would need no salt


def anti_holes(domain: DataFrame, seen: DataFrame, key: str) -> DataFrame:
    """Values of a domain that never occur."""
    return domain.join(seen, key, "left_anti")


def broadcast_if_small(df: DataFrame, max_rows: int = 100_000) -> DataFrame:
    """A broadcast hint only behind a count."""
    return F.broadcast(df) if df.limit(max_rows + 1).count() <= max_rows else df


def join_counted(rows: DataFrame, table: DataFrame, keys: list[str], count: str, share: int = 10_000) -> DataFrame:
    """``rows`` joined with ``table``, which has one row a key and tells in
    ``count`` how many rows have it.

    Keys with over 1/share of all these rows, which are fewer than ``share``
    whatever the data, are broadcast, so a key that holds a third of all rows is
    never sent to one task; what is left is shuffled, and none of it is hot.
    ``table`` is read three times and should be a written one.
    """
    total = table.agg(F.coalesce(F.sum(count), F.lit(0))).first()[0]
    heavy = F.broadcast(table.filter(F.col(count) > total / share))
    light = table.filter(F.col(count) <= total / share)
    return rows.join(heavy, keys).unionByName(rows.join(heavy.select(*keys), keys, "left_anti").join(light, keys))


def without_counted(rows: DataFrame, table: DataFrame, keys: list[str], count: str, share: int = 10_000) -> DataFrame:
    """``rows`` whose key is not in ``table``, hot keys of which are broadcast as in :func:`join_counted`."""
    total = table.agg(F.coalesce(F.sum(count), F.lit(0))).first()[0]
    heavy = F.broadcast(table.filter(F.col(count) > total / share).select(*keys))
    return rows.join(heavy, keys, "left_anti").join(table.filter(F.col(count) <= total / share).select(*keys), keys, "left_anti")


def with_counted(rows: DataFrame, table: DataFrame, keys: list[str], count: str, share: int = 10_000) -> DataFrame:
    """``rows`` whose key is in ``table``, otherwise as :func:`without_counted`; ``rows`` are never broadcast."""
    total = table.agg(F.coalesce(F.sum(count), F.lit(0))).first()[0]
    heavy = F.broadcast(table.filter(F.col(count) > total / share).select(*keys))
    light = table.filter(F.col(count) <= total / share).select(*keys)
    return rows.join(heavy, keys, "left_semi").unionByName(rows.join(light, keys, "left_semi"))
