"""User-defined functions, only where no built-in function exists."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


@F.udtf(returnType="parent string")
class LatticeParents:
    """Patterns spelled with '|' between slots and X for unbound."""

    def eval(self, pattern: str):
        s = pattern.split("|")
        for i, x in enumerate(s):
            if x != "X":
                yield ("|".join([*s[:i], "X", *s[i + 1 :]]),)


@F.udtf(returnType="child string")
class LatticeChildren:
    """Children over integer domains whose sizes are given like '7|2'."""

    def eval(self, pattern: str, sizes: str):
        s = pattern.split("|")
        for i, (x, c) in enumerate(zip(s, sizes.split("|"))):
            if x == "X":
                for v in range(int(c)):
                    yield ("|".join([*s[:i], str(v), *s[i + 1 :]]),)


@F.udtf(returnType="ancestor string, layer int")
class LatticeAncestors:
    def eval(self, pattern: str):
        s = pattern.split("|")
        bound = [i for i, x in enumerate(s) if x != "X"]
        for m in range(2 ** len(bound)):
            on = {i for k, i in enumerate(bound) if m >> k & 1}
            yield "|".join(x if i in on else "X" for i, x in enumerate(s)), len(on)


def register(spark: SparkSession, views: dict[str, DataFrame] | None = None) -> None:
    """Installs the functions for SQL and names frames as temp views."""
    spark.udtf.register("lattice_parents", LatticeParents)
    spark.udtf.register("lattice_children", LatticeChildren)
    spark.udtf.register("lattice_ancestors", LatticeAncestors)
    for name, df in (views or {}).items():
        df.createOrReplaceTempView(name)


@F.pandas_udf("long")
def popcount(bits: pd.Series) -> pd.Series:
    """Set bits of binary blocks."""
    return bits.map(lambda b: int(np.bitwise_count(np.frombuffer(b, np.uint8)).sum()))


def and_blocks(index: DataFrame, arrays: int) -> DataFrame:
    """AND of bit blocks by bucket in NumPy, the alternative to the built-in
    aggregate: (bucket, n) of the buckets where all ``arrays`` are present."""

    def one(key: tuple, df: pd.DataFrame) -> pd.DataFrame:
        if len(df) < arrays:
            return pd.DataFrame({"bucket": [], "n": []}).astype({"bucket": "int64", "n": "int64"})
        out = np.bitwise_and.reduce(np.stack([np.frombuffer(b, np.uint64) for b in df["bits"]]))
        return pd.DataFrame({"bucket": [key[0]], "n": [int(np.bitwise_count(out).sum())]})

    return index.groupBy("bucket").applyInPandas(one, "bucket long, n long")


def pattern_match(df: DataFrame, cols: list[str], pattern: list[str]) -> DataFrame:
    """Rows that satisfy a pattern, by plain column conditions that push down."""
    for c, v in zip(cols, pattern):
        if v != "X":
            df = df.filter(F.col(c).cast("string") == v)
    return df


def batch_stats(df: DataFrame, col: str) -> DataFrame:
    """Rows and sum per Arrow batch stream, added up: mapInPandas form."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        n, s = 0, 0.0
        for b in batches:
            n, s = n + len(b), s + float(b[col].sum())
        yield pd.DataFrame({"n": [n], "s": [s]})

    return df.select(col).mapInPandas(run, "n long, s double").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
