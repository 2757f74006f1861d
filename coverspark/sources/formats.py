"""Tables in and out of every file format, with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load_table(spark: SparkSession, sf_dir: str, name: str, schema: StructType | None = None) -> DataFrame:
    reader = spark.read if schema is None else spark.read.schema(schema)
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> dict[str, DataFrame]:
    return {n: load_table(spark, sf_dir, n) for n in names or TABLES}


def save(df: DataFrame, path: str, kind: str = "parquet", partition_by: list[str] | None = None, sort_by: list[str] | None = None, **options) -> None:
    """Writes a directory; ``sort_by`` sorts within files so that their
    statistics skip, ``partition_by`` makes a directory per value."""
    if sort_by:
        df = df.sortWithinPartitions(*sort_by)
    w = df.write.mode("overwrite").options(**options)
    if partition_by:
        w = w.partitionBy(*partition_by)
    if kind == "csv":
        w = w.option("header", "true")
    w.format(kind).save(path)


def fetch(spark: SparkSession, path: str, kind: str, schema: StructType, **options) -> DataFrame:
    r = spark.read.schema(schema).options(**options)
    if kind == "csv":
        r = r.option("header", "true")
    return r.format(kind).load(path)


def fetch_jdbc(spark: SparkSession, url: str, table: str, partition_column: str | None = None, lower: int = 0, upper: int = 0, parts: int = 1, **options) -> DataFrame:
    """A table of any database with a JDBC driver, in parallel by ranges of a
    numeric column."""
    r = spark.read.format("jdbc").option("url", url).option("dbtable", table).options(**options)
    if partition_column:
        r = r.option("partitionColumn", partition_column).option("lowerBound", lower).option("upperBound", upper).option("numPartitions", parts)
    return r.load()


def save_table(df: DataFrame, table: str, kind: str = "parquet") -> None:
    """A catalog table in the warehouse."""
    df.write.mode("overwrite").format(kind).saveAsTable(table)


def save_bucketed(df: DataFrame, table: str, by: str, buckets: int, sort_by: str | None = None) -> None:
    """A catalog table bucketed by a key: joins on it need no shuffle."""
    w = df.write.mode("overwrite").bucketBy(buckets, by)
    (w.sortBy(sort_by) if sort_by else w).format("parquet").saveAsTable(table)


def round_trip(df: DataFrame, path: str, kind: str, **options) -> DataFrame:
    save(df, path, kind, **options)
    return fetch(df.sparkSession, path, kind, df.schema)
