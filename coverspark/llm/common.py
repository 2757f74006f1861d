"""Tables, row keys and held-out splits."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..storage import few_broadcasts, shared_dir, shared_path, trimmed, written  # noqa: F401
from .textkernels import release


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    few_broadcasts(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_batches(spark: SparkSession, rows: int = 2000) -> None:
    """Bounds the texts that a Python worker holds at a time.  The setting is of
    the session and read when a query runs."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def remove(df: DataFrame) -> None:
    """Deletes a table made by :func:`written`; no later plan may read it."""
    spark = df.sparkSession
    for path in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def tidied(spark: SparkSession) -> None:
    """Lets the driver's collectors run: generated classes, broadcast blocks and
    shuffle files of plans that are done are only freed after that.  What the
    allocators then hold back goes to the system, which no collector sees to."""
    release(2)
    spark._jvm.System.gc()
    trimmed(spark)


def held_out(id_col: str) -> Column:
    """True for the third of the documents that no model may learn from."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def row_keys(id_col: str, text_col: str) -> tuple[Column, Column]:
    """128 bits that name a row by its id and its text."""
    i, t = F.col(id_col), F.coalesce(F.col(text_col), F.lit(""))
    return F.xxhash64(i, t), F.xxhash64(F.lit(7), t, i)


def rows_of(docs: DataFrame, keys: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """One row of ``docs`` for each of the :func:`row_keys` in ``keys`` (k1, k2)."""
    k1, k2 = row_keys(id_col, text_col)
    old = docs.columns
    n1, n2, rn = (_fresh(old, x) for x in ("key1", "key2", "turn"))
    kept = docs.withColumns({n1: k1, n2: k2}).join(keys.toDF(n1, n2), [n1, n2], "left_semi")
    once = kept.withColumn(rn, F.row_number().over(Window.partitionBy(n1, n2).orderBy(n1)))
    return once.filter(F.col(rn) == 1).select(*[F.col(f"`{c}`") for c in old])


def _fresh(columns: list[str], name: str) -> str:
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def hash_share(col: Column, seed: int = 17) -> Column:
    """A number in [0, 1) that depends on the value alone."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), col), 11) / F.lit(float(1 << 53))
