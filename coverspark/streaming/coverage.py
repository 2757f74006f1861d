"""Coverage over streams: leaf counts, windows, samples and index upkeep."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..plans.joins import Dictionary
from ..storage import shared_path


def stream_table(spark: SparkSession, folder: str, like: DataFrame, files_per_trigger: int = 4) -> DataFrame:
    """A folder of Parquet files as a stream with a declared schema; timestamps
    without a zone, which cannot be event times, become timestamps."""
    rows = spark.readStream.schema(like.schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return rows.withColumns({c: F.col(c).cast("timestamp") for c, kind in like.dtypes if kind == "timestamp_ntz"})


def drained(stream: DataFrame, mode: str, label: str) -> DataFrame:
    """Runs a stream over all that is available and returns what its last state
    or its appended rows are."""
    spark = stream.sparkSession
    out, state = shared_path(spark, label), shared_path(spark, f"{label}-state")
    if mode == "append":
        q = stream.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def put(df: DataFrame, epoch: int) -> None:
        df.withColumn("__epoch", F.lit(epoch)).write.mode("overwrite").parquet(f"{out}/e={epoch:09d}")

    q = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.parquet(out)
    last = rows.agg(F.max("__epoch")).first()[0]
    return rows.filter(F.col("__epoch") == last).drop("__epoch", "e")


def leaf_counts(stream: DataFrame, names: list[str]) -> DataFrame:
    """Running counts by value combination: state grows with combinations, not rows."""
    return stream.groupBy(*names).agg(F.count("*").alias("n"))


def windowed_coverage(stream: DataFrame, names: list[str], ts: str, window: str, slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    w = F.window(ts, window, slide) if slide else F.window(ts, window)
    got = stream.withWatermark(ts, watermark).groupBy(w.alias("w"), *names).agg(F.count("*").alias("n"))
    return got.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("stop"), *names, "n")


def session_coverage(stream: DataFrame, key: str, ts: str, gap: str, watermark: str = "1 hour") -> DataFrame:
    got = stream.withWatermark(ts, watermark).groupBy(F.session_window(ts, gap).alias("w"), key).agg(F.count("*").alias("n"))
    return got.select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("stop"), key, "n")


def deduplicated(stream: DataFrame, key: str, ts: str, watermark: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, watermark).dropDuplicatesWithinWatermark([key])


def interval_pairs(left: DataFrame, right: DataFrame, key: str, ts: str, within: str, watermark: str = "1 hour") -> DataFrame:
    """Pairs of one key whose right row follows the left within a time."""
    a = left.withWatermark(ts, watermark).select(F.col(key).alias("a_key"), F.col(ts).alias("a_ts"), F.col("event_id").alias("a_id"))
    b = right.withWatermark(ts, watermark).select(F.col(key).alias("b_key"), F.col(ts).alias("b_ts"), F.col("event_id").alias("b_id"))
    on = (F.col("a_key") == F.col("b_key")) & (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"interval {within}"))
    return a.join(b, on).select("a_id", "b_id")


SAMPLED = "stratum string, seen long, kind string, id long, w double"


class _Stratum(StatefulProcessor):
    """The one-pass stratified sampler: the first rows, a reservoir by hash
    rank, then a hash share.  State per stratum is bounded by the reservoir.

    Rows that are in for good ('passed') come out when they are met; the
    reservoir as it now stands comes out with each batch, under the number of
    rows seen, and replaces what came out before.
    """

    def __init__(self, first: int, reservoir: int, rate: float, ttl_ms: int | None):
        self.first, self.size, self.rate, self.ttl = first, reservoir, rate, ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.seen = handle.getValueState("seen", "n long", self.ttl)
        self.kept = handle.getListState("kept", "id long, h long", self.ttl)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n = self.seen.get()[0] if self.seen.exists() else 0
        passed, held = [], [tuple(r) for r in self.kept.get()] if self.kept.exists() else []
        limit = int(self.first + self.size / self.rate)
        for df in rows:
            for i, h in zip(df["id"].tolist(), df["h"].tolist()):
                n += 1
                if n <= self.first:
                    passed.append((i, 1.0))
                elif n <= limit:
                    held.append((i, h))
                elif h < self.rate * (1 << 31):
                    passed.append((i, 1 / self.rate))
            held = sorted(held, key=lambda x: (x[1], x[0]))[: self.size]
        self.seen.update((n,))
        if held:
            self.kept.put(held)
        weight = max(1.0, (min(n, limit) - self.first) / self.size)
        out = [("passed", i, w) for i, w in passed] + [("reservoir", i, weight) for i, _ in held]
        yield pd.DataFrame([(key[0], n, *r) for r in out], columns=["stratum", "seen", "kind", "id", "w"])

    def close(self) -> None:
        pass


def distinct_sample_stream(stream: DataFrame, stratum: str, row_id: str, first: int = 15, reservoir: int = 15, rate: float = 0.1, ttl_ms: int | None = None) -> DataFrame:
    """The rows that :class:`_Stratum` lets out of a stream in one pass, in the
    columns of ``SAMPLED``; :func:`settled_sample` makes a weighted sample of them.
    Needs the RocksDB state store (:func:`sampled`)."""
    rows = stream.select(F.col(stratum).cast("string").alias("stratum"), F.col(row_id).cast("long").alias("id"), F.pmod(F.xxhash64(F.lit(9), F.col(row_id)), F.lit(1 << 31)).alias("h"))
    return rows.groupBy("stratum").transformWithStateInPandas(_Stratum(first, reservoir, rate, ttl_ms), SAMPLED, "Update", "None")


def settled_sample(out: DataFrame) -> DataFrame:
    """(stratum, seen, id, w): the weighted sample that a stream's output so far
    amounts to: all rows that passed, and each stratum's last reservoir."""
    last = out.groupBy("stratum").agg(F.max("seen").alias("last"))
    rows = out.join(last, "stratum").filter((F.col("kind") == "passed") | (F.col("seen") == F.col("last")))
    return rows.select("stratum", F.col("last").alias("seen"), "id", "w")


def sampled(stream: DataFrame, label: str = "sample") -> DataFrame:
    """Runs the sampler's stream over all that is available, each batch written
    to its own folder (a batch done twice replaces itself), and settles it."""
    spark = stream.sparkSession
    store = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(store)
    spark.conf.set(store, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    out, state = shared_path(spark, label), shared_path(spark, f"{label}-state")
    try:
        q = stream.writeStream.outputMode("update").foreachBatch(lambda df, epoch: df.write.mode("overwrite").parquet(f"{out}/e={epoch:09d}")).option("checkpointLocation", state).trigger(availableNow=True).start()
        q.awaitTermination()
    finally:
        spark.conf.set(store, before)
    return settled_sample(spark.read.schema(SAMPLED).parquet(f"{out}/*"))


def indexed(stream: DataFrame, words: Dictionary, label: str = "stream-index") -> DataFrame:
    """(attr, code, bucket, bits): a bit-array index grown batch by batch.

    A batch's rows get the identifiers after those of the batches before it
    and only its own blocks are written, so the cost of a batch is that of its
    rows.  The open block at the seam stands in two parts, joined when read.
    A batch done twice writes the same folder again.
    """
    from ..plans.index import assign_rids, one_hot, value_rows

    spark = stream.sparkSession
    out, state = shared_path(spark, label), shared_path(spark, f"{label}-state")
    parts, sizes = "attr string, code int, bucket long, bits binary", "epoch long, rows long"

    def put(df: DataFrame, epoch: int) -> None:
        s = df.sparkSession
        rows = assign_rids(df.select(*words.names), words.names)
        s.createDataFrame([(epoch, rows.count())], sizes).coalesce(1).write.mode("overwrite").parquet(f"{out}-rows/e={epoch:09d}")
        before = s.read.schema(sizes).parquet(f"{out}-rows/*").filter(F.col("epoch") < epoch).agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0]
        values = value_rows(rows.withColumn("rid", F.col("rid") + before), words, "rid")
        one_hot(values).write.mode("overwrite").parquet(f"{out}/e={epoch:09d}")

    stream.writeStream.foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(parts).parquet(f"{out}/*").groupBy("attr", "code", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def coded_stream(stream: DataFrame, dims: list[tuple[DataFrame, str, str]], names: list[str]) -> DataFrame:
    """A fact stream with static dimension tables joined; Spark broadcasts those below its threshold."""
    for dim, fact_key, dim_key in dims:
        stream = stream.join(dim, stream[fact_key] == dim[dim_key])
    return stream.select(*names)
