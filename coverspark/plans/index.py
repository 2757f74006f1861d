"""Row identifiers, join indexes and bit-array indexes.

RIDs are dense and 1-based so that they can be bit positions.  A bit array is
cut into blocks of 32,768 rows; blocks without a set bit are absent.  All
blocks of one row range share a bucket number and are stored as one row
(:mod:`.bits`), so arrays are combined where they lie.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import table_bytes, written
from .bits import blocked_rows, unblocked
from .joins import Dictionary, Tables, narrow
from .spec import CoverageSpec


def assign_rids(df: DataFrame, order: Sequence[str], rid: str = "rid") -> DataFrame:
    """Adds a dense 1-based row number in the order of ``order``.

    Range partitions are sorted and written once with their place inside the
    partition; the partition sizes (one number a partition) give the offsets.
    """
    # the hash and the random number spread equal rows, which may be a third of all, over the ranges
    spread = [F.xxhash64(*[F.col(f"`{c}`") for c in df.columns]), F.rand(11)]
    sorted_ = df.repartitionByRange(*[F.col(f"`{c}`") for c in order], *spread).sortWithinPartitions(*[F.col(f"`{c}`") for c in order])
    mono = F.monotonically_increasing_id()
    kept = written(sorted_.select("*", F.shiftright(mono, 33).cast("int").alias("__part"), mono.bitwiseAND((1 << 33) - 1).alias("__at")), "rids")
    sizes = sorted(kept.groupBy("__part").count().collect())
    start, base = 0, {}
    for p, n in sizes:
        base[p], start = start, start + n
    offsets = df.sparkSession.createDataFrame([*base.items()], "__part int, __base long")
    return kept.join(F.broadcast(offsets), "__part").withColumn(rid, F.col("__base") + F.col("__at") + 1).drop("__part", "__at", "__base")


def _at_once(build: Callable[[str], DataFrame], tables: Sequence[str]) -> dict[str, DataFrame]:
    """What ``build`` makes of each table, the Spark jobs of several side by side."""
    with ThreadPoolExecutor(max_workers=8) as pool:
        return dict(zip(tables, pool.map(build, tables)))


@dataclass
class Rids:
    """(rid, keys, attributes) of every table of a spec."""

    frames: dict[str, DataFrame]

    @classmethod
    def build(cls, spec: CoverageSpec, tables: Tables) -> "Rids":
        def build(t: str) -> DataFrame:
            df = narrow(spec, tables, t)
            return written(assign_rids(df, df.columns, f"{t}.rid"), f"coded-{t}")

        return cls(_at_once(build, spec.tables))


def build_join_index(spec: CoverageSpec, rids: Rids) -> DataFrame:
    """One row per row of the join: the RIDs of its parts, nothing else."""

    def keys(t: str) -> DataFrame:
        f = rids.frames[t]
        return f.select(*[F.col(f"`{c}`") for c in f.columns if c.startswith(f"{t}.")])

    df = keys(spec.root)
    for e in spec.edges:
        df = df.join(keys(e.right), F.col(f"`{e.left}.{e.left_key}`") == F.col(f"`{e.right}.{e.right_key}`"))
    return df.select(*[F.col(f"`{t}.rid`").alias(f"rid_{t}") for t in spec.tables])


def cluster_join_index(ji: DataFrame, by: str) -> DataFrame:
    """A copy sorted by one table's RID: min-max statistics of its files then
    let a set of RIDs skip most of it."""
    return written(ji.repartitionByRange(by, F.xxhash64(*ji.columns)).sortWithinPartitions(by), f"ji-{by}")


def value_rows(frame: DataFrame, words: Dictionary, rid: str) -> DataFrame:
    """(attr, code, rid), one row per non-null attribute value of a row."""
    own = [n for n in words.names if n in frame.columns]
    items = F.array(*[F.struct(F.lit(n).alias("attr"), words.code(n, F.col(n)).alias("code")) for n in own])
    return frame.select(F.col(f"`{rid}`").alias("rid"), F.explode(items).alias("v")).select("v.attr", "v.code", "rid").filter("code IS NOT NULL")


def one_hot(values: DataFrame) -> DataFrame:
    """(attr, code, bucket, bits) from (attr, code, rid)."""
    return values.groupBy("attr", "code", F.bitmap_bucket_number("rid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("rid")).alias("bits"))


def one_hot_index(frame: DataFrame, words: Dictionary, rid: str) -> DataFrame:
    """Bit arrays of one table's attribute values over its own rows."""
    return one_hot(value_rows(frame, words, rid))


def rid_list_index(frame: DataFrame, words: Dictionary, rid: str) -> DataFrame:
    """The alternative to bit arrays: sorted RID lists per value and block."""
    v = value_rows(frame, words, rid)
    return v.groupBy("attr", "code", F.bitmap_bucket_number("rid").alias("bucket")).agg(F.sort_array(F.collect_list("rid")).alias("rids"))


def coded_rows(frame: DataFrame, words: Dictionary, rid: str) -> DataFrame:
    """(rid, a code for each attribute of the frame)."""
    return frame.select(F.col(f"`{rid}`").alias("rid"), *[words.code(n, F.col(n)).alias(n) for n in words.names if n in frame.columns])


def universal_blocks(spec: CoverageSpec, rids: Rids, words: Dictionary, ji: DataFrame | None = None) -> DataFrame:
    """Blocked bit arrays of all attributes over the rows of the root table.

    Arrays of a referenced table are stretched through the join index: a row of
    the root takes the bits of the rows it joins.  Needs many-to-one edges.
    """
    if any(e.many for e in spec.edges):
        raise ValueError("a many-to-many join has no universal index")
    df = build_join_index(spec, rids) if ji is None else ji
    for t in spec.tables:
        f = rids.frames[t]
        own = [c for c in f.columns if c in spec.names]
        if own:
            df = df.join(f.select(F.col(f"`{t}.rid`").alias(f"rid_{t}"), *[words.code(c, F.col(c)).alias(c) for c in own]), f"rid_{t}")
    return blocked_rows(df.select(F.col(f"rid_{spec.root}").alias("rid"), *spec.names), words)


def universal_index(spec: CoverageSpec, rids: Rids, words: Dictionary, ji: DataFrame | None = None) -> DataFrame:
    """The universal arrays one by one: (attr, code, bucket, bits)."""
    return unblocked(universal_blocks(spec, rids, words, ji), words)


def cardinalities(index: DataFrame) -> DataFrame:
    """(attr, code, n): set bits of each array."""
    return index.groupBy("attr", "code").agg(F.sum(F.bitmap_count("bits")).alias("n"))


def append_rows(index: DataFrame, values: DataFrame, last_rid: int) -> DataFrame:
    """The index after more rows, whose RIDs follow ``last_rid``.  Old blocks
    stay as they are but for the last open one, which takes the new bits."""
    open_ = (last_rid + 32767) // 32768
    fresh = one_hot(values.filter(F.col("rid") > last_rid))
    tail = index.filter(F.col("bucket") == open_).unionByName(fresh.filter(F.col("bucket") == open_))
    merged = tail.groupBy("attr", "code", "bucket").agg(F.bitmap_or_agg("bits").alias("bits"))
    return index.filter(F.col("bucket") != open_).unionByName(merged).unionByName(fresh.filter(F.col("bucket") != open_))


@dataclass
class IndexSet:
    """What the counters need of a spec, built once and written."""

    spec: CoverageSpec
    words: Dictionary
    rids: Rids
    ji: DataFrame
    universal_blocks: DataFrame | None
    per_table: dict[str, DataFrame]
    millis: dict[str, int] = field(default_factory=dict)
    clustered: dict[str, DataFrame] = field(default_factory=dict)

    @property
    def universal(self) -> DataFrame | None:
        """The universal arrays one by one."""
        return None if self.universal_blocks is None else unblocked(self.universal_blocks, self.words)

    @property
    def values(self) -> int:
        return sum(map(len, self.words.values))

    def own_blocks(self, table: str) -> DataFrame:
        """Bit arrays of a table's attributes over its own rows, made when first asked for."""
        if table not in self.per_table:
            self.per_table[table] = written(blocked_rows(coded_rows(self.rids.frames[table], self.words, f"{table}.rid"), self.words), f"bits-{table}")
        return self.per_table[table]

    @property
    def attributed(self) -> list[str]:
        """The tables with an attribute."""
        return [t for t in self.spec.tables if any(a.table == t for a in self.spec.attributes)]

    def entry(self, table: str) -> DataFrame:
        """The join index clustered by a table's RID, made when first entered there."""
        if table not in self.clustered:
            self.clustered[table] = cluster_join_index(self.ji, f"rid_{table}")
        return self.clustered[table]

    @classmethod
    def build(cls, spec: CoverageSpec, tables: Tables, words: Dictionary) -> "IndexSet":
        import time

        t0 = time.perf_counter()
        rids = Rids.build(spec, tables)
        t1 = time.perf_counter()
        star = not any(e.many for e in spec.edges)
        ji = build_join_index(spec, rids)
        if star:  # pairs of a many-to-many join are never written: the RIDs of both sides lie by join key
            ji = written(ji, "ji")
        t2 = time.perf_counter()
        universal = written(universal_blocks(spec, rids, words, ji), "universal") if star else None
        out = cls(spec, words, rids, ji, universal, {})
        if not star:
            _at_once(out.own_blocks, out.attributed)
        t3 = time.perf_counter()
        out.millis = {"rids": int(1e3 * (t1 - t0)), "join_index": int(1e3 * (t2 - t1)), "bit_arrays": int(1e3 * (t3 - t2))}
        return out

    def stats(self) -> DataFrame:
        """(structure, rows, bytes, build_ms)."""
        spark = self.ji.sparkSession
        ji = written(self.ji, "ji") if self.universal_blocks is None else self.ji
        rows = [("join_index", ji.count(), table_bytes(ji), self.millis["join_index"])]
        arrays = [self.own_blocks(t) for t in self.attributed] if self.universal_blocks is None else [self.universal_blocks]
        blocks = sum(a.agg(F.coalesce(F.sum(F.size("blocks")), F.lit(0))).first()[0] for a in arrays)
        rows.append(("bit_arrays", blocks, sum(table_bytes(a) for a in arrays), self.millis["bit_arrays"]))
        rows.append(("row_identifiers", sum(f.count() for f in self.rids.frames.values()), sum(table_bytes(f) for f in self.rids.frames.values()), self.millis["rids"]))
        return spark.createDataFrame(rows, "structure string, rows long, bytes long, build_ms long")
