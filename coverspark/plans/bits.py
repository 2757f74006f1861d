"""Bit arrays by row range: one row a bucket holds that range's blocks of all arrays.

Combining arrays then needs no exchange at all.  Each task reads its buckets,
combines the blocks of every asked pattern and adds up the set bits; only one
count for each pattern and task is shuffled.  A block without a set bit is
absent and counts as zero.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .joins import Dictionary

# fixed values: Spark's bitmap functions put 32,768 rows into a block of 4,096 bytes
ROWS, WORDS = 32_768, 512
_STEP = 1024  # patterns combined at a time: 4 MB of blocks
SCHEMA = "bucket long, blocks array<struct<v:int,bits:binary>>"
Asked = Sequence[tuple[int, tuple[int, ...]]]  # (pattern id, numbers of its values)


def first_values(words: Dictionary) -> dict[str, int]:
    """The number of each attribute's first value; its others follow."""
    out, n = {}, 0
    for name, own in zip(words.names, words.values):
        out[name], n = n, n + len(own)
    return out


def blocked_rows(rows: DataFrame, words: Dictionary) -> DataFrame:
    """(bucket, blocks) of rows (rid, a code for each attribute that is there, null
    or -1 for none).  Rows move once, to their bucket; a group is one bucket, so it
    has 32,768 rows at most and its blocks are made in NumPy."""
    first = [(n, k) for n, k in first_values(words).items() if n in rows.columns]

    def build(t: pa.Table) -> pa.Table:
        at = (t.column("rid").to_numpy() - 1) % ROWS
        v, bits = [], []
        for n, start in first:
            code = t.column(n).fill_null(-1).to_numpy()
            for c in np.unique(code[code >= 0]).tolist():
                on = np.zeros(ROWS, np.uint8)
                on[at[code == c]] = 1
                v.append(start + c)
                bits.append(np.packbits(on, bitorder="little").tobytes())
        blocks = pa.StructArray.from_arrays([pa.array(v, pa.int32()), pa.array(bits, pa.binary())], names=["v", "bits"])
        return pa.table({"bucket": t.column("bucket").slice(0, 1), "blocks": pa.ListArray.from_arrays(pa.array([0, len(v)], pa.int32()), blocks)})

    keyed = rows.select(F.bitmap_bucket_number("rid").alias("bucket"), "rid", *[F.col(n).cast("int").alias(n) for n, _ in first])
    return keyed.groupBy("bucket").applyInArrow(build, SCHEMA)


DIGITS = 63  # binary digits of a count


def blocked_leaves(leaves: DataFrame, words: Dictionary) -> DataFrame:
    """(bucket, blocks) of coded leaves (c0.., n) where they lie, n an integer.

    After the values' numbers comes one of the block of all rows, then one for each
    binary digit of n - 1.  Rows lie by falling n in their block, so that the
    digits of a table whose n is mostly 1 end after a few words.
    """
    first, values = [first_values(words)[n] for n in words.names], sum(map(len, words.values))

    def packed(on: np.ndarray) -> bytes:
        return np.packbits(np.pad(on, (0, ROWS - len(on))), bitorder="little").tobytes()

    def block(t: pa.Table) -> pa.RecordBatch:
        n = t.column("n").to_numpy()
        order = np.argsort(-n, kind="stable")
        more = n[order] - 1
        v, bits = [values], [packed(np.ones(len(n), bool))]
        for k, start in enumerate(first):
            code = t.column(f"c{k}").to_numpy()[order]
            for c in np.unique(code[code >= 0]).tolist():
                v.append(start + c)
                bits.append(packed(code == c))
        for d in range(int(more.max()).bit_length()):
            v.append(values + 1 + d)
            bits.append(packed((more >> d & 1).astype(bool)))
        blocks = pa.StructArray.from_arrays([pa.array(v, pa.int32()), pa.array(bits, pa.binary())], names=["v", "bits"])
        return pa.RecordBatch.from_arrays([pa.array([0], pa.int64()), pa.ListArray.from_arrays(pa.array([0, len(v)], pa.int32()), blocks)], names=["bucket", "blocks"])

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            held.append(b)
            if sum(map(len, held)) >= ROWS:
                t = pa.Table.from_batches(held)
                whole = len(t) // ROWS * ROWS
                for a in range(0, whole, ROWS):
                    yield block(t.slice(a, ROWS))
                held = t.slice(whole).to_batches()
        if sum(map(len, held)):
            yield block(pa.Table.from_batches(held))

    cols = [F.col(f"c{k}").cast("int").alias(f"c{k}") for k in range(len(first))]
    return leaves.filter("n > 0").select(*cols, F.col("n").cast("long").alias("n")).mapInArrow(build, SCHEMA)


def unblocked(blocks: DataFrame, words: Dictionary) -> DataFrame:
    """(attr, code, bucket, bits) of blocked arrays."""
    rows = blocks.select("bucket", F.explode("blocks").alias("b"))
    first = first_values(words)
    attr, code = F.lit(None).cast("string"), F.lit(None).cast("int")
    for n in words.names:
        attr = F.when(F.col("b.v") >= first[n], F.lit(n)).otherwise(attr)
        code = F.when(F.col("b.v") >= first[n], F.col("b.v") - first[n]).otherwise(code)
    return rows.select(attr.alias("attr"), code.alias("code"), "bucket", F.col("b.bits").alias("bits"))


def _each(blocks: DataFrame, asked: Asked, values: int, use: Callable, schema: str) -> DataFrame:
    """Runs ``use(state, ids, bucket, first pattern, combined blocks, blocks)`` for all
    patterns of each bucket.  The asked patterns go to the executors; callers bound their number."""
    width = max((len(v) for _, v in asked), default=0) or 1
    rows = np.full((len(asked), width), values + 1, np.int32)  # that block is all ones
    for k, (_, own) in enumerate(asked):
        rows[k, : len(own)] = own
    shared = blocks.sparkSession.sparkContext.broadcast((np.array([p for p, _ in asked], np.int64), rows))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, own = shared.value
        state: dict = {}
        table = np.zeros((values + 2, WORDS), np.uint64)
        table[values + 1] = np.uint64(0xFFFFFFFFFFFFFFFF)
        for b in batches:
            buckets, lists = b.column("bucket").to_pylist(), b.column("blocks")
            for k, bucket in enumerate(buckets):
                part = lists.slice(k, 1).flatten()
                table[:values] = 0
                if len(part):
                    raw = b"".join(part.field("bits").to_pylist())
                    table[part.field("v").to_numpy()] = np.frombuffer(raw, np.uint64).reshape(-1, WORDS)
                for a in range(0, len(ids), _STEP):
                    some = own[a : a + _STEP]
                    acc = table[some[:, 0]]
                    for c in range(1, some.shape[1]):
                        acc &= table[some[:, c]]
                    yield from use(state, ids, bucket, a, acc, table)
        yield from use(state, ids, None, 0, None, table)

    return blocks.select("bucket", "blocks").mapInArrow(run, schema)


def popcounts(blocks: DataFrame, asked: Asked, values: int, digits: int = 0) -> DataFrame:
    """(pattern_id, coverage) of the patterns with a set bit; a pattern without
    values is not asked for here.  A task emits one row a pattern at its end.
    With ``digits`` a row counts as often as those of :func:`blocked_leaves` say."""

    def use(state, ids, bucket, a, acc, table):
        if acc is None:
            total = state.get("n")
            if total is not None and (some := total > 0).any():
                yield pa.RecordBatch.from_arrays([pa.array(ids[some]), pa.array(total[some])], names=["pattern_id", "n"])
            return
        total = state.setdefault("n", np.zeros(len(ids), np.int64))
        total[a : a + len(acc)] += np.bitwise_count(acc).sum(axis=1, dtype=np.int64)
        for d in range(digits):
            on = np.flatnonzero(digit := table[values + 1 + d])
            if len(on):
                upto = on[-1] + 1
                total[a : a + len(acc)] += np.bitwise_count(acc[:, :upto] & digit[:upto]).sum(axis=1, dtype=np.int64) << d

    return _each(blocks, asked, values + digits + bool(digits), use, "pattern_id long, n long").groupBy("pattern_id").agg(F.sum("n").alias("coverage"))


def kept_rids(blocks: DataFrame, asked: Asked, values: int) -> DataFrame:
    """(rid) of every row that some pattern matches, each once."""

    def use(state, ids, bucket, a, acc, table):
        if acc is None or not len(acc):
            return
        own = np.bitwise_or.reduce(acc, axis=0)
        state["or"] = own if a == 0 else state["or"] | own
        if a + len(acc) == len(ids):
            at = np.flatnonzero(np.unpackbits(state["or"].view(np.uint8), bitorder="little"))
            yield pa.RecordBatch.from_arrays([pa.array(((bucket - 1) * ROWS + at + 1).astype(np.int64))], names=["rid"])

    return _each(blocks, asked, values, use, "rid long")


def positions(blocks: DataFrame, asked: Asked, values: int) -> DataFrame:
    """(pattern_id, rid) of every row that a pattern matches."""

    def use(state, ids, bucket, a, acc, table):
        if acc is None:
            return
        for s in range(0, len(acc), 16):
            on = np.unpackbits(acc[s : s + 16].view(np.uint8), axis=1, bitorder="little")
            which, at = np.nonzero(on)
            if len(which):
                rid = (bucket - 1) * ROWS + at + 1  # bucket 1 begins with RID 1
                yield pa.RecordBatch.from_arrays([pa.array(ids[a + s + which]), pa.array(rid.astype(np.int64))], names=["pattern_id", "rid"])

    return _each(blocks, asked, values, use, "pattern_id long, rid long")
