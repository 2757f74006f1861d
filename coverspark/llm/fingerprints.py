"""Document fingerprints by one-permutation MinHash.

Each shingle is hashed once; the high bits of the hash choose a bin and the
bin keeps its smallest hash.  Empty bins copy a full one, found by a second
hash of bin and attempt (optimal densification), and the low bits of each bin
are packed.  The likeness of two fingerprints corrects for low bits that agree
by chance.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .quality import mixed, word_hashes
from .textkernels import Words, in_chunks, squeezed

BINS = 256
_BIN_BITS = 8
WIDTH = 5


def bin_minima(texts: list[bytes], width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """((texts, BINS) smallest hashes, which bins are filled) of squeezed texts."""
    low = np.zeros((len(texts), BINS), np.uint64)
    filled = np.zeros((len(texts), BINS), bool)
    for a, z in in_chunks(texts):
        words = Words(texts[a:z])
        h = word_hashes(words)
        if not len(h):
            continue
        _, _, n = words.shingles(width)
        base = np.cumsum(n) - n
        k = np.arange(int(n.sum())) - np.repeat(base, n) + np.repeat(words.first, n)
        span = np.repeat(np.minimum(words.count, width), n)
        s = np.zeros(len(k), np.uint64)
        with np.errstate(over="ignore"):
            for j in range(width):
                s = s * np.uint64(0x9E3779B97F4A7C15) + np.where(j < span, h[np.minimum(k + j, len(h) - 1)], np.uint64(0))
        s = mixed(s)
        for d in np.flatnonzero(n):
            own = np.sort(s[base[d] : base[d] + n[d]])
            bins = (own >> np.uint64(64 - _BIN_BITS)).astype(np.int64)
            first = np.flatnonzero(np.concatenate(([True], bins[1:] != bins[:-1])))
            low[a + d, bins[first]] = own[first]
            filled[a + d, bins[first]] = True
    return low, filled


def densified(low: np.ndarray, filled: np.ndarray) -> np.ndarray:
    """Empty bins take the value of a full bin chosen by a hash of (bin, attempt)."""
    low = low.copy()
    row, empty = np.nonzero(~filled & filled.any(axis=1)[:, None])
    bins = np.arange(BINS, dtype=np.uint64)
    attempt = 0
    while len(row):
        attempt += 1
        with np.errstate(over="ignore"):
            donor = (mixed(bins * np.uint64(0xD6E8FEB86659FD93) + np.uint64(attempt)) % np.uint64(BINS)).astype(np.int64)[empty]
        got = filled[row, donor]
        low[row[got], empty[got]] = low[row[got], donor[got]]
        row, empty = row[~got], empty[~got]
    return low


def packed(texts: list[bytes], bits: int = 8, width: int = WIDTH) -> np.ndarray:
    """(texts, BINS * bits / 8) bytes; all zero for a text without words."""
    low, filled = bin_minima(texts, width)
    values = densified(low, filled) & np.uint64((1 << bits) - 1)
    if bits == 8:
        return values.astype(np.uint8)
    wide = (values[:, :, None] >> np.arange(bits, dtype=np.uint64)[::-1]) & np.uint64(1)
    return np.packbits(wide.reshape(len(texts), -1).astype(np.uint8), axis=1)


def likeness(a: np.ndarray, b: np.ndarray, bits: int = 8) -> np.ndarray:
    """Estimated Jaccard similarity of the shingle sets, from 0 to 1.

    Bins agree by chance with probability 2**-bits; that share is taken off.
    A fingerprint of no words is like another such one (1) and nothing else (0).
    """
    if bits == 8:
        same = (a == b).mean(axis=1)
    else:
        x = np.unpackbits(a, axis=1).reshape(len(a), -1, bits), np.unpackbits(b, axis=1).reshape(len(b), -1, bits)
        same = (x[0] == x[1]).all(axis=2).mean(axis=1)
    chance = 2.0**-bits
    out = np.clip((same - chance) / (1 - chance), 0.0, 1.0)
    none = ~a.any(axis=1), ~b.any(axis=1)
    return np.where(none[0] & none[1], 1.0, np.where(none[0] | none[1], 0.0, out))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", bits: int = 8, width: int = WIDTH) -> DataFrame:
    """(id_col, fingerprint binary) per row; equal texts have equal ones."""

    @F.pandas_udf("binary")
    def of(texts: pd.Series) -> pd.Series:
        got = packed([squeezed(t if isinstance(t, str) else None) for t in texts], bits, width)
        return pd.Series([r.tobytes() for r in got])

    return docs.select(F.col(id_col), of(F.col(text_col)).alias("fingerprint"))


def edited(text: str, following: str) -> str:
    """The last half of the code points replaced by the first as many of ``following``."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


def _cuts(rows: DataFrame, parts: int) -> list[int]:
    """At most ``parts`` - 1 ids that cut the id range into parts of about equal count."""
    if parts < 2:
        return []
    got = rows.agg(F.percentile_approx("id", [k / parts for k in range(1, parts)], 20 * parts)).first()[0]
    return sorted(set(got or []))


def _parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(place, id, text, lead): all rows, dealt by id range into partitions and
    to be read there in order of (place, id, lead, text).  The first row of
    each range stands once more, as ``lead``, at the end of the range before
    it (of the last range for the first), so each row's follower is in its
    own partition and no text moves more than once.
    """
    spark = docs.sparkSession
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    cuts = _cuts(rows.select("id"), _parts(spark))
    place_of = F.pandas_udf(lambda ids: pd.Series(np.searchsorted(np.asarray(cuts, np.int64), ids.to_numpy(), side="right").astype(np.int32)), "int")
    placed = rows.withColumn("place", place_of("id"))
    firsts = {r[0]: r[1] for r in placed.groupBy("place").agg(F.min("id")).collect()}  # one row a part
    order = sorted(firsts)
    before = {firsts[p]: order[k - 1] for k, p in enumerate(order)}
    lead = spark.createDataFrame([*before.items()], "head long, back int")
    marked = placed.join(F.broadcast(lead), F.col("id") == F.col("head"), "left")  # one row a part
    own = F.struct(F.col("place"), F.lit(False).alias("lead"))
    spots = F.when(F.col("back").isNull(), F.array(own)).otherwise(F.array(own, F.struct(F.col("back").alias("place"), F.lit(True).alias("lead"))))
    placed = marked.select("id", "text", F.explode(spots).alias("s")).select("s.place", "s.lead", "id", "text")
    return placed


def compared_with_edit(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", bits: int = 8, width: int = WIDTH) -> DataFrame:
    """Per row: id, n_chars, edited_sha256, fingerprint, edited_fingerprint,
    near_edited, near_next.  The next document is that of the next id; rows
    without an id come first, rows of one id in order of their text; the last
    row's next is the first."""
    import hashlib

    spark, no_id = docs.sparkSession, -(1 << 63)
    schema = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def results(rows: list[tuple]) -> pa.RecordBatch:
            """rows: (place, lead, id, text); each but the last has its follower behind it."""
            own = packed([squeezed(r[3]) for r in rows], bits, width)
            now = [k for k in range(len(rows) - 1) if not rows[k][1]]
            news = [edited(rows[k][3], rows[k + 1][3]) for k in now]
            alt = packed([squeezed(t) for t in news], bits, width)
            mine = own[now] if now else own[:0]
            nxt = own[[k + 1 for k in now]] if now else own[:0]
            return pa.RecordBatch.from_pydict(
                {
                    "doc_id": pa.array([None if rows[k][2] == no_id else rows[k][2] for k in now], pa.int64()),
                    "n_chars": pa.array([len(rows[k][3]) for k in now], pa.int64()),
                    "edited_sha256": pa.array([hashlib.sha256(t.encode("utf-8", "surrogatepass")).hexdigest() for t in news], pa.string()),
                    "fingerprint": pa.array([r.tobytes().hex() for r in mine], pa.string()),
                    "edited_fingerprint": pa.array([r.tobytes().hex() for r in alt], pa.string()),
                    "near_edited": pa.array(likeness(mine, alt, bits), pa.float64()),
                    "near_next": pa.array(likeness(mine, nxt, bits), pa.float64()),
                }
            )

        held: list[tuple] = []
        size = 0
        for b in batches:
            for row in zip(*(b.column(c).to_pylist() for c in ("place", "lead", "id", "text"))):
                held.append(row)
                size += len(row[3])
                if size > 4 << 20 and len(held) > 1:
                    yield results(held)
                    held = held[-1:]
                    size = len(row[3])
        if len(held) > 1:
            yield results(held)

    placed = with_next(docs, id_col, text_col)
    dealt = placed.repartitionById(_parts(spark), F.col("place")).sortWithinPartitions("place", "lead", "id", "text")
    return dealt.select("place", "lead", "id", "text").mapInArrow(run, schema).withColumnRenamed("doc_id", id_col)
