"""Near-duplicate documents by the Jaccard similarity of their five-word shingles.

SimHash and bands of MinHash bins propose, exact similarities decide.  Texts
of the same words are one node.  First the SimHash groups (:mod:`.simhash`,
five words): a node that reaches the threshold with the first of its group is
dropped, which settles copies and lightly edited ones.  At 0.8 two
fingerprints differ in about ten of 64 bits, more than deletion variants can
reach, so the nodes left meet in bands: inside a bucket (nodes that share a
band) the first nodes lead, every other node is held against them, and one
that reaches the threshold is dropped everywhere.  Leaders then leave the
bucket and twice as many lead the next round, until no bucket holds two nodes.
So two nodes that stay and share a bucket have been compared.  Before that a
few bands are gone through one by one with one leader a bucket, so a large
group of near copies is met by few leaders and never in all its pairs.
A pair whose sketches are too far apart for the threshold is not compared.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.joins import join_counted
from .common import remove, row_keys, rows_of, tidied, written
from .fingerprints import BINS, WIDTH, bin_minima, densified
from .quality import mixed
from .simhash import classes, simhash64
from .textkernels import release, squeezed

# fixed values: at similarity 0.8 a band of five bins agrees with probability 0.33, one of 24 bands with 0.9999
BANDS, ROWS = 24, 5
FIRST = 3  # bands that are gone through one by one
_SALT = 64  # parts that the rows of one leader are dealt into


def sketches(texts: list[bytes], width: int = WIDTH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """((texts, BANDS) hashes of the bands, (texts, 8) low two bits of all bins,
    filled bins) of squeezed texts."""
    minima, filled = bin_minima(texts, width)
    low = densified(minima, filled)
    own = low[:, : BANDS * ROWS].reshape(len(texts), BANDS, ROWS)
    keys = np.broadcast_to(np.arange(BANDS, dtype=np.uint64), own.shape[:2])
    with np.errstate(over="ignore"):
        for j in range(ROWS):
            keys = mixed(keys * np.uint64(0x9E3779B97F4A7C15) + own[:, :, j])
    two = np.stack((low >> np.uint64(1) & np.uint64(1), low & np.uint64(1)), axis=2).astype(np.uint8).reshape(len(texts), -1)
    return keys, np.packbits(two, axis=1).view("<i8"), filled.sum(axis=1).astype(np.int32)


def may_reach(a: str, b: str, threshold: float) -> Column:
    """Whether two sketches may be of texts that reach the threshold: bins that
    differ in their low bits are at most four deviations over what the threshold
    lets expect, a deviation being that of as many bins as the sparser text fills."""
    unlike = " + ".join(f"bit_count((({a}.bits[{k}] ^ {b}.bits[{k}]) | shiftrightunsigned({a}.bits[{k}] ^ {b}.bits[{k}], 1)) & 6148914691236517205L)" for k in range(BINS // 32))
    spread = 4 * (threshold * (1 - threshold)) ** 0.5
    return F.expr(f"{unlike} <= {0.75 * BINS} * ({1 - threshold} + {spread} / sqrt(least({a}.filled, {b}.filled)))")


def signature(text: Column, width: int = WIDTH) -> Column:
    """128 bits that name the words of a text, its SimHash, and its bands and sketch (none without words)."""

    @F.pandas_udf("t1 long, t2 long, fp long, bands array<long>, bits array<long>, filled int")
    def of(texts: pd.Series) -> pd.DataFrame:
        words = [squeezed(t if isinstance(t, str) else None) for t in texts]
        name = np.frombuffer(b"".join(hashlib.blake2b(w, digest_size=16).digest() for w in words), "<i8").reshape(-1, 2)
        keys, bits, filled = sketches(words, width)
        bands = [k if w else k[:0] for w, k in zip(words, keys.view(np.int64))]
        fp = simhash64([t if isinstance(t, str) else None for t in texts], width).view(np.int64)
        release()
        return pd.DataFrame({"t1": name[:, 0], "t2": name[:, 1], "fp": fp, "bands": bands, "bits": list(bits), "filled": filled})

    return of(text)


def shingles(text: str | None, width: int = WIDTH) -> set[tuple[bytes, ...]]:
    w = squeezed(text).split()
    return {tuple(w[k : k + width]) for k in range(max(len(w) - width + 1, 1))} if w else set()


def jaccard(a: Column, b: Column, width: int = WIDTH) -> Column:
    """The exact similarity of the shingle sets of two texts."""

    @F.pandas_udf("double")
    def of(left: pd.Series, right: pd.Series) -> pd.Series:
        out = []
        for x, y in zip(left, right):
            x, y = shingles(x, width), shingles(y, width)
            both = len(x & y)
            out.append(both / (len(x) + len(y) - both) if x or y else 1.0)
        release()
        return pd.Series(out, dtype=float)

    return of(a, b)


def _shared(buckets: DataFrame) -> DataFrame:
    """The rows of buckets of two nodes or more."""
    return buckets.join(buckets.groupBy("key").agg(F.count("*").alias("n")).filter("n > 1").select("key"), "key", "left_semi")


def _near(pairs: DataFrame, texts: DataFrame, threshold: float, width: int) -> DataFrame:
    """(f): the later nodes of pairs (lead, f) that reach the threshold.  A
    leader's text is dealt out with parts of its rows, so no task holds them all."""
    pairs = pairs.withColumn("part", F.pmod(F.xxhash64("f"), F.lit(_SALT)))
    text_of = texts.select(F.col("f").alias("lead"), F.col("text").alias("a"))
    heads = pairs.select("lead", "part").distinct().join(text_of, "lead")
    both = pairs.join(texts, "f").join(heads, ["lead", "part"])
    return both.filter(jaccard(F.col("a"), F.col("text"), width) >= threshold).select("f").distinct()


def dropped_nodes(nodes: DataFrame, texts_of: DataFrame, threshold: float, width: int = WIDTH) -> DataFrame:
    """(f): nodes that reach the threshold with an earlier one.

    ``nodes`` holds (f, bands, bits, filled), ``f`` in the order of preference; ``texts_of``
    (k1, k2, text) for the keys in ``f``.
    """
    own = F.struct("bits", "filled").alias("s")
    todo = written(_shared(written(nodes.select("f", own, F.posexplode("bands").alias("band", "key")), "bands")), "buckets")
    texts = _texts(todo, texts_of)
    gone = todo.select("f").limit(0)
    for band in range(FIRST):
        tidied(todo.sparkSession)
        # one band at a time and one leader a bucket: a crowd thins out before it meets in all bands
        left = written(todo.filter(F.col("band") == band).join(gone, "f", "left_anti").select("f", "s", "key"), "left")
        lead = written(left.groupBy("key").agg(F.min(F.struct("f", "s")).alias("l"), F.count("*").alias("n")).filter("n > 1"), "leads")
        pairs = join_counted(left, lead, ["key"], "n").filter((F.col("f") != F.col("l.f")) & may_reach("s", "l.s", threshold)).select(F.col("l.f").alias("lead"), "f")
        gone = written(gone.unionByName(_near(pairs, texts, threshold, width)), "gone")  # a plan of one size in every round
    after = written(_shared(written(todo.join(gone, "f", "left_anti").select("f", "s", "key"), "left")), "buckets")
    remove(todo)
    todo, leaders = after, 1
    while not todo.isEmpty():
        tidied(todo.sparkSession)
        ranked = written(todo.withColumn("turn", F.row_number().over(Window.partitionBy("key").orderBy("f"))), "ranked")
        lead = ranked.filter(F.col("turn") <= leaders).select("key", F.col("f").alias("lead"), F.col("s").alias("ls"), F.col("turn").alias("first"))
        pairs = lead.join(ranked, "key").filter(F.expr("first < turn") & may_reach("s", "ls", threshold)).select("lead", "f").distinct()
        near = written(_near(pairs, texts, threshold, width), "near")
        left = ranked.filter(F.col("turn") > leaders).join(near, "f", "left_anti").select("f", "s", "key")
        after = written(_shared(written(left, "left")), "buckets")
        remove(todo)
        remove(ranked)
        gone, todo, leaders = gone.unionByName(near), after, 2 * leaders
    return gone


def _texts(asked: DataFrame, texts_of: DataFrame) -> DataFrame:
    """(f, text) of the nodes in ``asked``."""
    keys = asked.select("f").distinct().select("f", F.col("f.k1").alias("k1"), F.col("f.k2").alias("k2"))
    return written(texts_of.join(keys, ["k1", "k2"]).dropDuplicates(["k1", "k2"]).select("f", "text"), "texts")


def dropped_by_simhash(nodes: DataFrame, texts_of: DataFrame, threshold: float, width: int = WIDTH, radius: int = 4) -> DataFrame:
    """(f): nodes (f, fp) that reach the threshold with the first node of their SimHash group."""
    group = written(classes(nodes, "f", radius), "groups").select("fp", F.col("low_id").alias("lead"))
    pairs = written(nodes.select("f", "fp").join(group, "fp").filter("lead <> f").select("lead", "f"), "pairs")
    texts = _texts(pairs.select("f").unionByName(pairs.select(F.col("lead").alias("f"))), texts_of)
    return written(_near(pairs, texts, threshold, width), "near")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.8, width: int = WIDTH) -> DataFrame:
    """``docs`` without the rows whose text reaches the threshold with that of a
    row before it, in order of id; rows without an id come last.  Rows of no
    words are copies of each other."""
    tidied(docs.sparkSession)
    k1, k2 = row_keys(id_col, text_col)
    marked = docs.select(F.col(id_col).alias("id"), k1.alias("k1"), k2.alias("k2"), signature(F.col(text_col), width).alias("s"))
    marked = marked.select(F.struct(F.col("id").isNull().alias("no_id"), "id", "k1", "k2").alias("f"), "s.*")
    nodes = written(written(marked, "marked").groupBy("t1", "t2").agg(F.min("f").alias("f"), *[F.any_value(c).alias(c) for c in ("fp", "bands", "bits", "filled")]), "nodes")
    texts = docs.select(k1.alias("k1"), k2.alias("k2"), F.col(text_col).alias("text"))
    worded = nodes.filter(F.size("bands") > 0)
    copies = dropped_by_simhash(worded, texts, threshold, width)
    tidied(docs.sparkSession)
    left = written(worded.join(copies, "f", "left_anti"), "left")
    gone = copies.unionByName(dropped_nodes(left, texts, threshold, width))
    lead = written(nodes.select("f").join(gone, "f", "left_anti").select("f.k1", "f.k2"), "kept")
    return rows_of(docs, lead, id_col, text_col)
