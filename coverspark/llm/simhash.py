"""Near-duplicate documents by SimHash with deletion-variant lookup.

Fingerprints differ in at most ``radius`` of 64 bits.  Cut into
``radius // 2 + 1`` segments, two such fingerprints differ by at most one bit
in at least one segment, so indexing every segment with each one of its bits
struck out finds the pair by an equality join, whose condition verifies the
distance and keeps the pair only at the first key that both share.

Buckets of many fingerprints, which a crowd of near copies makes, are not
joined with themselves.  Their fingerprints are linked through the points of
the space between them instead: two that are within ``radius`` bits share a
point within half of it of each, and each point links to its least fingerprint.
That gives the same components from a number of links linear in the fingerprints.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.joins import join_counted, with_counted, without_counted
from .common import written
from .components import components, thinned
from .textkernels import CHUNK_BYTES, Words, in_chunks, release, squeezed, xxh64_slices

#: eight counters in one 64-bit word for each value of a hash byte
_SPREAD = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).view("<u8").ravel()
_LANE = 255  # rows that byte-wide counters can add up


def simhash64(texts: list[str | None], width: int = 4) -> np.ndarray:
    """SimHash of whole texts: bit set if set in over half of the XXH64 (seed
    42) of the shingles, repeats included.  No words: zero."""
    squeezed_texts = [squeezed(t) for t in texts]
    out = np.zeros(len(texts), np.uint64)
    for a, z in in_chunks(squeezed_texts, CHUNK_BYTES // 2):
        words = Words(squeezed_texts[a:z])
        start, end, n = words.shingles(width)
        if not len(start):
            continue
        h = xxh64_slices(words.buf, start, end - start)
        lanes = _SPREAD[h.astype(">u8").view(np.uint8).reshape(-1, 8)]
        blocks = -(-n // _LANE)
        first = np.cumsum(blocks) - blocks
        at = np.repeat(np.cumsum(n) - n, blocks) + _LANE * (np.arange(int(blocks.sum())) - np.repeat(first, blocks))
        part = np.add.reduceat(lanes, at, axis=0).view(np.uint8).reshape(-1, 64).astype(np.int64)
        ones = np.zeros((len(n), 64), np.int64)
        ones[n > 0] = np.add.reduceat(part, first[n > 0], axis=0)
        out[a:z] = np.packbits(2 * ones > n[:, None], axis=1).view(">u8").ravel()
    return out


def fingerprint(text: Column, width: int = 4) -> Column:
    """The fingerprint of a text column as a signed long."""

    @F.pandas_udf("long")
    def of(texts: pd.Series) -> pd.Series:
        got = simhash64([t if isinstance(t, str) else None for t in texts], width).view(np.int64)
        release()
        return pd.Series(got)

    return of(text)


def segments(radius: int) -> list[tuple[int, int]]:
    """(lowest bit, bits) of the fewest segments of which one differs by one bit at most."""
    parts = radius // 2 + 1
    cut = [round(64 * k / parts) for k in range(parts + 1)]
    return [(a, b - a) for a, b in zip(cut, cut[1:])]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _literal(x: int) -> str:
    return f"{x}L" if x != -(1 << 63) else "(-9223372036854775807L - 1L)"


def variants(fp: DataFrame, radius: int = 4) -> DataFrame:
    """(fp, bit, rest): each segment of each fingerprint with one bit struck out."""
    masks = [_signed((((1 << n) - 1) << a) & ~(1 << k)) for a, n in segments(radius) for k in range(a, a + n)]
    keys = F.array(*[F.struct(F.lit(k).cast("short").alias("bit"), F.lit(m).alias("mask")) for k, m in enumerate(masks)])
    return fp.select("fp", F.explode(keys).alias("v")).select("fp", F.col("v.bit").alias("bit"), F.col("fp").bitwiseAND(F.col("v.mask")).alias("rest"))


def _first_shared(x: str, radius: int) -> Column:
    """The first struck-out bit at which two fingerprints with this XOR meet."""
    out = F.lit(-1)
    for a, n in reversed(segments(radius)):
        part = f"({x} & {_literal(_signed(((1 << n) - 1) << a))})"
        out = F.when(F.expr(f"{part} = 0"), a).when(F.expr(f"bit_count({part}) = 1"), F.expr(f"bit_count({part} - 1)")).otherwise(out)
    return out


def near_links(fps: DataFrame, radius: int = 4) -> DataFrame:
    """(a, b), a < b: all pairs of distinct fingerprints within ``radius`` bits, each once."""
    return _links_inside(variants(fps, radius), radius)


def _links_inside(v: DataFrame, radius: int) -> DataFrame:
    a, b = v.withColumnRenamed("fp", "a").alias("l"), v.withColumnRenamed("fp", "b").alias("r")
    near = F.expr(f"l.a < r.b AND bit_count(l.a ^ r.b) <= {radius}") & (F.col("l.bit") == _first_shared("(l.a ^ r.b)", radius))
    # Spark takes what an explode makes for as small as what it reads and would broadcast it
    return a.join(b.hint("merge"), (F.col("l.bit") == F.col("r.bit")) & (F.col("l.rest") == F.col("r.rest")) & near).select("a", "b")


def links_through_points(fps: DataFrame, radius: int = 4) -> DataFrame:
    """(a, b), a < b: pairs within ``radius`` bits that connect what such pairs
    connect, as many as the fingerprints times the points around each.

    A pair within ``radius`` meets at a point within radius // 2 of one and the
    rest of the other.  A point links all around it to the least fingerprint of
    those within radius // 2, which is within ``radius`` of each.  A point has
    as many fingerprints around it as there are points around a fingerprint at most,
    so they are one small window, and points move once.
    """
    near, far = radius // 2, radius - radius // 2
    steps = [(_signed(sum(1 << k for k in bits)), n <= near) for n in range(far + 1) for bits in combinations(range(64), n)]
    masks = F.expr(f"array({','.join(_literal(m) for m, _ in steps)})")
    around = fps.select("fp", F.posexplode(masks).alias("k", "mask")).select(F.col("fp").bitwiseXOR(F.col("mask")).alias("point"), "fp", (F.col("k") < sum(inside for _, inside in steps)).alias("inside"))
    hub = F.min(F.when(F.col("inside"), F.col("fp"))).over(Window.partitionBy("point"))
    pairs = around.select("fp", hub.alias("hub")).filter("fp <> hub")
    return pairs.select(F.least("fp", "hub").alias("a"), F.greatest("fp", "hub").alias("b"))


def spanning_links(fps: DataFrame, radius: int = 4, crowd: int = 2048) -> DataFrame:
    """(a, b): few links that connect exactly what pairs within ``radius`` connect.
    Buckets of up to ``crowd`` fingerprints, about as many as there are points
    around one, give all their pairs; the fingerprints of larger ones are
    linked through points."""
    tasks = int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    v = variants(fps.repartition(tasks, "fp"), radius)  # each row becomes 64
    large = written(v.groupBy("bit", "rest").agg(F.count("*").alias("n")).filter(F.col("n") > crowd), "large-buckets")
    if large.isEmpty():
        return thinned(_links_inside(v, radius))
    links = _links_inside(without_counted(v, large, ["bit", "rest"], "n"), radius)
    crowded = written(with_counted(v, large, ["bit", "rest"], "n").select("fp").distinct(), "crowded")
    return thinned(links.unionByName(links_through_points(crowded, radius)))


def classes(marked: DataFrame, id_col: str, radius: int = 4) -> DataFrame:
    """(fp, copies, low_id): the smallest id of the component of each fingerprint.

    Equal fingerprints are one node, so copies never meet in pairs.  ``marked``
    holds (id_col, fp).
    """
    fps = written(marked.groupBy("fp").agg(F.min(id_col).alias("low"), F.count("*").alias("copies")), "fingerprints")
    comp = components(spanning_links(fps.select("fp"), radius), "a", "b")
    nodes = written(fps.join(comp, fps.fp == comp.node, "left").select("fp", "low", "copies", F.coalesce("component", "fp").alias("root")), "nodes")
    roots = written(nodes.groupBy("root").agg(F.min("low").alias("low_id"), F.count("*").alias("n")), "roots")
    return join_counted(nodes, roots, ["root"], "n").select("fp", "copies", "low_id")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 4, radius: int = 4) -> DataFrame:
    """(id_col, fp, component_id) per row of ``docs``.

    Null and empty texts have fingerprint zero and link like any other.
    Rows without an id take part under a null id, which never names a
    component unless no other member has an id.  Repeated rows come out each.
    """
    marked = written(docs.select(F.col(id_col), fingerprint(F.col(text_col), width).alias("fp")), "marked")
    found = written(classes(marked, id_col, radius), "classes")
    return join_counted(marked, found, ["fp"], "copies").select(id_col, "fp", F.col("low_id").alias("component_id"))
