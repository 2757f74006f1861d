"""Near-duplicate embeddings by an inverted multi-index.

Unit vectors are cut into halves, each half has its own codebook, and a vector
lies in the cell named by its two nearest codewords.  A query visits cells in
order of the sum of its two half distances; how many is calibrated on a sample
for a target recall.  Cells meet queries in an equality join by cell, large
cells in blocks, and every candidate is verified by its cosine in double
precision.  Equal vectors are one node with a count.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import hash_share, written
from .components import Forest, components


@dataclass(frozen=True)
class MultiIndex:
    """Two codebooks, and the number of cells that a query visits."""

    left: np.ndarray
    right: np.ndarray
    visits: int

    def distances(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Squared half distances to all codewords, each summed in the same order for any batch."""
        cut = self.left.shape[1]
        return tuple(((x[:, None, :] - c[None, :, :]) ** 2).sum(axis=-1) for x, c in ((unit[:, :cut], self.left), (unit[:, cut:], self.right)))

    def visited(self, unit: np.ndarray, count: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """((n, visits) nearest cells in order, own cell first by distance;
        (n,) distance sum of the last).

        The k nearest cells lie where (rank of left + 1) * (rank of right + 1) <= k,
        so only that staircase of the sorted halves is summed.
        """
        d1, d2 = self.distances(unit)
        k1, k2 = d1.shape[1], d2.shape[1]
        k = min(count or self.visits, k1 * k2)
        o1, o2 = np.argsort(d1, axis=1, kind="stable")[:, :k], np.argsort(d2, axis=1, kind="stable")[:, :k]
        i, j = np.nonzero((np.arange(min(k, k1))[:, None] + 1) * (np.arange(min(k, k2))[None, :] + 1) <= k)
        c1, c2 = o1[:, i], o2[:, j]
        total = np.take_along_axis(d1, c1, axis=1) + np.take_along_axis(d2, c2, axis=1)
        best = np.argsort(total, axis=1, kind="stable")[:, :k]
        cells = np.take_along_axis(c1 * k2 + c2, best, axis=1)
        return cells, np.take_along_axis(total, best[:, -1:], axis=1)[:, 0]

    def reaches(self, unit: np.ndarray, limit: np.ndarray, cell: np.ndarray) -> np.ndarray:
        """Whether each vector visits the given cell."""
        cut, k2 = self.left.shape[1], len(self.right)
        d = ((unit[:, :cut] - self.left[cell // k2]) ** 2).sum(axis=-1) + ((unit[:, cut:] - self.right[cell % k2]) ** 2).sum(axis=-1)
        return d <= limit


def codebook(x: np.ndarray, k: int, rounds: int = 8, seed: int = 5) -> np.ndarray:
    """Lloyd's k-means from a seeded choice of distinct rows."""
    rng = np.random.default_rng(seed)
    distinct = np.unique(x, axis=0)
    centre = distinct[rng.choice(len(distinct), min(k, len(distinct)), replace=False)]
    for _ in range(rounds):
        near = ((centre**2).sum(axis=1) - 2 * x @ centre.T).argmin(axis=1)
        n = np.bincount(near, minlength=len(centre))
        sums = np.stack([np.bincount(near, x[:, j], len(centre)) for j in range(x.shape[1])], axis=1)
        centre = np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], centre)
    return centre


def fit(sample: np.ndarray, rows: int, threshold: float, recall: float, per_cell: int = 8, max_codewords: int = 2048) -> MultiIndex:
    """Codebooks of about sqrt(rows / per_cell) codewords, and the visits that
    find ``recall`` of the sample's pairs at the threshold or over; with too
    few such pairs, of made-up neighbours at exactly the threshold.  Visits grow
    until the recall is met, to all cells if need be; half as many again are made."""
    k = int(min(max_codewords, max(1, np.ceil(np.sqrt(rows / per_cell)))))
    cut = max(1, sample.shape[1] // 2)
    index = MultiIndex(codebook(sample[:, :cut], k), codebook(sample[:, cut:], k, seed=6), 1)
    rng = np.random.default_rng(7)
    asked = sample[rng.choice(len(sample), min(1500, len(sample)), replace=False)]
    q, y = [], []
    for a in range(0, len(asked), 250):
        i, j = np.nonzero(asked[a : a + 250] @ sample.T >= threshold)
        q.append(asked[a + i])
        y.append(sample[j])
    q, y = np.concatenate(q), np.concatenate(y)
    other = (q != y).any(axis=1)
    q, y = q[other], y[other]
    if len(q) < 200:
        q = asked
        side = rng.normal(size=q.shape)
        side -= (side * q).sum(axis=1, keepdims=True) * q
        side /= np.maximum(np.linalg.norm(side, axis=1, keepdims=True), 1e-12)
        y = threshold * q + np.sqrt(1 - threshold**2) * side
    few = rng.choice(len(q), min(3000, len(q)), replace=False)
    q, y = q[few], y[few]
    cells = len(index.left) * len(index.right)
    own = np.concatenate([index.visited(y[a : a + 100], 1)[0][:, 0] for a in range(0, len(y), 100)])
    rank, most = np.full(len(q), cells), min(1024, cells)
    while True:
        late = np.flatnonzero(rank == cells)  # not met so far
        step = max(1, 100_000 // most)
        for a in range(0, len(late), step):
            some = late[a : a + step]
            hit = index.visited(q[some], most)[0] == own[some, None]
            rank[some] = np.where(hit.any(axis=1), hit.argmax(axis=1) + 1, cells)
        need = int(np.quantile(rank, recall, method="higher"))
        if need < cells or most == cells:
            break
        most = min(4 * most, cells)  # visiting all cells is exact
    return MultiIndex(index.left, index.right, int(min(cells, max(2, need + need // 2))))


def _units(vectors: pa.Array, dim: int) -> np.ndarray:
    return _normed(np.asarray(vectors.flatten(), np.float64).reshape(-1, dim))


def _normed(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True)  # no square overflows or vanishes
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _valid(embedding: str):
    """No null, a finite length over zero, and no null or non-finite component."""
    sound = ~F.exists(F.col(embedding), lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.coalesce(F.col(embedding).isNotNull() & sound & F.exists(F.col(embedding), lambda x: x != 0), F.lit(False))


def near_links(spark: SparkSession, nodes: DataFrame, dim: int, threshold: float, recall: float, sample_rows: int, block: int) -> tuple[DataFrame, DataFrame]:
    """((node, n) linked rows, (a, b) links that span the components) of nodes
    (node, copies, v): distinct vectors of one dimension."""
    rows = nodes.count()
    few = nodes.filter(hash_share(F.col("node")) < sample_rows / max(rows, 1)).select("node", "v").collect()
    few = sorted(few)
    index = fit(_normed(np.array([r["v"] for r in few] or np.eye(1, dim), np.float64)), rows, threshold, recall)
    shared = spark.sparkContext.broadcast(index)
    kind = nodes.schema["v"].dataType.simpleString()
    placed_schema = f"node long, copies long, v {kind}, own int, far double, cells array<int>"

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        step = max(1, 2_000_000 // (len(m.left) * dim))
        for b in batches:
            unit = _units(b.column("v"), dim) if b.num_rows else np.zeros((0, dim))
            for a in range(0, b.num_rows, step):
                own = m.visited(unit[a : a + step], 1)[0][:, 0]
                cells, far = m.visited(unit[a : a + step])
                part = b.slice(a, step)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(own.astype(np.int32)), pa.array(far), pa.array(list(cells.astype(np.int32)), pa.list_(pa.int32()))], names=["node", "copies", "v", "own", "far", "cells"])

    placed = written(nodes.select("node", "copies", "v").mapInArrow(place, placed_schema), "placed")
    # a crowded cell is cut into blocks of vectors and blocks of queries, and each pair of blocks is dealt on its own;
    # cells of over one block are fewer than rows times visits / block, and no more than the grid has cells
    own = placed.groupBy(F.col("own").alias("cell")).agg(F.count("*").alias("n"))
    visits = placed.select(F.explode("cells").alias("cell")).groupBy("cell").agg(F.count("*").alias("m"))
    blocks = own.join(visits, "cell").select("cell", F.ceil(F.col("n") / block).cast("int").alias("blocks"), F.ceil(F.col("m") / block).cast("int").alias("parts"))
    blocks = F.broadcast(blocks.filter("blocks > 1 OR parts > 1"))
    index_rows = placed.select(F.col("own").alias("cell"), F.lit(0).alias("asks"), "node", "copies", "v", "own", "far")
    query_rows = placed.select(F.explode("cells").alias("cell"), F.lit(1).alias("asks"), "node", "copies", "v", "own", "far")
    both = index_rows.unionByName(query_rows).join(blocks, "cell", "left")
    n, m = F.coalesce("blocks", F.lit(1)), F.coalesce("parts", F.lit(1))
    held = F.transform(F.sequence(F.lit(0), m - 1), lambda q: F.pmod(F.xxhash64("node"), n).cast("int") * m + q)
    asked = F.transform(F.sequence(F.lit(0), n - 1), lambda i: i * m + F.pmod(F.xxhash64(F.lit(2), "node"), m).cast("int"))
    dealt = both.withColumn("block", F.explode(F.when(F.col("asks") == 0, held).otherwise(asked))).drop("blocks", "parts")
    dealt = dealt.repartition("cell", "block").sortWithinPartitions("cell", "block", "asks", "node")

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        forest = Forest()
        now, held = None, []
        for b in batches:
            if not b.num_rows:
                continue
            unit = _units(b.column("v"), dim)
            cell, blk, asks, node, copies, own, far = (b.column(c).to_numpy(zero_copy_only=False) for c in ("cell", "block", "asks", "node", "copies", "own", "far"))
            edge = np.flatnonzero(np.concatenate(([True], (cell[1:] != cell[:-1]) | (blk[1:] != blk[:-1]) | (asks[1:] != asks[:-1]), [True])))
            for s, e in zip(edge[:-1], edge[1:]):
                at = (cell[s], blk[s])
                if at != now:
                    now, held = at, []
                if asks[s] == 0:
                    held.append((unit[s:e], node[s:e], copies[s:e], far[s:e]))
                    continue
                if not held:
                    continue
                if len(held) > 1:
                    held = [tuple(np.concatenate(p) for p in zip(*held))]
                yu, yn, yc, yf = held[0]
                ids, add = [], []
                for a in range(s, e, 512):
                    z = min(a + 512, e)
                    i, j = np.nonzero(unit[a:z] @ yu.T >= threshold - 1e-9)
                    exact = (unit[a + i] * yu[j]).sum(axis=1) >= threshold
                    i, j = i[exact], j[exact]
                    i, j = i[node[a + i] != yn[j]], j[node[a + i] != yn[j]]
                    if not len(i):
                        continue
                    ids.append(node[a + i])
                    add.append(yc[j])
                    back = ~m.reaches(yu[j], yf[j], own[a + i])  # those that will not ask for this link themselves
                    ids.append(yn[j[back]])
                    add.append(copies[a + i[back]])
                    forest.add(map(tuple, np.unique(np.stack((node[a + i], yn[j]), axis=1), axis=0).tolist()))
                if ids:
                    who, inv = np.unique(np.concatenate(ids), return_inverse=True)
                    total = np.bincount(inv, np.concatenate(add)).astype(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(who), pa.array([None] * len(who), pa.int64()), pa.array(total)], names=["a", "b", "n"])
        a, b = forest.links()
        if a:
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array([0] * len(a), pa.int64())], names=["a", "b", "n"])

    met = written(dealt.mapInArrow(meet, "a long, b long, n long"), "met")
    return met.filter("b IS NULL").groupBy(F.col("a").alias("node")).agg(F.sum("n").alias("n")), met.filter("b IS NOT NULL").select("a", "b")


def near_vectors(vectors: DataFrame, id_col: str = "vec_id", embedding_col: str = "embedding", threshold: float = 0.9, recall: float = 0.999, sample_rows: int = 12_000, block: int = 512) -> DataFrame:
    """(id, n_links, component_id, kept) per row.

    Vectors that are null, zero, or hold null or non-finite components, and
    rows without an id, link with nothing and are their own component.
    Vectors of different dimensions never link.  Equal vectors link.  The
    codebooks are fitted to about ``sample_rows`` rows; all rows are indexed.
    """
    spark = vectors.sparkSession
    ok = _valid("v") & F.col("id").isNotNull()
    kind = "float" if vectors.schema[embedding_col].dataType.simpleString() == "array<float>" else "double"  # floats are exact as they are
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(embedding_col).cast(f"array<{kind}>").alias("v"))
    rows = rows.select("id", F.when(ok, F.col("v")).alias("v"))
    keyed = rows.withColumns({"h1": F.xxhash64("v"), "h2": F.xxhash64(F.lit(1), "v"), "dim": F.size("v")})
    nodes = keyed.filter("v IS NOT NULL").groupBy("h1", "h2", "dim").agg(F.min("id").alias("node"), F.count("*").alias("copies"), F.first("v").alias("v"))
    nodes = written(nodes, "vectors")
    counts = spark.createDataFrame([], "node long, n long")
    links = spark.createDataFrame([], "a long, b long")
    for (dim,) in sorted(nodes.select("dim").distinct().collect()):  # one round for each dimension in use
        n, e = near_links(spark, nodes.filter(F.col("dim") == dim), dim, threshold, recall, sample_rows, block)
        counts, links = counts.unionByName(n), links.unionByName(e)
    comp = components(links, "a", "b")
    known = nodes.select("h1", "h2", "node", "copies").join(counts, "node", "left").join(comp, "node", "left")
    known = known.select("h1", "h2", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n"), F.coalesce("component", "node").alias("root"))
    out = keyed.select("id", "h1", "h2", F.col("v").isNotNull().alias("sound")).join(known, ["h1", "h2"], "left")
    root = F.when(F.col("sound"), F.col("root")).otherwise(F.col("id"))
    return out.select(
        F.col("id").alias(id_col), F.when(F.col("sound"), F.col("n")).otherwise(0).cast("long").alias("n_links"), root.alias("component_id"), F.coalesce(root == F.col("id"), F.lit(True)).alias("kept")
    )
