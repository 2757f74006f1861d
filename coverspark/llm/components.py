"""Connected components of a link table by alternating star contractions.

Each round points every node at the smallest node it can see, once over all
neighbours and once over the smaller ones, until the table is a forest of
stars.  Rounds grow with the logarithm of the component size, every step is a
partially aggregated minimum plus a join, and each round is written to the
shared folder so that no round recomputes the ones before.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.joins import join_counted
from .common import remove, written


class Forest:
    """Links that span what all links added so far connect."""

    def __init__(self) -> None:
        self.parent: dict[int, int] = {}

    def root(self, i: int) -> int:
        parent = self.parent
        while (p := parent.setdefault(i, i)) != i:
            parent[i] = parent.setdefault(p, p)
            i = p
        return i

    def add(self, links: Iterable[tuple[int, int]]) -> None:
        for a, b in links:
            a, b = self.root(a), self.root(b)
            if a != b:
                self.parent[max(a, b)] = min(a, b)

    def links(self) -> tuple[list[int], list[int]]:
        got = [(i, r) for i in [*self.parent] if (r := self.root(i)) != i]
        return [a for a, _ in got], [b for _, b in got]


def thinned(links: DataFrame, most: int = 500_000) -> DataFrame:
    """(a, b): links that connect what ``links`` (a, b) connect.  Each task
    gives a forest of what it has read, anew after ``most`` nodes, so its
    memory is bounded and a crowd of links comes out as few."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest = Forest()

        def out() -> pa.RecordBatch:
            a, b = forest.links()
            return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

        for batch in batches:
            pairs = np.stack((batch.column("a").to_numpy(), batch.column("b").to_numpy()), axis=1)
            forest.add(map(tuple, np.unique(pairs, axis=0).tolist()))
            if len(forest.parent) > most:
                yield out()
                forest = Forest()
        yield out()

    return links.select("a", "b").mapInArrow(run, "a long, b long")


def _fold(edges: DataFrame) -> DataFrame:
    """Each link once, larger end first, without loops."""
    return edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def _by_one_task(edges: DataFrame) -> DataFrame:
    """(node, component) of few links."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest = Forest()
        for batch in batches:
            forest.add(zip(batch.column("a").to_pylist(), batch.column("b").to_pylist()))
        nodes = [*forest.parent]
        yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([forest.root(i) for i in nodes], pa.int64())], names=["node", "component"])

    return edges.coalesce(1).mapInArrow(run, "node long, component long")


def components(links: DataFrame, a: str, b: str, max_rounds: int = 60, few: int = 100_000) -> DataFrame:
    """(node, component) for every node of a link; component is the smallest
    node that can be reached.  No links give an empty table; links from a node
    to itself, reversed and repeated links change nothing; null ends are left out.
    A table of at most ``few`` links, which is counted, is settled by one task;
    both ways give the same rows."""
    edges = written(_fold(links.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).dropna()), "links")
    mark = _mark(edges)
    if mark[0] <= few:
        return _by_one_task(edges)
    for _ in range(max_rounds):
        if not mark[0]:
            break
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        up = F.sum((F.col("b") > F.col("a")).cast("long")).alias("n")  # a hub may have a third of all links
        low = written(both.groupBy("a").agg(F.min("b").alias("low"), up).select("a", F.least("a", "low").alias("low"), "n").filter("n > 0"), "low")
        large = join_counted(both.filter("b > a"), low, ["a"], "n").select(F.col("b").alias("a"), F.col("low").alias("b"))
        large = _fold(large)
        low = large.groupBy("a").agg(F.min("b").alias("low"))
        small = large.join(low, "a")
        small = small.select("a", F.col("low").alias("b")).unionByName(small.select(F.col("b").alias("a"), F.col("low").alias("b")))
        after = written(_fold(small), "links")
        now = _mark(after)
        remove(edges)
        remove(low)
        edges, mark, before = after, now, mark
        if now == before:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(
        edges.select(F.col("b").alias("node"), F.col("b").alias("component"))
    ).distinct()
