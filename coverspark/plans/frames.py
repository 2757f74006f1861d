"""The pattern grid as DataFrames: the definition check and a level search
without a driver loop over patterns."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import written
from .joins import Dictionary
from .lattice import Lattice
from .spec import Share


def pattern_grid(spark, words: Dictionary, leaves: DataFrame) -> DataFrame:
    """(attributes as text with 'X', coverage) of every pattern, zeros included.

    ``leaves`` is text-coded (attributes, n).  Meant for lattices small enough
    to enumerate; the cross join is over domains, never over data.
    """
    names = [*words.names]
    cube = leaves.cube(*names).agg(F.sum("n").alias("coverage"), F.grouping_id().alias("gid"))
    k = len(names)
    slot, ok = [], F.lit(True)
    for i, n in enumerate(names):
        free = F.shiftrightunsigned("gid", k - 1 - i).bitwiseAND(F.lit(1)) == 1
        slot.append(F.when(free, F.lit("X")).otherwise(F.col(n)).alias(n))
        ok = ok & (free | F.col(n).isNotNull())
    counts = cube.filter(ok).select(*slot, "coverage")
    domains = [spark.createDataFrame([(v,) for v in ("X", *own)], f"{n} string") for n, own in zip(names, words.values)]
    grid = reduce(lambda a, b: a.crossJoin(F.broadcast(b)), domains)
    return grid.join(counts, names, "left").select(*names, F.coalesce("coverage", F.lit(0)).alias("coverage"))


def with_parents(grid: DataFrame, names: list[str]) -> DataFrame:
    """Adds layer and the smallest coverage of any parent (null at the root):
    for each attribute a window over the others finds the row where it is X."""
    parents = []
    for n in names:
        w = Window.partitionBy(*[c for c in names if c != n]) if len(names) > 1 else Window.partitionBy(F.lit(1))
        at_x = F.max(F.when(F.col(n) == "X", F.col("coverage"))).over(w)
        parents.append(F.when(F.col(n) != "X", at_x))
    bound = sum((F.when(F.col(n) != "X", 1).otherwise(0) for n in names), F.lit(0))
    low = parents[0] if len(parents) == 1 else F.least(*parents)
    return grid.withColumn("least_parent", low).withColumn("layer", bound.cast("int"))


def mups_by_definition(grid: DataFrame, names: list[str], tau: int | Share) -> DataFrame:
    if isinstance(tau, Share):
        tau = tau.of(int(grid.agg(F.max("coverage")).first()[0] or 0))  # the root's coverage
    g = with_parents(grid, names)
    return g.filter((F.col("coverage") < tau) & F.coalesce(F.col("least_parent") >= tau, F.lit(True))).select(*names, "layer", "coverage")


def pattern_graph(grid: DataFrame, names: list[str], tau: int) -> tuple[DataFrame, DataFrame]:
    """(nodes, edges) of the lattice with status."""
    g = with_parents(grid, names)
    up = F.col("coverage") >= tau
    nodes = g.select(*names, "layer", "coverage", up.alias("covered"), (~up & F.coalesce(F.col("least_parent") >= tau, F.lit(True))).alias("is_mup"))
    key = lambda free: F.concat_ws("|", *[F.lit("X") if n == free else F.col(n) for n in names])
    edges = [nodes.filter(F.col(n) != "X").select(key(n).alias("parent"), key(None).alias("child"), F.lit(n).alias("slot")) for n in names]
    return nodes, reduce(DataFrame.unionByName, edges)


def _digit(lat: Lattice, i: int):
    return F.pmod(F.floor(F.col("id") / F.lit(lat.radix[i]).cast("long")), F.lit(lat.cards[i] + 1)).cast("int")


def _counts(lat: Lattice, codes: DataFrame, cand: DataFrame) -> DataFrame:
    """(id, mask, coverage) of candidates (id, mask)."""
    from .counting import _masked_id

    masks = [r[0] for r in cand.select("mask").distinct().collect()]  # at most 2^k
    each = codes.withColumn("mask", F.explode(F.array(*[F.lit(m).cast("long") for m in sorted(masks)])))
    ids = each.select(_masked_id(lat, F.col("mask")).alias("id"), "n").groupBy("id").agg(F.sum("n").alias("coverage"))
    return cand.join(ids, "id", "left").select("id", "mask", F.coalesce("coverage", F.lit(0)).alias("coverage"))


def _absolute(codes: DataFrame, tau: int | Share) -> int:
    return tau.of(codes.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]) if isinstance(tau, Share) else tau


def bottom_up_search(spark, words: Dictionary, codes: DataFrame, tau: int | Share) -> DataFrame:
    """From all leaves upwards, every level a written table: the leaves are
    enumerated by the executors, and only uncovered nodes send their parents on.
    A node is maximal if as many of its parents as it has are covered."""
    lat, tau = words.lattice, _absolute(codes, tau)
    k, place, leaf = len(lat.cards), 1, F.lit(0).cast("long")
    for i, c in enumerate(lat.cards):
        leaf = leaf + (F.pmod(F.floor(F.col("i") / place), F.lit(c)).cast("long") + 1) * F.lit(lat.radix[i]).cast("long")
        place *= c
    cand = spark.range(lat.leaves).toDF("i").select(leaf.alias("id"), F.lit((1 << k) - 1).cast("long").alias("mask"))
    level, found = written(_counts(lat, codes, cand), "level"), []
    for bound in range(k, -1, -1):
        low = level.filter(F.col("coverage") < tau)
        if bound == 0:
            found.append(low.withColumn("layer", F.lit(0)))
            break
        ups = [low.filter(F.shiftrightunsigned("mask", i).bitwiseAND(F.lit(1)) == 1).select("id", "coverage", (F.col("id") - _digit(lat, i) * F.lit(lat.radix[i])).alias("up"), F.col("mask").bitwiseXOR(F.lit(1 << i)).alias("up_mask")) for i in range(k)]
        ups = written(reduce(DataFrame.unionByName, ups), "parents")
        above = written(_counts(lat, codes, ups.select(F.col("up").alias("id"), F.col("up_mask").alias("mask")).distinct()), "level")
        if above.isEmpty():
            break
        covered = ups.join(above.filter(F.col("coverage") >= tau).select(F.col("id").alias("up")), "up").groupBy("id").agg(F.first("coverage").alias("coverage"), F.count("*").alias("n"))
        found.append(covered.filter(F.col("n") == bound).select("id", F.lit(0).cast("long").alias("mask"), "coverage").withColumn("layer", F.lit(bound)))
        level = above
    shown = [words.text(n, _digit(lat, i) - 1).alias(n) for i, n in enumerate(words.names)]
    if not found:
        return level.limit(0).select(*shown, F.lit(0).alias("layer"), "coverage")
    return reduce(DataFrame.unionByName, found).select(*shown, "layer", "coverage")


def level_search(spark, words: Dictionary, codes: DataFrame, tau: int | Share, max_layer: int | None = None) -> DataFrame:
    """Breadth-first search with the frontier, the covered set and the answer
    as written tables: nothing but a count a level reaches the driver.

    ``codes`` is the coded leaf table.  Candidates of the next level come from
    binding slots to the right of the last bound one; a candidate stays if the
    number of its covered parents equals its layer.
    """
    lat, tau = words.lattice, _absolute(codes, tau)
    k = len(lat.cards)
    radix = [F.lit(r).cast("long") for r in lat.radix]

    def digit(i: int):
        return _digit(lat, i)

    def counted(cand: DataFrame) -> DataFrame:
        return _counts(lat, codes, cand)

    level = written(counted(spark.createDataFrame([(0, 0)], "id long, mask long")), "level")
    found = [level.filter(F.col("coverage") < tau).withColumn("layer", F.lit(0))]
    for depth in range(1, (k if max_layer is None else max_layer) + 1):
        up = level.filter(F.col("coverage") >= tau).select("id", "mask")
        grown = []
        for i in range(k):
            right = up.filter(F.shiftrightunsigned("mask", i) == 0)
            one = right.select("id", "mask", F.explode(F.sequence(F.lit(1), F.lit(lat.cards[i]))).alias("v"))
            grown.append(one.select((F.col("id") + F.col("v") * radix[i]).alias("id"), F.col("mask").bitwiseOR(F.lit(1 << i)).alias("mask")))
        cand = reduce(DataFrame.unionByName, grown)
        ups = [cand.filter(F.shiftrightunsigned("mask", i).bitwiseAND(F.lit(1)) == 1).select("id", "mask", (F.col("id") - digit(i) * radix[i]).alias("parent")) for i in range(k)]
        known = reduce(DataFrame.unionByName, ups).join(up.select(F.col("id").alias("parent")), "parent", "left_semi")
        full = known.groupBy("id", "mask").agg(F.count("*").alias("parents")).filter(F.col("parents") == depth).select("id", "mask")
        full = written(full, "candidates")
        level = written(counted(full), "level")
        if level.limit(1).count() == 0:
            break
        found.append(level.filter(F.col("coverage") < tau).withColumn("layer", F.lit(depth)))
    out = reduce(DataFrame.unionByName, found)
    shown = [words.text(n, digit(i) - 1).alias(n) for i, n in enumerate(words.names)]
    return out.select(*shown, "layer", "coverage")
