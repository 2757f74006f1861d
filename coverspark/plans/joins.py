"""Joins over narrow coded frames, and the leaf table of value combinations.

The join never carries more than keys and coded attributes.  Many-to-many
edges are not expanded: each side is first counted by join key and codes, and
the counts multiply, which gives the same bag counts from far fewer rows.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .lattice import Lattice
from .spec import MAX_DOMAIN, CoverageSpec, Edge

Tables = dict[str, DataFrame]


@dataclass(frozen=True)
class Dictionary:
    """Values of each attribute in code order (sorted as text)."""

    names: tuple[str, ...]
    values: tuple[tuple[str, ...], ...]

    @property
    def lattice(self) -> Lattice:
        return Lattice(tuple(len(v) for v in self.values))

    def code(self, name: str, col: Column) -> Column:
        """The code of a text column, null for values outside the domain."""
        own = self.values[self.names.index(name)]
        if not own:
            return F.lit(None).cast("int")
        at = F.array_position(F.array(*[F.lit(v) for v in own]), col)
        return F.when(at > 0, at - 1).cast("int")

    def text(self, name: str, code: Column) -> Column:
        own = self.values[self.names.index(name)]
        return F.when(code < 0, F.lit("X")).otherwise(F.get(F.array(*[F.lit(v) for v in own]), code)) if own else F.lit("X")

    def show(self, pattern: Sequence[int]) -> tuple[str, ...]:
        return tuple("X" if c < 0 else v[c] for c, v in zip(pattern, self.values))

    def parse(self, shown: Sequence[str]) -> tuple[int, ...]:
        return tuple(-1 if s == "X" else v.index(s) for s, v in zip(shown, self.values))

    def frame(self, spark) -> DataFrame:
        rows = [(n, v, k) for n, own in zip(self.names, self.values) for k, v in enumerate(own)]
        return spark.createDataFrame(rows, "attr string, value string, code int")


def is_unique(df: DataFrame, key: str) -> bool:
    """Whether no two rows share a key; one partially aggregated shuffle."""
    return df.filter(F.col(key).isNotNull()).groupBy(key).count().filter("count > 1").limit(1).count() == 0


def classify_joins(spec: CoverageSpec, tables: Tables) -> list[Edge]:
    """The spec's edges with ``many`` set by what the keys are."""
    return [Edge(e.left, e.right, e.left_key, e.right_key, not is_unique(tables[e.right], e.right_key)) for e in spec.edges]


def narrow(spec: CoverageSpec, tables: Tables, table: str, extra: Sequence[Column] = ()) -> DataFrame:
    """A table's join keys, prefixed by its name, and its attributes as text."""
    keys = sorted({k for e in spec.edges for t, k in ((e.left, e.left_key), (e.right, e.right_key)) if t == table})
    own = [a.column(spec.null_policy).alias(a.name) for a in spec.attributes if a.table == table]
    df = tables[table]
    if table in spec.filters:
        df = df.filter(spec.filters[table])
    return df.select(*[F.col(k).alias(f"{table}.{k}") for k in keys], *own, *extra)


def joined(spec: CoverageSpec, tables: Tables, extra: dict[str, list[Column]] | None = None) -> DataFrame:
    """The join over narrow frames: one column of text per attribute, and
    ``extra`` columns of its tables as they are named there."""
    extra = extra or {}
    df = narrow(spec, tables, spec.root, extra.get(spec.root, ()))
    for e in spec.edges:
        right = narrow(spec, tables, e.right, extra.get(e.right, ()))
        df = df.join(right, F.col(f"`{e.left}.{e.left_key}`") == F.col(f"`{e.right}.{e.right_key}`"))
    return df.select(*spec.names, *[F.col(f"`{c}`") for c in df.columns if "." not in c and c not in spec.names])


def _counted(spec: CoverageSpec, df: DataFrame, key: str | None) -> DataFrame:
    by = [c for c in df.columns if c in spec.names] + ([key] if key else [])
    return df.groupBy(*[F.col(f"`{c}`") for c in by]).agg(F.sum("n").alias("n") if "n" in df.columns else F.count("*").alias("n"))


def leaf_rows(spec: CoverageSpec, tables: Tables, weight: Column | None = None) -> DataFrame:
    """(attributes as text, n): rows of the join by value combination.

    With ``weight``, an expression over the root table, n sums weights.
    """
    start = [weight.alias("n")] if weight is not None else [F.lit(1).cast("long").alias("n")]
    return counted_join(spec, {t: narrow(spec, tables, t, start if t == spec.root else ()) for t in spec.tables})


def counted_join(spec: CoverageSpec, sides: Tables) -> DataFrame:
    """(attributes, n) of the join of ``sides``, one a table with its join keys and
    such attributes as are wanted, the root's with a column n.

    Tables joined by unique keys are joined row by row with map-side counting
    after it; at a many-to-many edge both sides are counted by key and values first.
    """
    behind: dict[str, list[Edge]] = {}
    for e in spec.edges:
        behind.setdefault(e.left, []).append(e)

    def grown(df: DataFrame, table: str) -> DataFrame:
        for e in behind.get(table, []):
            side = grown(sides[e.right], e.right)
            lk, rk = f"{e.left}.{e.left_key}", f"{e.right}.{e.right_key}"
            if e.many:
                keep = [c for c in df.columns if c != "n"]
                df = df.groupBy(*[F.col(f"`{c}`") for c in keep]).agg(F.sum("n").alias("n")) if "n" in df.columns else df
                side = _counted(spec, side, rk).withColumnRenamed("n", "m")
                df = df.join(side, F.col(f"`{lk}`") == F.col(f"`{rk}`")).withColumn("n", F.col("n") * F.col("m")).drop("m", rk)
            else:
                df = df.join(side, F.col(f"`{lk}`") == F.col(f"`{rk}`")).drop(rk)
        return df

    got = grown(sides[spec.root], spec.root)
    return got.groupBy(*[n for n in spec.names if n in got.columns]).agg(F.sum("n").alias("n"))


def dictionary(spec: CoverageSpec, tables: Tables, leaves: DataFrame | None = None) -> Dictionary:
    """Domains, each at most MAX_DOMAIN values: explicit, of the base tables, or of the join."""
    found: dict[str, list[str]] = {a.name: list(a.values) for a in spec.attributes if a.values is not None}
    frames = [leaves] if spec.domain == "joined" and leaves is not None else [tables[t].select(*[a.column(spec.null_policy).alias(a.name) for a in spec.attributes if a.table == t]) for t in spec.tables]
    for df in frames:
        names = [c for c in df.columns if c in spec.names and c not in found]
        if names:
            row = df.agg(*[F.sort_array(F.collect_set(c)).alias(c) for c in names]).first()
            found |= {c: list(row[c]) for c in names}
    for n, v in found.items():
        if len(v) > MAX_DOMAIN:
            raise ValueError(f"{n} has {len(v)} values: bucketize it")
    return Dictionary(tuple(spec.names), tuple(tuple(sorted(found[n], key=lambda s: s.encode())) for n in spec.names))


def coded(leaves: DataFrame, words: Dictionary) -> DataFrame:
    """(codes c0.., n), -1 where a value is null or outside its domain."""
    cols = [F.coalesce(words.code(n, F.col(n)), F.lit(-1)).alias(f"c{k}") for k, n in enumerate(words.names)]
    return leaves.select(*cols, "n")
