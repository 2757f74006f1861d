"""What to analyse: attributes, the joins between their tables, thresholds."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_DOMAIN = 10_000  # values of one attribute that a dictionary may hold


@dataclass(frozen=True)
class Attribute:
    """A categorical attribute: a SQL expression over one table, read as text."""

    name: str
    table: str
    expr: str
    values: tuple[str, ...] | None = None  # explicit domain

    def column(self, null_policy: str) -> Column:
        c = F.expr(self.expr).cast("string")
        return F.coalesce(c, F.lit("(null)")) if null_policy == "own_value" else c


@dataclass(frozen=True)
class Edge:
    """Equi-join ``left.left_key = right.right_key``; ``many`` marks a
    many-to-many edge, otherwise ``right_key`` is unique in ``right``."""

    left: str
    right: str
    left_key: str
    right_key: str
    many: bool = False


@dataclass(frozen=True)
class CoverageSpec:
    """Attributes of interest over a connected, acyclic set of tables.

    ``domain``: 'base' takes the values that occur in an attribute's own table
    (a value that never joins is then a pattern of coverage 0), 'joined' those
    of the join.  ``null_policy``: 'unbound_only' lets a null match the unbound
    slot only, 'own_value' makes null a value.
    """

    name: str
    root: str
    attributes: tuple[Attribute, ...]
    edges: tuple[Edge, ...] = ()
    domain: str = "joined"
    null_policy: str = "unbound_only"
    filters: dict[str, str] = field(default_factory=dict)

    @property
    def names(self) -> list[str]:
        return [a.name for a in self.attributes]

    @property
    def tables(self) -> list[str]:
        out = [self.root]
        for e in self.edges:
            out += [t for t in (e.left, e.right) if t not in out]
        return out

    def with_domain(self, domain: str) -> "CoverageSpec":
        return replace(self, domain=domain)

    def validate(self, tables: dict[str, DataFrame]) -> None:
        """Raises ValueError on unknown tables, names that clash, joins that do
        not reach every table exactly once, and attributes that do not resolve."""
        if len(set(self.names)) != len(self.names) or not self.names:
            raise ValueError("attribute names must be distinct and at least one")
        if self.domain not in ("base", "joined") or self.null_policy not in ("unbound_only", "own_value"):
            raise ValueError("unknown domain or null policy")
        reached = {self.root}
        for e in self.edges:
            if e.left not in reached or e.right in reached:
                raise ValueError(f"join {e.left}-{e.right} is cyclic or out of order")
            reached.add(e.right)
        for a in self.attributes:
            if a.table not in reached:
                raise ValueError(f"{a.name}: table {a.table} is not joined")
        for t in reached:
            if t not in tables:
                raise ValueError(f"no table {t}")
            keys = [k for e in self.edges for s, k in ((e.left, e.left_key), (e.right, e.right_key)) if s == t]
            for e in keys:
                if e not in tables[t].columns:
                    raise ValueError(f"{t} has no column {e}")
            for a in self.attributes:
                if a.table == t:
                    kind = tables[t].select(F.expr(a.expr)).schema[0].dataType.typeName()
                    if kind in ("array", "map", "struct", "double", "float", "decimal", "binary"):
                        raise ValueError(f"{a.name} is {kind}: bucketize or extract a category first")


def threshold_rate(rate: float, rows: int) -> int:
    """The share ``rate`` of the join's rows, rounded up, at least 1."""
    return max(1, math.ceil(round(rate * rows, 9)))


@dataclass(frozen=True)
class Share:
    """A threshold as a share of the join's rows, known once they are counted."""

    rate: float

    def of(self, rows: int) -> int:
        return threshold_rate(self.rate, rows)


def threshold_clt(rows_per_group: int = 30) -> int:
    """A fixed row count by the central-limit rule of thumb (20 to 50)."""
    return rows_per_group


def threshold_by_layer(base: int, layers: int, factor: float = 0.5) -> dict[int, int]:
    """Thresholds that fall with the number of bound slots."""
    return {k: max(1, math.ceil(base * factor**k)) for k in range(layers + 1)}


def monotone(by_layer: dict[int, int]) -> bool:
    """Whether pruning is safe: no deeper layer may ask for less."""
    t = [by_layer[k] for k in sorted(by_layer)]
    return all(a <= b for a, b in zip(t, t[1:]))
