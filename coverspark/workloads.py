"""The experiment workloads on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .plans.spec import Attribute, CoverageSpec, Edge
from .storage import few_broadcasts

LO = Edge("lineitem", "orders", "l_orderkey", "o_orderkey")
OC = Edge("orders", "customer", "o_custkey", "c_custkey")
CN = Edge("customer", "nation", "c_nationkey", "n_nationkey")
NR = Edge("nation", "region", "n_regionkey", "r_regionkey")
LP = Edge("lineitem", "part", "l_partkey", "p_partkey")
LS = Edge("lineitem", "supplier", "l_suppkey", "s_suppkey")
SN = Edge("supplier", "nation", "s_nationkey", "n_nationkey")
EC = Edge("events", "customer", "user_id", "c_custkey")
EO = Edge("events", "orders", "user_id", "o_custkey", many=True)
DL = Edge("documents", "labels", "doc_id", "doc_id")
CS = Edge("customer", "supplier", "c_nationkey", "s_nationkey", many=True)

_BAND = "cast(floor((%s + 1000) / 2200) as int)"
_LI = "lineitem"
_A = {
    "oy": ("orders", "year(o_orderdate)"),
    "ls": (_LI, "l_linestatus"),
    "rf": (_LI, "l_returnflag"),
    "sy": (_LI, "year(l_shipdate)"),
    "qb": (_LI, "cast(floor((l_quantity - 1) / 10) as int)"),
    "os": ("orders", "o_orderstatus"),
    "op": ("orders", "o_orderpriority"),
    "pb": ("orders", "cast(floor(o_totalprice / 100000) as int)"),
    "db": (_LI, "cast(floor(round(l_discount * 100, 6) / 3) as int)"),
    "tb": (_LI, "cast(floor(round(l_tax * 100, 6) / 3) as int)"),
    "ln": (_LI, "l_linenumber"),
    "ms": ("customer", "c_mktsegment"),
    "rn": ("region", "r_name"),
    "pt": ("part", "p_type"),
    "et": ("events", "event_type"),
    "hb": ("events", "cast(floor(hour(ts) / 6) as int)"),
    "dw": ("events", "isodow(ts)"),
    "vb": ("events", "case when value < 10 then 0 when value < 50 then 1 when value < 100 then 2 else 3 end"),
    "la": ("documents", "lang"),
    "sr": ("documents", "source"),
    "lb": ("documents", "case when n_chars < 500 then 0 when n_chars < 2000 then 1 when n_chars < 5000 then 2 else 3 end"),
    "qu": ("labels", "quality"),
    "tx": ("labels", "toxic"),
    "cn": ("customer", "c_nationkey"),
    "cb": ("customer", _BAND % "c_acctbal"),
    "sb": ("supplier", _BAND % "s_acctbal"),
    "lab": ("embeddings", "label"),
    "role": ("conversations", "role"),
    "turn": ("conversations", "turn"),
    "host": ("pages", "split(url, '/')[{at}]"),
    "hl": ("pages", "case when length(html) < 1000 then 0 when length(html) < 3000 then 1 else 2 end"),
}


def _attr(n: str) -> Attribute:
    table, expr = _A[n]
    return Attribute(n, table, expr.replace("isodow(ts)", "weekday(ts) + 1").replace("{at}", "2"))


def duck_expr(n: str) -> str:
    """The same expression in DuckDB's dialect (lists count from 1)."""
    return _A[n][1].replace("{at}", "3")


def _spec(name: str, root: str, names: str, *edges: Edge) -> CoverageSpec:
    return CoverageSpec(name, root, tuple(_attr(n) for n in names.split()), edges)


WORKLOADS: dict[str, CoverageSpec] = {
    s.name: s
    for s in (
        _spec("w1", "lineitem", "oy ls", LO),
        _spec("w2", "lineitem", "rf ls sy qb os op pb", LO),
        _spec("w2x", "lineitem", "rf ls sy qb os op pb db tb ln oy ms", LO, OC),
        _spec("w3", "lineitem", "rn ms op pt rf sy", LO, OC, CN, NR, LP),
        _spec("w4", "events", "et hb os op oy ms", EO, OC),
        _spec("w5", "events", "et hb dw vb ms rn", EC, CN, NR),
        _spec("w6", "documents", "la sr lb qu tx", DL),
        _spec("w7", "customer", "ms cn cb sb", CS),
        _spec("w8", "lineitem", "rn sb rf ls sy", LS, SN, NR),
        _spec("w9e", "embeddings", "lab"),
        _spec("w9c", "conversations", "role turn"),
        _spec("w9p", "pages", "host hl"),
    )
}
CORE = ["w1", "w2", "w3", "w4", "w5", "w6", "w7", "w8"]


def load(spark: SparkSession, sf_dir: str, spec: CoverageSpec) -> dict[str, DataFrame]:
    few_broadcasts(spark)
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in spec.tables}


def from_clause(spec: CoverageSpec) -> str:
    """The workload's join in SQL."""
    out = spec.root
    for e in spec.edges:
        out += f" JOIN {e.right} ON {e.left}.{e.left_key} = {e.right}.{e.right_key}"
    return out
