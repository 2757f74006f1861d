"""SQL texts, for an independent engine, of what the coverage queries return."""

from __future__ import annotations

from .plans.spec import CoverageSpec, Share
from .workloads import duck_expr, from_clause


def joined(spec: CoverageSpec) -> str:
    cols = ", ".join(f"CAST({duck_expr(n)} AS VARCHAR) AS {n}" for n in spec.names)
    return f"SELECT {cols} FROM {from_clause(spec)}"


def leaves(spec: CoverageSpec) -> str:
    by = ", ".join(spec.names)
    return f"WITH j AS ({joined(spec)}) SELECT {by}, count(*) AS n FROM j GROUP BY {by}"


def cube(spec: CoverageSpec, source: str = "j", total: str = "count(*)") -> str:
    slots = ", ".join(f"CASE WHEN grouping({n}) = 1 THEN 'X' ELSE {n} END AS {n}" for n in spec.names)
    return f"SELECT {slots}, {total} AS coverage FROM {source} GROUP BY CUBE ({', '.join(spec.names)})"


def base_domain(spec: CoverageSpec, name: str) -> str:
    a = next(a for a in spec.attributes if a.name == name)
    return f"SELECT DISTINCT CAST({duck_expr(name)} AS VARCHAR) AS {name} FROM {a.table}"


def grid_ctes(spec: CoverageSpec, rows: str | None = None, total: str = "count(*)", zero: str = "0") -> str:
    """WITH list that ends in g(attributes, coverage, parent counts, layer)."""
    n = spec.names
    dom = [base_domain(spec, a) if spec.domain == "base" else f"SELECT DISTINCT {a} FROM j" for a in n]
    doms = ", ".join(f"d_{a} AS (SELECT {a} FROM ({d}) UNION ALL SELECT 'X')" for a, d in zip(n, dom))
    up = ", ".join(f"max(CASE WHEN {a} = 'X' THEN coverage END) OVER ({_others(n, a)}) AS up_{a}" for a in n)
    layer = " + ".join(f"CASE WHEN {a} = 'X' THEN 0 ELSE 1 END" for a in n)
    return f"""WITH j AS ({rows or joined(spec)}), c AS ({cube(spec, total=total)}), {doms},
grid AS (SELECT {", ".join(n)}, coalesce(c.coverage, {zero}) AS coverage FROM {" CROSS JOIN ".join(f"d_{a}" for a in n)} LEFT JOIN c USING ({", ".join(n)})),
g AS (SELECT *, {up}, CAST({layer} AS INTEGER) AS layer FROM grid)"""


def _others(names: list[str], own: str) -> str:
    rest = [x for x in names if x != own]
    return f"PARTITION BY {', '.join(rest)}" if rest else ""


def _is_mup(spec: CoverageSpec, tau: str) -> str:
    return f"coverage < {tau} AND " + " AND ".join(f"({a} = 'X' OR up_{a} >= {tau})" for a in spec.names)


def pattern_coverage(spec: CoverageSpec) -> str:
    return f"{grid_ctes(spec)} SELECT {', '.join(spec.names)}, coverage FROM g"


def mups(spec: CoverageSpec, tau: int | str | Share, where: str = "TRUE") -> str:
    return f"{grid_ctes(spec)} SELECT {', '.join(spec.names)}, layer, coverage FROM g WHERE {_is_mup(spec, _absolute(tau))} AND {where}"


def mup_layers(spec: CoverageSpec, tau: int | str) -> str:
    return f"{grid_ctes(spec)}, m AS (SELECT layer FROM g WHERE {_is_mup(spec, str(tau))}) SELECT layer, count(*) AS mups, count(*) / CAST((SELECT count(*) FROM m) AS DOUBLE) AS share FROM m GROUP BY layer"


def patterns_up_to(spec: CoverageSpec, layer: int) -> str:
    return f"{grid_ctes(spec)} SELECT {', '.join(spec.names)}, coverage FROM g WHERE layer <= {layer}"


def status_up_to(spec: CoverageSpec, layer: int, tau: int) -> str:
    return f"{grid_ctes(spec)} SELECT {', '.join(spec.names)}, coverage >= {tau} AS covered FROM g WHERE layer <= {layer}"


def topdown_ops(spec: CoverageSpec, tau: int | Share) -> str:
    tau = _absolute(tau)
    all_up = " AND ".join(f"({a} = 'X' OR up_{a} >= {tau})" for a in spec.names)
    return f"{grid_ctes(spec)} SELECT count(*) AS count_ops FROM g WHERE {all_up}"


def _least_child(spec: CoverageSpec) -> str:
    n = spec.names
    per = ", ".join(f"CASE WHEN {a} = 'X' THEN min(CASE WHEN {a} <> 'X' THEN coverage END) OVER ({_others(n, a)}) END AS lo_{a}, CASE WHEN {a} = 'X' THEN max(CASE WHEN {a} <> 'X' THEN coverage END) OVER ({_others(n, a)}) END AS hi_{a}" for a in n)
    return f"h AS (SELECT *, {per} FROM g)"


def bottomup_ops(spec: CoverageSpec, tau: int | Share) -> str:
    tau = _absolute(tau)
    low = " OR ".join(f"coalesce(lo_{a} < {tau}, FALSE)" for a in spec.names)
    return f"{grid_ctes(spec)}, {_least_child(spec)} SELECT count(*) AS count_ops FROM h WHERE layer = {len(spec.names)} OR {low}"


def border(spec: CoverageSpec, tau: int | Share) -> str:
    tau = _absolute(tau)
    high = " OR ".join(f"coalesce(hi_{a} >= {tau}, FALSE)" for a in spec.names)
    return f"{grid_ctes(spec)}, {_least_child(spec)} SELECT count(*) FILTER (WHERE {_is_mup(spec, str(tau))}) AS maximal_uncovered, count(*) FILTER (WHERE coverage >= {tau} AND NOT ({high})) AS minimal_covered FROM h"


def value_cardinalities(spec: CoverageSpec) -> str:
    per = " UNION ALL ".join(f"SELECT '{a}' AS attr, {a} AS value, count(*) AS n FROM j WHERE {a} IS NOT NULL GROUP BY {a}" for a in spec.names)
    return f"WITH j AS ({joined(spec)}) {per}"


def lattice_layers(spec: CoverageSpec) -> str:
    return f"{grid_ctes(spec)} SELECT layer, count(*) AS nodes FROM g GROUP BY layer"


def pattern_graph(spec: CoverageSpec, tau: int) -> str:
    return f"{grid_ctes(spec)} SELECT {', '.join(spec.names)}, layer, coverage, coverage >= {tau} AS covered, ({_is_mup(spec, str(tau))}) AS is_mup FROM g"


# fixed values: the hash constants of the correlated sampler
K, B, M = 1103515245, 12345, 2147483647


def kept(key: str, rate: float, k: int = K, b: int = B) -> str:
    return f"(({k} * CAST({key} AS BIGINT) + {b}) % {M}) < {rate * M!r}"


def correlated_leaves(spec: CoverageSpec, rate: float) -> str:
    e = next((e for e in spec.edges if e.many), spec.edges[0])
    rows = f"{joined(spec)} WHERE {kept(f'{e.left}.{e.left_key}', rate)} AND {kept(f'{e.right}.{e.right_key}', rate)}"
    by = ", ".join(spec.names)
    return f"WITH j AS ({rows}) SELECT {by}, count(*) * CAST({1 / rate!r} AS DOUBLE) AS n FROM j GROUP BY {by}"


def correlated_mups(spec: CoverageSpec, rate: float, tau: float) -> str:
    e = next((e for e in spec.edges if e.many), spec.edges[0])
    rows = f"{joined(spec)} WHERE {kept(f'{e.left}.{e.left_key}', rate)} AND {kept(f'{e.right}.{e.right_key}', rate)}"
    full = f"full_j AS ({joined(spec)})"
    text = grid_ctes(spec, rows, f"count(*) * {1 / rate!r}", "0.0")
    for a in spec.names:  # the lattice is that of the exact join
        text = text.replace(f"SELECT DISTINCT {a} FROM j", f"SELECT DISTINCT {a} FROM full_j")
    text = text.replace("WITH j AS", f"WITH {full}, j AS", 1)
    return f"{text} SELECT {', '.join(spec.names)}, layer, round(coverage, 6) AS coverage FROM g WHERE {_is_mup(spec, repr(float(tau)))}"


def distinct_sample(strata: list[str], key: str, table: str, columns: list[str], rate: float, f: int, s: int, seed: int = 1) -> str:
    """WITH list that ends in kept(columns, regime, w)."""
    by = ", ".join(strata)
    limit = f + s / rate
    return f"""WITH q AS (SELECT *, count(*) OVER (PARTITION BY {by}) AS freq,
  row_number() OVER (PARTITION BY {by} ORDER BY md5('{seed}:' || CAST({key} AS VARCHAR)), {", ".join(columns)}) AS rk, {kept(key, rate)} AS tail FROM {table}),
kept AS (SELECT *, CASE WHEN freq <= {f} THEN 1 WHEN freq <= {limit} THEN 2 ELSE 3 END AS regime,
  CASE WHEN freq <= {f} THEN 1.0 WHEN freq <= {limit} THEN CASE WHEN rk > {f} THEN greatest(1.0, (CAST(freq AS DOUBLE) - {f}) / {s}) ELSE 1.0 END ELSE CASE WHEN rk > {f} THEN {1 / rate!r} ELSE 1.0 END END AS w
  FROM q WHERE freq <= {f} OR (freq <= {limit} AND rk <= {f + s}) OR (freq > {limit} AND (rk <= {f} OR tail)))"""


def _absolute(tau: int | float | str | Share) -> str:
    return threshold(tau.rate) if isinstance(tau, Share) else str(tau)


def threshold(t: float, rows: str = "(SELECT count(*) FROM j)") -> str:
    return f"CAST(greatest(1, ceil(round({t!r} * {rows}, 9))) AS BIGINT)"


def threshold_table(shares: tuple[float, ...], fixed: tuple[int, ...]) -> str:
    """t(t, tau): shares of the join's rows, and fixed numbers of rows under t = 0."""
    return "t(t, tau) AS (" + " UNION ALL ".join([f"SELECT CAST({t!r} AS DOUBLE), {threshold(t)}" for t in shares] + [f"SELECT CAST(0 AS DOUBLE), CAST({n} AS BIGINT)" for n in fixed]) + ")"


def mup_grid(spec: CoverageSpec, shares: tuple[float, ...], fixed: tuple[int, ...]) -> str:
    return f"{grid_ctes(spec)}, {threshold_table(shares, fixed)} SELECT t, tau, layer, count(*) AS mups FROM g CROSS JOIN t WHERE {_is_mup(spec, 't.tau')} GROUP BY t, tau, layer"


def breadth_ops_grid(spec: CoverageSpec, shares: tuple[float, ...], fixed: tuple[int, ...]) -> str:
    all_up = " AND ".join(f"({a} = 'X' OR up_{a} >= t.tau)" for a in spec.names)
    low = " OR ".join(f"coalesce(lo_{a} < t.tau, FALSE)" for a in spec.names)
    head = f"{grid_ctes(spec)}, {_least_child(spec)}, {threshold_table(shares, fixed)}"
    return f"""{head} SELECT t, tau, 'topdown' AS method, count(*) AS count_ops FROM h CROSS JOIN t WHERE {all_up} GROUP BY t, tau
UNION ALL SELECT t, tau, 'bottomup', count(*) FROM h CROSS JOIN t WHERE layer = {len(spec.names)} OR {low} GROUP BY t, tau"""


def mups_by_layer(spec: CoverageSpec, base: int, factor: float = 0.5) -> str:
    tau = lambda k: f"greatest(1, ceil({base} * pow({factor!r}, {k})))"
    up = " AND ".join(f"({a} = 'X' OR up_{a} >= {tau('layer - 1')})" for a in spec.names)
    return f"{grid_ctes(spec)} SELECT {', '.join(spec.names)}, layer, coverage FROM g WHERE coverage < {tau('layer')} AND {up}"


def risk_report(spec: CoverageSpec, tau: int) -> str:
    said = ", ".join(f"CASE WHEN {a} <> 'X' THEN '{a} = ' || {a} END" for a in spec.names)
    return f"{grid_ctes(spec)} SELECT layer, coalesce(nullif(concat_ws(' and ', {said}), ''), 'any') AS \"group\", CAST(coverage AS DOUBLE) AS coverage FROM g WHERE {_is_mup(spec, str(tau))}"


def sampled_rows(spec: CoverageSpec, tables: dict[str, str], where: str = "TRUE", weight: str | None = None) -> str:
    """The join's attribute rows with some tables replaced by subqueries, and a column w if rows are weighted."""
    cols = ", ".join(f"CAST({duck_expr(n)} AS VARCHAR) AS {n}" for n in spec.names) + (f", {weight} AS w" if weight else "")
    frm = from_clause(spec)
    for t, sub in tables.items():
        head = f"{t} " if frm.startswith(f"{t} ") or frm == t else None
        frm = frm.replace(t, f"({sub}) {t}", 1) if head else frm.replace(f"JOIN {t} ON", f"JOIN ({sub}) {t} ON", 1)
    return f"SELECT {cols} FROM {frm} WHERE {where}"


def estimated_grid(spec: CoverageSpec, rows: str, total: str) -> str:
    """The grid of estimates over the lattice of the exact join, as a subquery."""
    text = grid_ctes(spec, rows, f"round({total}, 6)", "0.0")
    for a in spec.names:
        text = text.replace(f"SELECT DISTINCT {a} FROM j", f"SELECT DISTINCT {a} FROM full_j")
    text = text.replace("WITH j AS", f"WITH full_j AS ({joined(spec)}), j AS", 1)
    return f"{text} SELECT * FROM g"


def accuracy(spec: CoverageSpec, sampler: str, estimates: dict[float, tuple[str, str]], shares: tuple[float, ...]) -> str:
    """Agreement of maximal patterns and statuses by rate and threshold; ``estimates`` maps rates to (rows, total)."""
    n, ups = spec.names, [f"up_{a}" for a in spec.names]
    x = " UNION ALL ".join(f"SELECT CAST({r!r} AS DOUBLE) AS rate, * FROM ({estimated_grid(spec, rows, total)})" for r, (rows, total) in estimates.items())
    ren = ", ".join([f"e.{a}" for a in n] + ["e.coverage AS ec"] + [f"e.{u} AS e_{u}" for u in ups] + ["x.rate", "x.coverage AS xc"] + [f"x.{u} AS x_{u}" for u in ups])
    mup = lambda c, k: f"({c} < tau AND " + " AND ".join(f"({a} = 'X' OR {k}_up_{a} >= tau)" for a in n) + ")"
    return f"""{grid_ctes(spec)}, {threshold_table(shares, ())}, x AS ({x}),
b AS (SELECT {ren} FROM g e JOIN x USING ({", ".join(n)})),
f AS (SELECT rate, t, tau, {mup("ec", "e")} AS em, {mup("xc", "x")} AS xm, ec >= tau AS eu, xc >= tau AS xu FROM b CROSS JOIN t),
s AS (SELECT rate, t, tau, count(*) AS lattice, count(*) FILTER (WHERE em AND xm) AS both_, count(*) FILTER (WHERE em OR xm) AS either_, count(*) FILTER (WHERE em) AS ne, count(*) FILTER (WHERE xm) AS nx,
  count(*) FILTER (WHERE xu AND NOT eu) AS false_covered, count(*) FILTER (WHERE eu AND NOT xu) AS false_uncovered FROM f GROUP BY rate, t, tau),
q AS (SELECT *, CASE WHEN nx = 0 THEN CAST(ne = 0 AS INTEGER) ELSE both_ / nx END AS p, CASE WHEN ne = 0 THEN CAST(nx = 0 AS INTEGER) ELSE both_ / ne END AS r FROM s)
SELECT '{sampler}' AS sampler, rate, t, tau, round((lattice - either_ + both_) / lattice, 9) AS mup_accuracy, round(p, 9) AS precision, round(r, 9) AS recall,
  round(CASE WHEN p + r = 0 THEN 0 ELSE 2 * p * r / (p + r) END, 9) AS f1, round(CASE WHEN either_ = 0 THEN 1 ELSE both_ / either_ END, 9) AS jaccard,
  round((lattice - false_covered - false_uncovered) / lattice, 9) AS class_accuracy, false_covered, false_uncovered FROM q"""
