"""The experiments as queries: grids over thresholds, rates, counters and searches."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import measures, oracles
from .plans import frames
from .plans.counting import JoinIndexCounter, SummaryCounter, UniversalCounter
from .plans.index import Rids, append_rows, cardinalities, one_hot, value_rows
from .plans.joins import coded, dictionary, joined, leaf_rows
from .plans.lattice import layer
from .plans.spec import CoverageSpec, threshold_rate
from .registry import TENTH, W8_COARSE, F_, S_, _LI, _counter, _leaves, _one_hot_sql, _shown, approximate, indexes, summary
from .registry_ops import event_stream
from .sampling import samplers
from .search.lattice_search import find_mups
from .storage import collected, shared_path, written
from .streaming import coverage as streams
from .workloads import CORE, WORKLOADS, duck_expr, load

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
SHARES, FIXED = (0.1, 0.01, 0.001, 0.0001), (30, 1)
METHODS = ("topdown", "bottomup", "dive", "priority")
#: row keys by which a workload's tables are sampled each on its own, and the key that numbers the root's rows
ROW_KEYS = {"w4": {"events": "event_id", "orders": "o_orderkey"}, "w5": {"events": "event_id"}, "w8": {"lineitem": "l_orderkey"}}
ROOT_KEY = {"w5": "event_id", "w8": "l_orderkey * 10 + l_linenumber"}
ROOT_COLUMNS = {"w5": ["event_id"], "w8": _LI}


def register(name: str, query: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered already")
    QUERIES[name] = query
    if sql is not None:
        SQL[name] = sql


def thresholds(counter: SummaryCounter, shares=SHARES, fixed=FIXED) -> list[tuple[float, int]]:
    """(share, threshold): shares of the join's rows, fixed numbers under share 0."""
    n = int(counter.count(counter.lattice.root))
    return [(t, threshold_rate(t, n)) for t in shares] + [(0.0, k) for k in fixed]


# ---- answers and count operations by threshold


def q_mup_grid(spec, spark, sf_dir):
    """How many maximal uncovered patterns each layer holds, by threshold."""
    c = summary(spark, sf_dir, spec)
    rows = []
    for t, tau in thresholds(c):
        by: dict[int, int] = {}
        for p in find_mups(c, tau, "topdown").mups:
            by[layer(p)] = by.get(layer(p), 0) + 1
        rows += [(t, tau, k, n) for k, n in by.items()]
    return spark.createDataFrame(rows, "t double, tau long, layer int, mups long")


def q_breadth_ops(spec, spark, sf_dir):
    c = summary(spark, sf_dir, spec)
    rows = [(t, tau, m, find_mups(c, tau, m).stats.count_ops) for t, tau in thresholds(c) for m in ("topdown", "bottomup")]
    return spark.createDataFrame(rows, "t double, tau long, method string, count_ops long")


def q_ops_grid(spec, spark, sf_dir):
    """Count operations and time of all searches by threshold."""
    c = summary(spark, sf_dir, spec)
    rows = [(t, *r) for t, tau in thresholds(c) for r in measures.count_operations(c, [tau], [*METHODS])]
    return spark.createDataFrame(rows, "t double, tau int, method string, count_ops long, rounds long, inferred long, mups long, millis long")


# ---- searches on every counter


def q_counter_search(spec, kind, method, tau, spark, sf_dir):
    """A search whose counts are Spark jobs on an index, statuses settled early."""
    c = _counter(kind, spec, spark, sf_dir)
    return find_mups(c, tau, method, batch=512, early=True).frame()


def q_count_entry(spec, strategy, bound, spark, sf_dir):
    c = JoinIndexCounter(spark, indexes(spark, sf_dir, spec), strategy)
    return _shown(c, c.frame([p for p in c.lattice.all_patterns() if layer(p) <= bound]))


def q_stages(spec, share, bound, spark, sf_dir):
    """How many arrays a status needs when combining stops at the threshold."""
    c = UniversalCounter(spark, indexes(spark, sf_dir, spec))
    ps = [p for p in c.lattice.all_patterns() if 1 <= layer(p) <= bound]
    got = c.early_stop(ps, threshold_rate(share, c.rows)).withColumn("bound", F.lit(0))
    sizes = spark.createDataFrame([(c.lattice.pattern_id(p), layer(p)) for p in ps], "pattern_id long, slots int")
    return got.join(sizes, "pattern_id").groupBy("slots").agg(F.count("*").alias("patterns"), F.sum(F.col("covered").cast("long")).alias("covered"))


def _stages_sql(spec: CoverageSpec, share: float, bound: int) -> str:
    return f"{oracles.grid_ctes(spec)} SELECT layer AS slots, count(*) AS patterns, CAST(sum(CASE WHEN coverage >= {oracles.threshold(share)} THEN 1 ELSE 0 END) AS BIGINT) AS covered FROM g WHERE layer BETWEEN 1 AND {bound} GROUP BY layer"


# ---- times


def _timed_searches(spec, kind, t, tau, spark, sf_dir) -> list[tuple]:
    """All searches on one counter of jobs, which nothing holds when this returns; the driver's memory is collected before each."""
    c, rows = _counter(kind, spec, spark, sf_dir), []
    for m in METHODS:
        collected(spark)
        s = time.perf_counter()
        r = find_mups(c, tau, m, batch=512, early=True)
        rows.append((kind, t, tau, m, r.stats.count_ops, r.stats.rounds, r.stats.inferred, len(r.mups), int(1e3 * (time.perf_counter() - s))))
    return rows


def q_time_grid(spec, kinds, shares, spark, sf_dir):
    """Wall time of {counter} x {search} by threshold; counters of jobs are asked in batches and stop early."""
    base = summary(spark, sf_dir, spec)
    rows = []
    for t, tau in thresholds(base, shares, ()):
        for m in METHODS:
            rows += [("summary", t, *r) for r in measures.count_operations(base, [tau], [m])]
    t, tau = thresholds(base, shares[:1], ())[0]
    for kind in kinds:
        collected(spark)
        rows += _timed_searches(spec, kind, t, tau, spark, sf_dir)
    return spark.createDataFrame(rows, "counter string, t double, tau int, method string, count_ops long, rounds long, inferred long, mups long, millis long")


def q_time_counts(spec, kinds, spark, sf_dir):
    """Mean milliseconds of a counted pattern by counter and number of bound slots."""
    rows = []
    for kind in kinds:
        c = _counter(kind, spec, spark, sf_dir)
        slow = kind in ("join", "materialized", "clustered", "columnar_cache")
        for bound in range(1, len(spec.names) + 1):
            n, ms = measures.time_count(c, bound, 3 if slow else 200)
            rows.append((kind, bound, n, ms))
    return spark.createDataFrame(rows, "counter string, bound int, patterns int, ms double")


def q_approx_time(spec, sampler, rates, spark, sf_dir):
    """Time of sampling and of the search on the estimates, by rate and threshold."""
    exact = summary(spark, sf_dir, spec)
    rows = []
    for rate in (1.0, *rates):
        s = time.perf_counter()
        leaves = leaf_rows(spec, load(spark, sf_dir, spec)) if rate == 1.0 else estimated_leaves(spec, sampler, rate, spark, sf_dir)
        c = approximate(spark, exact, written(leaves, "estimate"))
        sampled = int(1e3 * (time.perf_counter() - s))
        for t, tau in thresholds(exact):
            s = time.perf_counter()
            found = find_mups(c, float(tau), "priority")
            rows.append((rate, t, tau, sampled, int(1e3 * (time.perf_counter() - s)), len(found.mups)))
    return spark.createDataFrame(rows, "rate double, t double, tau long, sample_ms long, search_ms long, mups long")


# ---- estimates


def estimated_leaves(spec, sampler, rate, spark, sf_dir) -> DataFrame:
    tables = load(spark, sf_dir, spec)
    if sampler == "correlated":
        return samplers.correlated_leaves(spec, tables, rate)
    if sampler == "distinct":
        cut = samplers.distinct_tables(spec, tables, F.expr(ROOT_KEY[spec.name]), rate, F_, S_)
        return leaf_rows(spec, cut, weight=F.col("w"))
    if sampler == "join_first":
        return samplers.join_then_sample(spec, tables, ROW_KEYS[spec.name], rate)
    return samplers.sample_then_join(spec, tables, ROW_KEYS[spec.name], rate)


def _root_strata(spec: CoverageSpec) -> list[str]:
    """The strata of the root table in SQL: join keys, then its own attributes."""
    return sorted({e.left_key for e in spec.edges if e.left == spec.root}) + [duck_expr(a.name) for a in spec.attributes if a.table == spec.root]


def _estimate_sql(spec: CoverageSpec, sampler: str, rate: float) -> tuple[str, str]:
    """(rows, total) of the estimates."""
    if sampler == "correlated":
        e = next((e for e in spec.edges if e.many), spec.edges[0])
        return f"{oracles.joined(spec)} WHERE {oracles.kept(f'{e.left}.{e.left_key}', rate)} AND {oracles.kept(f'{e.right}.{e.right_key}', rate)}", f"count(*) * CAST({1 / rate!r} AS DOUBLE)"
    if sampler == "distinct":
        sub = f"{oracles.distinct_sample(_root_strata(spec), ROOT_KEY[spec.name], spec.root, ROOT_COLUMNS[spec.name], rate, F_, S_)} SELECT * FROM kept"
        return oracles.sampled_rows(spec, {spec.root: sub}, weight=f"{spec.root}.w"), "sum(w)"
    keys = ROW_KEYS[spec.name]
    if sampler == "join_first":
        name = "CAST(0 AS BIGINT)"
        for t, k in keys.items():
            name = f"({name} * 1009 + {t}.{k})"
        return f"{oracles.joined(spec)} WHERE {oracles.kept(f'({name} % 2147483647)', rate, 1220703125, 7)}", f"count(*) * CAST({1.0 / rate!r} AS DOUBLE)"
    hit = [oracles.kept(f"{t}.{keys[t]}", rate, 1220703125 + 2 * i, 7 + i) for i, t in enumerate(spec.tables) if t in keys]
    return f"{oracles.joined(spec)} WHERE {' AND '.join(hit)}", f"count(*) * CAST({rate ** -len(keys)!r} AS DOUBLE)"


def q_accuracy(spec, sampler, rates, shares, spark, sf_dir):
    """Agreement of the maximal patterns and statuses found on estimates with the exact ones."""
    exact = summary(spark, sf_dir, spec)
    true = {tau: set(find_mups(exact, tau, "topdown").mups) for _, tau in thresholds(exact, shares, ())}
    rows = []
    for rate in rates:
        approx = approximate(spark, exact, written(estimated_leaves(spec, sampler, rate, spark, sf_dir), "estimate"))
        for t, tau in thresholds(exact, shares, ()):
            m = measures.mup_accuracy(true[tau], set(find_mups(approx, float(tau), "topdown").mups), exact.lattice.size)
            c = measures.classification_accuracy(exact, approx, tau)
            rows.append((sampler, rate, t, tau, *[round(m[k], 9) for k in ("accuracy", "precision", "recall", "f1", "jaccard")], round(c["accuracy"], 9), c["false_covered"], c["false_uncovered"]))
    return spark.createDataFrame(rows, "sampler string, rate double, t double, tau long, mup_accuracy double, precision double, recall double, f1 double, jaccard double, class_accuracy double, false_covered long, false_uncovered long")


def q_accuracy_table(spec, sampler, rates, shares, spark, sf_dir):
    """Least and mean accuracy over the rates, by threshold."""
    got = q_accuracy(spec, sampler, rates, shares, spark, sf_dir)
    return got.groupBy("sampler", "t").agg(F.min("mup_accuracy").alias("least"), F.round(F.avg("mup_accuracy"), 9).alias("mean"))


def q_estimated_mups(spec, sampler, rate, tau, spark, sf_dir):
    exact = summary(spark, sf_dir, spec)
    return find_mups(approximate(spark, exact, estimated_leaves(spec, sampler, rate, spark, sf_dir)), float(tau), "priority").frame()


def q_sample_ratio(spec, sampler, rates, spark, sf_dir):
    """Rows kept of the sampled tables."""
    tables = load(spark, sf_dir, spec)
    rows = []
    for r in rates:
        if sampler == "correlated":
            cut, _ = samplers.correlated_tables(spec, tables, r)
            names = [t for t in spec.tables if cut[t] is not tables[t]]
        else:
            cut, names = samplers.distinct_tables(spec, tables, F.expr(ROOT_KEY[spec.name]), r, F_, S_), [spec.root]
        for t in names:
            kept, whole = cut[t].count(), tables[t].count()
            rows.append((sampler, r, t, kept, whole, round(kept / max(1, whole), 9)))
    return spark.createDataFrame(rows, "sampler string, rate double, sampled string, kept long, rows long, ratio double")


def _sample_ratio_sql(spec: CoverageSpec, sampler: str, rates) -> str:
    out = []
    for r in rates:
        if sampler == "correlated":
            e = next((e for e in spec.edges if e.many), spec.edges[0])
            subs = {e.left: f"SELECT * FROM {e.left} WHERE {oracles.kept(e.left_key, r)}", e.right: f"SELECT * FROM {e.right} WHERE {oracles.kept(e.right_key, r)}"}
        else:
            subs = {spec.root: f"{oracles.distinct_sample(_root_strata(spec), ROOT_KEY[spec.name], spec.root, ROOT_COLUMNS[spec.name], r, F_, S_)} SELECT * FROM kept"}
        out += [f"SELECT '{sampler}' AS sampler, CAST({r!r} AS DOUBLE) AS rate, '{t}' AS sampled, (SELECT count(*) FROM ({s})) AS kept, (SELECT count(*) FROM {t}) AS rows" for t, s in subs.items()]
    return f"SELECT *, round(kept / rows, 9) AS ratio FROM ({' UNION ALL '.join(out)})"


def q_estimator_study(rates, seeds, spark, sf_dir):
    t = load(spark, sf_dir, WORKLOADS["w4"])
    got = samplers.estimator_study(t["events"], t["orders"], "user_id", "o_custkey", rates, seeds)
    return got.select("rate", "seeds", "true_size", *[F.round(c, 6).alias(c) for c in ("mean", "bias", "spread", "expected_spread")])


def _estimator_study_sql(rates, seeds: int) -> str:
    each = " UNION ALL ".join(f"SELECT CAST({r!r} AS DOUBLE) AS rate, CAST(sum(CASE WHEN {oracles.kept('v', r, oracles.K + 2 * i, oracles.B + i)} THEN n ELSE 0 END) AS DOUBLE) / {r!r} AS estimate FROM b" for r in rates for i in range(seeds))
    return f"""WITH l AS (SELECT user_id AS v, count(*) AS f1 FROM events GROUP BY 1), o AS (SELECT o_custkey AS v, count(*) AS f2 FROM orders GROUP BY 1),
b AS (SELECT l.v, f1 * f2 AS n FROM l JOIN o ON l.v = o.v), e AS ({each}), s AS (SELECT CAST(sum(n) AS BIGINT) AS true_size, CAST(sum(n * n) AS DOUBLE) AS squares FROM b)
SELECT rate, count(*) AS seeds, any_value(true_size) AS true_size, round(avg(estimate), 6) AS mean, round(avg(estimate) / any_value(true_size) - 1, 6) AS bias, round(stddev_samp(estimate), 6) AS spread, round(sqrt((1 / rate - 1) * any_value(squares)), 6) AS expected_spread
FROM e CROSS JOIN s GROUP BY rate"""


def q_reservoir_variance(spark, sf_dir):
    freq = samplers.strata_frequencies(spark.read.parquet(f"{sf_dir}/lineitem.parquet"), W8_COARSE)
    return freq.select(*W8_COARSE, "stratum_freq", F.round(samplers.reservoir_variance(F.col("stratum_freq"), F_, S_), 6).alias("variance"))


def q_choose_sampler(spark, sf_dir):
    rows = []
    for w in CORE:
        kind, facts = samplers.choose_sampler(WORKLOADS[w], load(spark, sf_dir, WORKLOADS[w]), exact=True)
        rows.append((w, kind, round(float(facts.get("kept_share", 1.0)), 9)))
    return spark.createDataFrame(rows, "workload string, sampler string, kept_share double")


def _choose_sampler_sql() -> str:
    out = []
    for w in CORE:
        s = WORKLOADS[w]
        if any(e.many for e in s.edges):
            out.append(f"SELECT '{w}' AS workload, 'correlated' AS sampler, CAST(1.0 AS DOUBLE) AS kept_share")
        else:
            share = f"(SELECT least(1.0, count(*) * {F_ + S_} / CAST((SELECT count(*) FROM {s.root}) AS DOUBLE)) FROM (SELECT DISTINCT {', '.join(f'{c} AS c{k}' for k, c in enumerate(_root_strata(s)))} FROM {s.root}))"
            out.append(f"SELECT '{w}' AS workload, CASE WHEN {share} < 0.5 THEN 'distinct' ELSE 'correlated' END AS sampler, round({share}, 9) AS kept_share")
    return " UNION ALL ".join(out)


def q_join_size_ratio(rate, spark, sf_dir):
    """Estimated over true join size: correlated, join first, naive and rescaled independent samples."""
    spec = WORKLOADS["w4"]
    t = load(spark, sf_dir, spec)
    true = leaf_rows(spec, t).agg(F.sum("n")).first()[0]
    frames = {
        "correlated": samplers.correlated_leaves(spec, t, rate),
        "join_first": samplers.join_then_sample(spec, t, ROW_KEYS["w4"], rate),
        "independent": samplers.sample_then_join(spec, t, ROW_KEYS["w4"], rate, False),
        "independent_rescaled": samplers.sample_then_join(spec, t, ROW_KEYS["w4"], rate, True),
    }
    rows = [(k, round(float(df.agg(F.coalesce(F.sum("n"), F.lit(0.0))).first()[0]) / true, 6)) for k, df in frames.items()]
    return spark.createDataFrame(rows, "sampler string, ratio double")


def _join_size_ratio_sql(rate: float) -> str:
    spec = WORKLOADS["w4"]
    kinds = {k: _estimate_sql(spec, k, rate) for k in ("correlated", "join_first")}
    kinds["independent"] = (_estimate_sql(spec, "bernoulli", rate)[0], f"count(*) * CAST({1 / rate!r} AS DOUBLE)")
    kinds["independent_rescaled"] = _estimate_sql(spec, "bernoulli", rate)
    return " UNION ALL ".join(f"SELECT '{k}' AS sampler, round((SELECT {total} FROM ({rows})) / (SELECT count(*) FROM ({oracles.joined(spec)})), 6) AS ratio" for k, (rows, total) in kinds.items())


# ---- indexes


def q_index_rows(spec, spark, sf_dir):
    """Rows of the join index, of the tables it names and of the materialized join."""
    ix = indexes(spark, sf_dir, spec)
    full = joined(spec, load(spark, sf_dir, spec)).count()
    ids = sum(f.count() for f in ix.rids.frames.values())
    return spark.createDataFrame([("join_index", ix.ji.count()), ("row_identifiers", ids), ("join_table", full)], "structure string, rows long")


def _index_rows_sql(spec: CoverageSpec) -> str:
    n = f"(SELECT count(*) FROM ({oracles.joined(spec)}))"
    ids = " + ".join(f"(SELECT count(*) FROM {t})" for t in spec.tables)
    return f"SELECT 'join_index' AS structure, {n} AS rows UNION ALL SELECT 'row_identifiers', {ids} UNION ALL SELECT 'join_table', {n}"


def q_index_append(spec, table, spark, sf_dir):
    """Value counts of an index over half of a table to which the other half was appended."""
    tables, _, words = _leaves(spark, sf_dir, spec)
    rids = Rids.build(spec, tables)
    values = value_rows(rids.frames[table], words, f"{table}.rid")
    half = rids.frames[table].count() // 2
    old = written(one_hot(values.filter(F.col("rid") <= half)), "half")
    grown = append_rows(old, values, half)
    return cardinalities(grown).join(F.broadcast(words.frame(spark)), ["attr", "code"]).select("attr", "value", "n")


def q_stream_sample(first, reservoir, rate, spark, sf_dir):
    """The one-pass sampler over a stream of events by user: rows kept and what they weigh."""
    stream = event_stream(spark, sf_dir)
    got = streams.sampled(streams.distinct_sample_stream(stream, "user_id", "event_id", first, reservoir, rate))
    return got.groupBy("stratum").agg(F.max("seen").alias("seen"), F.count("*").alias("kept"), F.round(F.sum("w"), 6).alias("weight"))


def q_stream_index(spark, sf_dir):
    """Value counts of an index that a stream of events has grown."""
    spec = CoverageSpec("ev", "events", tuple(a for a in WORKLOADS["w5"].attributes if a.table == "events"))
    events = load(spark, sf_dir, spec)
    words = dictionary(spec, events, leaf_rows(spec, events))
    cols = [a.column(spec.null_policy).alias(a.name) for a in spec.attributes]
    index = streams.indexed(event_stream(spark, sf_dir).select(*cols), words)
    return cardinalities(index).join(F.broadcast(words.frame(spark)), ["attr", "code"]).select("attr", "value", "n")


def q_stream_restart(spark, sf_dir):
    """Counts of a stream that stopped after half of its files and went on from its checkpoint."""
    like = spark.read.parquet(f"{sf_dir}/events.parquet")
    folder, out, state = (shared_path(spark, x) for x in ("restart-in", "restart-out", "restart-state"))
    for k, half in enumerate((like.filter(F.col("event_id") % 2 == 0), like.filter(F.col("event_id") % 2 == 1))):
        half.repartition(2).write.mode("append").parquet(folder)
        counts = streams.leaf_counts(streams.stream_table(spark, folder, like, 1), ["event_type"])
        q = counts.writeStream.outputMode("complete").foreachBatch(lambda df, e: df.withColumn("epoch", F.lit(e)).write.mode("overwrite").parquet(f"{out}/e={e:09d}"))
        q.option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.schema("event_type string, n long, epoch long").parquet(f"{out}/*")
    return rows.join(rows.agg(F.max("epoch").alias("epoch")), "epoch").select("event_type", "n")


def q_stream_late(spark, sf_dir):
    """Daily counts when the earliest day's rows come again after the watermark has passed them: they change nothing."""
    like = spark.read.parquet(f"{sf_dir}/events.parquet")
    folder = shared_path(spark, "late-in")
    day = F.to_date("ts")
    first = like.agg(F.min(day)).first()[0]

    def mark(days: int) -> DataFrame:
        return like.agg(F.max("ts").alias("ts")).select(*[F.lit(None).cast(like.schema[c].dataType).alias(c) if c != "ts" else (F.col("ts") + F.expr(f"interval {days} days")).alias("ts") for c in like.columns])

    # a batch's late rows are told by the watermark before it, so one more batch stands between; the last closes all windows
    for part in (like, mark(0), like.filter(day == first), mark(90)):
        part.coalesce(1).write.mode("append").parquet(folder)
    got = streams.drained(streams.windowed_coverage(streams.stream_table(spark, folder, like, 1), ["event_type"], "ts", "1 day"), "append", "late")
    return got.filter("event_type IS NOT NULL").select("start", "event_type", "n")


def q_level_search(spec, tau, direction, spark, sf_dir):
    _, leaves, words = _leaves(spark, sf_dir, spec)
    return direction(spark, words, written(coded(leaves, words), "codes"), tau)


def _fill() -> None:
    W = WORKLOADS
    for w in ("w1", "w4", "w6", "w8"):
        register(f"search_bottomup_tables_{w}", partial(q_level_search, W[w], TENTH, frames.bottom_up_search), oracles.mups(W[w], TENTH))
    ev = [(a.name, duck_expr(a.name)) for a in W["w5"].attributes if a.table == "events"]
    register("stream_index_events", q_stream_index, " UNION ALL ".join(f"SELECT '{n}' AS attr, CAST({x} AS VARCHAR) AS value, count(*) AS n FROM events GROUP BY 2" for n, x in ev))
    register("stream_restart", q_stream_restart, "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
    register("stream_late_rows", q_stream_late, "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
    for w in CORE:
        register(f"mup_grid_{w}", partial(q_mup_grid, W[w]), oracles.mup_grid(W[w], SHARES, FIXED))
        register(f"breadth_ops_{w}", partial(q_breadth_ops, W[w]), oracles.breadth_ops_grid(W[w], SHARES, FIXED))
        register(f"ops_grid_{w}", partial(q_ops_grid, W[w]))
    for kind, w in (("universal", "w3"), ("universal", "w2"), ("leafinverted", "w3"), ("joinbitmap", "w3"), ("scan", "w4"), ("entry", "w7"), ("leaf", "w4")):
        for m in METHODS:
            register(f"search_{m}_{kind}_{w}", partial(q_counter_search, W[w], kind, m, TENTH), oracles.mups(W[w], TENTH))
    for strategy, w, bound in (("auto", "w7", 4), ("enter", "w7", 4), ("auto", "w4", 3), ("auto", "w1", 2)):
        register(f"count_index_{strategy}_{w}", partial(q_count_entry, W[w], strategy, bound), oracles.patterns_up_to(W[w], bound))
    for w in ("w2", "w3", "w5", "w8"):
        register(f"early_stages_{w}", partial(q_stages, W[w], 0.01, 3), _stages_sql(W[w], 0.01, 3))
    register("time_grid_w2", partial(q_time_grid, W["w2"], ("leafinverted", "joinbitmap", "universal"), (0.1, 0.01)))
    register("time_grid_w3", partial(q_time_grid, W["w3"], ("leafinverted", "joinbitmap", "universal"), (0.1, 0.01, 0.001)))
    register("time_grid_w4", partial(q_time_grid, W["w4"], ("leafinverted", "joinbitmap", "scan"), (0.1, 0.01, 0.001)))
    register("time_counts_w3", partial(q_time_counts, W["w3"], ("universal", "joinbitmap", "leafsum", "materialized", "columnar_cache")))
    register("time_counts_w4", partial(q_time_counts, W["w4"], ("scan", "joinbitmap", "leafsum", "materialized")))
    register("approx_time_w4", partial(q_approx_time, W["w4"], "correlated", (0.1, 0.01, 0.001)))
    register("approx_time_w8", partial(q_approx_time, W["w8"], "distinct", (0.1, 0.01, 0.001)))
    down, few = (0.1, 0.01, 0.001, 0.0001, 0.00001), (0.1, 0.01, 0.001)
    for w, sampler, rates in (("w4", "correlated", down), ("w4", "bernoulli", few), ("w4", "join_first", few), ("w8", "distinct", few), ("w8", "bernoulli", few), ("w5", "distinct", few), ("w5", "bernoulli", few)):
        sql = oracles.accuracy(W[w], sampler, {r: _estimate_sql(W[w], sampler, r) for r in rates}, SHARES)
        register(f"accuracy_{w}_{sampler}", partial(q_accuracy, W[w], sampler, rates, SHARES), sql)
        if sampler in ("correlated", "distinct"):
            register(f"accuracy_table_{w}_{sampler}", partial(q_accuracy_table, W[w], sampler, rates, SHARES), f"SELECT sampler, t, min(mup_accuracy) AS least, round(avg(mup_accuracy), 9) AS mean FROM ({sql}) GROUP BY sampler, t")
    for w, sampler, rate, tau in (("w8", "distinct", 0.1, 600), ("w8", "distinct", 0.01, 30), ("w5", "distinct", 0.1, 100), ("w4", "join_first", 0.1, 957), ("w4", "correlated", 0.01, 957)):
        rows, total = _estimate_sql(W[w], sampler, rate)
        where = oracles._is_mup(W[w], repr(float(tau)))
        register(f"mups_{sampler}_{w}_{str(rate).replace('.', '')}_tau{tau}", partial(q_estimated_mups, W[w], sampler, rate, tau), f"SELECT {', '.join(W[w].names)}, layer, coverage FROM ({oracles.estimated_grid(W[w], rows, total)}) WHERE {where}")
    for r in (0.001, 0.0001, 0.00001):
        tag = f"{r:.5f}".rstrip("0").replace(".", "")
        register(f"sample_correlated_w4_{tag}", lambda spark, sf_dir, r=r: samplers.correlated_leaves(W["w4"], load(spark, sf_dir, W["w4"]), r), oracles.correlated_leaves(W["w4"], r))
    by = ", ".join(W["w4"].names)
    rows, total = _estimate_sql(W["w4"], "join_first", 0.1)
    register("sample_join_first_w4", partial(estimated_leaves, W["w4"], "join_first", 0.1), f"WITH j AS ({rows}) SELECT {by}, {total} AS n FROM j GROUP BY {by}")
    register("sample_ratio_w4", partial(q_sample_ratio, W["w4"], "correlated", down), _sample_ratio_sql(W["w4"], "correlated", down))
    register("sample_ratio_w8", partial(q_sample_ratio, W["w8"], "distinct", few), _sample_ratio_sql(W["w8"], "distinct", few))
    register("sample_ratio_w5", partial(q_sample_ratio, W["w5"], "distinct", few), _sample_ratio_sql(W["w5"], "distinct", few))
    register("estimator_study_w4", partial(q_estimator_study, (0.1, 0.01), 20), _estimator_study_sql((0.1, 0.01), 20))
    register("reservoir_variance_w8", q_reservoir_variance, f"SELECT {', '.join(W8_COARSE)}, count(*) AS stratum_freq, round(CASE WHEN count(*) - {F_} > {S_} THEN (count(*) - {F_}) * (count(*) - {F_ + S_}) / {S_} * 0.25 * (count(*) - {F_}) / greatest(count(*) - {F_ + 1}, 1) ELSE 0.0 END, 6) AS variance FROM lineitem GROUP BY ALL")
    register("choose_sampler", q_choose_sampler, _choose_sampler_sql())
    register("join_size_ratio_w4", partial(q_join_size_ratio, 0.1), _join_size_ratio_sql(0.1))
    for w in ("w2", "w3", "w4", "w5"):
        register(f"index_rows_{w}", partial(q_index_rows, W[w]), _index_rows_sql(W[w]))
    register("index_append_orders", partial(q_index_append, W["w2"], "orders"), _one_hot_sql(W["w2"], "orders"))
    register("index_append_lineitem", partial(q_index_append, W["w2"], "lineitem"), _one_hot_sql(W["w2"], "lineitem"))
    register("stream_sample_events", partial(q_stream_sample, 3, 4, 0.01), "SELECT CAST(user_id AS VARCHAR) AS stratum, count(*) AS seen, least(count(*), 7) AS kept, CAST(count(*) AS DOUBLE) AS weight FROM events GROUP BY user_id")


_fill()
