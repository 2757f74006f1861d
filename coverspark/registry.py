"""Coverage queries by name, with their SQL where an engine can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import measures, oracles
from .plans import counting, frames
from .plans.counting import ConjunctiveCounter, CubeCounter, JoinBitmapCounter, JoinIndexCounter, LeafCounter, LeafInvertedCounter, LeafSumCounter, PatternCounter, SummaryCounter, UniversalCounter, choose_counter
from .plans.index import IndexSet, Rids, build_join_index, cardinalities, one_hot_index, rid_list_index
from .plans.joins import classify_joins, coded, dictionary, joined, leaf_rows
from .plans.lattice import layer
from .plans.spec import CoverageSpec, Share, threshold_by_layer
from .sampling import samplers
from .search.lattice_search import find_mups
from .storage import written
from .workloads import CORE, WORKLOADS, load

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
F_, S_ = 15, 15  # fixed values: first rows and reservoir rows of the distinct sampler

#: the threshold of the queries that name none: a tenth of the join's rows
TENTH = Share(0.1)


def register(name: str, query: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered already")
    QUERIES[name] = query
    if sql is not None:
        SQL[name] = sql


def _leaves(spark: SparkSession, sf_dir: str, spec: CoverageSpec):
    tables = load(spark, sf_dir, spec)
    leaves = written(leaf_rows(spec, tables), f"leaves-{spec.name}")
    return tables, leaves, dictionary(spec, tables, leaves)


def summary(spark: SparkSession, sf_dir: str, spec: CoverageSpec) -> SummaryCounter:
    _, leaves, words = _leaves(spark, sf_dir, spec)
    return SummaryCounter(spark, words, coded(leaves, words))


def indexes(spark: SparkSession, sf_dir: str, spec: CoverageSpec) -> IndexSet:
    tables, _, words = _leaves(spark, sf_dir, spec)
    return IndexSet.build(spec, tables, words)


# ---- leaf tables, cubes, grids, definition check


def q_leaves(spec, spark, sf_dir):
    return leaf_rows(spec, load(spark, sf_dir, spec))


def q_joined_leaves(spec, spark, sf_dir):
    return joined(spec, load(spark, sf_dir, spec)).groupBy(*spec.names).agg(F.count("*").alias("n"))


def q_grid(spec, spark, sf_dir):
    _, leaves, words = _leaves(spark, sf_dir, spec)
    return frames.pattern_grid(spark, words, leaves)


def q_definition(spec, tau, spark, sf_dir):
    return frames.mups_by_definition(q_grid(spec, spark, sf_dir), spec.names, tau)


def q_layers(spec, tau, spark, sf_dir):
    return measures.mup_distribution(q_search(spec, tau, "topdown", spark, sf_dir))


def q_lattice_layers(spec, spark, sf_dir):
    _, _, words = _leaves(spark, sf_dir, spec)
    return spark.createDataFrame([*enumerate(words.lattice.layer_sizes())], "layer int, nodes long")


def q_values(spec, spark, sf_dir):
    _, leaves, words = _leaves(spark, sf_dir, spec)
    return leaves.unpivot(["n"], spec.names, "attr", "value").filter("value IS NOT NULL").groupBy("attr", "value").agg(F.sum("n").alias("n"))


def q_graph(spec, tau, spark, sf_dir):
    return frames.pattern_graph(q_grid(spec, spark, sf_dir), spec.names, tau)[0]


def q_edges(spec, tau, spark, sf_dir):
    _, edges = frames.pattern_graph(q_grid(spec, spark, sf_dir), spec.names, tau)
    return edges.groupBy("slot").agg(F.count("*").alias("edges"))


# ---- searches


def q_search(spec, tau, method, spark, sf_dir, **options):
    """A search on the leaf summary, over ``MOST_LEAVES`` leaves on jobs over the leaf table."""
    _, leaves, words = _leaves(spark, sf_dir, spec)
    codes = coded(leaves, words)
    if leaves.count() <= counting.MOST_LEAVES:
        return find_mups(SummaryCounter(spark, words, codes), tau, method, **options).frame()
    if method in ("priority", "priority_incomplete", "dive"):
        options = {"batch": 512} | options  # a job for each single pattern would take hours
    return find_mups(LeafCounter(spark, words, codes), tau, method, **options).frame()


def q_job_search(spec, tau, method, batch, spark, sf_dir):
    """A search whose every round is one Spark job on the leaf table."""
    tables, leaves, words = _leaves(spark, sf_dir, spec)
    return find_mups(LeafCounter(spark, words, coded(leaves, words).cache()), tau, method, batch=batch).frame()


def q_level_search(spec, tau, spark, sf_dir):
    _, leaves, words = _leaves(spark, sf_dir, spec)
    return frames.level_search(spark, words, written(coded(leaves, words), "codes"), tau)


def q_ops(spec, tau, method, spark, sf_dir):
    r = find_mups(summary(spark, sf_dir, spec), tau, method)
    return spark.createDataFrame([(r.stats.count_ops,)], "count_ops long")


def q_weights(spec, tau, spark, sf_dir):
    """The priority search under several weights: equal answers, different work."""
    c = summary(spark, sf_dir, spec)
    rows = []
    for wp, wc, batch in ((1.0, 0.0, 1), (0.0, 1.0, 1), (1.0, 1.0, 1), (10.0, 1.0, 1), (1.0, 0.0, 64)):
        r = find_mups(c, tau, "priority", batch=batch, wp=wp, wc=wc)
        rows.append((wp, wc, batch, r.stats.count_ops, r.stats.rounds, r.stats.inferred, len(r.mups)))
    return spark.createDataFrame(rows, "wp double, wc double, batch int, count_ops long, rounds long, inferred long, mups long")


def q_border(spec, tau, spark, sf_dir):
    low, high = measures.border_bound(summary(spark, sf_dir, spec), tau)
    return spark.createDataFrame([(low, high)], "maximal_uncovered long, minimal_covered long")


def q_by_layer(spec, base, spark, sf_dir):
    c = summary(spark, sf_dir, spec)
    return find_mups(c, threshold_by_layer(base, len(c.lattice.cards)), "exhaustive").frame()


def q_report(spec, tau, spark, sf_dir):
    r = find_mups(summary(spark, sf_dir, spec), tau, "topdown")
    return measures.describe_mups(r)


# ---- counters


def _shown(counter: PatternCounter, got: DataFrame) -> DataFrame:
    """Pattern ids to attribute texts."""
    lat = counter.lattice
    slot = [counter.words.text(n, (F.pmod(F.floor(F.col("pattern_id") / r), F.lit(c + 1)) - 1).cast("int")).alias(n) for n, r, c in zip(counter.words.names, lat.radix, lat.cards)]
    return got.select(*slot, *[c for c in got.columns if c != "pattern_id"])


def _upto(counter: PatternCounter, bound: int):
    return [p for p in counter.lattice.all_patterns() if layer(p) <= bound]


def _counter(kind: str, spec: CoverageSpec, spark: SparkSession, sf_dir: str) -> PatternCounter:
    tables, leaves, words = _leaves(spark, sf_dir, spec)
    if kind in ("universal", "scan", "enter", "probe", "entry"):
        ix = IndexSet.build(spec, tables, words)
        return UniversalCounter(spark, ix) if kind == "universal" else JoinIndexCounter(spark, ix, "auto" if kind == "entry" else kind)
    if kind in ("join", "materialized", "clustered", "columnar_cache"):
        return ConjunctiveCounter(spark, spec, tables, words, kind)
    if kind == "joinbitmap":
        return JoinBitmapCounter(spark, spec, tables, words)
    if kind == "auto":
        return choose_counter(spark, spec, tables)
    own = coded(leaves, words)
    return {"leaf": LeafCounter, "summary": SummaryCounter, "cube": CubeCounter, "leafsum": LeafSumCounter, "leafinverted": LeafInvertedCounter}[kind](spark, words, own)


def q_count(spec, kind, bound, spark, sf_dir):
    c = _counter(kind, spec, spark, sf_dir)
    ps = _upto(c, bound)
    if isinstance(c, SummaryCounter):
        got = spark.createDataFrame([(c.lattice.pattern_id(p), int(n)) for p, n in c.count_batch(ps).items()], "pattern_id long, coverage long")
        return _shown(c, got)
    return _shown(c, c.frame(ps))


def q_early_stop(spec, bound, tau, spark, sf_dir):
    c = UniversalCounter(spark, indexes(spark, sf_dir, spec))
    return _shown(c, c.early_stop(_upto(c, bound), tau).select("pattern_id", "covered"))


# ---- indexes


def q_join_index(spec, spark, sf_dir):
    ji = build_join_index(spec, Rids.build(spec, load(spark, sf_dir, spec)))
    return ji.agg(F.count("*").alias("rows"), *[F.countDistinct(c).alias(f"distinct_{c}") for c in ji.columns])


def _join_index_sql(spec: CoverageSpec) -> str:
    t = spec.tables
    rid = {x: f"SELECT *, row_number() OVER () AS rid_{x} FROM {x}" for x in t}
    frm = f"({rid[t[0]]}) {t[0]}" + "".join(f" JOIN ({rid[e.right]}) {e.right} ON {e.left}.{e.left_key} = {e.right}.{e.right_key}" for e in spec.edges)
    one = ", ".join(f"count(DISTINCT rid_{x}) AS distinct_rid_{x}" for x in t)
    return f"SELECT count(*) AS rows, {one} FROM {frm}"


def q_universal(spec, spark, sf_dir):
    ix = indexes(spark, sf_dir, spec)
    names = ix.words.frame(spark)
    return cardinalities(ix.universal).join(F.broadcast(names), ["attr", "code"]).select("attr", "value", "n")


def q_one_hot(spec, table, spark, sf_dir):
    tables, _, words = _leaves(spark, sf_dir, spec)
    rids = Rids.build(spec, tables)
    got = cardinalities(one_hot_index(rids.frames[table], words, f"{table}.rid"))
    return got.join(F.broadcast(words.frame(spark)), ["attr", "code"]).select("attr", "value", "n")


def _one_hot_sql(spec: CoverageSpec, table: str) -> str:
    from .workloads import duck_expr

    return " UNION ALL ".join(f"SELECT '{a.name}' AS attr, CAST({duck_expr(a.name)} AS VARCHAR) AS value, count(*) AS n FROM {table} GROUP BY 2" for a in spec.attributes if a.table == table)


def q_rid_lists(spec, table, spark, sf_dir):
    tables, _, words = _leaves(spark, sf_dir, spec)
    rids = Rids.build(spec, tables)
    got = rid_list_index(rids.frames[table], words, f"{table}.rid").groupBy("attr", "code").agg(F.sum(F.size("rids")).alias("n"))
    return got.join(F.broadcast(words.frame(spark)), ["attr", "code"]).select("attr", "value", "n")


def q_index_stats(spec, spark, sf_dir):
    """Sizes and times of the index beside those of the materialized join."""
    import time

    from .storage import table_bytes

    ix = indexes(spark, sf_dir, spec)
    t = time.perf_counter()
    full = written(joined(spec, load(spark, sf_dir, spec)), "join")
    row = ("join_table", full.count(), table_bytes(full), int(1e3 * (time.perf_counter() - t)))
    return ix.stats().unionByName(spark.createDataFrame([row], "structure string, rows long, bytes long, build_ms long"))


def q_classify(spec, spark, sf_dir):
    got = classify_joins(spec, load(spark, sf_dir, spec))
    return spark.createDataFrame([(e.left, e.right, e.many) for e in got], "left_table string, right_table string, many boolean")


def _classify_sql(spec: CoverageSpec) -> str:
    return " UNION ALL ".join(f"SELECT '{e.left}' AS left_table, '{e.right}' AS right_table, (SELECT count(*) > count(DISTINCT {e.right_key}) FROM {e.right}) AS many" for e in spec.edges)


# ---- sampling


def q_correlated_leaves(spec, rate, spark, sf_dir):
    return samplers.correlated_leaves(spec, load(spark, sf_dir, spec), rate)


def approximate(spark, exact: SummaryCounter, leaves: DataFrame) -> SummaryCounter:
    """A counter of estimated leaves over the exact lattice."""
    return SummaryCounter(spark, exact.words, coded(leaves.withColumn("n", F.col("n").cast("double")), exact.words))


def q_correlated_mups(spec, rate, tau, spark, sf_dir):
    exact = summary(spark, sf_dir, spec)
    got = find_mups(approximate(spark, exact, q_correlated_leaves(spec, rate, spark, sf_dir)), float(tau), "topdown").frame()
    return got.withColumn("coverage", F.round("coverage", 6))


def distinct_leaves(spec, strata, rate, spark, sf_dir):
    tables = load(spark, sf_dir, spec)
    key = F.col("l_orderkey") * 10 + F.col("l_linenumber")
    cut = dict(tables) | {spec.root: samplers.distinct_sample(tables[spec.root], strata, key, rate, F_, S_)}
    return leaf_rows(spec, cut, weight=F.col("w"))


W8_STRATA = ["l_suppkey", "l_returnflag", "l_linestatus"]
W8_COARSE = ["l_suppkey", "l_returnflag"]
_LI = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
_KEY = "l_orderkey * 10 + l_linenumber"


def q_distinct(strata, rate, spark, sf_dir):
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    got = samplers.distinct_sample(li, strata, F.col("l_orderkey") * 10 + F.col("l_linenumber"), rate, F_, S_)
    return got.groupBy("regime").agg(F.count("*").alias("rows"), F.round(F.sum("w"), 6).alias("weight"), F.sum(F.col("l_orderkey")).alias("keys"))


def q_distinct_own(spec, rate, spark, sf_dir):
    """The sampler on the strata that the spec itself defines."""
    t = samplers.distinct_tables(spec, load(spark, sf_dir, spec), F.col("l_orderkey") * 10 + F.col("l_linenumber"), rate, F_, S_)
    return t[spec.root].groupBy("regime").agg(F.count("*").alias("rows"), F.round(F.sum("w"), 6).alias("weight"), F.sum("l_orderkey").alias("keys"))


def q_cost(spec, tau, spark, sf_dir):
    """Spark jobs and stages of a search on the leaf table, by batch size."""
    c = summary(spark, sf_dir, spec)
    rows = []
    for batch in (64, 1024):
        with measures.SparkCost(spark) as cost:
            r = find_mups(LeafCounter(spark, c.words, c.leaves), tau, "priority", batch=batch)
        rows.append((batch, cost.jobs, cost.stages, cost.shuffled, cost.spilled, cost.millis, r.stats.rounds, r.stats.count_ops))
    return spark.createDataFrame(rows, "batch int, jobs int, stages int, shuffled_bytes long, spilled_bytes long, millis long, rounds long, count_ops long")


def q_regimes(strata, rate, spark, sf_dir):
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    return samplers.regimes(samplers.strata_frequencies(li, strata), rate, F_, S_)


def q_ht(spark, sf_dir):
    li = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    got = samplers.distinct_sample(li, W8_COARSE, F.col("l_orderkey") * 10 + F.col("l_linenumber"), 0.1, F_, S_)
    got = samplers.ht_interval(samplers.ht_count(got, ["l_returnflag", "l_linestatus"]))
    return got.select("l_returnflag", "l_linestatus", *[F.round(c, 4).alias(c) for c in ("estimate", "variance", "low", "high")])


def q_join_size(rate, spark, sf_dir):
    t = load(spark, sf_dir, WORKLOADS["w4"])
    return samplers.correlated_join_size(t["events"], t["orders"], "user_id", "o_custkey", rate)


def q_variance(rate, spark, sf_dir):
    t = load(spark, sf_dir, WORKLOADS["w4"])
    return samplers.correlated_variance(t["events"], t["orders"], "user_id", "o_custkey", rate)


def q_bernoulli(rate, spark, sf_dir):
    o = spark.read.parquet(f"{sf_dir}/orders.parquet")
    return samplers.bernoulli_by_key(o, "o_orderkey", rate).groupBy("o_orderstatus").agg(F.count("*").alias("rows"), F.round(F.sum("w"), 6).alias("estimate"))


def q_time_counts(spec, bounds, kinds, spark, sf_dir):
    """Mean milliseconds per counted pattern by counter and bound slots."""
    rows = []
    for k in kinds:
        c = _counter(k, spec, spark, sf_dir)
        for b in bounds:
            n, ms = measures.time_count(c, b, 8)
            rows.append((k, b, n, ms))
    return spark.createDataFrame(rows, "counter string, bound int, patterns int, ms double")


def q_grid_time(spec, tau, spark, sf_dir):
    """Wall time of every search on the leaf summary and on jobs per round."""
    rows = []
    c = summary(spark, sf_dir, spec)
    for m in ("topdown", "bottomup", "dive", "priority"):
        rows += [("summary", *r) for r in measures.count_operations(c, [tau], [m])]
    job = LeafCounter(spark, c.words, c.leaves)
    for m, o in (("topdown", {}), ("priority", {"batch": 512})):
        rows += [("leaf_jobs", *r) for r in measures.count_operations(job, [tau], [m], **o)]
    return spark.createDataFrame(rows, "counter string, tau int, method string, count_ops long, rounds long, inferred long, mups long, millis long")


def _fill() -> None:
    W = WORKLOADS
    for w in CORE:
        s = W[w]
        register(f"leaf_counts_{w}", partial(q_leaves, s), oracles.leaves(s))
        register(f"pattern_coverage_{w}", partial(q_grid, s), oracles.pattern_coverage(s))
        register(f"value_cardinality_{w}", partial(q_values, s), oracles.value_cardinalities(s))
        register(f"lattice_layers_{w}", partial(q_lattice_layers, s), oracles.lattice_layers(s))
        register(f"classify_joins_{w}", partial(q_classify, s), _classify_sql(s))
        register(f"mups_{w}_tau1", partial(q_search, s, 1, "topdown"), oracles.mups(s, 1))
        register(f"mups_{w}_tau30", partial(q_search, s, 30, "topdown"), oracles.mups(s, 30))
        register(f"mups_{w}_tenth", partial(q_definition, s, TENTH), oracles.mups(s, TENTH))
        register(f"mup_layers_{w}", partial(q_layers, s, 30), oracles.mup_layers(s, 30))
        for m in ("topdown", "bottomup", "dive", "priority"):
            register(f"search_{m}_{w}", partial(q_search, s, TENTH, m), oracles.mups(s, TENTH))
        register(f"count_ops_topdown_{w}", partial(q_ops, s, TENTH, "topdown"), oracles.topdown_ops(s, TENTH))
        register(f"count_ops_bottomup_{w}", partial(q_ops, s, TENTH, "bottomup"), oracles.bottomup_ops(s, TENTH))
        register(f"border_bound_{w}", partial(q_border, s, TENTH), oracles.border(s, TENTH))
    for w in ("w9e", "w9c", "w9p"):
        register(f"leaf_counts_{w}", partial(q_leaves, W[w]), oracles.leaves(W[w]))
        register(f"mups_{w}_tau30", partial(q_search, W[w], 30, "priority"), oracles.mups(W[w], 30))
    for w in ("w4", "w5", "w7"):
        b = W[w].with_domain("base")
        register(f"mups_{w}_base_domain", partial(q_search, b, TENTH, "topdown"), oracles.mups(b, TENTH))
    for w, tau in (("w6", 1), ("w7", 1), ("w7", 30), ("w8", 30), ("w1", 6000)):
        register(f"search_priority_{w}_tau{tau}", partial(q_search, W[w], tau, "priority"), oracles.mups(W[w], tau))
        register(f"search_batched_{w}_tau{tau}", partial(q_search, W[w], tau, "priority", batch=128), oracles.mups(W[w], tau))
    register("search_exhaustive_w6", partial(q_search, W["w6"], 30, "exhaustive"), oracles.mups(W["w6"], 30))
    register("search_jobs_w6", partial(q_job_search, W["w6"], 30, "topdown", 1), oracles.mups(W["w6"], 30))
    register("search_jobs_w3", partial(q_job_search, W["w3"], 6000, "priority", 512), oracles.mups(W["w3"], 6000))
    for w in ("w1", "w6", "w4"):
        register(f"search_levels_{w}", partial(q_level_search, W[w], TENTH), oracles.mups(W[w], TENTH))
    register("search_wide_w2x_two_layers", partial(q_search, W["w2x"], Share(0.1), "topdown", max_layer=2))
    for rate in (0.1, 0.05):
        register(f"search_wide_w2x_{str(rate).replace('.', '')}", partial(q_search, W["w2x"], Share(rate), "topdown"))
    register("search_wide_w2x_priority", partial(q_search, W["w2x"], Share(0.1), "priority"))
    register("pattern_graph_w1", partial(q_graph, W["w1"], 6000), oracles.pattern_graph(W["w1"], 6000))
    register("pattern_edges_w1", partial(q_edges, W["w1"], 6000), f"{oracles.grid_ctes(W['w1'])} SELECT 'oy' AS slot, count(*) AS edges FROM g WHERE oy <> 'X' UNION ALL SELECT 'ls', count(*) FROM g WHERE ls <> 'X'")
    register("cube_w3", partial(q_count, W["w3"], "cube", 6), oracles.pattern_coverage(W["w3"]))
    counts = {"universal": ("w2", "w3", "w5", "w8"), "scan": ("w1", "w4", "w7"), "enter": ("w1", "w7"), "probe": ("w1",), "leaf": ("w2", "w4"), "summary": ("w2",), "cube": ("w5",), "leafsum": ("w8", "w7"), "leafinverted": ("w8",), "joinbitmap": ("w3", "w4"), "auto": ("w4", "w8"), "join": ("w1",), "materialized": ("w1",), "clustered": ("w1",), "columnar_cache": ("w1",)}
    for kind, ws in counts.items():
        for w in ws:
            bound = 1 if kind in ("enter", "probe", "scan") and w != "w1" else 2
            register(f"count_{kind}_{w}", partial(q_count, W[w], kind, bound), oracles.patterns_up_to(W[w], bound))
    # all layers, so patterns that bind attributes of both sides of the many-to-many join
    register("count_scan_w7_all_layers", partial(q_count, W["w7"], "scan", 4), oracles.patterns_up_to(W["w7"], 4))
    register("early_stop_w3", partial(q_early_stop, W["w3"], 3, 600), oracles.status_up_to(W["w3"], 3, 600))
    for w in ("w1", "w3", "w4", "w5"):
        register(f"join_index_{w}", partial(q_join_index, W[w]), _join_index_sql(W[w]))
    for w in ("w2", "w3", "w5", "w8"):
        register(f"universal_{w}", partial(q_universal, W[w]), oracles.value_cardinalities(W[w]))
    for t in ("orders", "lineitem"):
        register(f"one_hot_{t}", partial(q_one_hot, W["w2"], t), _one_hot_sql(W["w2"], t))
    register("rid_lists_orders", partial(q_rid_lists, W["w2"], "orders"), _one_hot_sql(W["w2"], "orders"))
    register("leaf_counts_by_expanded_join_w7", partial(q_joined_leaves, W["w7"]), oracles.leaves(W["w7"]))
    for w in ("w2", "w3", "w5"):
        register(f"index_stats_{w}", partial(q_index_stats, W[w]))
    register("threshold_by_layer_w6", partial(q_by_layer, W["w6"], 100), oracles.mups_by_layer(W["w6"], 100))
    for w in ("w2", "w5", "w6"):
        register(f"risk_report_{w}", partial(q_report, W[w], 30), oracles.risk_report(W[w], 30))
    register("priority_weights_w6", partial(q_weights, W["w6"], 1))
    register("search_incomplete_w6", partial(q_search, W["w6"], 1, "priority_incomplete"))
    register("spark_cost_w6", partial(q_cost, W["w6"], 30))
    register("time_counts_w1", partial(q_time_counts, W["w1"], (1, 2), ("universal", "scan", "join", "materialized", "leafsum")))
    register("time_grid_w6", partial(q_grid_time, W["w6"], 30))
    # sampling
    for w, r in (("w4", 0.1), ("w4", 0.01), ("w7", 0.3)):
        register(f"sample_correlated_{w}_{str(r).replace('.', '')}", partial(q_correlated_leaves, W[w], r), oracles.correlated_leaves(W[w], r))
    register("mups_correlated_w4", partial(q_correlated_mups, W["w4"], 0.1, 957), oracles.correlated_mups(W["w4"], 0.1, 957))
    for n, st, r in (("w8_fine", W8_STRATA, 0.1), ("w8_coarse", W8_COARSE, 0.1), ("w8_sparse", W8_COARSE, 0.01)):
        ctes = oracles.distinct_sample(st, _KEY, "lineitem", _LI, r, F_, S_)
        register(f"sample_distinct_{n}", partial(q_distinct, st, r), f"{ctes} SELECT CAST(regime AS INTEGER) AS regime, count(*) AS rows, round(sum(w), 6) AS weight, CAST(sum(l_orderkey) AS BIGINT) AS keys FROM kept GROUP BY regime")
        by = ", ".join(st)
        register(f"strata_regimes_{n}", partial(q_regimes, st, r), f"WITH f AS (SELECT count(*) AS freq FROM lineitem GROUP BY {by}) SELECT CAST(CASE WHEN freq <= {F_} THEN 1 WHEN freq <= {F_ + S_ / r} THEN 2 ELSE 3 END AS INTEGER) AS regime, count(*) AS strata, CAST(sum(freq) AS BIGINT) AS rows FROM f GROUP BY 1")
    own = oracles.distinct_sample(["l_suppkey", "l_returnflag", "l_linestatus", "year(l_shipdate)"], _KEY, "lineitem", _LI, 0.1, F_, S_)
    register("sample_distinct_w8_own_strata", partial(q_distinct_own, W["w8"], 0.1), f"{own} SELECT CAST(regime AS INTEGER) AS regime, count(*) AS rows, round(sum(w), 6) AS weight, CAST(sum(l_orderkey) AS BIGINT) AS keys FROM kept GROUP BY regime")
    ctes = oracles.distinct_sample(W8_COARSE, _KEY, "lineitem", _LI, 0.1, F_, S_)
    register("ht_count_w8", q_ht, f"{ctes}, e AS (SELECT l_returnflag, l_linestatus, sum(w) AS estimate, sum(w * (w - 1)) AS variance FROM kept GROUP BY ALL) SELECT l_returnflag, l_linestatus, round(estimate, 4) AS estimate, round(variance, 4) AS variance, round(greatest(0.0, estimate - 1.96 * sqrt(variance)), 4) AS low, round(estimate + 1.96 * sqrt(variance), 4) AS high FROM e")
    for r in (0.1, 0.01):
        k1, k2 = oracles.kept("user_id", r), oracles.kept("o_custkey", r)
        register(f"correlated_join_size_w4_{str(r).replace('.', '')}", partial(q_join_size, r), f"SELECT count(*) AS sample_join, count(*) / {r!r} AS estimate FROM events JOIN orders ON user_id = o_custkey WHERE {k1} AND {k2}")
    register("correlated_variance_w4", partial(q_variance, 0.1), f"WITH a AS (SELECT user_id AS v, count(*) AS f1 FROM events GROUP BY 1), b AS (SELECT o_custkey AS v, count(*) AS f2 FROM orders GROUP BY 1) SELECT CAST(sum(f1 * f1 * f2 * f2) AS BIGINT) AS squares, sum(f1 * f1 * f2 * f2) * {1 / 0.1 - 1!r} AS variance FROM a JOIN b USING (v)")
    register("sample_bernoulli_orders", partial(q_bernoulli, 0.1), f"SELECT o_orderstatus, count(*) AS rows, round(count(*) * 10.0, 6) AS estimate FROM orders WHERE {oracles.kept('o_orderkey', 0.1, 1220703125, 7)} GROUP BY 1")


_fill()
