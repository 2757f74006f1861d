"""Support operators by name, each with its SQL where an engine can express it."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators import aggregates, joins, ranking
from .plans.bucketize import bucketize, bucketize_quantiles, bucketize_splits
from .sources import formats
from .storage import few_broadcasts, shared_path, written
from .streaming import coverage as streams
from .workloads import WORKLOADS, load

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    few_broadcasts(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op(name: str, tables: str, sql: str | None = None):
    """Registers a function of frames under a name."""

    def wrap(f):
        QUERIES[name] = lambda spark, sf_dir: f(*[_table(spark, sf_dir, t) for t in tables.split()])
        if sql:
            SQL[name] = sql
        return f

    return wrap


# ---- scans, sinks, round trips


def _trip(kind: str, table: str, spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    return formats.round_trip(_table(spark, sf_dir, table), shared_path(spark, kind), kind, **options)


for _k in ("parquet", "csv", "json", "orc"):
    QUERIES[f"round_trip_{_k}"] = partial(_trip, _k, "nation")
    SQL[f"round_trip_{_k}"] = "SELECT n_nationkey, n_name, n_regionkey FROM nation"
QUERIES["round_trip_partitioned"] = lambda spark, sf_dir: _trip("parquet", "nation", spark, sf_dir, partition_by=["n_regionkey"]).select("n_nationkey", "n_name", "n_regionkey")
SQL["round_trip_partitioned"] = SQL["round_trip_parquet"]


@op("scan_pruned", "lineitem", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 49 AND l_returnflag = 'R'")
def _(li):
    return li.filter((F.col("l_quantity") >= 49) & (F.col("l_returnflag") == "R")).select("l_orderkey", "l_quantity")


def _sorted_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A written, attribute-sorted copy read with a pushed equality."""
    path = shared_path(spark, "clustered")
    formats.save(_table(spark, sf_dir, "orders").repartitionByRange("o_orderpriority"), path, sort_by=["o_orderpriority"])
    return spark.read.parquet(path).filter("o_orderpriority = '1-URGENT'").groupBy("o_orderstatus").agg(F.count("*").alias("n"))


QUERIES["scan_clustered_copy"] = _sorted_index
SQL["scan_clustered_copy"] = "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderpriority = '1-URGENT' GROUP BY 1"


# ---- projection, filters


@op("project_expressions", "lineitem", "SELECT l_orderkey, l_linenumber, l_extendedprice * (1 - l_discount) AS net, CAST(l_quantity AS INTEGER) AS qty, year(l_shipdate) AS ship_year FROM lineitem")
def _(li):
    return li.select("l_orderkey", "l_linenumber", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net"), F.col("l_quantity").cast("int").alias("qty"), F.year("l_shipdate").cast("long").alias("ship_year"))


@op("unpivot_flags", "lineitem", "SELECT attr, value, count(*) AS n FROM (SELECT 'rf' AS attr, l_returnflag AS value FROM lineitem UNION ALL SELECT 'ls', l_linestatus FROM lineitem) GROUP BY ALL")
def _(li):
    return li.unpivot([], [F.col("l_returnflag").alias("rf"), F.col("l_linestatus").alias("ls")], "attr", "value").groupBy("attr", "value").agg(F.count("*").alias("n"))


@op("filter_pattern", "lineitem", "SELECT count(*) AS n FROM lineitem WHERE l_returnflag = 'A' AND l_linestatus = 'F'")
def _(li):
    from .functions.udfs import pattern_match

    return pattern_match(li, ["l_returnflag", "l_linestatus", "l_tax"], ["A", "F", "X"]).agg(F.count("*").alias("n"))


@op("filter_predicates", "documents", "SELECT doc_id FROM documents WHERE lang IN ('en', 'fr') AND n_chars BETWEEN 100 AND 900 AND text LIKE '%the%' AND NOT regexp_matches(text, '[0-9]{3}') AND source IS NOT NULL AND source IS NOT DISTINCT FROM 'src3'")
def _(d):
    c = F.col
    return d.filter(c("lang").isin("en", "fr") & c("n_chars").between(100, 900) & c("text").like("%the%") & ~c("text").rlike("[0-9]{3}") & c("source").isNotNull() & c("source").eqNullSafe("src3")).select("doc_id")


# ---- joins

_CO = "SELECT c_mktsegment, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1"


def _hinted(hint, c, o):
    return o.hint(hint).join(c, o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n"))


for _h in ("broadcast", "merge", "shuffle_hash"):
    op(f"join_{_h}", "customer orders", _CO)(partial(_hinted, _h))
for _how, _sql in (("left_semi", "EXISTS"), ("left_anti", "NOT EXISTS")):
    op(f"join_{_how}", "customer events", f"SELECT c_custkey FROM customer WHERE {_sql} (SELECT 1 FROM events WHERE user_id = c_custkey)")(partial(lambda how, c, e: c.join(e, c.c_custkey == e.user_id, how).select("c_custkey"), _how))
for _how, _sql in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    op(f"join_{_how}_outer", "customer events", f"SELECT c_mktsegment, event_type, count(*) AS n, count(c_custkey) AS customers, count(event_id) AS events FROM customer {_sql} JOIN events ON c_custkey = user_id GROUP BY 1, 2")(
        partial(lambda how, c, e: c.join(e, F.col("c_custkey") == F.col("user_id"), how).groupBy("c_mktsegment", "event_type").agg(F.count("*").alias("n"), F.count("c_custkey").alias("customers"), F.count("event_id").alias("events")), _how)
    )


@op("join_range_bucketed", "orders", "WITH b AS (SELECT range AS band, range * 120000 AS lo, (range + 1) * 120000 + 30000 AS hi FROM range(5)) SELECT band, count(*) AS n FROM orders JOIN b ON o_totalprice >= lo AND o_totalprice < hi GROUP BY 1")
def _(o):
    b = o.sparkSession.range(5).select(F.col("id").alias("band"), (F.col("id") * 120000).alias("lo"), ((F.col("id") + 1) * 120000 + 30000).alias("hi"))
    return joins.range_bucketed(o, b, "o_totalprice", "lo", "hi", 50000.0).groupBy("band").agg(F.count("*").alias("n"))


@op("join_asof", "events", "WITH p AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY ALL) SELECT event_id, p.value AS last_purchase FROM (SELECT * FROM events WHERE event_type = 'click') e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.ts")
def _(e):
    p = e.filter("event_type = 'purchase'").select("user_id", F.col("ts").alias("p_ts"), F.col("value").alias("last_purchase"))
    return joins.asof(e.filter("event_type = 'click'").select("event_id", "user_id", "ts"), p, "user_id", "ts", "p_ts", ["last_purchase"]).select("event_id", "last_purchase")


@op("join_interval", "events", "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts - a.ts BETWEEN INTERVAL 1 SECOND AND INTERVAL 1 HOUR")
def _(e):
    a = e.select("user_id", F.col("ts").alias("a_ts"), F.col("event_id").alias("a_id"))
    b = e.select("user_id", F.col("ts").alias("b_ts"), F.col("event_id").alias("b_id"))
    return joins.interval(a, b, "user_id", "a_ts", "b_ts", 1, 3600).select("a_id", "b_id")


@op("join_salted", "events customer", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def _(e, c):
    return joins.salted(e.withColumnRenamed("user_id", "k"), c.select(F.col("c_custkey").alias("k"), "c_mktsegment"), "k").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@op("join_theta", "region nation", "SELECT r_name, count(*) AS n FROM region JOIN nation ON n_regionkey > r_regionkey GROUP BY 1")
def _(r, n):
    return r.join(F.broadcast(n), n.n_regionkey > r.r_regionkey).groupBy("r_name").agg(F.count("*").alias("n"))  # nations are fixed in number


@op("join_cross_domains", "region", "SELECT a.r_name AS left_name, b.r_name AS right_name FROM region a CROSS JOIN region b")
def _(r):
    return r.select(F.col("r_name").alias("left_name")).crossJoin(F.broadcast(r.select(F.col("r_name").alias("right_name"))))


@op("join_lateral", "customer orders", "SELECT c_custkey, t.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 1) t")
def _(c, o):
    best = o.filter(F.col("o_custkey") == F.col("c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(1).select("o_orderkey")
    return c.lateralJoin(best).select("c_custkey", "o_orderkey")


@op("domain_holes", "customer orders", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def _(c, o):
    return joins.anti_holes(c.select("c_custkey"), o.select(F.col("o_custkey").alias("c_custkey")), "c_custkey")


# ---- aggregates


@op("agg_basic", "lineitem", "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS q, avg(l_discount) AS d, min(l_tax) AS lo, max(l_tax) AS hi FROM lineitem GROUP BY 1")
def _(li):
    return li.groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("q"), F.avg("l_discount").alias("d"), F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"))


@op("agg_distinct", "orders", "SELECT count(DISTINCT o_custkey) AS o_custkey, count(DISTINCT o_orderpriority) AS o_orderpriority FROM orders")
def _(o):
    return aggregates.distinct_counts(o, ["o_custkey", "o_orderpriority"])


@op("agg_grouping_sets", "lineitem", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag, l_linestatus) AS BIGINT) AS gid FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def _(li):
    return aggregates.grouping_sets(li, [["l_returnflag", "l_linestatus"], ["l_returnflag"], []], [F.count("*").alias("n")])


@op("agg_rollup", "lineitem", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def _(li):
    return li.rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@op("agg_cube", "orders", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def _(o):
    return o.cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@op("agg_pivot", "orders", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O, count(*) FILTER (WHERE o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
def _(o):
    return o.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))


@op("agg_extremes", "orders", "SELECT o_orderstatus, max_by(o_orderkey, o_totalprice) AS top_key, min_by(o_orderkey, o_totalprice) AS low_key, bool_and(o_totalprice > 0) AS all_positive, bit_xor(o_orderkey) AS x FROM orders GROUP BY 1")
def _(o):
    return o.groupBy("o_orderstatus").agg(F.max_by("o_orderkey", "o_totalprice").alias("top_key"), F.min_by("o_orderkey", "o_totalprice").alias("low_key"), F.bool_and(F.col("o_totalprice") > 0).alias("all_positive"), F.bit_xor("o_orderkey").alias("x"))


@op("agg_salted", "events", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def _(e):
    return aggregates.salted_counts(e, ["event_type"])


@op("agg_sketches", "lineitem")
def _(li):
    s = aggregates.sketch_counts(li, "l_returnflag", "l_partkey")
    p = li.groupBy("l_returnflag").agg(F.percentile_approx("l_quantity", 0.5).alias("median"), F.approx_count_distinct("l_suppkey").alias("suppliers"))
    return s.join(p, "l_returnflag")


@op("agg_bitmaps", "supplier", "SELECT s_nationkey, count(*) AS n FROM supplier GROUP BY 1")
def _(s):
    b = s.groupBy("s_nationkey", F.bitmap_bucket_number("s_suppkey").alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("s_suppkey")).alias("bits"))
    return b.groupBy("s_nationkey").agg(F.sum(F.bitmap_count("bits")).alias("n"))


# ---- windows, order, sets


@op("window_ranks", "orders", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS q, percent_rank() OVER w AS pr FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey)")
def _(o):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    return o.select("o_orderkey", *[f.over(w).cast("long").alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "q"))], F.percent_rank().over(w).alias("pr"))


@op("window_moves", "events", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS first, sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS three FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(e):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.first("value").over(w).alias("first"), F.sum("value").over(w.rowsBetween(-2, 0)).alias("three"))


@op("top_k", "orders", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def _(o):
    return ranking.top(o, [F.desc("o_totalprice"), F.col("o_orderkey")], 25).select("o_orderkey", "o_totalprice")


@op("top_k_per_group", "orders", "SELECT o_orderpriority, o_orderkey, CAST(rk AS BIGINT) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rk FROM orders) WHERE rk <= 3")
def _(o):
    return ranking.per_group(o, ["o_orderpriority"], [F.desc("o_totalprice"), F.col("o_orderkey")], 3).select("o_orderpriority", "o_orderkey", F.col("rank").cast("long"))


@op("sessions", "events", "SELECT user_id, session, count(*) AS n FROM (SELECT user_id, CAST(sum(CASE WHEN far THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS BIGINT) AS session FROM (SELECT user_id, ts, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) > INTERVAL 6 HOUR, TRUE) AS far FROM events)) GROUP BY ALL")
def _(e):
    return ranking.sessions(e, "user_id", "ts", 6 * 3600).groupBy("user_id", "session").agg(F.count("*").alias("n"))


for _n, _f, _s in (("union", lambda a, b: a.union(b), "UNION ALL"), ("intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("except", lambda a, b: a.subtract(b), "EXCEPT"), ("except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL"), ("intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL")):
    op(f"set_{_n}", "customer supplier", f"SELECT c_nationkey AS k FROM customer {_s} SELECT s_nationkey AS k FROM supplier")(partial(lambda f, c, s: f(c.select(F.col("c_nationkey").alias("k")), s.select(F.col("s_nationkey").alias("k"))), _f))


# ---- functions


@op("functions_text", "pages", "SELECT page_id, split_part(url, '/', 3) AS host, length(html) AS n, upper(substr(url, 1, 5)) AS scheme, regexp_replace(url, '[0-9]+', '#', 'g') AS shape, md5(url) AS h FROM pages")
def _(p):
    return p.select("page_id", F.split_part("url", F.lit("/"), F.lit(3)).alias("host"), F.length("html").cast("long").alias("n"), F.upper(F.substring("url", 1, 5)).alias("scheme"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"), F.md5("url").alias("h"))


@op("functions_dates", "orders", "SELECT o_orderkey, year(o_orderdate) AS y, quarter(o_orderdate) AS q, month(o_orderdate) AS m, isodow(o_orderdate) AS d, date_trunc('month', o_orderdate) AS t, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def _(o):
    t = F.col("o_orderdate")
    return o.select("o_orderkey", *[c.cast("long").alias(n) for c, n in ((F.year(t), "y"), (F.quarter(t), "q"), (F.month(t), "m"), (F.weekday(t) + 1, "d"), (F.datediff(t, F.lit("1995-01-01")), "days"))], F.date_trunc("month", t).alias("t"))


@op("functions_json", "events", "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1")
def _(e):
    return e.select(F.get_json_object("props", "$.k").cast("int").alias("k")).groupBy("k").agg(F.count("*").alias("n"))


@op("functions_arrays", "embeddings", "SELECT vec_id, len(embedding) AS dim, round(list_sum(list_transform(embedding, lambda x : CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 6) AS norm2 FROM embeddings")
def _(e):
    return e.select("vec_id", F.size("embedding").cast("long").alias("dim"), F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 6).alias("norm2"))


@op("bucket_fixed", "lineitem", "SELECT CAST(floor((l_quantity - 1) / 10) AS INTEGER) AS b, count(*) AS n FROM lineitem GROUP BY 1")
def _(li):
    return li.groupBy(bucketize("l_quantity", 10, 1).alias("b")).agg(F.count("*").alias("n"))


@op("bucket_splits", "documents", "SELECT CAST(CASE WHEN n_chars < 500 THEN 0 WHEN n_chars < 2000 THEN 1 WHEN n_chars < 5000 THEN 2 ELSE 3 END AS INTEGER) AS b, count(*) AS n FROM documents GROUP BY 1")
def _(d):
    return d.groupBy(bucketize_splits("n_chars", [500, 2000, 5000]).alias("b")).agg(F.count("*").alias("n"))


@op("bucket_quantiles", "orders")
def _(o):
    return o.groupBy(bucketize_quantiles(o, "o_totalprice", 5).alias("b")).agg(F.count("*").alias("n"))


@op("sample_by", "orders")
def _(o):
    return o.sampleBy("o_orderstatus", {"F": 0.1, "O": 0.1, "P": 0.5}, 7).groupBy("o_orderstatus").agg(F.count("*").alias("n"))


# ---- user-defined functions


def _parents_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Neighbours of the patterns that the order lines make in a lattice of 2 x 2 x 3 values."""
    from .functions.udfs import register

    li = _table(spark, sf_dir, "lineitem")
    slots = ["CASE WHEN l_discount >= 0.05D THEN 'X' WHEN l_linestatus = 'F' THEN '0' ELSE '1' END", "CASE WHEN l_quantity >= 25 THEN 'X' WHEN l_tax >= 0.04D THEN '1' ELSE '0' END", "CASE WHEN l_linenumber >= 4 THEN 'X' WHEN l_returnflag = 'A' THEN '0' WHEN l_returnflag = 'N' THEN '1' ELSE '2' END"]
    register(spark, {"patterns_in": written(li.select(F.concat_ws("|", *map(F.expr, slots)).alias("p")).distinct(), "patterns")})
    return spark.sql("SELECT p, t.parent FROM patterns_in, LATERAL lattice_parents(p) t UNION ALL SELECT p, t.child FROM patterns_in, LATERAL lattice_children(p, '2|2|3') t")


QUERIES["udtf_neighbours"] = _parents_sql
SQL["udtf_neighbours"] = """WITH r AS (SELECT DISTINCT CASE WHEN l_discount >= 0.05 THEN 'X' WHEN l_linestatus = 'F' THEN '0' ELSE '1' END AS a,
    CASE WHEN l_quantity >= 25 THEN 'X' WHEN l_tax >= 0.04 THEN '1' ELSE '0' END AS b,
    CASE WHEN l_linenumber >= 4 THEN 'X' WHEN l_returnflag = 'A' THEN '0' WHEN l_returnflag = 'N' THEN '1' ELSE '2' END AS c FROM lineitem),
  q AS (SELECT *, a || '|' || b || '|' || c AS p FROM r), v AS (SELECT CAST(range AS VARCHAR) AS x, range AS k FROM range(3))
SELECT p, 'X|' || b || '|' || c AS parent FROM q WHERE a <> 'X' UNION ALL SELECT p, a || '|X|' || c FROM q WHERE b <> 'X' UNION ALL SELECT p, a || '|' || b || '|X' FROM q WHERE c <> 'X'
UNION ALL SELECT p, x || '|' || b || '|' || c FROM q, v WHERE a = 'X' AND k < 2 UNION ALL SELECT p, a || '|' || x || '|' || c FROM q, v WHERE b = 'X' AND k < 2 UNION ALL SELECT p, a || '|' || b || '|' || x FROM q, v WHERE c = 'X'"""


def _numpy_and(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two bit arrays combined in NumPy blocks."""
    from .functions.udfs import and_blocks
    from .registry import indexes

    ix = indexes(spark, sf_dir, WORKLOADS["w2"])
    code = lambda a, v: ix.words.values[ix.words.names.index(a)].index(v)
    hit = ix.universal.filter(((F.col("attr") == "rf") & (F.col("code") == code("rf", "A"))) | ((F.col("attr") == "os") & (F.col("code") == code("os", "F"))))
    return and_blocks(hit, 2).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))


QUERIES["numpy_and"] = _numpy_and
SQL["numpy_and"] = "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'A' AND o_orderstatus = 'F'"


@op("map_in_pandas", "orders", "SELECT count(*) AS n, round(sum(o_totalprice), 2) AS s FROM orders")
def _(o):
    from .functions.udfs import batch_stats

    return batch_stats(o, "o_totalprice").select("n", F.round("s", 2).alias("s"))


def _source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The index read through its own data source with a pushed filter."""
    from .registry import indexes
    from .sources.bitindex import BitIndexSource

    ix = indexes(spark, sf_dir, WORKLOADS["w1"])
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(BitIndexSource)
    folder = written(ix.universal, "arrays", ["attr", "code", "bucket"]).inputFiles()[0].rsplit("/", 1)[0]
    df = spark.read.format("bitindex").option("path", folder).load().filter("attr = 'ls'")
    return df.groupBy("attr", "code").agg(F.sum(F.bitmap_count("bits")).alias("n"))


QUERIES["index_source"] = _source
SQL["index_source"] = "SELECT 'ls' AS attr, CAST(row_number() OVER (ORDER BY l_linestatus) - 1 AS INTEGER) AS code, count(*) AS n FROM lineitem GROUP BY l_linestatus"


_SLOTS = ("l_returnflag", "l_linestatus", "l_linenumber", "l_quantity")


def _recursive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Layers of the lattice over the order lines' values by a recursive query."""
    cards = _table(spark, sf_dir, "lineitem").agg(*[F.count_distinct(c).alias(c) for c in _SLOTS])
    each = F.array(*[F.struct(F.lit(k).alias("k"), F.col(c).alias("card")) for k, c in enumerate(_SLOTS, 1)])
    written(cards.select(F.explode(each).alias("d")).select("d.k", "d.card"), "domains").createOrReplaceTempView("lattice_domains")
    return spark.sql("WITH RECURSIVE t(layer, k, nodes) AS (SELECT 0, 0, 1L UNION ALL SELECT layer + 1, d.k, nodes * card FROM t JOIN lattice_domains d ON d.k > t.k) SELECT layer, sum(nodes) AS nodes FROM t GROUP BY layer")


QUERIES["recursive_layers"] = _recursive
SQL["recursive_layers"] = f"WITH RECURSIVE d AS ({' UNION ALL '.join(f'SELECT {k} AS k, count(DISTINCT {c}) AS card FROM lineitem' for k, c in enumerate(_SLOTS, 1))}), t(layer, k, nodes) AS (SELECT 0, 0, CAST(1 AS BIGINT) UNION ALL SELECT layer + 1, d.k, nodes * card FROM t JOIN d ON d.k > t.k) SELECT layer, CAST(sum(nodes) AS BIGINT) AS nodes FROM t GROUP BY layer"


# ---- further sources, sinks and sketches


@op("round_trip_text", "part", "SELECT p_type, count(*) AS n FROM part GROUP BY 1")
def _(p):
    path = shared_path(p.sparkSession, "text")
    p.select("p_type").write.text(path)
    return p.sparkSession.read.text(path).groupBy(F.col("value").alias("p_type")).agg(F.count("*").alias("n"))


@op("round_trip_table", "nation", "SELECT n_nationkey, n_name FROM nation")
def _(n):
    spark, name = n.sparkSession, f"t_{uuid.uuid4().hex}"
    formats.save_table(n.select("n_nationkey", "n_name"), name)
    rows = written(spark.table(name), "table")
    spark.sql(f"DROP TABLE {name}")
    return rows


@op("round_trip_compressed", "orders", "SELECT o_orderstatus, count(*) AS n, round(sum(o_totalprice), 2) AS s FROM orders GROUP BY 1")
def _(o):
    got = formats.round_trip(o, shared_path(o.sparkSession, "zstd"), "parquet", compression="zstd")
    return got.groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("s"))


def _memory_sink(spark, sf_dir):
    """Running counts of a stream kept in a table in memory."""
    name = f"m_{uuid.uuid4().hex}"
    q = streams.leaf_counts(event_stream(spark, sf_dir), ["event_type"]).writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


QUERIES["stream_memory_sink"] = _memory_sink
SQL["stream_memory_sink"] = "SELECT event_type, count(*) AS n FROM events GROUP BY 1"


@op("sketch_errors", "lineitem", "SELECT * FROM (VALUES ('count_min', TRUE), ('hll', TRUE), ('hll_union', TRUE), ('histogram', TRUE), ('quantile', TRUE)) t(sketch, within)")
def _(li):
    """Whether each sketch is within its stated error on the part keys and quantities."""
    exact = li.agg(F.count_distinct("l_partkey").alias("d"), F.count("*").alias("n"), F.percentile("l_quantity", F.lit(0.5)).alias("q")).first()
    got = li.agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", F.lit(12))).alias("hll"),
        F.percentile_approx("l_quantity", 0.5, 10_000).alias("q"),
        F.histogram_numeric("l_quantity", F.lit(10)).alias("h"),
    ).first()
    union = li.groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey", F.lit(12)).alias("s")).agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("d")).first()["d"]
    cms = li.stat  # the frequent-items and count-min sketches of the DataFrame API live in the JVM
    jvm = li.sparkSession._jvm.org.apache.spark.util.sketch.CountMinSketch
    sketch = cms.df._jdf.stat().countMinSketch("l_returnflag", 0.001, 0.99, 42)
    true = li.filter("l_returnflag = 'A'").count()
    rows = [
        ("count_min", jvm is not None and true <= sketch.estimateCount("A") <= true + 0.001 * exact["n"] + 1),
        ("hll", abs(got["hll"] / exact["d"] - 1) < 0.05),
        ("hll_union", abs(union / exact["d"] - 1) < 0.05),
        ("histogram", abs(sum(b["y"] for b in got["h"]) - exact["n"]) < 1),
        ("quantile", abs(got["q"] - exact["q"]) <= 1),
    ]
    return li.sparkSession.createDataFrame(rows, "sketch string, within boolean")


# ---- streams


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream over a folder of several files, in time order."""
    folder = shared_path(spark, "events-in")
    _table(spark, sf_dir, "events").repartitionByRange(4, "ts").write.parquet(folder)
    return streams.stream_table(spark, folder, spark.read.parquet(folder), 1)


def _stream_leaves(spark, sf_dir):
    dims = [(_table(spark, sf_dir, "customer"), "user_id", "c_custkey")]
    s = streams.coded_stream(event_stream(spark, sf_dir), dims, ["event_type", "c_mktsegment"])
    return streams.drained(streams.leaf_counts(s, ["event_type", "c_mktsegment"]), "complete", "leaves")


QUERIES["stream_leaf_counts"] = _stream_leaves
SQL["stream_leaf_counts"] = "SELECT event_type, c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL"


def _stream_windows(slide, spark, sf_dir):
    return streams.drained(streams.windowed_coverage(event_stream(spark, sf_dir), ["event_type"], "ts", "1 day", slide), "complete", "windows")


QUERIES["stream_tumbling"] = partial(_stream_windows, None)
SQL["stream_tumbling"] = "SELECT date_trunc('day', ts) AS start, date_trunc('day', ts) + INTERVAL 1 DAY AS stop, event_type, count(*) AS n FROM events GROUP BY ALL"
QUERIES["stream_sliding"] = partial(_stream_windows, "12 hours")
SQL["stream_sliding"] = "SELECT s AS start, s + INTERVAL 1 DAY AS stop, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS s FROM events) GROUP BY ALL"


def _stream_dedup(spark, sf_dir):
    twice = event_stream(spark, sf_dir)
    return streams.drained(streams.deduplicated(twice.unionByName(twice), "event_id", "ts", "40 days").select("event_id"), "append", "once").agg(F.count("*").alias("n"), F.countDistinct("event_id").alias("ids"))


QUERIES["stream_dedup"] = _stream_dedup
SQL["stream_dedup"] = "SELECT count(*) AS n, count(DISTINCT event_id) AS ids FROM events"


def _stream_sessions(spark, sf_dir):
    return streams.drained(streams.session_coverage(event_stream(spark, sf_dir), "user_id", "ts", "6 hours", "40 days"), "complete", "sessions").groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"))


QUERIES["stream_sessions"] = _stream_sessions
SQL["stream_sessions"] = "SELECT user_id, CAST(sum(CASE WHEN far THEN 1 ELSE 0 END) AS BIGINT) AS sessions, count(*) AS n FROM (SELECT user_id, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 6 HOUR, TRUE) AS far FROM events) GROUP BY 1"


def _stream_pairs(spark, sf_dir):
    e = event_stream(spark, sf_dir)
    return streams.drained(streams.interval_pairs(e, e, "user_id", "ts", "10 minutes", "40 days"), "append", "pairs")


QUERIES["stream_interval_join"] = _stream_pairs
SQL["stream_interval_join"] = "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE"


def _parameterized(spark, sf_dir):
    return spark.sql("SELECT o_orderstatus, count(*) AS n FROM {o} WHERE o_totalprice > :lo GROUP BY o_orderstatus", args={"lo": 250000}, o=_table(spark, sf_dir, "orders"))


QUERIES["sql_parameterized"] = _parameterized
SQL["sql_parameterized"] = "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_totalprice > 250000 GROUP BY 1"


@op("functions_math", "lineitem", "SELECT l_orderkey, floor(l_extendedprice)::BIGINT AS f, ceil(l_extendedprice)::BIGINT AS c, round(sqrt(l_quantity), 6) AS r, l_orderkey % 7 AS m, bit_count(l_orderkey)::INTEGER AS b FROM lineitem")
def _(li):
    return li.select("l_orderkey", F.floor("l_extendedprice").alias("f"), F.ceil("l_extendedprice").alias("c"), F.round(F.sqrt("l_quantity"), 6).alias("r"), F.pmod("l_orderkey", F.lit(7)).alias("m"), F.bit_count("l_orderkey").alias("b"))


@op("functions_conditional", "events", "SELECT event_id, CASE WHEN value > 50 THEN 'high' ELSE 'low' END AS band, nullif(event_type, 'click') AS other, coalesce(nullif(event_type, 'click'), 'none') AS filled, greatest(value, 10.0) AS g FROM events")
def _(e):
    other = F.nullif("event_type", F.lit("click"))
    return e.select("event_id", F.when(F.col("value") > 50, "high").otherwise("low").alias("band"), other.alias("other"), F.coalesce(other, F.lit("none")).alias("filled"), F.greatest("value", F.lit(10.0)).alias("g"))


@op("functions_maps", "nation", "SELECT n_regionkey, count(*) AS n, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def _(n):
    pairs = n.groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "n_nationkey"))).alias("m"))
    return pairs.select("n_regionkey", F.size("m").cast("long").alias("n"), F.array_join(F.sort_array(F.map_keys("m")), ",").alias("names"))


@op("window_range_frame", "orders", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice RANGE BETWEEN 1000 PRECEDING AND 1000 FOLLOWING) AS near FROM orders")
def _(o):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice").rangeBetween(-1000, 1000)
    return o.select("o_orderkey", F.count("*").over(w).alias("near"))


def _bucketed(spark, sf_dir):
    """Two catalog tables bucketed on the join key; their join has no exchange."""
    own = uuid.uuid4().hex  # a fresh name: an earlier session may have left its files
    for t, k in (("orders", "o_custkey"), ("customer", "c_custkey")):
        formats.save_bucketed(_table(spark, sf_dir, t), f"bucketed_{t}_{own}", k, 8, k)
    o, c = spark.table(f"bucketed_orders_{own}"), spark.table(f"bucketed_customer_{own}")
    got = written(o.hint("merge").join(c, o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count("*").alias("n")), "bucketed")
    for t in ("orders", "customer"):
        spark.sql(f"DROP TABLE bucketed_{t}_{own}")
    return got


QUERIES["join_bucketed"] = _bucketed
SQL["join_bucketed"] = _CO
