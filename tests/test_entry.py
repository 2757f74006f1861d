import datetime
import decimal
import math
import os

import duckdb
import pytest

from coverspark import registry, registry_ops, registry_study

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
# one of each kind; the driver runs all of them at a larger size
PICK = ["mups_w1_tau30", "search_priority_w6", "pattern_coverage_w7", "count_universal_w8", "count_scan_w1", "sample_correlated_w4_01", "sample_distinct_w8_coarse", "value_cardinality_w5", "join_asof", "join_range_bucketed", "agg_grouping_sets", "window_moves", "udtf_neighbours", "numpy_and", "stream_tumbling", "stream_dedup",
        "mup_grid_w6", "breadth_ops_w8", "search_priority_entry_w7", "count_index_auto_w7", "early_stages_w8", "accuracy_table_w8_distinct", "mups_distinct_w5_01_tau100", "estimator_study_w4", "index_append_orders", "stream_sample_events", "stream_index_events", "stream_restart", "stream_late_rows", "search_bottomup_tables_w6", "risk_report_w6", "threshold_by_layer_w6", "sketch_errors", "index_source"]


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else float(f"{v:.9g}")
    if isinstance(v, decimal.Decimal):
        return float(v)
    return v.replace(tzinfo=None) if isinstance(v, datetime.datetime) else v


def rows_of(cols, rows):
    order = sorted(range(len(cols)), key=cols.__getitem__)
    return sorted((tuple(plain(r[i]) for i in order) for r in rows), key=str)


@pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")
@pytest.mark.parametrize("name", PICK)
def test_query_equals_its_sql(spark, name):
    q, s = registry.QUERIES | registry_ops.QUERIES | registry_study.QUERIES, registry.SQL | registry_ops.SQL | registry_study.SQL
    db = duckdb.connect()
    for t in TABLES:
        db.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = q[name](spark, SF)
    want = db.sql(s[name])
    assert sorted(df.columns) == sorted(want.columns)
    assert rows_of(df.columns, df.collect()) == rows_of(want.columns, want.fetchall())


def test_every_sql_text_has_a_query():
    parts = [registry, registry_ops, registry_study]
    assert all(set(p.SQL) <= set(p.QUERIES) for p in parts)
    assert len({n for p in parts for n in p.QUERIES}) == sum(len(p.QUERIES) for p in parts)


def test_entry_runs(spark):
    import __spark_entry__ as entry

    df = entry.entry(spark)
    assert df.columns == ["oy", "ls", "layer", "coverage"] and df.count() > 0


def test_plans_push_down_and_never_cross_join_data(spark):
    if not os.path.isdir(SF):
        pytest.skip("needs the given tables")
    plan = registry_ops.QUERIES["scan_pruned"](spark, SF)._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(l_quantity,49.0)" in plan and "ReadSchema: struct<l_orderkey:bigint,l_quantity:double,l_returnflag:string>" in plan
    leaf = registry.QUERIES["leaf_counts_w3"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in leaf and "l_comment" not in leaf


def _lines(spark, folder):
    rows = [("A", "F", 1, 10.0, 0.0, 0.08), ("N", "O", 5, 30.0, 0.06, 0.0), ("A", "O", 1, 10.0, 0.0, 0.08)]
    spark.createDataFrame(rows, "l_returnflag string, l_linestatus string, l_linenumber long, l_quantity double, l_discount double, l_tax double").write.parquet(f"{folder}/lineitem.parquet")
    return str(folder)


def test_recursive_layers_follow_the_table(spark, tmp_path):
    got = {tuple(r) for r in registry_ops.QUERIES["recursive_layers"](spark, _lines(spark, tmp_path)).collect()}
    assert got == {(0, 1), (1, 8), (2, 24), (3, 32), (4, 16)}  # four slots of two values


def test_neighbours_are_of_the_tables_patterns(spark, tmp_path):
    got = sorted(map(tuple, registry_ops.QUERIES["udtf_neighbours"](spark, _lines(spark, tmp_path)).collect()))
    want = [(p, "|".join(x if i == j else v for j, v in enumerate(p.split("|")))) for p in ("0|1|0", "1|1|0") for i in range(3) for x in "X"]
    assert got == sorted(want + [("X|X|X", c) for c in ("0|X|X", "1|X|X", "X|0|X", "X|1|X", "X|X|0", "X|X|1", "X|X|2")])


def test_time_grid_holds_one_counter_at_a_time(spark, monkeypatch):
    import weakref

    if not os.path.isdir(SF):
        pytest.skip("needs the given tables")
    made, held, old = [], [], registry_study._counter

    def build(*asked):
        held.append(sum(c() is not None for c in made))
        counter = old(*asked)
        made.append(weakref.ref(counter))
        return counter

    monkeypatch.setattr(registry_study, "_counter", build)
    got = registry_study.q_time_grid(registry_study.WORKLOADS["w1"], ("leaf", "joinbitmap"), (0.1,), spark, SF).collect()
    assert len({r["mups"] for r in got}) == 1 and len(got) == 12
    assert held == [0, 0]
