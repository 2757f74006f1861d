import pytest
from pyspark.sql import functions as F

from coverspark.plans import frames
from coverspark.plans.counting import ConjunctiveCounter, CubeCounter, JoinBitmapCounter, JoinIndexCounter, LeafCounter, LeafInvertedCounter, LeafSumCounter, SummaryCounter, UniversalCounter
from coverspark.plans.index import IndexSet, append_rows, assign_rids, build_join_index, cardinalities, one_hot, Rids, universal_index
from coverspark.plans.joins import classify_joins, coded, dictionary, joined, leaf_rows
from coverspark.plans.spec import Attribute, CoverageSpec, Edge
from coverspark.search.lattice_search import find_mups
from coverspark.storage import written

STAR = CoverageSpec("star", "child", (Attribute("kind", "parent", "kind"), Attribute("ct", "child", "ct")), (Edge("child", "parent", "pid", "id"),))
MANY = CoverageSpec("many", "l", (Attribute("a", "l", "a"), Attribute("b", "r", "b")), (Edge("l", "r", "k", "k2", many=True),))


@pytest.fixture(scope="module")
def star(spark):
    parent = spark.createDataFrame([(i, 1 + i % 7, "x") for i in range(40)] + [(99, 8, "never joined")], "id int, kind int, note string")
    child = spark.createDataFrame([(i, (i * i) % 40, 1 + (i % 5 == 0)) for i in range(300)] + [(1000, 500, 1), (1001, None, 1)], "cid int, pid int, ct int")
    return {"parent": parent, "child": child}


@pytest.fixture(scope="module")
def many(spark):
    left = spark.createDataFrame([(1, "x"), (1, "y"), (2, "x"), (3, None), (None, "x")], "k int, a string")
    right = spark.createDataFrame([(1, "p"), (1, "q"), (1, "p"), (2, "q"), (2, "q"), (2, "p"), (2, "q"), (3, "q")], "k2 int, b string")
    return {"l": left, "r": right}


def _all(counter):
    return {p: int(n) for p, n in counter.count_batch(counter.lattice.all_patterns()).items()}


def test_star_counters_agree(spark, star):
    leaves = written(leaf_rows(STAR, star), "t")
    words = dictionary(STAR, star, leaves)
    codes = coded(leaves, words)
    want = _all(SummaryCounter(spark, words, codes))
    assert want[(-1, -1)] == joined(STAR, star).count() == 300
    ix = IndexSet.build(STAR, star, words)
    for c in (LeafCounter(spark, words, codes), LeafSumCounter(spark, words, codes), CubeCounter(spark, words, codes), LeafInvertedCounter(spark, words, codes), UniversalCounter(spark, ix), JoinIndexCounter(spark, ix), JoinIndexCounter(spark, ix, "enter"), JoinIndexCounter(spark, ix, "probe"), JoinIndexCounter(spark, ix, "scan"), ConjunctiveCounter(spark, STAR, star, words), JoinBitmapCounter(spark, STAR, star, words)):
        assert _all(c) == want, type(c).__name__
    for tau in (1, 20, 60, 1000):
        best = find_mups(SummaryCounter(spark, words, codes), tau, "exhaustive").mups
        for c in (UniversalCounter(spark, ix), JoinIndexCounter(spark, ix), JoinBitmapCounter(spark, STAR, star, words)):
            for method in ("topdown", "bottomup", "dive", "priority"):
                assert find_mups(c, tau, method, batch=16, early=True).mups == best
    stages = UniversalCounter(spark, ix).stages([*want], 60)
    assert all(up == (want[p] >= 60) and n >= want[p] and (up is False or n == want[p]) for p, (up, n, _) in stages.items())
    assert any(used < 2 for p, (_, _, used) in stages.items() if min(p) >= 0)  # a rare value settles a pair alone
    early = {r[0]: r[1] for r in UniversalCounter(spark, ix).early_stop([*want], 20).collect()}
    assert early == {words.lattice.pattern_id(p): n >= 20 for p, n in want.items()}
    assert {r["structure"] for r in ix.stats().collect()} == {"join_index", "bit_arrays", "row_identifiers"}


def test_many_to_many_counts_and_null_policies(spark, many):
    want = {tuple(r[:2]): r[2] for r in joined(MANY, many).groupBy("a", "b").count().collect()}
    assert {tuple(r[:2]): r[2] for r in leaf_rows(MANY, many).collect()} == want
    words = dictionary(MANY, many, leaf_rows(MANY, many))
    assert words.values == (("x", "y"), ("p", "q"))
    c = SummaryCounter(spark, words, coded(leaf_rows(MANY, many), words))
    assert c.count((-1, -1)) == 11 and c.count((-1, 1)) == 6 and c.count((0, -1)) + c.count((1, -1)) == 10
    own = CoverageSpec("own", "l", MANY.attributes, MANY.edges, null_policy="own_value")
    leaves = leaf_rows(own, many)
    words2 = dictionary(own, many, leaves)
    c2 = SummaryCounter(spark, words2, coded(leaves, words2))
    assert sum(c2.count((k, -1)) for k in range(3)) == c2.count((-1, -1)) == 11
    ix = IndexSet.build(MANY, many, words)
    assert ix.universal is None and ix.ji.count() == 11
    for strategy in ("scan", "enter", "probe", "auto"):
        assert _all(JoinIndexCounter(spark, ix, strategy)) == _all(c)
    plan = JoinIndexCounter(spark, ix, "auto", share=0.5).plan([(0, 0), (0, 1), (1, -1), (-1, 0), (-1, -1)])
    # the left table keeps 3 of 5 rows for x and 1 for y, the right one 3 of 8 for p and 5 for q
    assert plan == {"r": [(0, 0), (-1, 0)], None: [(-1, -1), (0, 1)], "l": [(1, -1)]} or {k: sorted(v) for k, v in plan.items()} == {"r": [(-1, 0), (0, 0)], None: [(-1, -1), (0, 1)], "l": [(1, -1)]}
    with pytest.raises(ValueError):
        JoinIndexCounter(spark, ix, "other")
    with pytest.raises(ValueError):
        universal_index(MANY, ix.rids, words)
    assert [e.many for e in classify_joins(MANY, many)] == [True]


def test_base_domain_reports_values_that_never_join(spark, star):
    base = STAR.with_domain("base")
    leaves = leaf_rows(base, star)
    words = dictionary(base, star, leaves)
    assert words.values[0] == tuple("12345678")
    c = SummaryCounter(spark, words, coded(leaves, words))
    assert words.parse(("8", "X")) in find_mups(c, 1).mups
    assert "8" not in dictionary(STAR, star, leaves).values[0]


def test_frames_agree_with_search(spark, star):
    leaves = leaf_rows(STAR, star)
    words = dictionary(STAR, star, leaves)
    codes = coded(leaves, words)
    want = sorted(map(tuple, find_mups(SummaryCounter(spark, words, codes), 25).frame().collect()))
    assert want
    grid = frames.pattern_grid(spark, words, leaves)
    assert sorted(map(tuple, frames.mups_by_definition(grid, words_names(words), 25).collect())) == want
    assert sorted(map(tuple, frames.level_search(spark, words, codes, 25).collect())) == want


def words_names(words):
    return [*words.names]


def test_stretching_bits_follows_the_join_index(spark):
    parent = spark.createDataFrame([(i, 1 if i in (1, 2, 5) else 2) for i in range(1, 7)], "id int, kind int")
    child = spark.createDataFrame([(1, 1), (2, 1), (3, 2), (4, 3), (5, 4), (6, 6), (7, 5)], "cid int, pid int")
    spec = CoverageSpec("s", "child", (Attribute("kind", "parent", "kind"), Attribute("cid", "child", "cid")), (Edge("child", "parent", "pid", "id"),))
    t = {"parent": parent, "child": child}
    words = dictionary(spec, t, leaf_rows(spec, t))
    rids = Rids.build(spec, t)
    rows = rids.frames["child"].select(F.col("`child.rid`").alias("rid"), F.col("cid")).collect()
    cid = {r["rid"]: int(r["cid"]) for r in rows}
    assert sorted(cid) == list(range(1, 8))
    index = universal_index(spec, rids, words, build_join_index(spec, rids))
    bits = index.filter("attr = 'kind' and code = 0").first()["bits"]
    on = {k + 1 for k in range(8 * len(bits)) if bits[k // 8] >> (k % 8) & 1}
    assert {cid[r] for r in on} == {1, 2, 3, 7}


def test_rids_are_dense_and_appended_blocks_leave_old_ones(spark):
    df = spark.range(70_000).select((F.col("id") * 7 % 1000).alias("v"), "id")
    rids = assign_rids(df, ["v", "id"])
    a, b, n = rids.agg(F.min("rid"), F.max("rid"), F.countDistinct("rid")).first()
    assert (a, b, n) == (1, 70_000, 70_000)
    values = rids.select(F.lit("v").alias("attr"), (F.col("v") % 3).cast("int").alias("code"), "rid")
    whole = {tuple(r[:2]): r[2] for r in cardinalities(one_hot(values)).collect()}
    old = one_hot(values.filter("rid <= 40000"))
    grown = append_rows(old, values, 40_000)
    assert {tuple(r[:2]): r[2] for r in cardinalities(grown).collect()} == whole


def test_bad_specs_are_refused(spark, star):
    with pytest.raises(ValueError):
        CoverageSpec("x", "child", (Attribute("a", "other", "a"),)).validate(star)
    with pytest.raises(ValueError):
        CoverageSpec("x", "child", (Attribute("a", "child", "ct"), Attribute("a", "child", "ct"))).validate(star)
    with pytest.raises(ValueError):
        CoverageSpec("x", "child", (Attribute("a", "child", "ct * 1.5"),)).validate(star)
    with pytest.raises(ValueError):
        CoverageSpec("x", "child", (Attribute("a", "child", "ct"),), (Edge("parent", "child", "id", "pid"),)).validate(star)
    STAR.validate(star)


def test_many_to_many_pairs_are_never_made(spark, monkeypatch):
    """60,000 x 60,000 rows of one key: 3.6 billion pairs, counted from both sides."""
    left = spark.range(60_000).select(F.lit(1).alias("k"), F.when(F.col("id") % 3 == 0, "x").otherwise("y").alias("a"))
    right = spark.range(60_000).select(F.lit(1).alias("k2"), F.when(F.col("id") % 4 == 0, "p").otherwise("q").alias("b"))
    t = {"l": left, "r": right}
    words = dictionary(MANY, t, leaf_rows(MANY, t))
    seen = []
    from coverspark.plans import counting, index

    for m in (counting, index):
        old = m.written
        monkeypatch.setattr(m, "written", lambda df, label, *a, old=old: seen.append(old(df, label, *a)) or seen[-1])
    ix = IndexSet.build(MANY, t, words)
    for strategy in ("scan", "enter", "probe", "auto"):
        got = _all(JoinIndexCounter(spark, ix, strategy))
        assert got[(-1, -1)] == 3_600_000_000 and got[(0, 0)] == 300_000_000 and got[(0, 1)] == 900_000_000 and got[(-1, 0)] == 900_000_000
    assert max(df.count() for df in seen) <= 60_000


def test_bottom_up_search_on_the_join_index_makes_no_pairs(spark, monkeypatch):
    """20,000 x 20,000 rows of one key: the search counts 400 million pairs and writes none."""
    left = spark.range(20_000).select(F.lit(1).alias("k"), F.when(F.col("id") % 100 == 0, "x").otherwise("y").alias("a"))
    right = spark.range(20_000).select(F.lit(1).alias("k2"), F.when(F.col("id") % 4 == 0, "p").otherwise("q").alias("b"))
    t = {"l": left, "r": right}
    words = dictionary(MANY, t, leaf_rows(MANY, t))
    seen = []
    from coverspark.plans import counting, index

    for m in (counting, index):
        old = m.written
        monkeypatch.setattr(m, "written", lambda df, label, *a, old=old: seen.append(old(df, label, *a)) or seen[-1])
    c = JoinIndexCounter(spark, IndexSet.build(MANY, t, words), "auto")
    assert find_mups(c, 80_000_000, "bottomup", batch=512, early=True).mups == {(0, -1): 4_000_000}
    assert max(df.count() for df in seen) <= 20_000


def test_joins_without_a_hint_are_broadcast_for_small_files_only(spark):
    from coverspark.storage import few_broadcasts

    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    try:
        for given, want in (("10485760b", "262144"), ("10MB", "262144"), ("1000", "1000"), ("-1", "-1")):
            spark.conf.set("spark.sql.autoBroadcastJoinThreshold", given)
            few_broadcasts(spark)
            assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == want
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)


def test_salted_join_repeats_hot_keys_only(spark):
    from coverspark.operators.joins import salted

    left = spark.range(40_000).select(F.when(F.col("id") < 10_000, 7).otherwise(F.col("id")).alias("k"), "id")
    left = left.unionByName(spark.createDataFrame([(None, -1), (-5, -2)], "k long, id long"))
    right = spark.range(40_000).select(F.col("id").alias("k"), (F.col("id") % 3).alias("v"))
    for how in ("inner", "left"):
        got = salted(left, right, "k", how=how)
        assert sorted(map(str, got.select("k", "id", "v").collect())) == sorted(map(str, left.join(right, "k", how).select("k", "id", "v").collect()))
        plan = got._jdf.queryExecution().optimizedPlan()
        assert "strategy=merge" in plan.toString()


def test_leaf_counter_asks_many_masks_in_one_job(spark):
    """Rows over one block, nulls, counts from 1 to a billion, none and all slots bound; any number of masks is one round."""
    import numpy as np

    from coverspark.plans.joins import Dictionary

    k, rows = 7, 70_000
    rng = np.random.default_rng(5)
    codes = rng.integers(-1, 3, (rows, k))
    n = np.where(rng.random(rows) < 0.9, 1, rng.integers(1, 1_000_000_000, rows))
    n[7] = 0
    words = Dictionary(tuple("abcdefg"), (("x", "y", "z"),) * k)
    df = spark.createDataFrame([(*map(int, r), int(m)) for r, m in zip(codes, n)], ", ".join(f"c{i} int" for i in range(k)) + ", n long").repartition(2)
    counter = LeafCounter(spark, words, df)
    asked = [p for p in counter.lattice.all_patterns() if max(p[3:]) < 1]  # of all 128 masks
    assert len({counter.lattice.mask(p) for p in asked}) == 128 and len(counter._rounds(asked)) == 1
    some = [(-1,) * k, (0,) * k, *[asked[i] for i in rng.integers(0, len(asked), 300)]]
    want = {p: int(n[np.all([(v < 0) | (codes[:, i] == v) for i, v in enumerate(p)], axis=0)].sum()) for p in some}
    assert counter.count_batch(some) == want
    assert {r[0]: r[1] for r in counter.frame(some).collect()} == {counter.lattice.pattern_id(p): m for p, m in want.items()}
    weights = LeafCounter(spark, words, df.limit(500).withColumn("n", F.lit(0.5)))
    assert weights.count_batch([(-1,) * k]) == {(-1,) * k: 250.0} and len(weights._rounds(asked)) == 2
