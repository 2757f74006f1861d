import pytest
from pyspark.sql import functions as F

from coverspark.sampling import samplers
from coverspark.plans.spec import Attribute, CoverageSpec, Edge


def test_regimes_weights_and_sums(spark):
    f, s, rate = 3, 4, 0.1
    sizes = [f, f + 1, f + s, f + s + 1, f + int(s / rate), f + int(s / rate) + 1, 400]
    rows = [(k, 1000 * k + i) for k, n in enumerate(sizes) for i in range(n)]
    df = spark.createDataFrame(rows, "g int, id int")
    for weighting in ("printed", "uniform"):
        got = samplers.distinct_sample(df, ["g"], F.col("id"), rate, f, s, weighting=weighting)
        by = {r["g"]: r for r in got.groupBy("g").agg(F.count("*").alias("n"), F.sum("w").alias("w"), F.min("w").alias("lo"), F.max("regime").alias("r")).collect()}
        for k, n in enumerate(sizes):
            want = 1 if n <= f else 2 if n <= f + s / rate else 3
            assert by[k]["r"] == want and by[k]["lo"] >= 1.0
            if want < 3:
                assert by[k]["w"] == pytest.approx(n) and by[k]["n"] == min(n, f + s)


def test_distinct_sample_is_unbiased(spark):
    df = spark.range(3000).select((F.col("id") % 3).alias("g"), F.col("id"))
    sums = []
    for seed in range(6):
        tail = samplers.HashParams(1103515245 + 2 * seed, 17 + seed)
        got = samplers.distinct_sample(df, ["g"], F.col("id"), 0.1, 10, 10, seed=seed, tail=tail)
        sums.append(got.agg(F.sum("w")).first()[0])
    mean = sum(sums) / len(sums)
    assert abs(mean - 3000) < 3 * (3000 * 9 / 6) ** 0.5


def test_weak_hash_multipliers_are_refused():
    with pytest.raises(ValueError):
        samplers.HashParams(48271, 11)


def test_correlated_sample_keeps_whole_values_and_variance_formula(spark):
    a = spark.createDataFrame([(1,)] * 2 + [(2,)] * 1, "k int")
    b = spark.createDataFrame([(1,)] * 3 + [(2,)] * 4, "v int")
    r = samplers.correlated_variance(a, b, "k", "v", 0.1).first()
    assert r["squares"] == 52 and r["variance"] == pytest.approx(52 * 9)
    left = spark.range(2000).select((F.col("id") % 500).cast("int").alias("k"))
    size = samplers.correlated_join_size(left, left.withColumnRenamed("k", "v"), "k", "v", 0.1).first()
    assert size["sample_join"] % 16 == 0 and abs(size["estimate"] - 8000) < 3 * (9 * 500 * 4**4) ** 0.5


def test_chooser(spark):
    fact = spark.range(5000).select((F.col("id") % 20).alias("k"), (F.col("id") % 4).alias("a"))
    dim = spark.range(20).select(F.col("id").alias("d"), (F.col("id") % 2).alias("b"))
    spec = CoverageSpec("c", "f", (Attribute("a", "f", "a"), Attribute("b", "d", "b")), (Edge("f", "d", "k", "d"),))
    assert samplers.choose_sampler(spec, {"f": fact, "d": dim})[0] == "distinct"
    many = CoverageSpec("c", "f", spec.attributes, (Edge("f", "d", "k", "d", many=True),))
    assert samplers.choose_sampler(many, {"f": fact, "d": dim})[0] == "correlated"
