"""Bernoulli, distinct (stratified) and join-correlated samplers.

All choices are made by hashes, so a sample is a deterministic function of the
rows and the seed: partitions, retries and lost executors do not change it.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..operators.joins import join_counted
from ..plans.joins import Tables, joined, leaf_rows
from ..plans.spec import CoverageSpec
from ..storage import written


@dataclass(frozen=True)
class HashParams:
    """h(v) = ((k v + b) mod m) / m for integer join values below 2**31.

    A multiplier far below the modulus leaves small values in order and
    samples none of them away, so it is refused.
    """

    k: int = 1103515245
    b: int = 12345
    modulus: int = 2147483647

    def __post_init__(self):
        if not self.modulus // 100 < self.k < self.modulus or not 0 <= self.b < self.modulus:
            raise ValueError("the multiplier must be of the order of the modulus")

    def residue(self, v: Column) -> Column:
        return F.pmod(v.cast("long") * F.lit(self.k).cast("long") + F.lit(self.b), F.lit(self.modulus).cast("long"))

    def keep(self, v: Column, rate: float) -> Column:
        return self.residue(v) < F.lit(rate * self.modulus)

    def keep_wide(self, v: Column, rate: float) -> Column:
        """For keys of any type and range: hashed to 31 bits first."""
        return self.keep(F.pmod(F.xxhash64(v), F.lit(2147483647)), rate)


def bernoulli_sample(df: DataFrame, rate: float, seed: int = 42) -> DataFrame:
    """Rows kept independently with probability ``rate``, weight 1/rate."""
    return df.sample(False, rate, seed).withColumn("w", F.lit(1.0 / rate))


def bernoulli_by_key(df: DataFrame, key: str, rate: float, params: HashParams = HashParams(1220703125, 7)) -> DataFrame:
    """The same by a hash of a row key: reproducible in any engine."""
    return df.filter(params.keep(F.col(key), rate)).withColumn("w", F.lit(1.0 / rate))


def sample_then_join(spec: CoverageSpec, tables: Tables, keys: dict[str, str], rate: float, rescale: bool = True) -> DataFrame:
    """Leaf estimates from independently sampled tables, then joined.  With n
    sampled tables a join row survives with probability rate**n; without
    ``rescale`` only 1/rate is undone, the naive estimate that falls short."""
    cut = {t: (tables[t].filter(HashParams(1220703125 + 2 * i, 7 + i).keep(F.col(keys[t]), rate)) if t in keys else tables[t]) for i, t in enumerate(spec.tables)}
    scale = rate ** -(len(keys) if rescale else 1)
    return leaf_rows(spec, cut).withColumn("n", F.col("n") * F.lit(scale))


def join_then_sample(spec: CoverageSpec, tables: Tables, keys: dict[str, str], rate: float, params: HashParams = HashParams(1220703125, 7)) -> DataFrame:
    """Leaf estimates from rows of the whole join, each kept by a hash of its
    parts' row keys (numbers below 2**20): what a sample costs that loses nothing to the join."""
    extra = {t: [F.col(k).cast("long").alias(f"__{t}")] for t, k in keys.items()}
    name = F.lit(0).cast("long")
    for t in keys:
        name = name * F.lit(1009) + F.col(f"__{t}")
    rows = joined(spec, tables, extra).filter(params.keep(F.pmod(name, F.lit(2147483647)), rate))
    return rows.groupBy(*spec.names).agg((F.count("*") * F.lit(1.0 / rate)).alias("n"))


def correlated_tables(spec: CoverageSpec, tables: Tables, rate: float, params: HashParams = HashParams()) -> tuple[Tables, float]:
    """Both sides of each many-to-many edge restricted to join values with
    h(v) < rate, below any exchange; returns the tables and 1 / (kept share).

    Tables reached by unique keys are kept whole.  Without a many-to-many edge
    the first edge is sampled.  Each further key uses its own hash.
    """
    out, scale = dict(tables), 1.0
    edges = [e for e in spec.edges if e.many] or list(spec.edges[:1])
    for i, e in enumerate(edges):
        h = HashParams(params.k + 2 * i, params.b + i, params.modulus)
        out[e.left] = out[e.left].filter(h.keep(F.col(e.left_key), rate))
        out[e.right] = out[e.right].filter(h.keep(F.col(e.right_key), rate))
        scale /= rate
    return out, scale


def correlated_leaves(spec: CoverageSpec, tables: Tables, rate: float, params: HashParams = HashParams()) -> DataFrame:
    cut, scale = correlated_tables(spec, tables, rate, params)
    return leaf_rows(spec, cut).withColumn("n", F.col("n") * F.lit(scale))


def correlated_join_size(left: DataFrame, right: DataFrame, left_key: str, right_key: str, rate: float, params: HashParams = HashParams()) -> DataFrame:
    """(sample_join, estimate): size of the join of the samples, and over rate."""
    a = left.filter(params.keep(F.col(left_key), rate)).groupBy(F.col(left_key).alias("v")).agg(F.count("*").alias("f1"))
    b = right.filter(params.keep(F.col(right_key), rate)).groupBy(F.col(right_key).alias("v")).agg(F.count("*").alias("f2"))
    return a.join(b, "v").agg(F.coalesce(F.sum(F.col("f1") * F.col("f2")), F.lit(0)).alias("sample_join")).withColumn("estimate", F.col("sample_join") / F.lit(rate))


def correlated_variance(left: DataFrame, right: DataFrame, left_key: str, right_key: str, rate: float) -> DataFrame:
    """(squares, variance): the sum over values of F1^2 F2^2, times (1/rate - 1)."""
    a = left.groupBy(F.col(left_key).alias("v")).agg(F.count("*").alias("f1"))
    b = right.groupBy(F.col(right_key).alias("v")).agg(F.count("*").alias("f2"))
    sq = F.sum(F.col("f1") * F.col("f1") * F.col("f2") * F.col("f2")).alias("squares")
    return a.join(b, "v").agg(sq).withColumn("variance", F.col("squares") * F.lit(1.0 / rate - 1.0))


def _rank_hash(key: Column, seed: int) -> Column:
    """Hash that orders the rows of a stratum; md5 so that other engines agree."""
    return F.md5(F.concat(F.lit(f"{seed}:"), key.cast("string")).cast("binary"))


def distinct_sample(df: DataFrame, strata: Sequence[str], key: Column, rate: float = 0.1, f: int = 15, s: int = 15, seed: int = 1, tail: HashParams = HashParams(), weighting: str = "printed") -> DataFrame:
    """At least f + s rows of every stratum (if it has them), the rest at ``rate``.

    Adds (stratum_freq, regime, w).  Regime 1: up to f rows, all kept.  Regime
    2: up to f + s/rate rows; the f + s first by hash rank stay, the s behind the
    first f weigh for all of freq - f.  Regime 3: the first f stay, others by a
    second, independent hash with probability ``rate``.  'uniform' weighs all
    rows kept in regime 2 alike.  ``key`` numbers the rows within 2**31.

    Large strata are thinned by the rank hash before they are ranked, so no
    stratum is sorted whole; a stratum that keeps too few is ranked unthinned.
    Frequencies of hot strata are broadcast, so their rows are thinned where they lie.
    """
    if not 0 < rate <= 0.1:
        raise ValueError("rate must be in (0, 0.1]")
    strata, at = [*strata], ["__g1", "__g2"]
    nulls = sum((F.when(F.col(c).isNull(), 1 << k).otherwise(0) for k, c in enumerate(strata)), F.lit(0))
    name = {a: F.xxhash64(F.lit(k), nulls, *strata) for k, a in enumerate(at)}  # null is a value of a stratum
    h = _rank_hash(key, seed)
    own = df.withColumns({**name, "__h": h, "__tail": tail.keep(key, rate)})
    share = F.conv(F.substring("__h", 1, 8), 16, 10).cast("double") / float(1 << 32)
    limit = f + s / rate
    freq = written(own.groupBy(*at).agg(F.count("*").alias("stratum_freq")), "strata")
    regime = F.when(F.col("stratum_freq") <= f, 1).when(F.col("stratum_freq") <= limit, 2).otherwise(3)
    want = F.when(regime == 3, F.lit(f)).otherwise(F.lit(f + s))
    freq = freq.withColumns({"regime": regime, "__cut": 4.0 * want / F.col("stratum_freq"), "__want": want})
    # narrow rows tell which of the large strata keep enough rows once thinned
    few = join_counted(own.select(*at, share.alias("__share")), freq.filter("__cut < 1"), at, "stratum_freq").filter("__share < __cut")
    enough = few.groupBy(*at).agg(F.count("*").alias("__left"))
    table = freq.join(enough, at, "left").withColumn("__safe", (F.col("__cut") >= 1) | (F.coalesce("__left", F.lit(0)) >= F.col("__want")))
    table = written(table.select(*at, "stratum_freq", "regime", "__cut", "__safe"), "strata")
    cand = join_counted(own, table, at, "stratum_freq").withColumn("__rankable", (share < F.col("__cut")) | ~F.col("__safe"))
    ranked = cand.filter("__rankable").withColumn("__rank", F.row_number().over(Window.partitionBy(*at).orderBy("__h", *[F.col(c) for c in df.columns])))
    others = cand.filter("not __rankable and regime = 3 and __tail").withColumn("__rank", F.lit(1 << 30))
    rows = ranked.unionByName(others)
    kept = rows.filter((F.col("regime") == 1) | ((F.col("regime") == 2) & (F.col("__rank") <= f + s)) | ((F.col("regime") == 3) & ((F.col("__rank") <= f) | F.col("__tail"))))
    n = F.col("stratum_freq").cast("double")
    behind = F.col("__rank") > f
    if weighting == "uniform":
        second = F.greatest(F.lit(1.0), n / (f + s))
    else:
        second = F.when(behind, F.greatest(F.lit(1.0), (n - f) / s)).otherwise(1.0)
    w = F.when(F.col("regime") == 1, 1.0).when(F.col("regime") == 2, second).otherwise(F.when(behind, 1.0 / rate).otherwise(1.0))
    return kept.withColumn("w", w).drop("__h", "__tail", "__rank", "__cut", "__safe", "__rankable", *at)


def strata_for(spec: CoverageSpec) -> list[Column]:
    """Join columns of the referencing table and its own attributes, as __s0, __s1, ..."""
    keys = sorted({e.left_key for e in spec.edges if e.left == spec.root})
    cols = [F.col(k) for k in keys] + [a.column(spec.null_policy) for a in spec.attributes if a.table == spec.root]
    return [c.alias(f"__s{k}") for k, c in enumerate(cols)]


def distinct_tables(spec: CoverageSpec, tables: Tables, key: Column, rate: float = 0.1, f: int = 15, s: int = 15, **options) -> Tables:
    """The spec's tables with the root sampled (weights in w), all others whole."""
    marks = strata_for(spec)
    names = [f"__s{k}" for k in range(len(marks))]
    got = distinct_sample(tables[spec.root].select("*", *marks), names, key, rate, f, s, **options)
    return dict(tables) | {spec.root: got.drop(*names)}


def strata_frequencies(df: DataFrame, strata: Sequence[str]) -> DataFrame:
    return df.groupBy(*strata).agg(F.count("*").alias("stratum_freq"))


def regimes(freq: DataFrame, rate: float, f: int = 15, s: int = 15) -> DataFrame:
    """(regime, strata, rows): how many strata each regime holds."""
    n = F.col("stratum_freq")
    regime = F.when(n <= f, 1).when(n <= f + s / rate, 2).otherwise(3)
    return freq.groupBy(regime.alias("regime")).agg(F.count("*").alias("strata"), F.sum("stratum_freq").alias("rows"))


def ht_count(sample: DataFrame, by: Sequence[str]) -> DataFrame:
    """(by, estimate, variance): weighted counts and the estimate of their
    variance when rows are kept independently, the sum of w (w - 1)."""
    return sample.groupBy(*by).agg(F.sum("w").alias("estimate"), F.sum(F.col("w") * (F.col("w") - 1)).alias("variance"))


def ht_interval(counts: DataFrame, z: float = 1.96) -> DataFrame:
    half = F.lit(z) * F.sqrt("variance")
    return counts.withColumns({"low": F.greatest(F.lit(0.0), F.col("estimate") - half), "high": F.col("estimate") + half})


def reservoir_variance(freq: Column, f: int, s: int) -> Column:
    """The largest variance of the estimated count of any part of a stratum:
    ``s`` of its ``freq - f`` rows are drawn without replacement, and a part
    that holds half of them varies most."""
    m = freq - f
    return F.when(m > s, m * (m - s) / s * 0.25 * m / F.greatest(m - 1, F.lit(1))).otherwise(0.0)


def sample_ratio(kept: DataFrame, whole: DataFrame) -> float:
    return kept.count() / max(1, whole.count())


def estimator_study(left: DataFrame, right: DataFrame, left_key: str, right_key: str, rates: Sequence[float], seeds: int) -> DataFrame:
    """(rate, seeds, true_size, mean, bias, spread, expected_spread) of the
    correlated estimate of a join's size over independent hashes.

    Both sides are counted by key once; every seed is a filter over the
    matching keys, so all seeds and rates are one job.
    """
    a = left.groupBy(F.col(left_key).alias("v")).agg(F.count("*").alias("f1"))
    b = right.groupBy(F.col(right_key).alias("v")).agg(F.count("*").alias("f2"))
    both = a.join(b, "v").select("v", (F.col("f1") * F.col("f2")).alias("n"))
    draws = [(r, i, HashParams(1103515245 + 2 * i, 12345 + i)) for r in rates for i in range(seeds)]
    hit = F.array(*[F.struct(F.lit(r).alias("rate"), F.lit(i).alias("seed"), F.coalesce(h.keep(F.col("v"), r), F.lit(False)).cast("long").alias("on")) for r, i, h in draws])
    each = both.select("n", F.explode(hit).alias("d")).groupBy("d.rate", "d.seed").agg((F.sum(F.col("n") * F.col("d.on")) / F.col("d.rate")).alias("estimate"))
    facts = both.agg(F.sum("n").alias("true_size"), F.sum(F.col("n") * F.col("n")).alias("squares"))
    got = each.groupBy("rate").agg(F.count("*").alias("seeds"), F.avg("estimate").alias("mean"), F.stddev_samp("estimate").alias("spread"))
    expected = F.sqrt((1 / F.col("rate") - 1) * F.col("squares"))
    return got.crossJoin(F.broadcast(facts)).select("rate", "seeds", "true_size", "mean", (F.col("mean") / F.col("true_size") - 1).alias("bias"), "spread", expected.alias("expected_spread"))


def choose_sampler(spec: CoverageSpec, tables: Tables, f: int = 15, s: int = 15, exact: bool = False) -> tuple[str, dict[str, float]]:
    """'correlated' for many-to-many joins and where stratifying by the join
    key would keep most rows; 'distinct' otherwise.  Counts the strata in one
    pass, by a sketch unless ``exact``."""
    if any(e.many for e in spec.edges):
        return "correlated", {}
    marks = F.struct(*strata_for(spec))
    row = tables[spec.root].agg((F.count_distinct(marks) if exact else F.approx_count_distinct(marks)).alias("k"), F.count("*").alias("n")).first()
    kept = min(1.0, row["k"] * (f + s) / max(1, row["n"]))
    return ("distinct" if kept < 0.5 else "correlated"), {"strata": row["k"], "rows": row["n"], "kept_share": kept}
