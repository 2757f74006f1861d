"""Measures of searches, indexes and samplers."""

from __future__ import annotations

import contextlib
import random
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans.counting import PatternCounter
from .plans.lattice import Pattern, layer, parents
from .plans.spec import Share
from .search.lattice_search import Result, find_mups


def mup_distribution(mups: DataFrame) -> DataFrame:
    """(layer, mups, share)."""
    by = mups.groupBy("layer").agg(F.count("*").alias("mups"))
    total = by.agg(F.sum("mups").alias("all"))
    return by.crossJoin(F.broadcast(total)).select("layer", "mups", (F.col("mups") / F.col("all")).alias("share"))


def mup_accuracy(exact: set[Pattern], approx: set[Pattern], lattice: int) -> dict[str, float]:
    """Share of all patterns whose is-maximal flag agrees, and set overlap."""
    both = len(exact & approx)
    union = len(exact | approx)
    precision = both / len(approx) if approx else float(not exact)
    recall = both / len(exact) if exact else float(not approx)
    f1 = 2 * precision * recall / (precision + recall) if precision + recall else 0.0
    agree = lattice - (union - both)
    return {"lattice": lattice, "agree": agree, "accuracy": agree / lattice, "precision": precision, "recall": recall, "f1": f1, "jaccard": both / union if union else 1.0}


def classification_accuracy(exact: PatternCounter, approx: PatternCounter, tau: float) -> dict[str, float]:
    """Share of all patterns with the same covered/uncovered status."""
    lat = exact.lattice
    fc = fu = n = 0
    for p in lat.all_patterns():
        q = approx_pattern(exact, approx, p)
        a, b = exact.count(p) >= tau, (approx.count(q) if q is not None else 0) >= tau
        n += 1
        fc += b and not a
        fu += a and not b
    return {"lattice": n, "agree": n - fc - fu, "accuracy": (n - fc - fu) / n, "false_covered": fc, "false_uncovered": fu}


def approx_pattern(exact: PatternCounter, approx: PatternCounter, p: Pattern) -> Pattern | None:
    """The same pattern in a sample's dictionary; none if a value is missing there."""
    if exact.words is approx.words or exact.words == approx.words:
        return p
    try:
        return approx.words.parse(exact.words.show(p))
    except ValueError:
        return None


def border_bound(counter: PatternCounter, tau: float | Share) -> tuple[int, int]:
    """(maximal uncovered, minimal covered): a complete search must ask for each of these."""
    lat = counter.lattice
    known = counter.count_batch(lat.all_patterns())
    tau = tau.of(int(known[lat.root])) if isinstance(tau, Share) else tau
    up = {p for p, n in known.items() if n >= tau}
    low = sum(p not in up and all(q in up for q in parents(p)) for p in known)
    return low, sum(not any(c in up for c in lat.children(p)) for p in up)


def count_operations(counter: PatternCounter, taus: list[int], methods: list[str], **options) -> list[tuple]:
    """(tau, method, count_ops, rounds, inferred, mups, millis)."""
    out = []
    for tau in taus:
        for m in methods:
            t = time.perf_counter()
            r = find_mups(counter, tau, m, **(options if m == "priority" else {}))
            out.append((tau, m, r.stats.count_ops, r.stats.rounds, r.stats.inferred, len(r.mups), int(1e3 * (time.perf_counter() - t))))
    return out


def random_patterns(counter: PatternCounter, bound: int, n: int, seed: int = 3) -> list[Pattern]:
    rng, k, out = random.Random(seed), len(counter.lattice.cards), []
    for _ in range(n):
        on = set(rng.sample(range(k), bound))
        out.append(tuple(rng.randrange(c) if i in on else -1 for i, c in enumerate(counter.lattice.cards)))
    return out


def time_count(counter: PatternCounter, bound: int, reps: int, seed: int = 3) -> tuple[int, float]:
    """(patterns, mean ms per pattern) at a fixed number of bound slots."""
    ps = random_patterns(counter, bound, reps, seed)
    t = time.perf_counter()
    counter.count_batch(ps)
    return reps, 1e3 * (time.perf_counter() - t) / reps


def describe_mups(result: Result, limit_layers: int | None = None) -> DataFrame:
    """(layer, group, coverage) in words, most general first."""
    w = result.counter.words
    rows = []
    for p, n in sorted(result.mups.items(), key=lambda x: (layer(x[0]), x[0])):
        if limit_layers is None or layer(p) <= limit_layers:
            rows.append((layer(p), " and ".join(f"{a} = {v}" for a, v, c in zip(w.names, w.show(p), p) if c >= 0) or "any", float(n)))
    return result.counter.spark.createDataFrame(rows, "layer int, group string, coverage double")


class SparkCost:
    """Jobs, stages, shuffled and spilled bytes of a block of code, by Spark's
    own status store.  Skipped stages count as stages and shuffle nothing."""

    def __init__(self, spark: SparkSession):
        self.spark, self.jobs, self.stages, self.millis, self.shuffled, self.spilled = spark, 0, 0, 0, 0, 0

    def __enter__(self) -> "SparkCost":
        self.group = f"cost-{time.perf_counter_ns()}"
        self.spark.sparkContext.setJobGroup(self.group, "measured")
        self.t = time.perf_counter()
        return self

    def __exit__(self, *_) -> None:
        tracker = self.spark.sparkContext.statusTracker()
        ids = tracker.getJobIdsForGroup(self.group)
        self.jobs = len(ids)
        stages = [k for i in ids if (j := tracker.getJobInfo(i)) for k in j.stageIds]
        self.stages, store = len(stages), self.spark.sparkContext._jsc.sc().statusStore()
        for k in stages:
            with contextlib.suppress(Exception):  # a stage that the store has dropped
                data = store.lastStageAttempt(k)
                self.shuffled += data.shuffleWriteBytes()
                self.spilled += data.diskBytesSpilled()
        self.millis = int(1e3 * (time.perf_counter() - self.t))
        self.spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
