import random
from itertools import product

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from coverspark.plans.joins import Dictionary
from coverspark.plans.lattice import X, dominates, matches, parents
from coverspark.search.lattice_search import find_mups
from coverspark.measures import border_bound, mup_accuracy


class Rows:
    """A counter over rows held in memory, by the definition of coverage."""

    exact = True

    def __init__(self, cards, rows):
        self.words = Dictionary(tuple(f"a{k}" for k in range(len(cards))), tuple(tuple(str(v) for v in range(c)) for c in cards))
        self.lattice, self.rows = self.words.lattice, rows

    def count_batch(self, patterns):
        return {p: sum(matches(p, r) for r in self.rows) for p in patterns}


def by_definition(c, tau):
    n = c.count_batch(c.lattice.all_patterns())
    return {p for p in n if n[p] < tau and all(n[q] >= tau for q in parents(p))}


METHODS = [("topdown", {}), ("bottomup", {}), ("dive", {}), ("exhaustive", {}), *[("priority", {"wp": wp, "wc": wc, "batch": b}) for wp, wc in ((1, 0), (0, 1), (10, 1)) for b in (1, 7)]]


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 3), min_size=1, max_size=4), st.integers(0, 40), st.integers(1, 6), st.integers(0, 10**6))
def test_all_searches_agree_with_the_definition(cards, n, tau, seed):
    rng = random.Random(seed)
    c = Rows(cards, [tuple(min(rng.randrange(k), rng.randrange(k)) for k in cards) for _ in range(n)])
    want = by_definition(c, tau)
    low, high = border_bound(c, tau)
    assert low == len(want)
    for m, o in METHODS:
        r = find_mups(c, tau, m, **o)
        assert set(r.mups) == want, m
        assert r.stats.count_ops <= c.lattice.size
    assert not any(dominates(a, b) for a in want for b in want if a != b)


def test_an_uncovered_node_under_covered_parents_is_reported():
    for m, o in METHODS:
        assert set(find_mups(Rows([2], [(0,)]), 1, m, **o).mups) == {(1,)}


def test_inferred_nodes_are_still_expanded():
    rows = [(1, 1, 0), (1, 0, 1), (0, 1, 1), (0, 1, 0), (1, 0, 0)]
    for m, o in METHODS:
        assert set(find_mups(Rows([2, 2, 2], rows), 1, m, **o).mups) == {(0, 0, X), (1, 1, 1)}


def test_empty_or_small_data_leave_the_root():
    for m, o in METHODS:
        assert set(find_mups(Rows([2, 2], []), 1, m, **o).mups) == {(X, X)}
        assert set(find_mups(Rows([2, 2], [(0, 0)]), 5, m, **o).mups) == {(X, X)}


def test_climb_from_a_child_reaches_the_maximal_pattern():
    rows = [r for r in product((0, 1), repeat=3) if r[1] == 1] * 3
    assert set(find_mups(Rows([2, 2, 2], rows), 1, "dive").mups) == {(X, 0, X)}


def test_work_of_the_searches():
    rng = random.Random(4)
    c = Rows([3, 3, 3], [tuple(rng.randrange(3) for _ in range(3)) for _ in range(60)])
    n = c.count_batch(c.lattice.all_patterns())
    tau = 3
    up = find_mups(c, tau, "topdown").stats.count_ops
    assert up == sum(all(n[q] >= tau for q in parents(p)) for p in n)
    down = find_mups(c, tau, "bottomup").stats.count_ops
    assert down == c.lattice.leaves + sum(any(n[k] < tau for k in c.lattice.children(p)) for p in n if X in p)


def test_falling_thresholds_need_the_definition():
    c = Rows([2, 2], [(0, 0)] * 3 + [(1, 1)] * 5)
    with pytest.raises(ValueError):
        find_mups(c, {0: 4, 1: 3, 2: 2}, "topdown")
    assert set(find_mups(c, {0: 4, 1: 3, 2: 2}, "exhaustive").mups) == {(0, 1), (1, 0)}


def test_accuracy_measure():
    m = mup_accuracy({(0,), (1,)}, {(1,), (2,)}, 4)
    assert m["agree"] == 2 and m["accuracy"] == 0.5 and m["precision"] == 0.5 and m["jaccard"] == pytest.approx(1 / 3)


def test_the_incomplete_variant_loses_answers():
    assert not find_mups(Rows([2], [(0,)]), 1, "priority_incomplete").mups


def test_wide_search_has_no_layer_bound(spark):
    import itertools
    import os

    from coverspark import registry
    from coverspark.plans.joins import leaf_rows
    from coverspark.workloads import WORKLOADS, load

    sf = "/root/testdata/sf0.001"
    if not os.path.isdir(sf):
        pytest.skip("needs the given tables")
    spec, tau = WORKLOADS["w2x"], 600
    names = [a.name for a in spec.attributes]
    leaves = leaf_rows(spec, load(spark, sf, spec)).toPandas().astype({n: str for n in names})
    values = {n: sorted(leaves[n].unique()) for n in names}
    covered, want = {()}, set()
    for k in range(1, len(names) + 1):
        now = set()
        for some in itertools.combinations(names, k):
            counts = leaves.groupby([*some])["n"].sum().to_dict()
            for vs in itertools.product(*(values[n] for n in some)):
                p = tuple(zip(some, vs))
                if all(p[:i] + p[i + 1 :] in covered for i in range(k)):
                    (now if counts.get(vs if k > 1 else vs[0], 0) >= tau else want).add(p)
        covered = now
        if not covered:
            break
    got = registry.q_search(spec, tau, "topdown", spark, sf).collect()
    assert {tuple((n, r[n]) for n in names if r[n] != "X") for r in got} == want
    assert max(map(len, want)) >= 3 and "search_wide_w2x" in registry.QUERIES


def test_search_on_more_leaves_than_the_process_holds(spark, monkeypatch):
    import os

    from coverspark import registry
    from coverspark.plans import counting

    sf = "/root/testdata/sf0.001"
    if not os.path.isdir(sf):
        pytest.skip("needs the given tables")
    spec = registry.WORKLOADS["w6"]
    want = sorted(map(tuple, registry.q_search(spec, 30, "topdown", spark, sf).collect()))
    monkeypatch.setattr(counting, "MOST_LEAVES", 5)
    for method in ("topdown", "priority", "dive"):
        assert sorted(map(tuple, registry.q_search(spec, 30, method, spark, sf).collect())) == want
    counter = registry.summary(spark, sf, spec)
    assert counter.codes[0].dtype.itemsize <= 2 and isinstance(counter._mask(3), tuple)  # arrays, no dictionaries


def test_big_search_makes_its_arrays_once(spark, monkeypatch):
    """Above the process's leaves a priority search writes bit arrays once, whatever the number of its rounds."""
    from coverspark.plans import counting

    rows = [(a, b, (a * b) % 3, 1 + a) for a in range(3) for b in range(3)]
    words = Dictionary(("a", "b", "c"), (("x", "y", "z"),) * 3)
    leaves = spark.createDataFrame(rows, "c0 int, c1 int, c2 int, n long")
    labels, write = [], counting.written
    monkeypatch.setattr(counting, "written", lambda df, label, *a: labels.append(label) or write(df, label, *a))
    got = find_mups(counting.LeafCounter(spark, words, leaves), 4, "priority", batch=16)
    assert got.stats.rounds > 1 and labels == ["leaf-bits"]
    assert got.mups == find_mups(counting.SummaryCounter(spark, words, leaves), 4, "exhaustive").mups


def test_level_of_twelve_attributes_is_one_round(spark):
    """The 66 masks of two of twelve attributes."""
    from coverspark.plans.counting import LeafCounter

    words = Dictionary(tuple("abcdefghijkl"), (("x", "y"),) * 12)
    leaves = spark.createDataFrame([(*[i % 2] * 6, *[0] * 6, 1) for i in range(3)], ", ".join(f"c{k} int" for k in range(12)) + ", n long")
    level = [p for p in words.lattice.all_patterns() if sum(v >= 0 for v in p) == 2]
    assert len(level) == 264 and len(LeafCounter(spark, words, leaves)._rounds(level)) == 1
