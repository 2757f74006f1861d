import random

from hypothesis import given
from hypothesis import strategies as st

from coverspark.plans.lattice import X, Lattice, dominated_by, dominates, generalizations, layer, matches, parents
from coverspark.plans.spec import monotone, threshold_by_layer, threshold_rate


def test_facts_of_a_seven_by_two_lattice():
    lat = Lattice((7, 2))
    assert lat.size == 24 and lat.leaves == 14 and lat.layer_sizes() == [1, 9, 14]
    assert lat.degree((X, X)) == (0, 9) and lat.degree((3, X)) == (1, 2)
    assert sorted(parents((3, 1))) == [(X, 1), (3, X)]
    assert dominates((X, 1), (3, 1)) and not dominates((3, 1), (X, 1))
    assert matches((X, 1), (5, 1)) and not matches((X, 1), (5, 0))


@given(st.lists(st.integers(1, 4), min_size=1, max_size=4), st.randoms())
def test_ids_children_and_layers(cards, rng):
    lat = Lattice(tuple(cards))
    everything = [*lat.all_patterns()]
    assert len(everything) == lat.size == sum(lat.layer_sizes())
    assert {lat.pattern_id(p) for p in everything} == set(range(lat.size))
    p = rng.choice(everything)
    assert lat.pattern(lat.pattern_id(p)) == p
    assert all(p in parents(c) for c in lat.children(p))
    assert {g for g in generalizations(p)} == {q for q in everything if dominates(q, p)}


@given(st.lists(st.integers(1, 3), min_size=1, max_size=4))
def test_each_node_has_one_generator(cards):
    lat = Lattice(tuple(cards))
    born = [c for p in lat.all_patterns() for c in lat.own_children(p)]
    assert len(born) == len(set(born)) == lat.size - 1


def test_set_dominance_agrees_with_scan():
    lat, rng = Lattice((2, 3, 2)), random.Random(1)
    every = [*lat.all_patterns()]
    for _ in range(200):
        others = set(rng.sample(every, rng.randrange(0, 12)))
        p = rng.choice(every)
        assert dominated_by(p, others) == any(dominates(q, p) for q in others)


def test_thresholds():
    assert threshold_rate(0.1, 60_000) == 6000 and threshold_rate(1e-8, 100) == 1
    falling = threshold_by_layer(100, 3)
    assert falling == {0: 100, 1: 50, 2: 25, 3: 13} and not monotone(falling) and monotone({0: 1, 1: 1, 2: 5})
    assert layer((X, 1, X)) == 1
