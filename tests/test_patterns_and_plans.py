"""Patterns, symmetry, estimates and plan search: no Spark."""

import math

import pytest

from motifjoin.graph import Stats
from motifjoin.plans.estimate import Estimator
from motifjoin.plans.pattern import LABELLED, UNLABELLED, Pattern, RawPattern, adapt, connected_patterns, labelled, order_share, unlabelled
from motifjoin.plans.search import Cost, Join, PlanError, find_plan, is_cover, join_units

SIZES = {"uq1": 8, "uq2": 4, "uq3": 24, "uq5": 120, "cycle5": 10, "bow_tie": 8, "tailed_triangle": 2, "clique5_less_edge": 12, "bipartite23": 12, "cycle6": 12, "wheel4": 8, "strip6": 2}
STATS = Stats(1997, 13385, {1: 26770.0, 2: 422000.0, 3: 7.2e6, 4: 1.3e8, 5: 2.5e9, 6: 5.1e10}, 38, 2.1)


@pytest.mark.parametrize("name", SIZES)
def test_group_sizes(name):
    assert len(unlabelled(name).automorphisms) == SIZES[name]


def test_house_order_is_the_worked_example():
    assert Pattern.of("01 12 23 34 04 14").order == {(1, 4)}


@pytest.mark.parametrize("name", UNLABELLED)
def test_order_share_is_one_over_group(name):
    p = unlabelled(name)
    assert math.isclose(order_share(range(p.n), p.order), 1 / len(p.automorphisms))


def test_connected_patterns():
    assert (len(connected_patterns(4)), len(connected_patterns(5))) == (6, 21)


@pytest.mark.parametrize("name", UNLABELLED)
def test_estimate_does_not_depend_on_edge_order(name):
    p = unlabelled(name)
    for model in ("er", "power_law"):
        e = Estimator(p, STATS, model)
        full = (1 << len(p.edges)) - 1
        values = [e.oriented(full, k) for k in range(len(p.edges))]
        assert max(values) <= min(values) * (1 + 1e-9)


def test_uniform_and_power_law_agree_on_regular_graphs():
    regular = Stats(100, 300, {k: 100 * 6.0**k for k in range(1, 7)}, 6)
    p = unlabelled("uq1")
    full = (1 << len(p.edges)) - 1
    assert math.isclose(Estimator(p, regular, "er").oriented(full), Estimator(p, regular, "power_law").oriented(full))


def test_one_label_changes_nothing():
    p = Pattern.of("01 12 02", labels=(0, 0, 0))
    s = Stats(STATS.n, STATS.m, STATS.moments, vertex_share={0: 1.0}, edge_share={0: 1.0})
    assert math.isclose(Estimator(p, s, "labelled")(7), Estimator(p, s, "power_law")(7))


def test_label_shares_scale_the_estimate():
    p = Pattern.of("01", labels=(0, 1))
    s = Stats(10, 20, {1: 40.0, 2: 160.0}, vertex_share={0: 0.9, 1: 0.1})
    assert math.isclose(Estimator(p, s, "labelled")(1), 40 * 0.9 * 0.1)


@pytest.mark.parametrize("name", ["uq1", "uq2", "uq3", "triangle", "tailed_triangle", "wedge", "uq4"])
@pytest.mark.parametrize("shape", ["bushy", "left_deep"])
@pytest.mark.parametrize("overlap", [True, False])
def test_search_finds_the_minimum(name, shape, overlap):
    p = unlabelled(name)
    e = Estimator(p, STATS)
    if len(p.edges) > (4 if overlap else 5):
        pytest.skip("too many trees to list")
    best = find_plan(p, e, shape=shape, overlap=overlap)
    assert math.isclose(best.cost, find_plan(p, e, shape=shape, overlap=overlap, search="exhaustive").cost, rel_tol=1e-9)
    assert math.isclose(best.cost, Cost(e).total(best.tree), rel_tol=1e-9)


@pytest.mark.parametrize("name", [*UNLABELLED])
def test_plans_cover_and_have_one_round_less_than_units(name):
    p = unlabelled(name)
    plan = find_plan(p, Estimator(p, STATS))
    assert is_cover(list(plan.units), p)
    assert len(plan.rounds()) == len(plan.units) - 1
    assert all(j.key for j in plan.rounds())


def test_complete_queries_are_single_units():
    for name in ("uq3", "uq5"):
        assert find_plan(unlabelled(name), Estimator(unlabelled(name), STATS)).rounds() == []


def test_chordal_square_is_two_overlapping_triangles():
    plan = find_plan(unlabelled("uq2"), Estimator(unlabelled("uq2"), STATS))
    assert sorted(u.kind for u in plan.units) == ["clique", "clique"]


def test_strip_is_four_triangles_and_the_bushy_tree_is_in_the_space():
    p = unlabelled("strip6")
    plan = find_plan(p, Estimator(p, STATS))
    assert [u.kind for u in plan.units] == ["clique"] * 4
    assert sum(u.kind == "clique" for u in join_units(p)) == 4
    assert isinstance(plan.tree, Join)


def test_disconnected_query_is_refused():
    with pytest.raises(PlanError):
        find_plan(Pattern(4, ((0, 1), (2, 3))), Estimator(Pattern(4, ((0, 1), (2, 3))), STATS))


def test_adaptation_rules():
    raw = RawPattern({"a": 1, "b": 2, "c": 1}, (("b", "a", 7, 1), ("a", "c", None, 3), ("a", "b", 8, 1)), (("b", "c"),), {"a": "age > 3"})
    p = adapt(raw)
    assert p.edges == ((0, 1), (0, 2)) and p.elabels == (None, None) and not p.directed
    assert adapt(raw, keep_direction=True).edges == ((0, 1), (0, 2), (1, 0))


def test_text_form():
    p = labelled("lq1")
    assert p.n == 4 and p.labels.count(0) == 2 and len(p.automorphisms) == 2
    assert set(LABELLED) == {f"lq{k}" for k in range(1, 7)}
    q = Pattern.parse("a-[2]->b, b->c")
    assert q.directed and q.elabels == (2, None)
