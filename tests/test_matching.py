"""Matching against closed forms, backtracking and the worked example."""

from math import comb

import pytest

from motifjoin.functions import measures
from motifjoin.functions.oracles import backtrack
from motifjoin.graph import Graph, check_coverage, collect_stats, ego_edges, ego_store, graph_stats, rank_by_degree, simplify
from motifjoin.operators import baselines, engine, reductions
from motifjoin.operators.engine import BatchParams, Source, clique_tuples, match
from motifjoin.plans.estimate import Estimator
from motifjoin.plans.pattern import Pattern, unlabelled
from motifjoin.plans.search import find_plan
from motifjoin.sources.synthetic import edge_frame, named_edges, synthetic

EXAMPLE = [(1, 2), (2, 3), (3, 5), (5, 6), (1, 6), (2, 6), (3, 4), (4, 5)]
HOUSE = Pattern.of("01 12 23 34 04 14")


def count(g, p, **kw):
    return match(g, p, output="count", **kw).first()["matches"]


def test_worked_example(spark):
    g = Graph.from_edges(edge_frame(spark, EXAMPLE))
    got = {tuple(r) for r in match(g, HOUSE).collect()}
    assert got == {(1, 2, 3, 5, 6), (4, 3, 2, 6, 5)}
    assert count(g, HOUSE, order=None) == 4


@pytest.mark.parametrize(
    ("kind", "size", "name", "expected"),
    [
        ("complete", (6,), "triangle", 20), ("complete", (6,), "uq3", 15), ("complete", (6,), "uq5", 6),
        ("bipartite", (3, 4), "uq1", comb(3, 2) * comb(4, 2)), ("bipartite", (3, 4), "triangle", 0),
        ("cycle", (5,), "cycle5", 1), ("star", (6,), "star3", comb(6, 3)), ("grid", (3, 4), "uq1", 6),
    ],
)
def test_closed_forms(spark, kind, size, name, expected):
    assert count(synthetic(spark, kind, *size).prepare(), unlabelled(name)) == expected


def test_dirty_edges(spark):
    e = spark.createDataFrame([(1, 1), (1, 2), (2, 1), (1, 2), (2, 3)], "src long, dst long")
    assert sorted(map(tuple, simplify(e).collect())) == [(1, 2), (2, 3)]
    v = spark.createDataFrame([(1,), (2,), (3,), (9,)], "id long")
    r = graph_stats(Graph.from_edges(e, v)).first()
    assert (r["n_vertices"], r["n_edges"], r["max_degree"]) == (4, 2, 2)


def test_local_graphs_hold_each_edge_and_each_clique_once(spark):
    g = Graph.from_edges(edge_frame(spark, named_edges("complete", 4)))
    store = ego_store(g)
    assert check_coverage(store, g)
    assert ego_edges(store).where("v = 0").count() == 3 + 3
    tri = [tuple(r) for r in clique_tuples(Source(g), 3).collect()]
    assert sorted(tri) == [(0, 1, 2), (0, 1, 3), (0, 2, 3), (1, 2, 3)]


def test_all_ways_agree(spark):
    g = synthetic(spark, "powerlaw", 60, 260).prepare().cached()
    edges = [(r["src"], r["dst"]) for r in g.edges.collect()]
    for name in ("uq1", "uq2"):
        p = unlabelled(name)
        want = set(backtrack(edges, p))
        assert set(backtrack(edges, p, mode="naive", filtered=True)) == want
        ways = {k: f(g, p) for k, f in baselines.BASELINES.items()}
        ways |= {"engine": match(g, p), "small": match(g, p, batch=BatchParams(1, 1)), "handwritten": baselines.handwritten(g, name), "left_deep": match(g, p, shape="left_deep"), "star": match(g, p, store="star"), "lazy": match(g, p, star="lazy")}
        for k, df in ways.items():
            rows = [tuple(r) for r in df.collect()]
            assert len(rows) == len(want), (name, k)
            assert set(rows) == want, (name, k)
        assert count(g, p, order=None) == len(p.automorphisms) * len(want)


def test_one_key_beyond_the_batch_and_an_empty_side(spark):
    g = synthetic(spark, "star", 30)
    assert count(g, unlabelled("wedge"), batch=BatchParams(2, 3)) == comb(30, 2)
    assert count(g, unlabelled("uq2"), batch=BatchParams(2, 3)) == 0


def test_labels_direction_and_edge_labels(spark):
    e = spark.createDataFrame([(1, 2, 0), (2, 3, 1), (3, 1, 0), (4, 5, 0), (4, 6, 0), (5, 6, 1)], "src long, dst long, el int")
    ring = Pattern(3, ((0, 1), (1, 2), (2, 0)), directed=True)
    g = Graph.from_edges(e, directed=True)
    assert count(g, ring, model="power_law") == 1
    assert count(g, Pattern(3, ((0, 1), (0, 2), (1, 2)), directed=True), model="power_law") == 1
    h = Graph.from_edges(e, edge_label="el")
    assert count(h, Pattern(3, ((0, 1), (0, 2), (1, 2)), elabels=(0, 0, 1)), model="power_law") == 2
    v = spark.createDataFrame([(k, k % 2) for k in range(1, 7)], "id long, label int")
    lab = Graph.from_edges(e.select("src", "dst"), v, vertex_label="label")
    total = sum(count(lab, Pattern.of("01 02 12", labels=(a, b, c)), order=None) for a in (0, 1) for b in (0, 1) for c in (0, 1))
    assert total == count(lab, unlabelled("triangle"), order=None, model="power_law") == 12


def test_dense_and_packed_ranks_give_the_same_counts(spark):
    g = synthetic(spark, "powerlaw", 40, 150)
    counts = {m: count(rank_by_degree(g, d, m)[0], unlabelled("uq2")) for m, d in (("packed", "asc"), ("dense", "asc"))}
    assert counts["packed"] == counts["dense"] == count(rank_by_degree(g, "desc", "dense")[0], unlabelled("uq2"))


def test_twins_keep_counts(spark):
    g = synthetic(spark, "bipartite", 3, 4)
    merged, twin = reductions.merge_twins(g)
    assert merged.edges.count() == 1
    p = unlabelled("uq1")
    maps = match(merged, p, semantics="homo")
    assert reductions.count_with_twins(maps, twin, p).first()["matches"] == 8 * 18


def test_containment(spark):
    db = spark.createDataFrame([(1, 1, 2, 0, 1), (1, 2, 3, 1, 0), (2, 1, 2, 0, 1)], "graph_id long, src long, dst long, slabel int, dlabel int")
    path = Pattern.of("01 12", labels=(0, 1, 0))
    assert [r[0] for r in reductions.contains(db, path).collect()] == [1]
    assert {(r["graph_id"], r["share"]) for r in reductions.contains(db, path, approx=0.5).collect()} == {(1, 1.0), (2, 0.5)}


@pytest.mark.parametrize("materialize", ["memory", "cache", "disk"])
def test_slices_together_are_the_whole(spark, monkeypatch, materialize):
    g = synthetic(spark, "powerlaw", 20, 50).prepare().cached()
    edges = [(r["src"], r["dst"]) for r in g.edges.collect()]
    want = sorted(backtrack(edges, HOUSE))
    seen = []
    monkeypatch.setattr(engine, "slicing", lambda plan, estimate, stored=True: (1, 3))
    monkeypatch.setattr(engine, "run_sliced", lambda *a, run=engine.run_sliced: seen.append(a[-1]) or run(*a))
    stats = collect_stats(g, upto=5)
    rows = match(g, HOUSE, stats=stats, materialize=materialize, copies=2)
    assert sorted(map(tuple, rows.collect())) == want
    assert match(g, HOUSE, stats=stats, output="count", materialize=materialize).first()["matches"] == len(want)
    assert seen == [3, 3]


def test_rounds_are_counted_whole_over_slices(spark, monkeypatch):
    g = synthetic(spark, "powerlaw", 20, 50).prepare().cached()
    estimate = Estimator(HOUSE, collect_stats(g, upto=5))
    plan = find_plan(HOUSE, estimate)
    whole = [tuple(r) for r in measures.round_metrics(spark, plan, g).collect()]
    monkeypatch.setattr(engine, "SLICE_VALUES", 500)
    assert engine.slicing(plan, estimate, False)[1] > 1
    monkeypatch.setattr(measures, "slicing", lambda plan, estimate, stored: (1, 3))
    assert [tuple(r) for r in measures.round_metrics(spark, plan, g, estimate=estimate).collect()] == whole
