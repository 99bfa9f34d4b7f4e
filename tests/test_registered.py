"""A choice of registered queries against their SQL, and the golden counts."""

from itertools import combinations
from math import comb

import duckdb
import pytest
from pyspark.sql import functions as F

from motifjoin import workloads
from motifjoin.functions.oracles import backtrack
from motifjoin.operators import reductions

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
GOLDEN = {"uq1": 4327, "uq2": 2557, "uq3": 180, "uq4": 36212, "uq5": 35, "lq1": 137693, "lq2": 22649, "lq3": 194, "lq4": 1500, "lq5": 3521, "lq6": 22649}


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES.split():
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", ["simplify_graph", "degree_rank", "csr_adjacency", "ego_clique", "ego_coverage", "unit_star2", "uq2", "lq6", "uq1_induced", "directed_two_path", "edge_label_triangle", "wco_extend_uq2", "hypercube_uq1", "triangles_per_vertex", "label_pair_cube", "twins", "contains_part_supplier", "stream_incremental_triangles", "stream_activity"])
def test_query_equals_sql(spark, sf, duck, name):
    got = workloads.queries()[name](spark, sf).collect()
    want = duck.execute(workloads.oracle_sql()[name]).df()
    cols = sorted(want.columns)
    assert got and sorted(got[0].asDict()) == cols
    plain = lambda x: None if x != x else float(x) if isinstance(x, (int, float)) and not isinstance(x, bool) else x
    left = sorted(repr([plain(r[c]) for c in cols]) for r in got)
    right = sorted(repr([plain(v) for v in row]) for row in want[cols].astype(object).where(want[cols].notna(), None).values.tolist())
    assert left == right


@pytest.mark.parametrize("name", GOLDEN)
def test_golden_counts(spark, sf, name):
    assert workloads.queries()[name](spark, sf).count() == GOLDEN[name]


def test_label_blind_plans_are_dearer(spark, sf):
    cost = {r["model"]: r["cost"] for r in workloads.queries()["ablation_labels"](spark, sf).collect()}
    assert cost["labelled"] < cost["power_law"]


def test_q_error_is_at_least_one(spark, sf):
    assert min(r["q_error"] for r in workloads.queries()["q_error_uq2"](spark, sf).collect()) >= 1


def test_whole_copurchase_graph_against_backtracking(spark, sf):
    edges = [(r["src"], r["dst"]) for r in workloads.open_graph(spark, sf, "copurchase").graph.edges.collect()]
    q = workloads.queries()
    for name in ("bow_tie", "strip6"):
        assert q[f"count_{name}"](spark, sf).first()["matches"] == len(backtrack(edges, workloads.pattern(name)))
    triangles = backtrack(edges, workloads.pattern("triangle"))
    assert {r["id"] for r in q["vertices_in_triangle"](spark, sf).collect()} == {v for t in triangles for v in t}
    assert q["stream_incremental_triangles"](spark, sf).count() == len(triangles)


def test_lines_of_many_documents_count(spark, tmp_path):
    line, other = "a line that sixty documents have", "a line that only four documents have"
    texts = [f"{line}\nx{k}" + (f"\n{other}" if k < 2 else "") for k in range(60)] + [f"{other}\ny{k}" for k in range(2)]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    q = workloads.queries()
    assert q["shared_line_all_triangle_count"](spark, str(tmp_path)).first()["matches"] == comb(60, 3) + comb(4, 3)
    assert q["shared_line_all_uq5_count"](spark, str(tmp_path)).first()["matches"] == comb(60, 5)
    assert q["graph_stats_shared_line_all"](spark, str(tmp_path)).first()["n_edges"] == comb(60, 2) + 5


def copied_events(spark, sf, path, copies):
    """Error events of the smallest scale, with as many users in place of each."""
    e = spark.read.parquet(f"{sf}/events.parquet").where("event_type = 'error'")
    top = e.agg({"user_id": "max"}).first()[0] + 1
    e.selectExpr("*", f"explode(sequence(0, {copies - 1})) AS r").withColumn("user_id", F.expr(f"user_id + r * {top}L")).drop("r").write.parquet(f"{path}/events.parquet")


@pytest.mark.parametrize("name", ["coactivity_uq5_count", "coactivity_uq2_count", "coactivity_triangle_count", "graph_stats_coactivity"])
def test_users_of_the_same_buckets_are_folded(spark, sf, tmp_path, monkeypatch, name):
    copied_events(spark, sf, tmp_path, 3)
    con = duckdb.connect()
    con.execute(f"create view events as select * from '{tmp_path}/events.parquet/*.parquet'")
    want = con.execute(workloads.oracle_sql()[name]).fetchall()
    monkeypatch.setattr(workloads, "open_graph", lambda *a: pytest.fail("pairs of users are spelt out"))
    assert [tuple(r) for r in workloads.queries()[name](spark, str(tmp_path)).collect()] == want


def test_documents_of_the_same_lines_are_folded(spark, tmp_path, monkeypatch):
    line = "a line that sixty documents have"
    spark.createDataFrame([(k, f"{line}\nx{k}") for k in range(60)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    monkeypatch.setattr(workloads.tables, "shared_line_all", lambda *a: pytest.fail("pairs of documents are spelt out"))
    q = workloads.queries()
    assert q["shared_line_all_uq2_count"](spark, str(tmp_path)).first()["matches"] == comb(60, 2) * comb(58, 2)
    assert tuple(q["graph_stats_shared_line_all"](spark, str(tmp_path)).first())[:2] == (60, comb(60, 2))


def test_lines_are_counted_without_pairs_or_cliques_as_rows(spark, tmp_path, monkeypatch):
    line, rings = "a line that forty documents have", ["a line of two neighbours, number %03d" % k for k in range(40)]
    texts = [f"{line}\n{rings[k]}\n{rings[(k + 1) % 40]}" for k in range(40)] + [rings[0], f"{rings[0]}\n{rings[7]}"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    for name in ("pairs_within", "clique_tuples"):
        monkeypatch.setattr(reductions, name, lambda *a: pytest.fail("pairs or cliques are spelt out"))
    q, sets = workloads.queries(), [set(t.split("\n")) for t in texts]
    for name, k in (("triangle", 3), ("uq5", 5)):
        want = sum(all(sets[a] & sets[b] for a, b in combinations(c, 2)) for c in combinations(range(42), k))
        assert q[f"shared_line_all_{name}_count"](spark, str(tmp_path)).first()["matches"] == want


def test_lines_of_documents_travel_as_bytes_and_common_ones_can_be_split(spark, tmp_path):
    text = lambda k: "\n".join(["a line that all documents have"] * 3 + [f"a line of this document {k}"])
    spark.createDataFrame([(k, text(k)) for k in (1, 2, 2, 3)] + [(4, None), (None, text(1))], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    members = workloads.tables.shared_line_members(spark, str(tmp_path))
    assert dict(members.dtypes)["line"] == "binary"
    assert members.count() == 4 and members.distinct().count() == 3
    plan = members.hint("merge")._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 1 and "Aggregate" not in plan  # else a line of many documents stays in one task


def test_classes_apart_only_by_nested_groups_are_one(spark, monkeypatch):
    rows = [(0, m) for m in range(300)] + [(1 + m // 2, m) for m in range(300)] + [(400, m) for m in range(290, 303)] + [(401, 400), (401, 401)]
    kept = {}
    monkeypatch.setattr(reductions, "settle", lambda df, label, plain=reductions.settle: kept.setdefault(label, []).append(plain(df, label)) or kept[label][-1])
    members = spark.createDataFrame(rows, "g int, m long")
    for k in (3, 5):
        want = comb(300, k) + comb(13, k) - comb(10, k)
        assert reductions.count_nested_cliques(members, "g", "m", k).first()["matches"] == want
    assert [r["w"] for r in kept["coded-classes"][-1].orderBy("w").collect()] == [2, 3, 10, 290]


def test_cliques_of_tangled_groups_and_of_more_than_a_long(spark):
    rows = [(g, m) for m in range(60) for g in range(9) if (m * 7 + g * g * 5 + m * m * g) % 11 < 2]
    members = spark.createDataFrame(rows, "g int, m long")
    for k in (2, 3, 4, 5):
        assert reductions.count_nested_cliques(members, "g", "m", k).first() == reductions.count_group_cliques(members, "g", "m", k).first()
    one = spark.range(20_000).selectExpr("id m", "0 g")
    assert reductions.count_nested_cliques(one, "g", "m", 5, "decimal(38,0)").first()["matches"] == comb(20_000, 5) > 1 << 63


def test_short_leaves_of_lazy_stars_wait_as_lists(spark, sf):
    q = workloads.queries()
    lazy, plain = q["lq1_lazy_star"](spark, sf), q["lq1"](spark, sf)
    assert "array_intersect" in lazy._jdf.queryExecution().toString()
    assert lazy.count() == GOLDEN["lq1"] and lazy.exceptAll(plain).isEmpty()


def test_shapes_are_counted_one_after_another(spark, sf):
    df = workloads.queries()["all_patterns_4"](spark, sf)
    assert df.count() == 6 and "Join" not in df._jdf.queryExecution().toString()
