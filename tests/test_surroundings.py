"""Files and stores, shared queries, streams, measures, decoding, salting, batches: what matching is embedded in."""

import random
import re
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from motifjoin import experiments, workloads
from motifjoin.functions import measures
from motifjoin.functions.oracles import backtrack
from motifjoin.graph import Graph, Stats, collect_stats, decode_labels, ego_store, encode_labels, label_shares, rank_by_degree
from motifjoin.operators import baselines, reductions
from motifjoin.operators.engine import BatchParams, Source, match, match_many, merge_sorted
from motifjoin.plans.estimate import Estimator
from motifjoin.plans.pattern import Pattern, labelled, unlabelled
from motifjoin.plans.search import find_plan
from motifjoin.sources import files, tables
from motifjoin.sources.synthetic import edge_frame, synthetic
from motifjoin.streaming import edges as streams


def tuples(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def skewed(spark):
    g = synthetic(spark, "powerlaw", 60, 260)
    return g, [(r["src"], r["dst"]) for r in g.edges.collect()]


# --- files ------------------------------------------------------------------------------------------------------------


def test_edge_lists_of_all_formats(spark, tmp_path):
    rows = [(1, 2), (2, 3), (1, 3)]
    df = spark.createDataFrame(rows, "src long, dst long")
    df.write.parquet(f"{tmp_path}/p")
    df.write.json(f"{tmp_path}/j")
    (tmp_path / "c.txt").write_text("# from, to\n1\t2\n2\t3\n1\t3\n")
    for path, fmt in (("p", "parquet"), ("j", "json"), ("c.txt", "csv")):
        assert tuples(files.read_edges(spark, f"{tmp_path}/{path}", fmt)) == sorted(rows)
    with pytest.raises(ValueError):
        files.read_edges(spark, f"{tmp_path}/p", "xml")


def test_matches_and_stores_are_read_back(spark, tmp_path, skewed):
    g = skewed[0].prepare()
    found = match(g, unlabelled("triangle"))
    for fmt in ("parquet", "csv", "json"):
        files.write_matches(found, f"{tmp_path}/{fmt}", fmt, buckets=3)
    assert tuples(spark.read.parquet(f"{tmp_path}/parquet").select("v0", "v1", "v2")) == tuples(found)
    assert spark.read.schema("v0 long, v1 long, v2 long").json(f"{tmp_path}/json").count() == found.count()
    store = ego_store(g)
    files.write_store(store, "mj_store", 4)
    try:
        back = files.read_store(spark, "mj_store")
        assert tuples(back.select("v", F.size("fwd"))) == tuples(store.select("v", F.size("fwd")))
        joined = back.join(back.select("v", F.size("nbrs").alias("n")), "v")
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
        plan = joined._jdf.queryExecution().executedPlan().toString()
        assert "Exchange hashpartitioning" not in plan
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE mj_store")


def test_labels_are_decoded(spark):
    v = spark.createDataFrame([(1, "b"), (2, "a"), (3, None), (4, "b")], "id long, kind string")
    coded, names = encode_labels(v, "kind")
    back = decode_labels(coded.drop("kind"), names)
    assert sorted(map(tuple, back.select("id", "name").collect())) == [(1, "b"), (2, "a"), (3, None), (4, "b")]
    assert coded.select("label").distinct().count() == 3


# --- matching ---------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("method", ["packed", "dense"])
def test_matches_in_original_ids(spark, skewed, method):
    g, edges = skewed
    for name in ("triangle", "uq2"):
        p = unlabelled(name)
        got = match(rank_by_degree(g, "asc", method)[0], p, decode=True)
        edge_sets = lambda rows: sorted(tuple(sorted(tuple(sorted((r[a], r[b]))) for a, b in p.edges)) for r in rows)
        assert edge_sets(got.collect()) == edge_sets(backtrack(edges, p))
    per = match(rank_by_degree(g, "asc", method)[0], unlabelled("triangle"), output="per_vertex", decode=True)
    assert {r["id"] for r in per.collect()} <= {v for e in edges for v in e}


def test_counts_without_tuples_and_their_shapes(spark, skewed):
    g, edges = skewed[0].prepare(), skewed[1]
    for text, name in (("01 02", "wedge"), ("12 02", "wedge"), ("01 12 23 03", "uq1"), ("02 23 13 01", "uq1"), ("01 02 03 12 13", "uq2"), ("01 02 03 12 13 23", "uq3"), ("13 23 03", "star3")):
        p = Pattern.of(text)
        assert reductions.counted_shape(p) == name
        assert match(g, p, output="count").first()["matches"] == match(g, p, output="count", shortcut=False).first()["matches"] == len(backtrack(edges, p))
    for p in (Pattern.of("01 12 23"), unlabelled("uq4"), Pattern.of("01 02", labels=(0, 1, 1)), Pattern(3, ((0, 1), (1, 2)), directed=True)):
        assert reductions.counted_shape(p) is None


def test_salted_hubs_change_nothing(spark, skewed):
    g = skewed[0].prepare()
    for name in ("uq1", "star3"):
        p = unlabelled(name)
        plain = match(g, p, store="star")
        assert tuples(match(g, p, store="star", hub_degree=5)) == tuples(plain)


def test_salted_arcs_are_not_broadcast(spark, skewed):
    """Copied arcs are many more than their files tell."""
    found = match(skewed[0].prepare(), unlabelled("uq1"), store="star", hub_degree=5)
    found.collect()
    plan = found._jdf.queryExecution().sparkPlan().toString()
    salted = [line for line in plan.splitlines() if "Join" in line and "salt_r" in line]
    assert salted and all("SortMergeJoin" in line for line in salted)


def test_batches_of_any_size_make_the_same_pairs():
    rng = random.Random(1)
    for _ in range(150):
        rows = []
        for key in range(rng.randint(0, 7)):
            for side in (0, 1):
                rows += [(side, key, len(rows) + j) for j in range(rng.choice([0, 1, 2, 3, 9, 30]))]
        want = sorted((a[2], b[2]) for a in rows for b in rows if a[:2] == (0, b[1]) and b[0] == 1)
        table = np.array(rows, dtype=np.int64).reshape(-1, 3)
        cuts = sorted(rng.randint(0, len(table)) for _ in range(3))
        chunks = [table[a:b] for a, b in zip([0, *cuts], [*cuts, len(table)], strict=True) if a < b]
        params = BatchParams(rng.choice([1, 2, 5, 50]), rng.choice([1, 3, 100]))
        got, largest = [], 0
        for x, y in merge_sorted(chunks, 1, params):
            got += zip(x[:, 2].tolist(), y[:, 2].tolist(), strict=True)
            largest = max(largest, len(x))
        assert sorted(got) == want and largest <= max(params.batch_rows, 1) * 9 + 30 * 30 * (params.batch_rows >= 50)


def test_smaller_batches_are_more_batches(spark, skewed):
    g, edges = skewed[0].prepare(), skewed[1]
    want, counts = len(backtrack(edges, unlabelled("uq2"))), []
    for params in (BatchParams(5, 10), BatchParams()):
        tally = spark.sparkContext.accumulator(0)
        assert match(g, unlabelled("uq2"), batch=params, tally=tally).count() == want
        counts.append(tally.value)
    assert counts[0] > 3 * counts[1] and counts[0] >= want // 10


def test_lazy_stars_refuse_what_they_would_ignore(spark, skewed):
    for option in ({"passes": 2}, {"materialize": "disk"}, {"join_hint": "merge"}, {"batch": BatchParams()}):
        with pytest.raises(ValueError):
            match(skewed[0], unlabelled("uq1"), star="lazy", **option)


@pytest.mark.parametrize("output", ["tuples", "count"])
def test_broadcasts_are_bounded(spark, skewed, monkeypatch, output):
    from motifjoin.operators import engine

    g, edges = skewed[0].prepare(), skewed[1]
    monkeypatch.setattr(engine, "BROADCAST_ROWS", 200)
    seen = []
    monkeypatch.setattr(engine, "run_sliced", lambda *a, run=engine.run_sliced: seen.append(a[-1]) or run(*a))
    got = match(g, unlabelled("uq2"), join_hint="broadcast", output=output)
    want = len(backtrack(edges, unlabelled("uq2")))
    assert (got.first()["matches"] if output == "count" else got.distinct().count()) == want and seen and seen[0] > 1


def test_the_handwritten_house_joins_squares_with_triangles(spark, skewed):
    g, edges = skewed[0].prepare(), skewed[1]
    found = baselines.handwritten(g, "uq4")
    assert tuples(found) == tuples(match(g, unlabelled("uq4"))) and found.count() == len(backtrack(edges, unlabelled("uq4")))
    assert not re.search(r"\(v3#\d+L? = v3#", found._jdf.queryExecution().optimizedPlan().toString()), "paths are rows before they close a square"


def test_several_queries_share_a_store(spark, skewed):
    g, edges = skewed[0].prepare(), skewed[1]
    found = match_many(g, {n: unlabelled(n) for n in ("triangle", "uq1", "uq2")})
    assert {n: df.count() for n, df in found.items()} == {n: len(backtrack(edges, unlabelled(n))) for n in found}


def test_baselines_on_an_opened_graph(spark, skewed):
    g, edges = skewed[0].prepare(), skewed[1]
    src, stats = Source(g), collect_stats(g)
    want = len(backtrack(edges, unlabelled("uq2")))
    assert {how: f(g, unlabelled("uq2"), source=src, stats=stats).count() for how, f in baselines.BASELINES.items()} == dict.fromkeys(baselines.BASELINES, want)
    assert baselines.disk_rounds(g, unlabelled("uq2"), src, stats, copies=2).count() == want


def test_cells_of_a_hypercube_are_bounded(spark, skewed, monkeypatch):
    g, edges = skewed[0].prepare(), skewed[1]
    for what, most in (("CELL_ARCS", 400), ("CELL_BATCH", 7), ("DEAL_ARCS", 50)):
        monkeypatch.setattr(baselines, what, most)
    assert tuples(baselines.hypercube(g, unlabelled("uq2"))) == tuples(match(g, unlabelled("uq2")))


@pytest.mark.parametrize("name", ["uq1", "uq2", "uq3", "uq4"])
def test_a_cell_makes_few_matches_at_once(skewed, name):
    edges, p = skewed[1], unlabelled(name)
    v, n = (np.array(x) for x in zip(*edges, *((b, a) for a, b in edges), strict=True))
    found = list(baselines.cell_matches(p, [(v, n) for _ in p.edges], 50))
    assert sorted(map(tuple, np.concatenate(found, axis=1).T.tolist())) == sorted(backtrack(edges, p)) and max(m.shape[1] for m in found) <= 50
    arcs = [len(v)] * len(p.edges)
    shares = baselines.cell_shares(p, arcs, 500)
    assert sum(x / (shares[a] * shares[b]) for x, (a, b) in zip(arcs, p.edges, strict=True)) <= 500 and min(shares) >= 2


def test_cells_of_a_labelled_hypercube(spark, sf, monkeypatch):
    o = workloads.open_graph(spark, sf, "entity")
    want = match(o.graph, labelled("lq2"), stats=o.stats, source=o.source).count()
    monkeypatch.setattr(baselines, "CELL_ARCS", 2_000)
    assert baselines.hypercube(o.graph, labelled("lq2"), o.source).distinct().count() == want


# --- estimates --------------------------------------------------------------------------------------------------------


def test_label_pairs_beyond_their_arity_fall_back(spark):
    stats = Stats(10, 20, {k: 40.0 * 2**k for k in range(1, 7)}, vertex_share={0: 0.5, 1: 0.5}, pair={(0, (1,)): 8.0, (1, (0,)): 8.0}, pair_arity=1)
    star = Pattern.of("01 02 03 04", labels=(0, 1, 1, 1, 1))
    assert Estimator(star, stats, "label_pair")(15) == Estimator(star, stats, "labelled")(15) > 0
    open_end = Pattern.of("01 12", labels=(0, None, 1))
    assert Estimator(open_end, stats, "label_pair")(3) > 0


def test_label_pair_moments_of_the_query(spark, sf):
    o = workloads.open_graph(spark, sf, "entity")
    p = Pattern.of("01 02 03 04", labels=(0, 1, 1, 1, 1))
    stats = collect_stats(o.graph, upto=6, pairs=True, pair_arity=4)
    true = match(o.graph, p, output="count", stats=stats, source=o.source).first()["matches"]
    assert true / 2 <= Estimator(p, stats, "label_pair")(15) <= 2.5 * true * 4


def test_shares_of_labels_a_sample_misses(spark):
    v = spark.createDataFrame([(k, 0 if k else 1) for k in range(400)], "id long, label int")
    g = Graph.from_edges(spark.createDataFrame([(k, k + 1) for k in range(399)], "src long, dst long"), v, vertex_label="label")
    for how in ("sample", "stratified"):
        rows = {r["label"]: r["pr"] for r in label_shares(g, how, 0.05).where("kind = 'vertex'").collect()}
        assert rows[None] > 0 and sum(rows.values()) <= 1 + 1e-9
    stats = collect_stats(g, how="sample", fraction=0.05)
    assert Estimator(Pattern.of("01", labels=(0, 7)), stats, "labelled")(1) > 0


def test_exact_model_ranks_plans_by_true_sizes(spark, skewed):
    g, edges = skewed[0].prepare(), skewed[1]
    p = unlabelled("uq2")
    plan = find_plan(p, Estimator(p, collect_stats(g)))
    exact = measures.exact_estimator(p, g, plan)
    assert exact(plan.tree.mask) == len(backtrack(edges, p))
    for u in plan.units:
        assert exact(u.mask) == match(g, unlabelled("triangle"), output="count").first()["matches"] * (1 if u.kind == "clique" else 0) or u.kind == "star" or exact(u.mask) > 0


def test_beam_finds_plans_of_large_queries():
    stats = Stats(1997, 13385, {k: 26770.0 * 15 ** (k - 1) for k in range(1, 9)}, 38, 2.1)
    for name in ("uq1", "uq2", "uq4", "strip6", "wheel4"):
        p = unlabelled(name)
        assert find_plan(p, Estimator(p, stats), search="beam").cost == pytest.approx(find_plan(p, Estimator(p, stats)).cost)
    ring = Pattern(14, tuple((k, k + 1) for k in range(13)) + ((0, 13),))
    plan = find_plan(ring, Estimator(ring, stats), beam=8)
    assert len(plan.rounds()) == len(plan.units) - 1 and plan.tree.mask == (1 << 14) - 1


# --- measures ---------------------------------------------------------------------------------------------------------


def test_runs_are_timed(spark, skewed):
    g = skewed[0].prepare()
    both = measures.run_timed(spark, lambda: match(g, unlabelled("uq1")), "a", "uq1", "g", 2).unionByName(measures.run_timed(spark, lambda: match(g, unlabelled("uq1")), "b", "uq1", "g", 1))
    got = {(r["run"], r["metric"]): r["value"] for r in both.collect()}
    assert 0 < got["a", "slowest_task_s"] <= got["a", "wall_s"] and got["a", "shuffle_mb"] > 0 and got["a", "spill_mb"] >= 0 and got["a", "peak_task_mb"] > 0
    ratio = {r["run"]: r["speedup"] for r in measures.speedup(both, "b").collect()}
    assert ratio["b"] == 1 and ratio["a"] == pytest.approx(got["b", "wall_s"] / got["a", "wall_s"])


def test_scaling(spark):
    got = {r["workers"]: r["efficiency"] for r in experiments.efficiency(spark, {1: 12.0, 2: 6.0, 4: 4.0}).collect()}
    assert got == {1: 1.0, 2: 1.0, 4: pytest.approx(0.75)}


def test_experiments_have_a_figure_for_every_cell(spark, sf):
    rows = experiments.timed(spark, sf, "copurchase", ["uq2", "uq3"], ["engine", "rounds"], 1).where("metric = 'wall_s'").collect()
    assert {(r["run"], r["query"]) for r in rows} == {(s, q) for s in ("engine", "rounds") for q in ("uq2", "uq3")}


# --- streams ----------------------------------------------------------------------------------------------------------


def test_edges_of_users_active_together(spark, sf, tmp_path):
    tables.table(spark, sf, "events").write.parquet(f"{tmp_path}/in")
    edges = streams.coactivity_edges(streams.event_stream(spark, f"{tmp_path}/in", files_per_batch=100))
    q = edges.writeStream.format("parquet").outputMode("append").option("checkpointLocation", f"{tmp_path}/ck").option("path", f"{tmp_path}/out").trigger(availableNow=True).start()
    q.awaitTermination()
    got = {(r["start"], r["src"], r["dst"]) for r in spark.read.parquet(f"{tmp_path}/out").select(F.unix_micros("start").alias("start"), "src", "dst").collect()}
    users = {}
    for r in tables.table(spark, sf, "events").where("event_type = 'error'").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).collect():
        users.setdefault(r["us"] // 1_800_000_000 * 1_800_000_000, set()).add(r["user_id"])
    want = {(w, a, b) for w, us in users.items() for a, b in combinations(sorted(us), 2)}
    assert got <= want and len(got) >= 0.9 * len(want)


def test_incremental_matches_after_a_repeated_batch(spark, tmp_path):
    e = edge_frame(spark, [(1, 2), (1, 3), (2, 3), (3, 4), (2, 4)])
    e.coalesce(1).write.parquet(f"{tmp_path}/in")
    edge_frame(spark, [(1, 4), (1, 2)]).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    for k in range(2):  # the second query knows nothing of the first and repeats its batches
        stream = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
        q = streams.incremental_match(stream, unlabelled("triangle"), f"{tmp_path}/edges", f"{tmp_path}/found", f"{tmp_path}/state{k}")
        q.processAllAvailable()
        q.stop()
    assert tuples(spark.read.parquet(f"{tmp_path}/found").select("v0", "v1", "v2")) == [(1, 2, 3), (1, 2, 4), (1, 3, 4), (2, 3, 4)]


def test_labelled_catalogue_reads_through_adaptation():
    from motifjoin.plans.pattern import ENTITY_LABELS, LABELLED, RawPattern, adapt

    code = {x: k for k, x in enumerate(ENTITY_LABELS)}
    raw = RawPattern({"o": code["order"], "p": code["part"], "s": code["supplier"]}, (("o", "p", 4, 1), ("s", "o", 5, 2), ("p", "s", None, 1)), (("o", "s"),), {"o": "total > 10"})
    p = adapt(raw)
    assert (p.edges, p.labels) == (labelled("lq2").edges, labelled("lq2").labels) and len(LABELLED) == 6


def test_a_session_of_its_own_reads_the_stored_graph(spark, sf):
    where = experiments.stored(spark, sf, "copurchase")
    got = experiments.vary_workers(where, ["triangle"], [2], 1)
    assert got["triangle"][2] > 0
