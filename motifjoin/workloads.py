"""The experiments' workloads and every operator as registered queries on the given tables, with SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifjoin import graph as G
from motifjoin.functions import measures
from motifjoin.functions.oracles import match_sql, pattern_sql
from motifjoin.operators import baselines, reductions, relational
from motifjoin.operators.engine import BatchParams, Source, clique_edge_tuples, clique_tuples, match, star_matches
from motifjoin.plans.estimate import Estimator
from motifjoin.plans.pattern import LABELLED, UNLABELLED, Pattern, connected_patterns, labelled, unlabelled
from motifjoin.plans.search import Unit, find_plan
from motifjoin.sources import tables
from motifjoin.sources.files import let_go, settle
from motifjoin.streaming import edges as streams

Query = Callable[[SparkSession, str], DataFrame]


@dataclass
class Opened:
    """A graph as the experiments find it: prepared, stored, and with its statistics."""

    graph: G.Graph
    source: Source
    stats: G.Stats


_BUILD = {"copurchase": tables.copurchase, "copurchase_open": lambda s, d: tables.copurchase(s, d, True), "coactivity": tables.coactivity, "coactivity_fine": lambda s, d: tables.coactivity(s, d, 3), "shared_line": tables.shared_line, "entity": tables.entity}
_opened: dict[tuple[str, str, str], Opened] = {}


def open_graph(spark: SparkSession, sf_dir: str, name: str) -> Opened:
    """Prepared once per application and table folder, and kept as Parquet in the shared folder: loading is not matching."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _opened:
        # Dealt by vertex over as many files as tasks run at once, or the session asks for: small graphs would be one task's.
        files = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
        g = _BUILD[name](spark, sf_dir).prepare()
        g = replace(g, edges=settle(g.edges.repartition(files, "src"), f"{name}-edges"), vertices=settle(g.vertices, f"{name}-vertices"))
        src = Source(g)
        src._kept["fwd"] = settle(src.forward_maps().repartition(files, "v"), f"{name}-local-graphs")
        stats = G.collect_stats(g, upto=6, pairs=g.labelled)
        if not g.labelled:
            stats = replace(stats, closure=measures.closure(src, stats))
        _opened[key] = Opened(g, src, stats)
    return _opened[key]


def pattern(name: str) -> Pattern:
    return labelled(name) if name in LABELLED else unlabelled(name)


def matching(graph: str, name: str, **options) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        o = open_graph(spark, sf_dir, graph)
        return match(o.graph, pattern(name), stats=o.stats, source=o.source, **options)

    return run


def on_graph(graph: str, work: Callable[[Opened], DataFrame]) -> Query:
    return lambda spark, sf_dir: work(open_graph(spark, sf_dir, graph))


_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    if name in _queries:
        raise ValueError(f"{name} is registered twice")
    _queries[name] = query
    if sql is not None:
        _sql[name] = sql


def _raw(graph: str, rest: str) -> str:
    return f"WITH raw AS ({tables.GRAPH_SQL[graph]}) {rest}"


def _ranked(graph: str, rest: str) -> str:
    return f"{tables.ranked_sql(graph)} {rest}"


#: DuckDB: triangles of the co-purchase graph, smallest vertex first.
_TRI = "SELECT a.src AS c0, a.dst AS c1, b.dst AS c2 FROM ge a JOIN ge b ON a.dst = b.src JOIN ge c ON c.src = a.src AND c.dst = b.dst"
_DEG = "SELECT id, count(*) AS degree FROM (SELECT src AS id FROM raw UNION ALL SELECT dst FROM raw) GROUP BY id"


def _preparation() -> None:
    def simplify(spark, sf_dir):
        li = tables.table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select("l_orderkey", "l_partkey")
        pairs = li.select("l_orderkey", F.col("l_partkey").alias("src")).join(li.select("l_orderkey", F.col("l_partkey").alias("dst")), "l_orderkey")
        return G.simplify(pairs.select("src", "dst"))

    add("simplify_graph", simplify, tables.GRAPH_SQL["copurchase"])
    add("degree_dist", lambda s, d: G.degrees(tables.copurchase(s, d)).groupBy("degree").agg(F.count(F.lit(1)).alias("n")), _raw("copurchase", f"SELECT degree, count(*) AS n FROM ({_DEG}) GROUP BY degree"))
    add("degree_rank", lambda s, d: G.rank_by_degree(tables.copurchase(s, d), method="dense")[1].select("id", "degree", "rank"), _raw("copurchase", f"SELECT id, degree, row_number() OVER (ORDER BY degree, id) - 1 AS rank FROM ({_DEG})"))
    add("degree_rank_packed", lambda s, d: G.rank_by_degree(tables.copurchase(s, d))[1].select("id", "degree", "rank"), _raw("copurchase", f"SELECT id, degree, degree * {1 << G.ID_BITS} + id AS rank FROM ({_DEG})"))
    add("degree_rank_desc", lambda s, d: G.rank_by_degree(tables.copurchase(s, d), "desc", "dense")[1].select("id", "degree", "rank"), _raw("copurchase", f"SELECT id, degree, row_number() OVER (ORDER BY degree DESC, id) - 1 AS rank FROM ({_DEG})"))
    add("label_encode", lambda s, d: G.encode_labels(tables.table(s, d, "customer").select("c_custkey", "c_mktsegment"), "c_mktsegment")[0].select("c_custkey", "label"), "SELECT c_custkey, CAST(dense_rank() OVER (ORDER BY c_mktsegment) - 1 AS INTEGER) AS label FROM customer")
    add("csr_adjacency", on_graph("copurchase", lambda o: G.adjacency(o.graph).select("v", F.concat_ws(",", F.col("out").cast("array<string>")).alias("out"))), _ranked("copurchase", "SELECT src AS v, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS out FROM gb GROUP BY src"))
    add("csr_forward", on_graph("copurchase", lambda o: G.adjacency(o.graph, "forward").select("v", F.concat_ws(",", F.col("out").cast("array<string>")).alias("out"))), _ranked("copurchase", "SELECT src AS v, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS out FROM ge GROUP BY src"))
    for name in tables.GRAPH_SQL:
        labels = f"count(DISTINCT CAST(id >> {tables.KEY_BITS} AS INTEGER))" if name == "entity" else "CAST(1 AS BIGINT)"
        n, m = "(SELECT count(*) FROM d)", "(SELECT count(*) FROM raw)"
        stats = (lambda s, d: reductions.group_stats(tables.coactivity_members(s, d), "bucket", "user_id")) if name == "coactivity" else on_graph(name, lambda o: G.graph_stats(o.graph))
        add(f"graph_stats_{name}", stats, _raw(name, f", d AS ({_DEG}) SELECT {n} AS n_vertices, {m} AS n_edges, round(2 * {m} / {n}, 4) AS avg_degree, round({m} / {n}, 4) AS edge_vertex_ratio, max(degree) AS max_degree, {labels} AS n_labels FROM d"))
    shares = f"SELECT 'vertex' AS kind, CAST(id >> {tables.KEY_BITS} AS INTEGER) AS label FROM d"
    add("label_counts", on_graph("entity", lambda o: G.label_shares(o.graph).where("kind = 'vertex'").select("label", "n", F.round("pr", 9).alias("pr"))), _raw("entity", f", d AS ({_DEG}), l AS ({shares}) SELECT label, count(*) AS n, round(count(*) / (SELECT count(*) FROM l), 9) AS pr FROM l GROUP BY label"))
    # Ids of the prepared graph are drawn, in Spark and in SQL by the same digest.
    draw = lambda h: f"CAST('0x' || substr(md5('42-' || {h}), 1, 8) AS BIGINT) < {int(0.1 * (1 << 32))}"
    sampled = f", r AS (SELECT 'vertex' AS kind, CAST((id & {(1 << G.ID_BITS) - 1}) >> {tables.KEY_BITS} AS INTEGER) AS label FROM (SELECT DISTINCT src AS id FROM gb) WHERE {draw('id')} UNION ALL SELECT 'edge', 0 FROM ge WHERE {draw("src || '-' || dst")}), c AS (SELECT kind, label, count(*) AS n FROM r GROUP BY ALL), t AS (SELECT kind, sum(n) AS total, count(*) AS k FROM c GROUP BY kind)"
    add("label_sample", on_graph("entity", lambda o: G.label_shares(G.Graph(o.graph.edges.withColumn("elabel", F.lit(0)), o.graph.vertices, labelled=True), "sample", 0.1).withColumn("pr", F.round("pr", 9))), _ranked("entity", f"{sampled} SELECT c.kind, label, n, round((n + 0.5) / (total + 0.5 * (k + 1)), 9) AS pr FROM c JOIN t ON c.kind = t.kind UNION ALL SELECT kind, NULL, 0, round(0.5 / (total + 0.5 * (k + 1)), 9) FROM t"))
    add("degree_moments", on_graph("copurchase", lambda o: G.moments(o.graph, 4).select("k", F.col("s").cast("long").alias("s"))), _raw("copurchase", f", d AS ({_DEG}) SELECT CAST(k AS INTEGER) AS k, CAST(sum(degree ** k) AS BIGINT) AS s FROM d, (SELECT unnest([1, 2, 3, 4]) AS k) GROUP BY k"))
    add("labels_only", on_graph("entity", lambda o: o.graph.labels_only().edges.select("src", "dst", "slabel", "dlabel")), _ranked("entity", "SELECT src, dst, sl AS slabel, dl AS dlabel FROM ge"))


def _stores() -> None:
    inner = "SELECT c0 AS v, c1 AS src, c2 AS dst FROM t"
    closing = lambda store: store.select("v", F.explode("fwd").alias("src", "t")).select("v", "src", F.explode("t").alias("dst"))
    add("ego_star", on_graph("copurchase", lambda o: G.ego_store(o.graph, "star").select("v", F.explode("nbrs").alias("n"))), _ranked("copurchase", "SELECT src AS v, dst AS n FROM gb"))
    add("ego_clique", on_graph("copurchase", lambda o: closing(G.ego_store(o.graph))), _ranked("copurchase", f", t AS ({_TRI}) {inner}"))
    add("ego_lazy", on_graph("copurchase", lambda o: closing(Source(o.graph).forward_maps())), _ranked("copurchase", f", t AS ({_TRI}) {inner}"))

    def coverage(o: Opened) -> DataFrame:
        spark = o.graph.edges.sparkSession
        return spark.createDataFrame([(G.check_coverage(G.ego_store(o.graph), o.graph),)], "covered boolean")

    add("ego_coverage", on_graph("copurchase", coverage), "SELECT true AS covered")


def _units() -> None:
    def star(name: str) -> Query:
        p = unlabelled(name)
        u = Unit((1 << len(p.edges)) - 1, "star", 0, tuple(range(p.n)))
        return on_graph("copurchase", lambda o: star_matches(o.source, p, u, p.order))

    edge = Pattern.of("01")
    add("unit_edge", on_graph("copurchase", lambda o: star_matches(o.source, edge, Unit(1, "star", 0, (0, 1)), edge.order)), match_sql("copurchase", edge))
    add("unit_star2", star("wedge"), match_sql("copurchase", unlabelled("wedge")))
    add("unit_star3_count", lambda s, d: star("star3")(s, d).agg(F.count(F.lit(1)).alias("matches")), match_sql("copurchase", unlabelled("star3"), "count"))
    for k, name in ((3, "triangle"), (4, "uq3"), (5, "uq5")):
        cols = [f"v{i}" for i in range(k)]
        add(f"unit_clique{k}", on_graph("copurchase", lambda o, k=k, cols=cols: clique_tuples(o.source, k).toDF(*cols)), match_sql("copurchase", unlabelled(name)))
        add(f"unit_clique{k}_edges", on_graph("copurchase", lambda o, k=k, cols=cols: clique_edge_tuples(o.graph, k).toDF(*cols)), match_sql("copurchase", unlabelled(name)))


def _matches() -> None:
    for name in ("uq1", "uq2", "uq3", "uq4", "uq5"):
        add(name, matching("copurchase", name), match_sql("copurchase", unlabelled(name)))
    for name in LABELLED:
        add(name, matching("entity", name), match_sql("entity", labelled(name)))
    for name in ("uq1", "uq2", "uq4", "cycle5", "tailed_triangle", "bow_tie", "bipartite23", "clique5_less_edge", "wheel4", "strip6", "cycle6"):
        add(f"count_{name}", matching("copurchase", name, output="count"), match_sql("copurchase", unlabelled(name), "count"))
    # Users of a bucket all know each other, so the graph grows with the square of buckets; its classes don't.
    counts = {"triangle": lambda m: reductions.count_group_cliques(m, "bucket", "user_id", 3), "uq2": lambda m: reductions.count_group_chordal(m, "bucket", "user_id"), "uq5": lambda m: reductions.count_group_cliques(m, "bucket", "user_id", 5)}
    for name, counting in counts.items():
        add(f"coactivity_{name}_count", lambda s, d, counting=counting: counting(tables.coactivity_members(s, d)), match_sql("coactivity", unlabelled(name), "count"))
        add(f"shared_line_{name}_count", matching("shared_line", name, output="count"), match_sql("shared_line", unlabelled(name), "count"))
    # Lines of any number of documents: the graphs above leave out lines of more than 50.
    both = f"WITH raw AS MATERIALIZED ({tables.SHARED_LINE_ALL_SQL}), gb AS MATERIALIZED (SELECT src, dst FROM raw UNION ALL SELECT dst, src FROM raw), c AS (SELECT a.src, a.dst, count(*) AS c FROM raw a JOIN gb x ON x.src = a.src JOIN gb y ON y.src = a.dst AND y.dst = x.dst GROUP BY ALL)"
    counted = {"triangle": f"{both} SELECT CAST(coalesce(sum(c), 0) // 3 AS BIGINT) AS matches FROM c"}
    for k, name, kind in ((3, "triangle", "long"), (5, "uq5", "decimal(38,0)")):  # 5-cliques of half a GB are over 2^63
        add(f"shared_line_all_{name}_count", lambda s, d, k=k, kind=kind: reductions.count_nested_cliques(tables.shared_line_members(s, d), "line", "doc_id", k, kind), counted.get(name))
    add("shared_line_all_uq2_count", lambda s, d: reductions.count_group_chordal(tables.shared_line_members(s, d), "line", "doc_id"), f"{both} SELECT CAST(coalesce(sum(c * (c - 1) // 2), 0) AS BIGINT) AS matches FROM c")
    add("graph_stats_shared_line_all", lambda s, d: reductions.group_stats(tables.shared_line_members(s, d), "line", "doc_id"), f"WITH raw AS MATERIALIZED ({tables.SHARED_LINE_ALL_SQL}), d AS ({_DEG}) SELECT count(*) AS n_vertices, (SELECT count(*) FROM raw) AS n_edges, round(2 * (SELECT count(*) FROM raw) / count(*), 4) AS avg_degree, round((SELECT count(*) FROM raw) / count(*), 4) AS edge_vertex_ratio, max(degree) AS max_degree, CAST(1 AS BIGINT) AS n_labels FROM d")
    add("uq3_per_vertex", matching("copurchase", "uq3", output="per_vertex"), match_sql("copurchase", unlabelled("uq3"), "per_vertex"))
    members = "list_aggregate(list_transform(list_sort([v0, v1, v2, v3]), lambda x: CAST(x AS VARCHAR)), 'string_agg', ',')"
    as_text = lambda df: df.select(F.concat_ws(",", F.col("members").cast("array<string>")).alias("members"))
    add("uq2_sets", lambda s, d: as_text(matching("copurchase", "uq2", output="sets")(s, d)), _ranked("copurchase", f"SELECT DISTINCT {members} AS members FROM ({pattern_sql(unlabelled('uq2'))})"))
    add("uq2_first_ten", lambda s, d: matching("copurchase", "uq2", limit=10)(s, d).agg(F.count(F.lit(1)).alias("n")), "SELECT CAST(10 AS BIGINT) AS n")
    options: dict[str, tuple[str, dict]] = {
        "uq2_left_deep": ("uq2", {"shape": "left_deep"}),
        "uq2_star_store": ("uq2", {"store": "star"}),
        "uq2_disjoint": ("uq2", {"overlap": False}),
        "uq2_uniform_model": ("uq2", {"model": "er"}),
        "uq2_fitted_model": ("uq2", {"model": "power_law_fit"}),
        "uq2_spark_cost": ("uq2", {"cost": "spark"}),
        "uq2_disk": ("uq2", {"materialize": "disk"}),
        "uq4_checkpoint": ("uq4", {"materialize": "checkpoint"}),
        "uq4_cache": ("uq4", {"materialize": "cache"}),
        "uq1_lazy_star": ("uq1", {"star": "lazy"}),
        "batched_join_small": ("uq2", {"batch": BatchParams(10, 1_000)}),
        "batched_join_default": ("uq2", {"batch": BatchParams()}),
        "batched_join_passes": ("uq2", {"batch": BatchParams(10, 1_000), "passes": 3}),
        "join_hint_merge": ("uq2", {"join_hint": "merge"}),
        "join_hint_shuffle_hash": ("uq2", {"join_hint": "shuffle_hash"}),
        "join_hint_broadcast": ("uq2", {"join_hint": "broadcast"}),
        "uq1_induced": ("uq1", {"induced": True}),
        "triangle_homomorphic": ("triangle", {"semantics": "homo"}),
        "triangle_unordered": ("triangle", {"order": None}),
    }
    for name, (shape, kw) in options.items():
        say = {"uq1_induced": {"induced": True}, "triangle_homomorphic": {"semantics": "homo"}, "triangle_unordered": {"order": frozenset()}}.get(name, {})
        add(name, matching("copurchase", shape, **kw), match_sql("copurchase", unlabelled(shape), **say))
    for name, kw in {"lq1_label_pair_plan": {"model": "label_pair"}, "lq3_unlabelled_plan": {"model": "power_law"}, "lq4_unlabelled_plan": {"model": "power_law"}, "lq5_label_pair_plan": {"model": "label_pair"}, "lq1_lazy_star": {"star": "lazy"}, "lq6_disk": {"materialize": "disk"}}.items():
        add(name, matching("entity", name[:3], **kw), match_sql("entity", labelled(name[:3])))

    plain = f"WITH raw AS MATERIALIZED ({tables.GRAPH_SQL['copurchase']}), gb AS MATERIALIZED (SELECT src, dst, 0 AS sl, 0 AS dl FROM raw UNION ALL SELECT dst, src, 0, 0 FROM raw)"
    triples = lambda cols: f"list_aggregate(list_transform(list_sort([{cols}]), lambda x: CAST(x AS VARCHAR)), 'string_agg', ',') AS members"
    add("uq3_decoded", lambda s, d: as_text(match((o := open_graph(s, d, "copurchase")).graph, pattern("uq3"), stats=o.stats, source=o.source, decode=True).select(F.sort_array(F.array("v0", "v1", "v2", "v3")).alias("members"))), f"{plain} SELECT {triples('v0, v1, v2, v3')} FROM ({pattern_sql(unlabelled('uq3'))})")
    add("uq1_salted_hubs", matching("copurchase", "uq1", hub_degree=20), match_sql("copurchase", unlabelled("uq1")))
    add("uq4_three_copies", on_graph("copurchase", lambda o: baselines.disk_rounds(o.graph, pattern("uq4"), o.source, o.stats, copies=3)), match_sql("copurchase", unlabelled("uq4")))
    add("count_uq2_enumerated", matching("copurchase", "uq2", output="count", shortcut=False), match_sql("copurchase", unlabelled("uq2"), "count"))

    def batches(o: Opened) -> DataFrame:
        """Batches handed on and rows found by a batched join, for small batches and for the default."""
        spark, rows = o.graph.edges.sparkSession, []
        for name, params in (("small", BatchParams(50, 200)), ("default", BatchParams())):
            tally = spark.sparkContext.accumulator(0)
            found = match(o.graph, pattern("uq2"), stats=o.stats, source=o.source, batch=params, tally=tally)
            n = found.agg(F.count(F.lit(1)).alias("n")).first()["n"]
            rows.append((name, n, tally.value >= n // params.batch_rows))
        return spark.createDataFrame(rows, "batches string, n long, bounded boolean")

    uq2 = f"(SELECT count(*) AS n FROM ({pattern_sql(unlabelled('uq2'))}))"
    add("batched_join_sizes", on_graph("copurchase", batches), _ranked("copurchase", f"SELECT b AS batches, n, true AS bounded FROM {uq2}, (SELECT unnest(['small', 'default']) AS b)"))

    def two_path(spark, sf_dir):
        p = Pattern(3, ((0, 1), (1, 2)), (0, 1, 0), directed=True)
        return match(tables.reply_chain(spark, sf_dir), p, model="power_law")

    turns = "SELECT conv_id * 1000 + turn AS id, conv_id, turn, CAST(role = 'assistant' AS INTEGER) AS label FROM conversations"
    add("directed_two_path", two_path, f"WITH t AS ({turns}) SELECT a.id AS v0, b.id AS v1, c.id AS v2 FROM t a JOIN t b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1 JOIN t c ON c.conv_id = b.conv_id AND c.turn = b.turn + 1 WHERE a.label = 0 AND b.label = 1 AND c.label = 0")

    def edge_labels(spark, sf_dir):
        li = tables.table(spark, sf_dir, "lineitem").where("l_linestatus = 'F'")
        a, b = (li.select("l_orderkey", F.col("l_partkey").alias(x), F.col("l_returnflag").alias(f"f{x}")) for x in ("src", "dst"))
        e = a.join(b, "l_orderkey").where("src < dst and fsrc = fdst").select("src", "dst", (F.col("fsrc") == "R").cast("int").alias("el"))
        return match(G.Graph.from_edges(e, edge_label="el"), Pattern(3, ((0, 1), (0, 2), (1, 2)), elabels=(1, 1, 0)), model="power_law")

    pairs = "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst, CAST(a.l_returnflag = 'R' AS INTEGER) AS el FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey AND a.l_returnflag = b.l_returnflag WHERE a.l_linestatus = 'F' AND b.l_linestatus = 'F'"
    p = Pattern(3, ((0, 1), (0, 2), (1, 2)), elabels=(1, 1, 0))
    add("edge_label_triangle", edge_labels, f"WITH e AS ({pairs}), gb AS (SELECT src, dst, el, 0 AS sl, 0 AS dl FROM e UNION ALL SELECT dst, src, el, 0, 0 FROM e) {pattern_sql(p)}")

    for n in (4, 5):
        shapes = connected_patterns(n)

        def battery(o: Opened, shapes=shapes) -> DataFrame:
            """One number per shape; one shape after another, as plans of all at once take the driver's memory."""
            spark, rows = o.graph.edges.sparkSession, []
            for p in shapes:
                n = match(o.graph, p, stats=o.stats, source=o.source, output="count").first()["matches"]
                rows.append((" ".join(f"{a}{b}" for a, b in p.edges), n))
                let_go(spark)
            return spark.createDataFrame(rows, "shape string, matches long")

        body = " UNION ALL ".join(f"SELECT '{' '.join(f'{a}{b}' for a, b in p.edges)}' AS shape, count(*) AS matches FROM ({pattern_sql(p)})" for p in shapes)
        add(f"all_patterns_{n}", on_graph("copurchase", battery), _ranked("copurchase", body))


def _baselines() -> None:
    for how, f in baselines.BASELINES.items():
        for name in ("uq1", "uq2", "uq3"):
            add(f"{how}_{name}", on_graph("copurchase", lambda o, f=f, name=name: f(o.graph, unlabelled(name), source=o.source, stats=o.stats)), match_sql("copurchase", unlabelled(name)))
    for how in ("edge_join", "vertex_expand", "wco_extend", "hypercube"):
        add(f"{how}_lq2", on_graph("entity", lambda o, f=baselines.BASELINES[how]: f(o.graph, labelled("lq2"), source=o.source, stats=o.stats)), match_sql("entity", labelled("lq2")))
    for name in baselines.HANDWRITTEN:
        add(f"handwritten_{name}", on_graph("copurchase", lambda o, name=name: baselines.handwritten(o.graph, name, o.source)), match_sql("copurchase", unlabelled(name)))
    for name in ("wedge", "star3", "triangle", "uq1", "uq2", "uq3"):
        add(f"count_fast_{name}", on_graph("copurchase", lambda o, name=name: reductions.count_fast(o.graph, name)), match_sql("copurchase", unlabelled(name), "count"))

    def filtered(o: Opened) -> DataFrame:
        p = labelled("lq3")
        return match(reductions.restrict(o.graph, reductions.candidate_filter(o.graph, p)), p, stats=o.stats)

    add("lq3_candidate_filter", on_graph("entity", filtered), match_sql("entity", labelled("lq3")))
    degree = "SELECT src AS id, count(*) AS d FROM gb GROUP BY src"
    add("candidate_filter_uq3", on_graph("copurchase", lambda o: reductions.candidate_filter(o.graph, unlabelled("uq3"))), _ranked("copurchase", f", dg AS ({degree}) SELECT CAST(q AS INTEGER) AS q, id FROM dg, (SELECT unnest([0, 1, 2, 3]) AS q) WHERE d >= 3"))

    add("twins", on_graph("entity", lambda o: reductions.merge_twins(o.graph)[1]), _ranked("entity", f", ls AS (SELECT src AS id, any_value(sl) AS lab, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS l FROM gb GROUP BY src) SELECT id, min(id) OVER (PARTITION BY lab, l) AS twin FROM ls"))


    def index(o: Opened) -> DataFrame:
        return reductions.path_index(o.graph, labelled("lq4"))

    steps = "n.src AS r, n.dst AS n, c.dst AS c, o.dst AS o"
    path = f"SELECT {steps} FROM gb n JOIN gb c ON n.dst = c.src JOIN gb o ON c.dst = o.src WHERE n.sl = 8 AND n.dl = 5 AND c.dl = 2 AND o.dl = 0"
    add("path_index_lq4", on_graph("entity", index), _ranked("entity", f", m AS ({path}) SELECT DISTINCT 1 AS q, 0 AS parent, n AS id, r AS parent_id FROM m UNION ALL SELECT DISTINCT 2, 1, c, n FROM m UNION ALL SELECT DISTINCT 3, 2, o, c FROM m"))

    # Two parts of an order from the same supplier: a path, which orders do contain, and a 4-cycle by its features only.
    path = Pattern(3, ((0, 1), (1, 2)), (1, 3, 1))
    ring = Pattern(4, ((0, 1), (0, 3), (1, 2), (2, 3)), (1, 3, 1, 3))
    db = "SELECT DISTINCT l_orderkey AS graph_id, l_partkey AS p, l_suppkey AS s FROM lineitem"
    add("contains_part_supplier", lambda s, d: reductions.contains(tables.order_graphs(s, d), path), f"WITH e AS ({db}) SELECT graph_id FROM (SELECT graph_id, s, count(DISTINCT p) AS n FROM e GROUP BY ALL) WHERE n > 1 GROUP BY graph_id")
    add("contains_approx", lambda s, d: reductions.contains(tables.order_graphs(s, d), ring, approx=0.75).select("graph_id", F.round("share", 6).alias("share")), f"WITH e AS ({db}) SELECT graph_id, round(least(count(*), 4) / 4, 6) AS share FROM e GROUP BY graph_id HAVING least(count(*), 4) / 4 >= 0.75")


def _planning() -> None:
    for kind, names, graph, model in (("unlabelled", UNLABELLED, "copurchase", "power_law"), ("labelled", LABELLED, "entity", "labelled")):

        def plans(o: Opened, names=names, model=model) -> DataFrame:
            out = []
            for name in names:
                p = pattern(name)
                est = Estimator(p, o.stats, model)
                out += [(name, *row) for row in find_plan(p, est).rows(est)]
            return o.graph.edges.sparkSession.createDataFrame(out, "query string, node int, kind string, edges string, key string, est double")

        add(f"plans_{kind}", on_graph(graph, plans))
    for name, models in (("uq2", ("er", "power_law", "power_law_fit")), ("uq4", ("er", "power_law")), ("lq1", ("labelled", "label_pair")), ("lq5", ("labelled", "label_pair"))):
        graph = "entity" if name in LABELLED else "copurchase"

        def report(o: Opened, name=name, models=models) -> DataFrame:
            p = pattern(name)
            plan = find_plan(p, Estimator(p, o.stats, models[-1]))
            return measures.q_error(o.graph.edges.sparkSession, plan, o.graph, o.stats, models, o.source)

        add(f"q_error_{name}", on_graph(graph, report))

    def ablation(o: Opened) -> DataFrame:
        """What each model's plan for lq1 would cost under the better model: the case for using labels."""
        p, rows = labelled("lq1"), []
        judge = Estimator(p, o.stats, "label_pair")
        from motifjoin.plans.search import Cost

        for model in ("power_law", "labelled", "label_pair"):
            plan = find_plan(p, Estimator(p, o.stats, model))
            rows.append((model, plan.explain().replace("\n", "; "), float(Cost(judge).total(plan.tree))))
        return o.graph.edges.sparkSession.createDataFrame(rows, "model string, plan string, cost double")

    add("ablation_labels", on_graph("entity", ablation))

    def choices(o: Opened) -> DataFrame:
        """Rows of all parts of the plan for uq4 under each choice of store, shape, overlap and cost."""
        spark, out = o.graph.edges.sparkSession, []
        p = unlabelled("uq4")
        for name, kw in {"all": {}, "stars only": {"store": "star"}, "left-deep": {"shape": "left_deep"}, "disjoint": {"overlap": False}, "uniform model": {"model": "er"}, "cost of rounds": {"cost": "rounds_io"}, "cost of bytes": {"cost": "spark"}}.items():
            kw = dict(kw)
            plan = find_plan(p, Estimator(p, o.stats, kw.pop("model", "power_law")), **kw)
            rows = measures.round_metrics(spark, plan, o.graph, source=o.source, estimate=Estimator(p, o.stats)).collect()
            out.append((name, len(plan.units), len(plan.rounds()), sum(r["rows"] for r in rows), rows[-1]["rows"]))
        return spark.createDataFrame(out, "choice string, units int, rounds int, rows_in_all long, matches long")

    add("ablation_choices", on_graph("copurchase", choices))

    def rounds(o: Opened) -> DataFrame:
        estimate = Estimator(unlabelled("uq4"), o.stats)
        return measures.round_metrics(o.graph.edges.sparkSession, find_plan(estimate.pattern, estimate), o.graph, source=o.source, estimate=estimate)

    add("rounds_uq4", on_graph("copurchase", rounds))


def _relational() -> None:
    add("filtered_copurchase", lambda s, d: relational.filtered_copurchase(s, d, "A", "1997-01-01"), "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey WHERE a.l_returnflag = 'A' AND b.l_returnflag = 'A' AND a.l_shipdate < TIMESTAMP '1997-01-01' AND b.l_shipdate < TIMESTAMP '1997-01-01'")
    members = f", t AS ({_TRI}), m AS (SELECT c0 AS id FROM t UNION ALL SELECT c1 FROM t UNION ALL SELECT c2 FROM t), vs AS (SELECT DISTINCT src AS id FROM gb)"
    add("vertices_in_triangle", on_graph("copurchase", lambda o: relational.vertices_in_triangle(o.graph)), _ranked("copurchase", f"{members} SELECT id FROM vs WHERE id IN (SELECT id FROM m)"))
    add("vertices_outside_triangles", on_graph("copurchase", lambda o: relational.vertices_outside_triangles(o.graph)), _ranked("copurchase", f"{members} SELECT id FROM vs WHERE id NOT IN (SELECT id FROM m)"))
    counted = f"{members}, c AS (SELECT vs.id, count(m.id) AS triangles FROM vs LEFT JOIN m ON vs.id = m.id GROUP BY vs.id)"
    add("triangles_per_vertex", on_graph("copurchase", lambda o: relational.triangles_per_vertex(o.graph)), _ranked("copurchase", f"{counted} SELECT * FROM c"))
    add("top_triangle_vertices", on_graph("copurchase", lambda o: relational.top_triangle_vertices(o.graph, 20)), _ranked("copurchase", f"{counted} SELECT * FROM c ORDER BY triangles DESC, id LIMIT 20"))
    events = lambda s, d: tables.table(s, d, "events")
    add("coactivity_range", lambda s, d: relational.near_in_time(events(s, d), 600), "SELECT DISTINCT a.user_id AS src, b.user_id AS dst FROM events a JOIN events b ON a.user_id < b.user_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 600000000 WHERE a.event_type = 'error' AND b.event_type = 'error'")
    add("previous_event", lambda s, d: relational.previous_event(events(s, d), "purchase"), "SELECT event_id, prev_event_id FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type <> 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prev_event_id FROM events) WHERE event_type = 'purchase'")
    add("label_pair_cube", on_graph("entity", lambda o: relational.label_pair_cube(o.graph)), _ranked("entity", "SELECT label_a, label_b, count(*) AS n FROM (SELECT least(sl, dl) AS label_a, greatest(sl, dl) AS label_b FROM ge) GROUP BY CUBE (label_a, label_b)"))
    pairs = "(SELECT least(sl, dl) AS label_a, greatest(sl, dl) AS label_b FROM ge)"
    add("label_pair_rollup", on_graph("entity", lambda o: relational.label_pair_rollup(o.graph)), _ranked("entity", f"SELECT label_a, label_b, count(*) AS n FROM {pairs} GROUP BY ROLLUP (label_a, label_b)"))
    add("label_margins", on_graph("entity", lambda o: relational.label_margins(o.graph)), _ranked("entity", f"SELECT label_a, label_b, count(*) AS n FROM {pairs} GROUP BY GROUPING SETS ((label_a), (label_b))"))
    per_vertex = ", dg AS (SELECT src AS id, any_value(sl) AS label, count(*) AS degree FROM gb GROUP BY src)"
    add("median_degree", on_graph("entity", lambda o: relational.median_degree(o.graph)), _ranked("entity", f"{per_vertex} SELECT label, CAST(quantile_disc(degree, 0.5) AS BIGINT) AS median FROM dg GROUP BY label"))
    add("above_average_degree", on_graph("copurchase", lambda o: relational.above_average(o.graph)), _ranked("copurchase", f"{per_vertex} SELECT id, degree FROM dg WHERE degree > (SELECT avg(degree) FROM dg)"))
    add("approximate_neighbours", on_graph("entity", lambda o: relational.approximate_neighbours(o.graph)), _ranked("entity", "SELECT sl AS label, count(DISTINCT dst) AS exact, true AS near FROM gb GROUP BY sl"))
    add("top_vertices_per_label", on_graph("entity", lambda o: relational.top_per_label(o.graph, 3)), _ranked("entity", ", dg AS (SELECT src AS id, any_value(sl) AS label, count(*) AS degree FROM gb GROUP BY src) SELECT label, id, degree, CAST(place AS INTEGER) AS place FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY degree DESC, id) AS place FROM dg) WHERE place <= 3"))
    add("edge_intersect", lambda s, d: tables.copurchase(s, d).edges.select("src", "dst").intersect(tables.copurchase(s, d, True).edges.select("src", "dst")), tables.GRAPH_SQL["copurchase_open"])
    add("edge_except", lambda s, d: tables.copurchase(s, d).edges.select("src", "dst").exceptAll(tables.copurchase(s, d, True).edges.select("src", "dst")), f"SELECT * FROM ({tables.GRAPH_SQL['copurchase']}) EXCEPT SELECT * FROM ({tables.GRAPH_SQL['copurchase_open']})")
    add("page_links", tables.page_links, "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS target FROM pages")
    add("event_edge_labels", lambda s, d: relational.event_labels(events(s, d)), "SELECT user_id AS src, CAST(json_extract_string(props, '$.k') AS INTEGER) AS elabel, count(*) AS n FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY 1, 2")

    def sql_triangle(o: Opened) -> DataFrame:
        relational.register_views(o.graph, "mj_")
        return o.graph.edges.sparkSession.sql("SELECT a.src AS v0, a.dst AS v1, b.dst AS v2 FROM mj_edges a JOIN mj_edges b ON a.dst = b.src JOIN mj_edges c ON c.src = a.src AND c.dst = b.dst")

    add("sql_triangle", on_graph("copurchase", sql_triangle), match_sql("copurchase", unlabelled("triangle")))

    def udtf_triangle(o: Opened) -> DataFrame:
        spark = o.graph.edges.sparkSession
        spark.udtf.register("mj_local_cliques", relational.local_cliques_udtf(3))
        o.source.forward_maps().createOrReplaceTempView("mj_local_graphs")
        return spark.sql("SELECT c.members[0] AS v0, c.members[1] AS v1, c.members[2] AS v2 FROM mj_local_graphs g, LATERAL mj_local_cliques(g.v, g.fwd) c")

    add("udtf_triangle", on_graph("copurchase", udtf_triangle), match_sql("copurchase", unlabelled("triangle")))
    add("similarity_edges", lambda s, d: tables.similarity(s, d).edges.select("src", "dst"), "WITH u AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x, sqrt(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[]))) AS n FROM embeddings) SELECT a.vec_id AS src, b.vec_id AS dst FROM u a JOIN u b ON a.vec_id < b.vec_id WHERE list_dot_product(a.x, b.x) / (a.n * b.n) >= 0.3")


def _streaming() -> None:
    def run_stream(spark: SparkSession, df: DataFrame, mode: str = "append") -> DataFrame:
        from motifjoin.sources.files import shared_path

        out = shared_path(spark, "stream-out")
        q = df.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", shared_path(spark, "stream-state")).option("path", out).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(df.schema).parquet(out)

    def activity(spark, sf_dir):
        from motifjoin.sources.files import shared_path

        path = shared_path(spark, "stream-events")
        tables.table(spark, sf_dir, "events").write.parquet(path)
        return run_stream(spark, streams.window_activity(streams.event_stream(spark, path, files_per_batch=1_000_000))).withColumn("start", F.unix_micros("start"))

    def incremental(spark, sf_dir):
        from motifjoin.sources.files import shared_path

        e = tables.copurchase(spark, sf_dir).edges.select("src", "dst")
        parts = shared_path(spark, "stream-in")
        for k in range(3):  # three files, so three batches
            e.where(F.pmod(F.xxhash64("src", "dst"), F.lit(3)) == k).coalesce(1).write.mode("append").parquet(parts)
        stream = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(parts)
        edges, found = shared_path(spark, "stream-edges"), shared_path(spark, "stream-matches")
        q = streams.incremental_match(stream, unlabelled("triangle"), edges, found, shared_path(spark, "stream-state"))
        q.processAllAvailable()
        q.stop()
        return spark.read.parquet(found).select("v0", "v1", "v2")

    def events_stream(spark, sf_dir, copies=1):
        from motifjoin.sources.files import shared_path

        path = shared_path(spark, "stream-events")
        for _ in range(copies):
            tables.table(spark, sf_dir, "events").write.mode("append").parquet(path)
        return streams.event_stream(spark, path, files_per_batch=1_000_000)

    late = "(SELECT max(epoch_us(ts)) - 600000000 FROM events)"
    add("stream_sliding", lambda s, d: run_stream(s, streams.window_activity(events_stream(s, d), slide="10 minutes")).withColumn("start", F.unix_micros("start")), f"WITH w AS (SELECT (epoch_us(ts) // 600000000 - k) * 600000000 AS start, event_type FROM events, (SELECT unnest([0, 1, 2]) AS k)) SELECT start, event_type, count(*) AS n FROM w WHERE start + 1800000000 <= {late} GROUP BY ALL")
    add("stream_distinct_events", lambda s, d: run_stream(s, streams.distinct_events(events_stream(s, d, 2))).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
    gaps = "SELECT user_id, us, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM (SELECT user_id, epoch_us(ts) AS us FROM events)"
    add("stream_sessions", lambda s, d: run_stream(s, streams.sessions(events_stream(s, d))).withColumn("start", F.unix_micros("start")), f"WITH g AS ({gaps}), s AS (SELECT user_id, us, sum(fresh) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT min(us) AS start, user_id, count(*) AS n FROM s GROUP BY user_id, k HAVING max(us) + 1800000000 <= {late}")

    def degrees_so_far(spark, sf_dir):
        from motifjoin.sources.files import shared_path

        parts, out = shared_path(spark, "stream-in"), shared_path(spark, "stream-degrees")
        e = tables.copurchase(spark, sf_dir).edges.select("src", "dst")
        for k in range(2):
            e.where(F.pmod(F.xxhash64("src", "dst"), F.lit(2)) == k).coalesce(1).write.mode("append").parquet(parts)
        running = streams.running_degree(spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(parts))
        q = running.writeStream.outputMode("update").option("checkpointLocation", shared_path(spark, "stream-state")).trigger(availableNow=True).foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{out}/batch={n}")).start()
        q.awaitTermination()
        return spark.read.parquet(out).groupBy("id").agg(F.max("degree").alias("degree"))

    add("stream_running_degree", degrees_so_far, _raw("copurchase", _DEG))
    add("stream_activity", activity, "WITH w AS (SELECT epoch_us(ts) // 1800000000 * 1800000000 AS start, event_type FROM events) SELECT start, event_type, count(*) AS n FROM w WHERE start + 1800000000 <= (SELECT max(epoch_us(ts)) - 600000000 FROM events) GROUP BY ALL")
    add("stream_incremental_triangles", incremental, f"WITH raw AS MATERIALIZED ({tables.GRAPH_SQL['copurchase']}) SELECT a.src AS v0, a.dst AS v1, b.dst AS v2 FROM raw a JOIN raw b ON a.dst = b.src JOIN raw c ON c.src = a.src AND c.dst = b.dst")


for _group in (_preparation, _stores, _units, _matches, _baselines, _planning, _relational, _streaming):
    _group()


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_sql)
