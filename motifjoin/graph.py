"""The data graph: two tables, and what is prepared from them before matching."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from motifjoin.sources.files import settle

#: Bits of a packed id below the degree; ids must stay below 2^36 and degrees below 2^27.
ID_BITS = 36


@dataclass(frozen=True)
class Graph:
    """``edges(src, dst, slabel, dlabel, elabel)`` and ``vertices(id, label)``.

    An undirected edge stands once with src < dst; a directed one as it is.  The labels of both ends are kept with the
    edge, so that label filters reach the scan.  Graphs without labels have label 0 everywhere.
    """

    edges: DataFrame
    vertices: DataFrame
    directed: bool = False
    labelled: bool = False
    edge_labelled: bool = False
    #: Ids carry the degree above the original id (see ``rank_by_degree``).
    packed: bool = False
    #: (id, rank) where ids are dense positions: the way back to original ids.
    mapping: DataFrame | None = None

    @staticmethod
    def from_edges(edges: DataFrame, vertices: DataFrame | None = None, directed: bool = False, vertex_label: str | None = None, edge_label: str | None = None) -> Graph:
        """From a table with columns src and dst, and perhaps one with id and a label."""
        cols = [F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), (F.col(edge_label) if edge_label else F.lit(0)).cast("int").alias("elabel")]
        e = simplify(edges.select(*cols), directed)
        ends = e.select(F.col("src").alias("id")).union(e.select(F.col("dst").alias("id"))).distinct()
        if vertices is None:
            v = ends.withColumn("label", F.lit(0))
        else:
            v = vertices.select(F.col("id").cast("long").alias("id"), (F.col(vertex_label) if vertex_label else F.lit(0)).cast("int").alias("label")).dropDuplicates(["id"])
        if vertices is None or not vertex_label:
            e = e.withColumns({"slabel": F.lit(0), "dlabel": F.lit(0)})
        else:
            e = e.join(v.withColumnsRenamed({"id": "src", "label": "slabel"}), "src").join(v.withColumnsRenamed({"id": "dst", "label": "dlabel"}), "dst")
        return Graph(e.select("src", "dst", "slabel", "dlabel", "elabel"), v, directed, bool(vertices is not None and vertex_label), edge_label is not None)

    def arcs(self) -> DataFrame:
        """Every edge seen from both ends: v, vlabel, n, nlabel, elabel, out (false where a directed edge points to v)."""
        e = self.edges
        there = e.select(F.col("src").alias("v"), F.col("slabel").alias("vlabel"), F.col("dst").alias("n"), F.col("dlabel").alias("nlabel"), "elabel", F.lit(True).alias("out"))
        back = e.select(F.col("dst").alias("v"), F.col("dlabel").alias("vlabel"), F.col("src").alias("n"), F.col("slabel").alias("nlabel"), "elabel", F.lit(not self.directed).alias("out"))
        return there.unionByName(back)

    def labels_only(self) -> Graph:
        """Without edge labels and directions: what the experiments keep of a property graph."""
        plain = simplify(self.edges.withColumn("elabel", F.lit(0)).select("src", "dst", "elabel"), False)
        labels = self.vertices.select("id", "label")
        e = plain.join(labels.withColumnsRenamed({"id": "src", "label": "slabel"}), "src").join(labels.withColumnsRenamed({"id": "dst", "label": "dlabel"}), "dst")
        return Graph(e.select("src", "dst", "slabel", "dlabel", "elabel"), labels, False, self.labelled, False)

    def prepare(self, direction: str = "asc", method: str = "packed") -> Graph:
        """Ids in the order of degrees (see ``rank_by_degree``)."""
        return rank_by_degree(self, direction, method)[0]

    def cached(self) -> Graph:
        return replace(self, edges=self.edges.persist(), vertices=self.vertices.persist())


def simplify(edges: DataFrame, directed: bool = False) -> DataFrame:
    """Without loops and repeats; undirected edges once, smaller id first."""
    e = edges.where(F.col("src") != F.col("dst"))
    if not directed:
        rest = [c for c in e.columns if c not in ("src", "dst")]
        e = e.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), *rest)
    return e.distinct()


def degrees(g: Graph) -> DataFrame:
    """id, degree of every vertex with an edge."""
    e = g.edges.select("src", "dst").distinct() if g.edge_labelled else g.edges.select("src", "dst")
    return e.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("degree"))


def dense_rank_by(df: DataFrame, keys: list[Column], partitions: int | None = None) -> DataFrame:
    """``rank`` from 0 in the order of ``keys`` without a one-task window: range partitions, then offsets of partitions."""
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = df.repartitionByRange(n, *keys).withColumn("part", F.spark_partition_id())
    place = F.row_number().over(Window.partitionBy("part").orderBy(*keys))
    # Ranges come from a sample that another run of the plan may draw differently, so the places are written down.
    placed = settle(dealt.withColumn("place", place), "places")
    sizes = {r["part"]: r["n"] for r in placed.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}
    base, offsets = 0, []
    for p in sorted(sizes):
        offsets.append((p, base))
        base += sizes[p]
    table = df.sparkSession.createDataFrame(offsets, "part int, base long")
    return placed.join(F.broadcast(table), "part").withColumn("rank", F.col("base") + F.col("place") - 1).drop("part", "place", "base")


def rank_by_degree(g: Graph, direction: str = "asc", method: str = "packed") -> tuple[Graph, DataFrame]:
    """Graph with new ids ordered by degree and then old id, and the mapping (id, degree, rank).

    ``packed`` writes the degree into the bits above the old id: the same order as positions, without any sort.  ``dense``
    gives positions from 0.  ``desc`` turns the order of degrees round, ``none`` keeps ids.
    """
    if direction == "none":
        return g, g.vertices.select("id", F.lit(None).cast("long").alias("degree"), F.col("id").alias("rank"))
    known = g.vertices.select("id").join(degrees(g), "id", "left").withColumn("degree", F.coalesce("degree", F.lit(0).cast("long")))
    high = F.col("degree") if direction == "asc" else F.lit((1 << 26) - 1).cast("long") - F.col("degree")
    if method == "packed":
        fits = F.col("id").between(0, (1 << ID_BITS) - 1) & (F.col("degree") < 1 << 26)
        packed = F.when(fits, F.shiftleft(high, ID_BITS) + F.col("id")).otherwise(F.raise_error(F.lit("ids or degrees too large to pack: use method='dense'")).cast("long"))
        mapping = known.withColumn("rank", packed)
    else:
        mapping = dense_rank_by(known, [high, F.col("id")])
    to = lambda name: mapping.select(F.col("id").alias(name), F.col("rank").alias(f"{name}_rank"))
    moved = g.edges.join(to("src"), "src").join(to("dst"), "dst")
    if g.directed:
        e = moved.select(F.col("src_rank").alias("src"), F.col("dst_rank").alias("dst"), "slabel", "dlabel", "elabel")
    else:
        up = F.col("src_rank") < F.col("dst_rank")
        pick = lambda a, b, name: F.when(up, F.col(a)).otherwise(F.col(b)).alias(name)
        e = moved.select(pick("src_rank", "dst_rank", "src"), pick("dst_rank", "src_rank", "dst"), pick("slabel", "dlabel", "slabel"), pick("dlabel", "slabel", "dlabel"), "elabel")
    v = g.vertices.join(mapping.select("id", "rank"), "id").select(F.col("rank").alias("id"), "label")
    return replace(g, edges=e, vertices=v, packed=method == "packed", mapping=None if method == "packed" else mapping.select("id", "rank")), mapping


def unpack(column: str) -> Column:
    """The original id within a packed one."""
    return F.col(column).bitwiseAND(F.lit((1 << ID_BITS) - 1))


def packed_degree(column: str) -> Column:
    """The degree within an ascending packed id."""
    return F.shiftrightunsigned(F.col(column), ID_BITS)


def decode_ids(rows: DataFrame, g: Graph, columns: list[str]) -> DataFrame:
    """The rows with original ids in these columns: cut out of packed ids, looked up for dense ones."""
    if g.packed:
        return rows.withColumns({c: unpack(c) for c in columns})
    if g.mapping is None:
        return rows
    names = rows.columns
    for c in columns:
        rows = rows.join(g.mapping.select(F.col("rank").alias(c), F.col("id").alias(f"{c}_id")), c).drop(c).withColumnRenamed(f"{c}_id", c)
    return rows.select(*names)


def encode_labels(vertices: DataFrame, column: str) -> tuple[DataFrame, DataFrame]:
    """Vertices with ``label`` as small integers in the order of names, and the dictionary (name, label)."""
    names = vertices.select(F.col(column).alias("name")).distinct()
    dictionary = dense_rank_by(names, [F.col("name")]).select("name", F.col("rank").cast("int").alias("label"))
    return vertices.join(dictionary, F.col(column).eqNullSafe(F.col("name"))).drop("name"), dictionary


def decode_labels(vertices: DataFrame, dictionary: DataFrame, column: str = "label") -> DataFrame:
    """The way back: ``name`` beside each label code."""
    return vertices.join(dictionary.withColumnRenamed("label", column), column, "left")


def adjacency(g: Graph, side: str = "both") -> DataFrame:
    """v and ``out``, its sorted neighbours (``both``) or larger neighbours (``forward``)."""
    rows = g.arcs().select("v", "n").distinct() if g.edge_labelled else g.arcs().select("v", "n")
    if side == "forward":
        rows = rows.where(F.col("n") > F.col("v"))
    return rows.groupBy("v").agg(F.sort_array(F.collect_list("n")).alias("out"))


def graph_stats(g: Graph) -> DataFrame:
    """One row: n_vertices, n_edges, avg_degree (2M/N), edge_vertex_ratio (M/N), max_degree, n_labels."""
    d = degrees(g).agg(F.max("degree").alias("max_degree"))
    n = g.vertices.agg(F.count(F.lit(1)).alias("n_vertices"), F.count_distinct("label").alias("n_labels"))
    m = g.edges.agg(F.count(F.lit(1)).alias("n_edges"))
    one = n.crossJoin(m).crossJoin(d)  # one row each
    return one.select("n_vertices", "n_edges", F.round(2 * F.col("n_edges") / F.col("n_vertices"), 4).alias("avg_degree"), F.round(F.col("n_edges") / F.col("n_vertices"), 4).alias("edge_vertex_ratio"), "max_degree", "n_labels")


# --- local graphs -----------------------------------------------------------------------------------------------------


def forward_triangles(g: Graph) -> DataFrame:
    """src, dst, thirds: for each edge the sorted common neighbours larger than both ends.

    Edges meet the forward lists of their two ends; no wedge is ever a row, and ids by degree keep the lists short.  Of the
    first list only what lies beyond the edge travels on, and edges with nothing there travel no further.
    """
    out = adjacency(g, "forward")
    beyond = out.select(F.col("v").alias("src"), F.posexplode("out").alias("at", "dst"), "out").select("src", "dst", F.expr("slice(out, at + 2, size(out))").alias("a")).where(F.size("a") > 0)
    both = beyond.join(out.select(F.col("v").alias("dst"), F.col("out").alias("b")), "dst")
    return both.select("src", "dst", F.sort_array(F.array_intersect("a", "b")).alias("thirds")).where(F.size("thirds") > 0)


def ego_store(g: Graph, closure: str = "clique") -> DataFrame:
    """The local graph of every vertex with an edge: v, nbrs, fwd.

    ``nbrs`` is the star.  ``fwd`` maps each larger neighbour to the larger neighbours adjacent to it: the edges among
    larger neighbours, each once.  ``star`` and ``lazy`` leave ``fwd`` empty; with ``lazy`` it is made when a clique
    needs it.
    """
    star = adjacency(g).withColumnRenamed("out", "nbrs")
    empty = F.map_from_arrays(F.array().cast("array<bigint>"), F.array().cast("array<array<bigint>>"))
    if closure != "clique":
        return star.withColumn("fwd", empty)
    fwd = forward_triangles(g).groupBy(F.col("src").alias("v")).agg(F.map_from_entries(F.collect_list(F.struct("dst", "thirds"))).alias("fwd"))
    return star.join(fwd, "v", "left").withColumn("fwd", F.coalesce("fwd", empty))


def ego_edges(store: DataFrame) -> DataFrame:
    """All edges of all local graphs: v, src, dst."""
    star = store.select("v", F.explode("nbrs").alias("n")).select("v", F.least("v", "n").alias("src"), F.greatest("v", "n").alias("dst"))
    inner = store.select("v", F.explode("fwd").alias("src", "t")).select("v", "src", F.explode("t").alias("dst"))
    return star.unionByName(inner)


def check_coverage(store: DataFrame, g: Graph) -> bool:
    """Whether the local graphs together have exactly the edges of the graph."""
    have, want = ego_edges(store).select("src", "dst").distinct(), g.edges.select("src", "dst").distinct()
    return have.exceptAll(want).isEmpty() and want.exceptAll(have).isEmpty()


# --- statistics -------------------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Stats:
    """What the planner knows: sizes, degree moments, label shares, and label-pair moments; all of bounded size."""

    n: float
    m: float
    moments: dict[int, float]
    max_degree: int = 0
    beta: float | None = None
    vertex_share: dict[int, float] = field(default_factory=dict)
    edge_share: dict[int, float] = field(default_factory=dict)
    #: (label, sorted neighbour labels) to the sum over the label's vertices of the product of their degrees to these labels.
    pair: dict[tuple[int, tuple[int, ...]], float] = field(default_factory=dict)
    #: Largest number of neighbours that ``pair`` covers.
    pair_arity: int = 0
    #: Share of a label that a sample did not meet; 0 after a scan, which meets all.
    unseen: float = 0.0
    #: Share of wedges whose ends are joined; None where it is not known.
    closure: float | None = None

    def fitted(self, k: int) -> float:
        """k-th moment of a power law with the fitted exponent, cut at the largest degree."""
        top = max(1, self.max_degree)
        b = self.beta or 2.0
        if top <= 200_000:
            w = [d**-b for d in range(1, top + 1)]
            return self.n * sum(d**k * x for d, x in enumerate(w, 1)) / sum(w)
        area = lambda e: (top ** (e + 1) - 1) / (e + 1) if abs(e + 1) > 1e-9 else math.log(top)
        return self.n * area(k - b) / area(-b)


def label_shares(g: Graph, how: str = "scan", fraction: float = 0.1, seed: int = 42) -> DataFrame:
    """kind (vertex or edge), label, n, pr: relative frequencies from a scan, or add-a-half ones from a sample.

    ``sample`` draws by a hash of ids, alike in every run; ``stratified`` draws the same fraction of each label by Spark's
    own sampler.  A sample also has a row with label null: the share of any label it did not meet.
    """
    v = g.vertices.select(F.lit("vertex").alias("kind"), "label", F.col("id").cast("string").alias("h"))
    e = g.edges.select(F.lit("edge").alias("kind"), F.col("elabel").alias("label"), F.concat_ws("-", "src", "dst").alias("h"))
    rows, extra = v.unionByName(e), 0.0
    if how == "sample":
        draw = F.conv(F.substring(F.md5(F.concat_ws("-", F.lit(str(seed)), "h")), 1, 8), 16, 10).cast("long")
        rows, extra = rows.where(draw < int(fraction * (1 << 32))), 0.5
    elif how == "stratified":
        strata = [r["label"] for r in rows.select("label").distinct().collect()]  # the label set
        rows, extra = rows.sampleBy("label", {x: fraction for x in strata}, seed), 0.5
    elif how != "scan":
        raise ValueError(f"unknown way {how!r}")
    counts = rows.groupBy("kind", "label").agg(F.count(F.lit(1)).alias("n"))
    total = counts.groupBy("kind").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("k"))
    seen = counts.join(F.broadcast(total), "kind")  # two rows at most
    share = lambda n: (n + extra) / (F.col("total") + extra * (F.col("k") + (1 if extra else 0)))
    out = seen.select("kind", "label", "n", share(F.col("n")).alias("pr"))
    if not extra:
        return out
    return out.unionByName(total.select("kind", F.lit(None).cast("int").alias("label"), F.lit(0).cast("long").alias("n"), share(F.lit(0)).alias("pr")))


def moments(g: Graph, upto: int) -> DataFrame:
    """k, s: sums of the k-th powers of the degrees."""
    sums = degrees(g).agg(*(F.sum(F.pow(F.col("degree").cast("double"), F.lit(k))).alias(str(k)) for k in range(1, upto + 1)))
    return sums.select(F.explode(F.array(*(F.struct(F.lit(k).alias("k"), F.coalesce(F.col(str(k)), F.lit(0.0)).alias("s")) for k in range(1, upto + 1)))).alias("x")).select("x.k", "x.s")


def collect_stats(g: Graph, upto: int = 6, how: str = "scan", fraction: float = 0.1, seed: int = 42, pairs: bool = False, pair_arity: int = 3) -> Stats:
    """Statistics to the driver: some rows per moment and per label."""
    d = degrees(g)
    powers = [F.sum(F.pow(F.col("degree").cast("double"), F.lit(k))).alias(f"s{k}") for k in range(1, upto + 1)]
    row = d.agg(*powers, F.max("degree").alias("top"), F.sum(F.log(F.col("degree") / F.lit(0.5))).alias("logs"), F.count(F.lit(1)).alias("n")).first()
    n, m = g.vertices.count(), (row["s1"] or 0) / 2
    share: dict[str, dict[int, float]] = {"vertex": {}, "edge": {}}
    unseen = 0.0
    for r in label_shares(g, how, fraction, seed).collect():
        if r["label"] is not None:
            share[r["kind"]][r["label"]] = r["pr"]
        elif r["kind"] == "vertex":
            unseen = r["pr"]
    pair: dict[tuple[int, tuple[int, ...]], float] = {}
    if pairs:
        by = g.arcs().groupBy("v", "vlabel", "nlabel").agg(F.count(F.lit(1)).cast("double").alias("d"))
        lists = by.groupBy("v", "vlabel").agg(F.sort_array(F.collect_list(F.struct("nlabel", "d"))).alias("x"))
        for k in range(1, pair_arity + 1):
            rows = lists
            for j in range(k):
                rows = rows.withColumn(f"c{j}", F.explode("x"))
                if j:
                    rows = rows.where(F.col(f"c{j}.nlabel") >= F.col(f"c{j - 1}.nlabel"))
            product = F.lit(1.0)
            for j in range(k):
                product = product * F.col(f"c{j}.d")
            for r in rows.groupBy("vlabel", *(F.col(f"c{j}.nlabel").alias(f"l{j}") for j in range(k))).agg(F.sum(product).alias("s")).collect():
                pair[r["vlabel"], tuple(r[f"l{j}"] for j in range(k))] = r["s"]
    beta = 1 + row["n"] / row["logs"] if row["logs"] else None
    return Stats(n, m, {k: row[f"s{k}"] or 0.0 for k in range(1, upto + 1)}, row["top"] or 0, beta, share["vertex"], share["edge"], pair, pair_arity if pairs else 0, unseen)
