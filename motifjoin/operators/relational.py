"""Relational work around matching: filters, semi, outer, range and as-of joins, cubes, windows, set operations, SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from motifjoin.graph import Graph, degrees
from motifjoin.operators.engine import Source, clique_tuples
from motifjoin.sources.tables import pairs_within, table


def filtered_copurchase(spark: SparkSession, sf_dir: str, flag: str, before: str) -> DataFrame:
    """Co-purchase edges of lines with a flag and shipped before a day; both conditions reach the scan."""
    li = table(spark, sf_dir, "lineitem").where((F.col("l_returnflag") == flag) & (F.col("l_shipdate") < F.lit(before).cast("timestamp_ntz")))
    return pairs_within(li, "l_orderkey", "l_partkey")


def vertices_in_triangle(g: Graph) -> DataFrame:
    members = clique_tuples(Source(g), 3).select(F.explode(F.array("c0", "c1", "c2")).alias("id"))
    return g.vertices.select("id").join(members, "id", "left_semi")


def vertices_outside_triangles(g: Graph) -> DataFrame:
    members = clique_tuples(Source(g), 3).select(F.explode(F.array("c0", "c1", "c2")).alias("id"))
    return g.vertices.select("id").join(members, "id", "left_anti")


def triangles_per_vertex(g: Graph) -> DataFrame:
    """id, triangles for all vertices, 0 included."""
    members = clique_tuples(Source(g), 3).select(F.explode(F.array("c0", "c1", "c2")).alias("id"))
    counts = members.groupBy("id").agg(F.count(F.lit(1)).alias("triangles"))
    return g.vertices.select("id").join(counts, "id", "left").withColumn("triangles", F.coalesce("triangles", F.lit(0).cast("long")))


def near_in_time(events: DataFrame, seconds: int) -> DataFrame:
    """Pairs of users with errors at most so many seconds apart: equal or neighbouring time buckets, then the exact range."""
    e = events.where("event_type = 'error'").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    width = seconds * 1_000_000
    a = e.select(F.col("user_id").alias("src"), F.col("us").alias("s"), F.explode(F.array(*(F.floor(F.col("us") / F.lit(width)) + k for k in (-1, 0, 1)))).alias("bucket"))
    b = e.select(F.col("user_id").alias("dst"), F.col("us").alias("t"), F.floor(F.col("us") / F.lit(width)).alias("bucket"))
    return a.join(b, "bucket").where((F.col("src") < F.col("dst")) & (F.abs(F.col("s") - F.col("t")) <= width)).select("src", "dst").distinct()


def previous_event(events: DataFrame, kind: str) -> DataFrame:
    """event_id of each event of a kind, and the last event of another kind its user had before (as-of join)."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    before = F.last(F.when(F.col("event_type") != kind, F.col("event_id")), ignorenulls=True).over(w)
    return events.select("event_id", "user_id", "ts", "event_type", before.alias("prev_event_id")).where(F.col("event_type") == kind).select("event_id", "prev_event_id")


def label_pair_cube(g: Graph) -> DataFrame:
    """Edges by the labels of both ends, with all totals."""
    lo, hi = F.least("slabel", "dlabel").alias("label_a"), F.greatest("slabel", "dlabel").alias("label_b")
    return g.edges.select(lo, hi).cube("label_a", "label_b").agg(F.count(F.lit(1)).alias("n"))


def label_pair_rollup(g: Graph) -> DataFrame:
    """Edges by the labels of both ends, with totals by the smaller label and in all."""
    lo, hi = F.least("slabel", "dlabel").alias("label_a"), F.greatest("slabel", "dlabel").alias("label_b")
    return g.edges.select(lo, hi).rollup("label_a", "label_b").agg(F.count(F.lit(1)).alias("n"))


def label_margins(g: Graph) -> DataFrame:
    """Edges by the label of either end alone: grouping sets without pairs and total."""
    lo, hi = F.least("slabel", "dlabel").alias("label_a"), F.greatest("slabel", "dlabel").alias("label_b")
    return g.edges.select(lo, hi).groupingSets([["label_a"], ["label_b"]], "label_a", "label_b").agg(F.count(F.lit(1)).alias("n"))


def median_degree(g: Graph) -> DataFrame:
    """label, median: the lower median of the degrees of each label, by an aggregate function of our own."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("long")
    def lower_median(x: pd.Series) -> int:
        return int(x.sort_values(ignore_index=True)[(len(x) - 1) // 2])

    return degrees(g).join(g.vertices, "id").groupBy("label").agg(lower_median("degree").alias("median"))


def above_average(g: Graph) -> DataFrame:
    """Vertices whose degree is above the mean of all: a scalar subquery."""
    degrees(g).createOrReplaceTempView("mj_degrees")
    return g.edges.sparkSession.sql("SELECT id, degree FROM mj_degrees WHERE degree > (SELECT avg(degree) FROM mj_degrees)")


def approximate_neighbours(g: Graph, rsd: float = 0.02) -> DataFrame:
    """label, exact, near: how many different vertices the label's vertices are joined to, and whether the sketch's figure lies
    within four of its standard deviations."""
    d = g.arcs().groupBy("vlabel").agg(F.count_distinct("n").alias("exact"), F.approx_count_distinct("n", rsd).alias("about"))
    return d.select(F.col("vlabel").alias("label"), "exact", (F.abs(F.col("about") - F.col("exact")) <= 4 * rsd * F.col("exact") + 1).alias("near"))


def top_per_label(g: Graph, k: int) -> DataFrame:
    """The k vertices of highest degree of each label."""
    d = degrees(g).join(g.vertices, "id")
    w = Window.partitionBy("label").orderBy(F.desc("degree"), "id")
    return d.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k).select("label", "id", "degree", "place")


def top_triangle_vertices(g: Graph, k: int) -> DataFrame:
    return triangles_per_vertex(g).orderBy(F.desc("triangles"), "id").limit(k)


def event_labels(events: DataFrame) -> DataFrame:
    """Edges user to value of the JSON property ``k``, which is also the edge's label, with their counts."""
    return events.select(F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("int").alias("elabel")).where("elabel is not null").groupBy("src", "elabel").agg(F.count(F.lit(1)).alias("n"))


def register_views(g: Graph, prefix: str = "") -> None:
    """Views ``edges``, ``vertices`` and ``arcs`` for SQL."""
    g.edges.createOrReplaceTempView(f"{prefix}edges")
    g.vertices.createOrReplaceTempView(f"{prefix}vertices")
    g.arcs().createOrReplaceTempView(f"{prefix}arcs")


def local_cliques_udtf(k: int):
    """A table function that lists the k-cliques of one local graph: (v, fwd) in, a row of members out."""
    from pyspark.sql.functions import udtf

    class LocalCliques:
        def eval(self, v: int, fwd: dict):
            def grow(members, cand):
                if len(members) == k:
                    yield (members,)
                    return
                for x in cand:
                    yield from grow([*members, x], sorted(set(cand) & set(fwd.get(x) or ())) if len(members) > 1 else fwd.get(x) or [])

            if k == 2:
                for x in fwd:
                    yield ([v, x],)
            else:
                yield from grow([v], sorted(fwd))

    return udtf(LocalCliques, returnType="members array<bigint>")
