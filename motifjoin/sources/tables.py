"""Graphs derived from the given tables, as DataFrames and, for the oracle, as SQL."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifjoin.graph import ID_BITS, Graph
from motifjoin.plans.pattern import ENTITY_LABELS
from motifjoin.sources.files import settle

#: Bits of a vertex's own key below its label in the entity graph.
KEY_BITS = 31


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pairs_within(rows: DataFrame, group: str, member: str) -> DataFrame:
    """src < dst for members that share a group."""
    a = rows.select(group, F.col(member).alias("src")).distinct()
    b = rows.select(group, F.col(member).alias("dst")).distinct()
    return a.join(b, group).where(F.col("src") < F.col("dst")).select("src", "dst").distinct()


def copurchase(spark: SparkSession, sf_dir: str, only_open: bool = False) -> Graph:
    """Parts in the same order, both lines returned; with ``only_open`` also both of status F."""
    lines = table(spark, sf_dir, "lineitem").where(F.col("l_returnflag") == "R")
    if only_open:
        lines = lines.where(F.col("l_linestatus") == "F")
    return Graph.from_edges(pairs_within(lines, "l_orderkey", "l_partkey"))


def coactivity_members(spark: SparkSession, sf_dir: str, minutes: int = 30) -> DataFrame:
    """(bucket, user_id) of all error events: time bucket and user."""
    e = table(spark, sf_dir, "events").where(F.col("event_type") == "error")
    bucket = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(minutes * 60_000_000))
    return e.select(bucket.alias("bucket"), "user_id")


def coactivity(spark: SparkSession, sf_dir: str, minutes: int = 30) -> Graph:
    """Users with an error event in the same time bucket."""
    return Graph.from_edges(pairs_within(coactivity_members(spark, sf_dir, minutes), "bucket", "user_id"))


def shared_line(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents that share a trimmed line of 20 characters or more which 2 to 50 documents have; label is the language."""
    docs = table(spark, sf_dir, "documents").where(F.col("text").isNotNull())
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.char_length("line") >= 20).distinct()
    common = lines.groupBy("line").agg(F.count(F.lit(1)).alias("n")).where(F.col("n").between(2, 50)).select("line")
    return Graph.from_edges(pairs_within(lines.join(common, "line"), "line", "doc_id"))


def shared_line_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(line, doc_id) of all trimmed lines of 20 characters or more that several documents have, however many; lines as digests.

    What is counted leaves the tasks as one row for each line, and the common lines are written down, so that Spark may split a
    line of very many documents when it joins them.  A row comes twice where two rows of one document have the line.
    """
    docs = table(spark, sf_dir, "documents").where(F.col("text").isNotNull() & F.col("doc_id").isNotNull())
    lines = docs.select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).select("doc_id", F.trim("line").alias("line")).where(F.char_length("line") >= 20)
    lines = lines.select("doc_id", F.unhex(F.sha2("line", 256)).alias("line"))
    common = settle(lines.groupBy("line").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo < hi").select("line"), "common-lines")
    return lines.join(common, "line").select("line", "doc_id")


def shared_line_all(spark: SparkSession, sf_dir: str) -> Graph:
    """Like ``shared_line``, without a bound on the documents that have a line."""
    return Graph.from_edges(pairs_within(shared_line_members(spark, sf_dir), "line", "doc_id"))


#: Vectors that are compared with as many others at once.
SIMILARITY_BLOCK = 2_048


def similarity(spark: SparkSession, sf_dir: str, least: float = 0.3) -> Graph:
    """Vectors with a cosine of at least ``least``; label is the vector's label.

    So low a bound lets no index leave pairs out, so all are compared: as products of blocks of vectors, each block packed
    into one row, each pair of blocks met once.  Only the pairs found become rows.  Null vectors have no edges.
    """
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"), "label")
    blocks = max(1, -(-v.count() // SIMILARITY_BLOCK))
    packed = v.where("x is not null").withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")).groupBy("block").agg(F.collect_list("vec_id").alias("ids"), F.collect_list("x").alias("xs"))
    left = packed.select("*", F.explode(F.sequence(F.col("block"), F.lit(blocks - 1))).alias("other"))
    right = packed.select(F.col("block").alias("other"), F.col("ids").alias("ids_b"), F.col("xs").alias("xs_b"))

    def products(batches):
        for b in batches:
            for row in b.itertuples(index=False):
                unit = lambda xs: (m := np.array([np.asarray(x) for x in xs])) / np.linalg.norm(m, axis=1, keepdims=True)
                i, j = np.nonzero(unit(row.xs) @ unit(row.xs_b).T >= least)
                one, two = np.asarray(row.ids)[i], np.asarray(row.ids_b)[j]
                keep = one < two if row.block == row.other else one != two
                yield pd.DataFrame({"src": np.minimum(one, two)[keep], "dst": np.maximum(one, two)[keep]})

    e = left.join(right, "other").mapInPandas(products, "src long, dst long")
    return Graph.from_edges(e, v.select(F.col("vec_id").alias("id"), "label"), vertex_label="label")


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """page_id and distinct link targets."""
    pages = table(spark, sf_dir, "pages")
    links = F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))
    return pages.select("page_id", F.explode(links).alias("target")).distinct()


def order_graphs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One small part-supplier graph per order: graph_id, src (part), dst (supplier, odd numbers), slabel, dlabel."""
    li = table(spark, sf_dir, "lineitem")
    return li.select(F.col("l_orderkey").alias("graph_id"), (2 * F.col("l_partkey")).alias("src"), (2 * F.col("l_suppkey") + 1).alias("dst"), F.lit(1).alias("slabel"), F.lit(3).alias("dlabel")).distinct()


def reply_chain(spark: SparkSession, sf_dir: str) -> Graph:
    """Consecutive turns of a conversation, directed; label 1 for the assistant's, 0 for others."""
    turns = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "conv_id", "turn", (F.col("role") == "assistant").cast("int").alias("label"))
    nxt = turns.select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("id").alias("dst"))
    e = turns.join(nxt, ["conv_id", "turn"]).select(F.col("id").alias("src"), "dst")
    return Graph.from_edges(e, turns.select("id", "label"), directed=True, vertex_label="label")


def entity_id(label: str, key) -> F.Column:
    return F.lit(ENTITY_LABELS.index(label)).cast("long") * F.lit(1 << KEY_BITS) + key.cast("long")


#: Kinds of edges of the entity graph: table, then (label, key) of both ends; a key in quotes is text to be coded.
ENTITY_EDGES = [
    ("lineitem", ("order", "l_orderkey"), ("part", "l_partkey")),
    ("lineitem", ("order", "l_orderkey"), ("supplier", "l_suppkey")),
    ("lineitem", ("part", "l_partkey"), ("supplier", "l_suppkey")),
    ("orders", ("order", "o_orderkey"), ("customer", "o_custkey")),
    ("orders", ("order", "o_orderkey"), ("priority", "'o_orderpriority'")),
    ("orders", ("order", "o_orderkey"), ("status", "'o_orderstatus'")),
    ("customer", ("customer", "c_custkey"), ("nation", "c_nationkey")),
    ("customer", ("customer", "c_custkey"), ("segment", "'c_mktsegment'")),
    ("supplier", ("supplier", "s_suppkey"), ("nation", "s_nationkey")),
    ("nation", ("nation", "n_nationkey"), ("region", "n_regionkey")),
    ("part", ("part", "p_partkey"), ("brand", "'p_brand'")),
    ("part", ("part", "p_partkey"), ("ptype", "'p_type'")),
]


def text_code(column: str) -> F.Column:
    """A number below 2^31 for a name, alike in Spark and in SQL."""
    return F.conv(F.substring(F.md5(column), 1, 7), 16, 10).cast("long")


def entity(spark: SparkSession, sf_dir: str, labels: tuple[str, ...] = ENTITY_LABELS) -> Graph:
    """The labelled graph of all tables; the label of a vertex is part of its id, so edges carry labels without a join."""
    parts = []
    for k, (name, *ends) in enumerate(ENTITY_EDGES):
        if any(label not in labels for label, _ in ends):
            continue
        t = table(spark, sf_dir, name)
        (la, a), (lb, b) = ((label, text_code(key.strip("'")) if key[0] == "'" else F.col(key)) for label, key in ends)
        e = t.select(entity_id(la, a).alias("x"), entity_id(lb, b).alias("y")).distinct()
        parts.append(e.select(F.least("x", "y").alias("src"), F.greatest("x", "y").alias("dst"), F.lit(k).alias("elabel")))
    edges = parts[0]
    for e in parts[1:]:
        edges = edges.unionByName(e)
    label = lambda c: F.shiftright(c, KEY_BITS).cast("int")
    edges = edges.select("src", "dst", label("src").alias("slabel"), label("dst").alias("dlabel"), "elabel")
    ids = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return Graph(edges, ids.select("id", label("id").alias("label")), labelled=True)


# --- the same in SQL --------------------------------------------------------------------------------------------------

_LINES = "SELECT DISTINCT l_orderkey g, l_partkey m FROM lineitem WHERE l_returnflag = 'R'"
_PAIRS = "SELECT DISTINCT a.m AS src, b.m AS dst FROM ({rows}) a JOIN ({rows}) b ON a.g = b.g AND a.m < b.m"


def _entity_sql() -> str:
    code = {label: k for k, label in enumerate(ENTITY_LABELS)}
    key = lambda x: f"CAST(('0x' || substr(md5({x.strip(chr(39))}), 1, 7)) AS BIGINT)" if x[0] == "'" else f"CAST({x} AS BIGINT)"
    parts = [f"SELECT DISTINCT {code[la]} * {1 << KEY_BITS} + {key(a)} AS x, {code[lb]} * {1 << KEY_BITS} + {key(b)} AS y FROM {name}" for name, (la, a), (lb, b) in ENTITY_EDGES]
    return "SELECT least(x, y) AS src, greatest(x, y) AS dst FROM (" + " UNION ALL ".join(parts) + ")"


#: Name to SQL of (src, dst) with src < dst.
GRAPH_SQL = {
    "copurchase": _PAIRS.format(rows=_LINES),
    "copurchase_open": _PAIRS.format(rows=_LINES + " AND l_linestatus = 'F'"),
    "coactivity": _PAIRS.format(rows="SELECT DISTINCT epoch_us(ts) // 1800000000 AS g, user_id AS m FROM events WHERE event_type = 'error'"),
    "shared_line": "WITH ln AS (SELECT DISTINCT doc_id, trim(line, ' ') AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line, ' ')) >= 20), ok AS (SELECT line FROM ln GROUP BY line HAVING count(*) BETWEEN 2 AND 50), r AS (SELECT line AS g, doc_id AS m FROM ln WHERE line IN (SELECT line FROM ok)) "
    + _PAIRS.format(rows="SELECT * FROM r"),
    "entity": _entity_sql(),
}


#: Lines that any number of documents share.
SHARED_LINE_ALL_SQL = GRAPH_SQL["shared_line"].replace("BETWEEN 2 AND 50", "> 1")


def ranked_sql(graph: str) -> str:
    """CTEs: ``ge`` edges with packed ids (src < dst), ``gb`` both directions; labels from the ids of the entity graph."""
    labels = (f", CAST((src & {(1 << ID_BITS) - 1}) >> {KEY_BITS} AS INTEGER) AS sl, CAST((dst & {(1 << ID_BITS) - 1}) >> {KEY_BITS} AS INTEGER) AS dl") if graph == "entity" else ", 0 AS sl, 0 AS dl"
    return (
        f"WITH raw AS MATERIALIZED ({GRAPH_SQL[graph]}), "
        "deg AS (SELECT id, count(*) AS d FROM (SELECT src AS id FROM raw UNION ALL SELECT dst FROM raw) GROUP BY id), "
        f"ids AS MATERIALIZED (SELECT id, d * {1 << ID_BITS} + id AS rank FROM deg), "
        "moved AS (SELECT a.rank AS x, b.rank AS y FROM raw JOIN ids a ON raw.src = a.id JOIN ids b ON raw.dst = b.id), "
        "plain AS (SELECT least(x, y) AS src, greatest(x, y) AS dst FROM moved), "
        f"ge AS MATERIALIZED (SELECT src, dst{labels} FROM plain), "
        "gb AS MATERIALIZED (SELECT src, dst, sl, dl FROM ge UNION ALL SELECT dst, src, dl, sl FROM ge)"
    )
