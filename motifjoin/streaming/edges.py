"""Edges from event streams, patterns within windows, and matches kept up to date as edges arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifjoin.operators.engine import _join_on, checks
from motifjoin.plans.pattern import Pattern


def event_stream(spark: SparkSession, path: str, schema=None, files_per_batch: int = 1) -> DataFrame:
    """Events as a file stream, with ``ts`` as a timestamp that watermarks accept."""
    schema = schema or spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def window_activity(events: DataFrame, length: str = "30 minutes", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Events per window and type; later than the watermark is dropped."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Events per user and session."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def coactivity_edges(events: DataFrame, length: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """src < dst for users with an error in the same window: a stream joined with itself on the window, with watermarks
    on both sides, and each edge once per window."""
    e = events.where("event_type = 'error'").withWatermark("ts", late)
    side = lambda name: e.select(F.window("ts", length).alias("w"), F.col("user_id").alias(name)).dropDuplicates(["w", name])
    return side("src").join(side("dst"), "w").where("src < dst").select(F.col("w.start").alias("start"), "src", "dst")


def arcs_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("v"), F.col("dst").alias("n")).unionByName(edges.select(F.col("dst").alias("v"), F.col("src").alias("n")))


def delta_matches(old: DataFrame, new: DataFrame, p: Pattern) -> DataFrame:
    """Matches with at least one new edge, each once: the first new edge is at place k, so that earlier places take old
    edges only and later ones any."""
    versions = {"old": arcs_of(old), "new": arcs_of(new), "all": arcs_of(old.unionByName(new))}
    total = None
    for k in range(len(p.edges)):
        out, bound, left = None, [], list(range(len(p.edges)))
        left.remove(k)
        turn = [k]  # the new edge first: it is the small side
        ends = set(p.edges[k])
        while left:
            j = next(j for j in left if set(p.edges[j]) & ends)
            left.remove(j)
            turn.append(j)
            ends |= set(p.edges[j])
        for j in turn:
            a, b = p.edges[j]
            kind = "new" if j == k else "old" if j < k else "all"
            one = versions[kind].select(F.col("v").alias(f"v{a}"), F.col("n").alias(f"v{b}"))
            for x, y in p.order:
                if {x, y} == {a, b}:
                    one = one.where(F.col(f"v{x}") < F.col(f"v{y}"))
            out = one if out is None else _join_on(out, one, [v for v in (a, b) if v in bound], checks(p, p.order, "iso", bound, (a, b)))
            bound = sorted({*bound, a, b})
        out = out.select(*(f"v{v}" for v in range(p.n)))
        total = out if total is None else total.unionByName(out)
    return total


def _batches(spark: SparkSession, path: str) -> list[int]:
    """Numbers of the batches that have a folder below ``path``."""
    folder = spark._jvm.org.apache.hadoop.fs.Path(path)
    files = folder.getFileSystem(spark._jsc.hadoopConfiguration())
    names = [x.getPath().getName() for x in files.listStatus(folder)] if files.exists(folder) else []
    return sorted(int(n.removeprefix("batch=")) for n in names if n.startswith("batch="))


def distinct_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    """Events once each: repeats of an id that come within the watermark are dropped, and ids beyond it forgotten."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def incremental_match(edges: DataFrame, p: Pattern, edge_path: str, match_path: str, checkpoint: str):
    """Starts a query that takes a stream of edges (src < dst), and appends the new ones and then their matches.

    Each batch goes to a folder of its own number and is overwritten when a batch is repeated, so results are exact
    after failures; a batch reads only the folders of earlier batches.
    """

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        earlier = [x for x in _batches(spark, edge_path) if x < number]
        past = spark.read.schema("src long, dst long").parquet(*(f"{edge_path}/batch={x}" for x in earlier)) if earlier else spark.createDataFrame([], "src long, dst long")
        # Written first, so that the joins read it back rather than work it out for every place of the pattern.
        batch.select("src", "dst").distinct().join(past, ["src", "dst"], "left_anti").write.mode("overwrite").parquet(f"{edge_path}/batch={number}")
        fresh = spark.read.schema("src long, dst long").parquet(f"{edge_path}/batch={number}")
        delta_matches(past, fresh, p).write.mode("overwrite").parquet(f"{match_path}/batch={number}")

    return edges.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).start()


def running_degree(edges: DataFrame) -> DataFrame:
    """id and degree so far, one row per vertex of each batch: state kept per vertex across batches."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key, frames, state: GroupState):
        seen = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((seen,))
        yield pd.DataFrame({"id": [key[0]], "degree": [seen]})

    ends = edges.select(F.explode(F.array("src", "dst")).alias("id"))
    return ends.groupBy("id").applyInPandasWithState(step, "id long, degree long", "n long", "update", GroupStateTimeout.NoTimeout)
