"""Connected components of a table of links, by stars that grow and shrink in turn."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, drop_table, write_table


def _print(df: DataFrame) -> tuple:
    r = df.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)")).alias("h")).first()
    return r["n"], r["h"]


def components(links: DataFrame, a: str, b: str, most_rounds: int = 60, ws: Workspace | None = None) -> DataFrame:
    """(node, root): every node of a link with the smallest node it can reach.

    Each round hangs a node's larger neighbours, then its smaller ones, onto its smallest; both are a grouped minimum
    with partial sums and a join that adaptive execution may split.  Rounds are written to the shared folder, and their
    number grows with the logarithm of the longest chain.  The last round's table goes with ``ws``.
    """
    spark = links.sparkSession
    # Every link as (larger, smaller).
    path = write_table(links.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(), "links")
    edges = spark.read.parquet(path)
    seen = _print(edges)
    for _ in range(most_rounds):
        if not seen[0]:
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        grown = both.join(least, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))
        lowest = grown.groupBy("u").agg(F.min("v").alias("m"))
        shrunk = grown.join(lowest, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where(F.col("u") != F.col("v"))
        flat = lowest.select("u", F.col("m").alias("v")).unionByName(shrunk).distinct()
        new_path = write_table(flat, "links")
        edges = spark.read.parquet(new_path)
        drop_table(spark, path)
        path, before = new_path, seen
        seen = _print(edges)
        if seen == before:
            break
    else:
        raise RuntimeError("components did not settle")
    if ws is not None:
        ws.paths.append(path)
    members = edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return members.unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
