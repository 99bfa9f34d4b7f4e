"""Reading and writing edges, local-graph stores and matches."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGE_SCHEMA = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("elabel", T.IntegerType())])


def shared_path(spark: SparkSession, label: str) -> str:
    """A new path in the folder that driver and executors share.  Only a session whose tasks run within the driver may name
    none: it gets a private one."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = f"file://{tempfile.mkdtemp(prefix='motifjoin-')}"
        spark.conf.set("spark.checkpoint.dir", folder)
    return f"{folder}/{label}-{uuid.uuid4().hex}"


def settle(df: DataFrame, label: str = "table") -> DataFrame:
    path = shared_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def let_go(spark: SparkSession, *paths: str) -> None:
    """Deletes tables at paths of ``shared_path``, and the shuffle files of DataFrames that nothing refers to any more."""
    for path in paths:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    gc.collect()
    spark._jvm.System.gc()


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = "\t", comment: str = "#", labelled: bool = False) -> DataFrame:
    """Edge lists: Parquet, JSON lines, or text with a separator and comment lines."""
    schema = EDGE_SCHEMA if labelled else T.StructType(EDGE_SCHEMA.fields[:2])
    if fmt == "parquet":
        return spark.read.parquet(path).select(*schema.names)
    if fmt == "json":
        return spark.read.schema(schema).json(path)
    if fmt == "csv":
        return spark.read.schema(schema).csv(path, sep=sep, comment=comment)
    raise ValueError(f"unknown format {fmt!r}")


def write_matches(df: DataFrame, path: str, fmt: str = "parquet", buckets: int = 16, mode: str = "errorifexists") -> None:
    """Matches by hash of their first vertex (Parquet), or as CSV or JSON lines."""
    if fmt == "parquet":
        dealt = df.withColumn("bucket", F.pmod(F.xxhash64("v0"), F.lit(buckets)))
        dealt.repartition(buckets, "bucket").write.mode(mode).partitionBy("bucket").parquet(path)
    elif fmt in ("csv", "json"):
        getattr(df.write.mode(mode), fmt)(path)
    else:
        raise ValueError(f"unknown format {fmt!r}")


def write_store(store: DataFrame, name: str, buckets: int = 64) -> None:
    """Local graphs as a table bucketed by vertex, so that joins on the vertex need no shuffle."""
    store.write.mode("overwrite").bucketBy(buckets, "v").sortBy("v").format("parquet").saveAsTable(name)


def read_store(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)
