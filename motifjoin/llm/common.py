"""Helpers shared by the corpus operators."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: the word of all contracts, a run of anything but ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
#: The characters that separate such words.
BLANKS = " \t\n\x0b\x0c\r"
#: Rows of an Arrow batch that become Python objects at once.
PART_ROWS = 1_024


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share.  Only a session whose tasks run within the driver may name none: it gets a private one."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        named = f"file://{tempfile.mkdtemp(prefix='motifjoin-')}"
        spark.conf.set("spark.checkpoint.dir", named)
    return named


def write_table(df: DataFrame, label: str) -> str:
    """Write ``df`` as Parquet below the shared folder and return the path."""
    path = f"{shared_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return path


def settle(df: DataFrame, label: str) -> DataFrame:
    """Cut the lineage of ``df``: later reads find the rows in the shared folder even if executors are lost."""
    return df.sparkSession.read.schema(df.schema).parquet(write_table(df, label))


class Workspace:
    """Tables an operator writes on its way; ``release`` deletes them once nothing reads them any more."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, []

    def settle(self, df: DataFrame, label: str, let_go: bool = False) -> DataFrame:
        """``let_go`` asks the driver's collector to look for plans that nobody uses any more: only then Spark deletes the
        shuffle files of the jobs done so far, which would lie about beside those to come."""
        path = write_table(df, label)
        self.paths.append(path)
        if let_go:
            gc.collect()
            self.spark._jvm.System.gc()
        return self.spark.read.schema(df.schema).parquet(path)

    def release(self) -> None:
        while self.paths:
            drop_table(self.spark, self.paths.pop())


def drop_table(spark: SparkSession, path: str) -> None:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


_resident: tuple[object, object] = (None, None)


def resident(key, build):
    """What ``build`` made for ``key``, kept by the Python worker between tasks.

    Workers outlive stages, so only the state of the operator at work is kept: another key frees it first.
    """
    global _resident
    if _resident[0] != key:
        _resident = (None, None)
        _resident = (key, build())
    return _resident[1]


def text_key(name: str = "text"):
    """A hash of the text: rows with equal id and equal key are one document, rows with equal id and different keys are two."""
    return F.xxhash64(F.col(name).cast("string"))


def text_or_empty(name: str = "text"):
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def is_word_char(ch: str) -> bool:
    return ch not in BLANKS


def split_words(text: str) -> list[str]:
    """Words of a text, cut at ASCII white space only."""
    for ch in "\t\n\x0b\x0c\r":
        if ch in text:
            text = text.replace(ch, " ")
    return [w for w in text.split(" ") if w]
