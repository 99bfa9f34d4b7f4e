"""Sharding by vector bin packing: bytes, tokens and rows balanced jointly.

Rows with equal texts form a group.  Groups are dealt by hash into parcels, whose sizes are vectors (bytes, tokens, rows);
a group too large for its share of a shard becomes a parcel of its own, or several if one shard cannot hold it.  The
driver places parcels, largest first, each into the shard where the dot product of its size with what the shard still
lacks is highest, passing over shards it would overfill while another has room.  There is a bounded number of parcels,
whatever the number of rows.

Null texts count as empty and group with them; a row's size is its bytes plus 16.  The law held is ``bytes``.  Repeated rows are
rows like any other.  Texts of any length are taken whole.  Other columns are not looked at, so that their names may clash
with any of ours.  Empty tables give empty results.  Slots number the rows of a shard from 0 without gaps, by parcel
and then by hash, id and text length; rows alike in all of these are interchangeable.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import WORD, settle, text_or_empty

ROW_BYTES = 16
#: Parcels per shard, and pieces a shard's worth of one group is cut into.
PARCELS, PIECES = 128, 16


def place(sizes: np.ndarray, shards: int) -> np.ndarray:
    """The shard of each parcel; ``sizes`` has a row of bytes, tokens and rows for each."""
    total = np.maximum(sizes.sum(axis=0), 1)
    share = sizes / total * shards  # parts of a shard
    left = np.ones((shards, sizes.shape[1]))
    out = np.zeros(len(sizes), dtype=np.int64)
    for k in np.lexsort((np.arange(len(sizes)), -share.sum(axis=1), -share[:, 0])):
        room = left[:, 0] >= share[k, 0]
        # Without room anywhere the shard with most bytes left takes the parcel: the law is theirs.
        s = int(np.argmax(np.where(room, left @ share[k], -np.inf))) if room.any() else int(np.argmax(left[:, 0]))
        out[k] = s
        left[s] -= share[k]
    return out


def shard(docs: DataFrame, shards: int = 40, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, size, text_crc32, n_words, law, shard, slot and grown_shard of every row."""
    spark = docs.sparkSession
    text = text_or_empty(text_col)
    slim = settle(
        docs.select(
            F.col(id_col).cast("long").alias(id_col),
            (F.octet_length(text) + ROW_BYTES).cast("long").alias("size"),
            F.crc32(text).alias("text_crc32"),
            F.regexp_count(text, F.lit(WORD)).cast("long").alias("n_words"),
            F.xxhash64(text).alias("h"),
        ),
        "shard-rows",
    )
    sums = [F.sum("size").alias("bytes"), F.sum("n_words").alias("tokens"), F.count(F.lit(1)).alias("rows")]
    bins = shards * PARCELS
    total = slim.agg(*sums).first()
    if not total["rows"]:
        return slim.select(id_col, "size", "text_crc32", "n_words", F.lit("bytes").alias("law"), F.lit(0).alias("shard"), F.lit(0).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
    # Groups over a parcel's share by themselves: there can be at most as many as parcels.
    share = [max(1, (total[c] or 0) // (shards * PIECES)) for c in ("bytes", "tokens", "rows")]
    full = max(1, total["bytes"] // shards)
    large = slim.groupBy("h", "text_crc32").agg(*sums).where((F.col("bytes") > share[0]) | (F.col("tokens") > share[1]) | (F.col("rows") > share[2])).collect()
    pieces = {(r["h"], r["text_crc32"]): 1 if r["bytes"] <= full else min(int(r["rows"]), -(-int(r["bytes"]) // max(1, full // PIECES))) for r in large}
    starts, at = [], bins
    for (h, crc), n in sorted(pieces.items()):
        starts.append((h, crc, at, n))
        at += n
    heavy = spark.createDataFrame(starts, "h long, text_crc32 long, first int, pieces int")
    # Both broadcast tables are bounded by the numbers of shards, parcels and pieces.
    dealt = slim.join(F.broadcast(heavy), ["h", "text_crc32"], "left").withColumn("parcel", F.coalesce(F.col("first") + F.pmod(F.xxhash64(id_col, F.lit(1)), F.col("pieces")).cast("int"), F.pmod(F.xxhash64("h", "text_crc32"), F.lit(bins)).cast("int"))).drop("first", "pieces")
    parcels = sorted((r["parcel"], r["bytes"], r["tokens"], r["rows"]) for r in dealt.groupBy("parcel").agg(*sums).collect())
    sizes = np.array([p[1:] for p in parcels], dtype=np.float64)
    where = place(sizes, shards)
    base, rows = [0] * shards, []
    for (parcel, _, _, n), s in zip(parcels, where.tolist(), strict=True):
        rows.append((parcel, s, base[s]))
        base[s] += n
    plan = spark.createDataFrame(rows, T.StructType([T.StructField("parcel", T.IntegerType()), T.StructField("shard", T.IntegerType()), T.StructField("base", T.LongType())]))
    placed = dealt.join(F.broadcast(plan), "parcel")
    order = Window.partitionBy("parcel").orderBy("h", id_col, "size")
    return placed.select(id_col, "size", "text_crc32", "n_words", F.lit("bytes").alias("law"), "shard", (F.col("base") + F.row_number().over(order) - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
