"""A quality classifier whose verdict on a text also weighs the site it comes from.

A logistic model on hashed words and a few shape features gives each text its own evidence.  Sites are a two-level
hierarchy, host and path: grouped sums of the evidence give each host a posterior shrunk to the global mean, and each path
one shrunk to its host; how strongly follows from the spread between hosts and between paths (moments of a beta law), so sparse
sites say little.  The verdict adds evidence and site in log odds.

The model is fitted on at most ``MOST_LABELLED`` labelled rows, chosen by hash of the id; all else covers all rows.  Null
texts count as empty; null hosts and paths are sites of their own.  Without labels of both kinds the evidence is one half
everywhere.  Repeated rows count repeatedly and get equal results; empty tables give empty results.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import resident, settle, text_or_empty

#: Labelled rows the model is fitted on at most; hashed word features; share of the odds a verdict needs.
MOST_LABELLED, BUCKETS, THRESHOLD = 8_000, 4_096, 0.5
EPOCHS, RATE, DECAY = 60, 0.05, 1e-4
MEMO_LIMIT = 400_000

FOLDS = 5
N_SHAPE = 10


def shape(text: str, words: list[str]) -> list[float]:
    n, size = max(1, len(words)), max(1, len(text))
    lines = [x for x in text.split("\n") if x.strip()]
    letters = sum(map(len, words)) / n
    symbols = sum(map(text.count, "#*$%&|<>"))
    return [
        np.log1p(len(words)) / 8,
        letters / 10,
        min(1.0, 5 * symbols / n),
        len(set(words)) / n,
        1 - len(set(lines)) / max(1, len(lines)),
        min(1.0, 10 * sum(map(text.count, "0123456789")) / size),
        min(1.0, 10 * sum(map(text.count, ".!?")) / n),
        min(1.0, 5 * text.count("\n") / n),
        max(Counter(words).values(), default=0) / n,
        1.0,
    ]


def features(text: str) -> tuple[np.ndarray, list[float]]:
    """Distinct word buckets and shape features."""
    words = text.split()
    memo: dict[str, int] = resident("buckets", dict)
    if len(memo) >= MEMO_LIMIT:
        memo.clear()
    distinct = set(words)
    for w in [w for w in distinct if w not in memo]:
        memo[w] = xxhash.xxh32_intdigest(w.encode("utf-8", "replace")) % BUCKETS
    return np.unique(np.fromiter(map(memo.__getitem__, distinct), dtype=np.int32, count=len(distinct))), shape(text, words)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", most: int = MOST_LABELLED) -> list[np.ndarray | None]:
    """Weights of a logistic model for each fold, fitted on the others: word buckets, then shape; None without labels of both kinds."""

    def run(batches):
        for b in batches:
            f = [features(t) for t in b["text"]]
            yield pd.DataFrame({"id": b["id"].array, "fold": b["fold"].array, "y": b["y"].array, "words": [w.tolist() for w, _ in f], "shape": [s for _, s in f]})

    known = labels.select(F.col(id_col).cast("long").alias("id"), F.col(label_col).cast("double").alias("y")).where("id is not null and y is not null")
    known = known.groupBy("id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("id"), "id").limit(most)
    rows = docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text")).join(F.broadcast(known), "id")
    # Of texts with the same id the smallest counts, and rows are taken in the order of ids, so that all runs agree.
    rows = rows.groupBy("id").agg(F.min("text").alias("text"), F.first("y").alias("y"))
    got = rows.select("id", "y", "text", fold_of("id").alias("fold")).mapInPandas(run, "id long, fold int, y double, words array<int>, shape array<double>").toPandas().sort_values("id")
    return [_weights(got[got["fold"] != k]) for k in range(FOLDS)]


def _weights(got: pd.DataFrame) -> np.ndarray | None:
    if got["y"].nunique() < 2:
        return None
    y, dense = got["y"].to_numpy() > 0, np.array(got["shape"].tolist())
    cols = np.concatenate([np.asarray(w, dtype=np.int64) for w in got["words"]])
    sizes = got["words"].map(len).to_numpy()
    rows_of = np.repeat(np.arange(len(got)), sizes)
    value = 1 / np.sqrt(np.maximum(sizes, 1))[rows_of]
    w, m, v = (np.zeros(BUCKETS + N_SHAPE) for _ in range(3))
    for step in range(1, EPOCHS + 1):
        z = np.bincount(rows_of, weights=w[cols] * value, minlength=len(got)) + dense @ w[BUCKETS:]
        err = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / len(y)
        g = np.concatenate([np.bincount(cols, weights=err[rows_of] * value, minlength=BUCKETS), dense.T @ err]) + DECAY * w
        m, v = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g
        w -= RATE * 5 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-9)
    return w


def fold_of(id_col: str) -> Column:
    """The fold of a row; its evidence comes from the model of the other folds, which has not seen its label."""
    return F.coalesce(F.pmod(F.xxhash64(id_col, F.lit(17)), F.lit(FOLDS)), F.lit(0)).cast("int")


def evidence(docs: DataFrame, models: list[np.ndarray | None], host: Column, path: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, host, path and p_text, the probability from the text alone, by the model that has not seen the row's fold."""

    def run(batches):
        for b in batches:
            p = []
            for t, fold in zip(b["text"], b["fold"], strict=True):
                weights = models[fold]
                if weights is None:
                    p.append(0.5)
                    continue
                f, s = features(t)
                z = weights[f].sum() / np.sqrt(max(len(f), 1)) + float(np.dot(s, weights[BUCKETS:]))
                p.append(float(1 / (1 + np.exp(-np.clip(z, -30, 30)))))
            yield b[["id", "host", "path"]].assign(p_text=p)

    narrow = docs.select(F.col(id_col).cast("long").alias("id"), host.cast("string").alias("host"), path.cast("string").alias("path"), fold_of(id_col).alias("fold"), text_or_empty(text_col).alias("text"))
    return narrow.mapInPandas(run, "id long, host string, path string, p_text double")


def strength(groups: DataFrame, mean: str) -> Column:
    """Prior weight in rows from the spread of group means around ``mean``: m(1-m)/var - 1, within 1 and 10,000."""
    spread = F.sum(F.col("n") * F.pow(F.col("s") / F.col("n") - F.col(mean), 2)) / F.sum("n")
    return F.greatest(F.lit(1.0), F.least(F.lit(1e4), F.coalesce(F.try_divide(F.first(F.col(mean)) * (1 - F.first(F.col(mean))), spread), F.lit(1e4)) - 1))


def posteriors(scores: DataFrame) -> DataFrame:
    """One row per host and path: p_host, p_site (the path's posterior) and the global mean; also the sums and prior weights
    from which a row can be left out again: h_s, h_n, k_host, s, n, k_path."""
    paths = settle(scores.groupBy("host", "path").agg(F.sum("p_text").alias("s"), F.count(F.lit(1)).alias("n")), "site-sums")
    hosts = paths.groupBy("host").agg(F.sum("s").alias("s"), F.sum("n").alias("n"))
    top = hosts.agg((F.sum("s") / F.sum("n")).alias("mean"))
    # One row each, so they go to every task.
    hosts = hosts.join(F.broadcast(top))
    k_host = hosts.agg(strength(hosts, "mean").alias("k_host"))
    hosts = hosts.join(F.broadcast(k_host)).select(F.col("host").alias("h_host"), "mean", "k_host", F.col("s").alias("h_s"), F.col("n").alias("h_n"), ((F.col("s") + F.col("k_host") * F.col("mean")) / (F.col("n") + F.col("k_host"))).alias("p_host"))
    joined = paths.join(hosts, F.col("host").eqNullSafe(F.col("h_host"))).drop("h_host")
    k_path = joined.agg((F.greatest(F.lit(1.0), F.least(F.lit(1e4), F.coalesce(F.try_divide(F.sum(F.col("n") * F.col("p_host") * (1 - F.col("p_host"))), F.sum(F.col("n") * F.pow(F.col("s") / F.col("n") - F.col("p_host"), 2))), F.lit(1e4)) - 1))).alias("k_path"))
    return joined.join(F.broadcast(k_path)).withColumn("p_site", (F.col("s") + F.col("k_path") * F.col("p_host")) / (F.col("n") + F.col("k_path")))


def _log_odds(c: Column) -> Column:
    p = F.greatest(F.lit(1e-9), F.least(F.lit(1 - 1e-9), c))
    return F.log(p / (1 - p))


def classify(docs: DataFrame, labels: DataFrame, host: Column, path: Column, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """id, p_text, p_host, p_site, p_quality and kept of every row; a row's own evidence does not count in its site's."""
    scores = settle(evidence(docs, fit(docs, labels, id_col, text_col), host, path, id_col, text_col), "evidence")
    sites = posteriors(scores).withColumnsRenamed({"host": "s_host", "path": "s_path"})
    joined = scores.join(sites, F.col("host").eqNullSafe(F.col("s_host")) & F.col("path").eqNullSafe(F.col("s_path")), "left")
    own = F.col("p_text")
    joined = joined.withColumn("p_host", (F.col("h_s") - own + F.col("k_host") * F.col("mean")) / (F.col("h_n") - 1 + F.col("k_host")))
    joined = joined.withColumn("p_site", (F.col("s") - own + F.col("k_path") * F.col("p_host")) / (F.col("n") - 1 + F.col("k_path")))
    odds = _log_odds(F.col("p_text")) + _log_odds(F.col("p_site")) - _log_odds(F.col("mean"))
    p = F.round(1 / (1 + F.exp(-odds)), 6)
    return joined.select(F.col("id").alias(id_col), F.round("p_text", 6).alias("p_text"), F.round("p_host", 6).alias("p_host"), F.round("p_site", 6).alias("p_site"), p.alias("p_quality"), (p >= threshold).alias("kept"))


def site_of(url: Column) -> tuple[Column, Column]:
    """Host and first path segment of a URL."""
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]+)", 1)), F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+(/[^/?#]*)", 1)
