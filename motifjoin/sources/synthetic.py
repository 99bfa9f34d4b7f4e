"""Graphs with known answers, and skewed ones, made by ``spark.range``."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from motifjoin.graph import Graph


def edge_frame(spark: SparkSession, edges) -> DataFrame:
    return spark.createDataFrame([tuple(e) for e in edges] or [], "src long, dst long")


def named_edges(kind: str, *size: int) -> list[tuple[int, int]]:
    """complete n; cycle n; bipartite a b; star n; grid a b."""
    if kind == "complete":
        return list(combinations(range(size[0]), 2))
    if kind == "cycle":
        return [(i, (i + 1) % size[0]) for i in range(size[0])]
    if kind == "bipartite":
        return [(i, size[0] + j) for i in range(size[0]) for j in range(size[1])]
    if kind == "star":
        return [(0, i + 1) for i in range(size[0])]
    if kind == "grid":
        a, b = size
        return [(i * b + j, i * b + j + 1) for i in range(a) for j in range(b - 1)] + [(i * b + j, i * b + j + b) for i in range(a - 1) for j in range(b)]
    raise ValueError(f"unknown kind {kind!r}")


def synthetic(spark: SparkSession, kind: str, *size: int, seed: int = 42, exponent: float = 2.2) -> Graph:
    """A named graph, or ``powerlaw`` with n vertices and m drawn edges."""
    if kind != "powerlaw":
        return Graph.from_edges(edge_frame(spark, named_edges(kind, *size)))
    n, m = size
    # Inverse of the cumulative weight i^(-1/(exponent-1)) of vertex i.
    power = 1 / (1 - 1 / (exponent - 1))
    end = lambda s: F.least(F.lit(n - 1), F.floor(F.pow(F.rand(s), F.lit(power)) * n)).cast("long")
    return Graph.from_edges(spark.range(m).select(end(seed).alias("src"), end(seed + 1).alias("dst")))
