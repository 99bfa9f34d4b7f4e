"""The experiments: queries against the predecessor, over graphs, over sizes and over workers.

Loading is not matching: graphs are opened (prepared, stored, with statistics) before the clock starts, and all systems read
the same store.  Every figure is the mean of some runs; ``slowest_task_s`` stands for the slowest worker's time.
"""

from __future__ import annotations

import base64
import json
import os
import pickle
import subprocess
import sys

from pyspark.sql import DataFrame, SparkSession

from motifjoin.functions.measures import MEASURES, run_timed, scalability
from motifjoin.graph import Graph
from motifjoin.operators import baselines
from motifjoin.operators.engine import Source, match
from motifjoin.workloads import LABELLED, Opened, open_graph, pattern

#: What is compared: the engine, the predecessor's rounds through files, and the same with three copies of each round.
SYSTEMS = {
    "engine": lambda o, p: match(o.graph, p, stats=o.stats, source=o.source),
    "rounds": lambda o, p: baselines.disk_rounds(o.graph, p, o.source, o.stats),
    "rounds_3_copies": lambda o, p: baselines.disk_rounds(o.graph, p, o.source, o.stats, copies=3),
}


def timed(spark: SparkSession, sf_dir: str, graph: str, names: list[str], systems: list[str], repeats: int = 3) -> DataFrame:
    """Measures of each query under each system on one graph."""
    o, out = open_graph(spark, sf_dir, graph), spark.createDataFrame([], MEASURES)
    for name in names:
        for system in systems:
            out = out.unionByName(run_timed(spark, lambda: SYSTEMS[system](o, pattern(name)), system, name, graph, repeats))
    return out


def vary_query(spark: SparkSession, sf_dir: str, repeats: int = 3) -> DataFrame:
    """Experiment 1: all unlabelled queries on one graph, against the predecessor."""
    return timed(spark, sf_dir, "copurchase", ["uq1", "uq2", "uq3", "uq4", "uq5"], list(SYSTEMS), repeats)


def vary_graph(spark: SparkSession, sf_dir: str, repeats: int = 3) -> DataFrame:
    """Experiment 2: two queries on three graphs, against the predecessor."""
    out = spark.createDataFrame([], MEASURES)
    for graph in ("copurchase", "coactivity_fine", "shared_line"):
        out = out.unionByName(timed(spark, sf_dir, graph, ["uq2", "uq5"], ["engine", "rounds"], repeats))
    return out


def vary_size(spark: SparkSession, sf_dirs: list[str], repeats: int = 3) -> DataFrame:
    """Experiment 4: all labelled queries on the labelled graph of each folder; the graph's name tells the folder."""
    out = spark.createDataFrame([], MEASURES)
    for d in sf_dirs:
        t = timed(spark, d, "entity", list(LABELLED), ["engine"], repeats)
        out = out.unionByName(t.replace("entity", f"entity {os.path.basename(d)}", "graph"))
    return out


def stored(spark: SparkSession, sf_dir: str, graph: str) -> str:
    """Where an opened graph's tables lie, with its statistics, as text for another session."""
    o = open_graph(spark, sf_dir, graph)
    folder = lambda df: os.path.dirname(df.inputFiles()[0])
    where = (folder(o.graph.edges), folder(o.graph.vertices), folder(o.source.forward_maps()), o.graph.labelled, o.graph.packed, o.stats)
    return base64.b64encode(pickle.dumps(where)).decode()


def vary_workers(where: str, names: list[str], workers: list[int], repeats: int = 3) -> dict[str, dict[int, float]]:
    """Experiments 3 and 5: mean wall seconds by query and number of workers, each number in a session of its own that reads
    the same stored graph."""
    out: dict[str, dict[int, float]] = {name: {} for name in names}
    for n in workers:
        code = f"from motifjoin import experiments as e; e._one_size({where!r}, {names!r}, {n}, {repeats})"
        said = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, check=True, env=os.environ).stdout
        for name, s in json.loads(said.strip().splitlines()[-1]).items():
            out[name][n] = s
    return out


def _one_size(where: str, names: list[str], workers: int, repeats: int) -> None:
    spark = SparkSession.builder.master(f"local[{workers}]").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "16").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    edges, vertices, fwd, labelled, packed, stats = pickle.loads(base64.b64decode(where))
    g = Graph(spark.read.parquet(edges), spark.read.parquet(vertices), labelled=labelled, packed=packed)
    o = Opened(g, Source(g, _kept={"fwd": spark.read.parquet(fwd)}), stats)
    found = {}
    for name in names:
        run = lambda: run_timed(spark, lambda: SYSTEMS["engine"](o, pattern(name)), "engine", name, "", repeats)
        run()  # compiles the code
        found[name] = run().where("metric = 'wall_s'").first()["value"]
    print(json.dumps(found))


def efficiency(spark: SparkSession, seconds: dict[int, float]) -> DataFrame:
    """(workers, seconds, efficiency) of one query, against the fewest workers."""
    return scalability(spark.createDataFrame(sorted((n, float(s)) for n, s in seconds.items()), "workers int, seconds double"))
