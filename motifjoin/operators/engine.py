"""Matches of join units, their joins, and whole queries.

A match relation has one column ``v<i>`` for each query vertex it binds.  Units come from the arcs (stars) and from local
graphs (cliques); a plan becomes one DataFrame of nested joins, which Spark runs as one pipelined job.
"""

from __future__ import annotations

import math
import tempfile
import uuid
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import permutations

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from motifjoin.graph import Graph, Stats, collect_stats, decode_ids, forward_triangles, packed_degree
from motifjoin.plans.estimate import Estimator
from motifjoin.plans.pattern import Pattern
from motifjoin.plans.search import Join, Node, Plan, Unit, find_plan
from motifjoin.sources.files import let_go, settle, shared_path

#: Degree from which a star's root is a hub, whose arcs are dealt over so many salts at most when stars are opened.
HUB_DEGREE, HUB_SALTS = 10_000, 32
#: Values (rows times columns) that the parts of a plan should have in one slice.
SLICE_VALUES = 400_000_000
#: Rows that a side of a join may have to be broadcast: the driver and every executor hold it whole.
BROADCAST_ROWS = 750_000
#: Average length up to which the leaves of a lazy star may wait as a list beside another leaf.
LAZY_LIST = 32


@dataclass(frozen=True)
class BatchParams:
    """Rows that a batched join holds of a side at once, and rows of one key it keeps in memory before it spills; also how
    many rows a partition should have."""

    batch_rows: int = 10_000
    spill_threshold: int = 10_000_000


@dataclass
class Source:
    """What units are computed from; arcs and local graphs are shared by all units of a query."""

    graph: Graph
    #: Degree from which roots are hubs; None where no vertex is one.
    hubs: int | None = None
    _kept: dict = field(default_factory=dict)

    def arcs(self) -> DataFrame:
        if "arcs" not in self._kept:
            self._kept["arcs"] = self.graph.arcs()
        return self._kept["arcs"]

    def forward_maps(self) -> DataFrame:
        """v, fwd: larger neighbours, each with the larger neighbours of both."""
        if "fwd" not in self._kept:
            t = forward_triangles(self.graph)
            self._kept["fwd"] = t.groupBy(F.col("src").alias("v")).agg(F.map_from_entries(F.collect_list(F.struct("dst", "thirds"))).alias("fwd"))
        return self._kept["fwd"]

    def labels(self) -> DataFrame:
        return self.graph.vertices.select("id", "label")


def _all(conditions: Iterable[Column]) -> Column | None:
    out = None
    for c in conditions:
        out = c if out is None else out & c
    return out


def checks(p: Pattern, order, semantics: str, left: Iterable[int], right: Iterable[int]) -> list[Column]:
    """Conditions between vertices bound on different sides: order, and injectivity where order does not imply it."""
    left, right = set(left), set(right)
    out, ordered = [], set()
    for a, b in sorted(order):
        for x, y in ((left - right, right - left), (right - left, left - right)):
            if a in x and b in y:
                out.append(F.col(f"v{a}") < F.col(f"v{b}"))
                ordered.add(frozenset((a, b)))
    if semantics == "iso":
        for a in sorted(left - right):
            for b in sorted(right - left):
                # Vertices with different labels differ anyway.
                la, lb = p.labels[a], p.labels[b]
                if frozenset((a, b)) not in ordered and (la is None or lb is None or la == lb):
                    out.append(F.col(f"v{a}") != F.col(f"v{b}"))
    return out


# --- units ------------------------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Slice:
    """The matches whose data vertex at query vertex ``vertex`` falls to slice ``number`` of ``of``."""

    vertex: int
    number: int
    of: int

    def holds(self, column: str) -> Column:
        return F.pmod(F.xxhash64(F.lit(7), F.col(column)), F.lit(self.of)) == self.number


def star_matches(src: Source, p: Pattern, u: Unit, order=frozenset(), semantics: str = "iso", slice_: Slice | None = None) -> DataFrame:
    """Matches of a star: arcs of the root meet on the root, each leaf filtered by label, order, edge label and slice at once.

    All leaves read the same arcs, hashed by root once (the exchange is reused), so that no array of neighbours is copied.
    """
    out, bound = None, [u.root]
    for k, (a, b) in ((k, e) for k, e in enumerate(p.edges) if u.mask >> k & 1):
        leaf = b if a == u.root else a
        arcs = src.arcs()
        want = []
        if p.labels[u.root] is not None:
            want.append(F.col("vlabel") == p.labels[u.root])
        if p.labels[leaf] is not None:
            want.append(F.col("nlabel") == p.labels[leaf])
        if p.elabels[k] is not None:
            want.append(F.col("elabel") == p.elabels[k])
        if p.directed:
            want.append(F.col("out") == (a == u.root))
        for i, j in order:
            if (i, j) == (u.root, leaf):
                want.append(F.col("v") < F.col("n"))
            elif (i, j) == (leaf, u.root):
                want.append(F.col("n") < F.col("v"))
        if slice_ is not None and slice_.vertex in (u.root, leaf):
            want.append(slice_.holds("v" if slice_.vertex == u.root else "n"))
        if (cond := _all(want)) is not None:
            arcs = arcs.where(cond)
        one = arcs.select(F.col("v").alias(f"v{u.root}"), F.col("n").alias(f"v{leaf}"))
        if src.graph.edge_labelled and p.elabels[k] is None:
            one = one.distinct()
        conditions = checks(p, order, semantics, bound, [u.root, leaf])
        if out is None:
            out = one
        elif src.hubs is None:
            out = _join_on(out, one, [u.root], conditions)
        else:
            out = _salted_join(out, one, f"v{u.root}", f"v{bound[-1]}", conditions, src.hubs)
        bound.append(leaf)
    return out.select(*(f"v{v}" for v in u.vertices))


def _salted_join(left: DataFrame, right: DataFrame, root: str, by: str, conditions: list[Column], hub: int) -> DataFrame:
    """Join on the root, where a hub's rows on the left are dealt by a leaf over salts and its arcs on the right go to all of
    them; the root's degree is read off its id.  A hub has as many salts as its degree needs, others have one, so nothing
    of them is copied.  Arcs are many more than their files tell once they are copied, so they are never broadcast."""
    degree = packed_degree(root)
    salts = F.when(degree >= hub, F.least(F.lit(HUB_SALTS).cast("long"), F.ceil(2 * degree / F.lit(max(hub, 1))))).otherwise(1).cast("int")
    left = left.withColumn("salt", F.pmod(F.xxhash64(by), salts).cast("int"))
    right = right.withColumn("salt_r", F.explode(F.sequence(F.lit(0), salts - 1))).withColumnRenamed(root, f"{root}_r").hint("merge")
    return left.join(right, _all([F.col(root) == F.col(f"{root}_r"), F.col("salt") == F.col("salt_r"), *conditions])).drop("salt", "salt_r", f"{root}_r")


def clique_tuples(src: Source, k: int) -> DataFrame:
    """Each k-clique once, c0 < c1 < ..., found in the local graph of its smallest vertex.  No shuffle after the store."""
    rows = src.forward_maps()
    if k == 2:
        return src.graph.edges.select(F.col("src").alias("c0"), F.col("dst").alias("c1"))
    keep_map = ["fwd"] if k > 3 else []
    rows = rows.select(F.col("v").alias("c0"), *keep_map, F.explode("fwd").alias("c1", "cand"))
    for level in range(2, k):
        kept = [f"c{i}" for i in range(level)]
        last = level == k - 1
        more = [] if last else ["fwd", "cand"]
        rows = rows.select(*kept, *more, F.explode("cand").alias(f"c{level}"))
        if not last:
            narrowed = F.array_intersect("cand", F.try_element_at("fwd", F.col(f"c{level}")))
            rows = rows.select(*kept, f"c{level}", *(["fwd"] if level < k - 2 else []), narrowed.alias("cand")).where(F.col("cand").isNotNull())
    return rows


def clique_edge_tuples(g: Graph, k: int) -> DataFrame:
    """The same from joins of forward edges."""
    e = g.edges.select("src", "dst").distinct()
    rows = e.select(F.col("src").alias("c0"), F.col("dst").alias("c1"))
    for level in range(2, k):
        rows = rows.join(e.select(F.col("src").alias("c0"), F.col("dst").alias(f"c{level}")), "c0").where(F.col(f"c{level}") > F.col(f"c{level - 1}"))
        for i in range(1, level):
            rows = rows.join(e.select(F.col("src").alias(f"c{i}"), F.col("dst").alias(f"c{level}")), [f"c{i}", f"c{level}"], "left_semi")
    return rows.select(*(f"c{i}" for i in range(k)))


def assignments(vertices: tuple[int, ...], order) -> list[tuple[int, ...]]:
    """Ways to give the sorted members of a clique to query vertices that the order allows: the place of each vertex."""
    k = len(vertices)
    at = {v: i for i, v in enumerate(vertices)}
    rules = [(at[a], at[b]) for a, b in order if a in at and b in at]
    return [p for p in permutations(range(k)) if all(p[a] < p[b] for a, b in rules)]


def clique_matches(src: Source, p: Pattern, u: Unit, order=frozenset(), how: str = "ego") -> DataFrame:
    k = len(u.vertices)
    rows = clique_tuples(src, k) if how == "ego" else clique_edge_tuples(src.graph, k)
    ways = assignments(u.vertices, order)
    if any(p.labels[v] is not None for v in u.vertices):
        for i in range(k):
            rows = rows.join(src.labels().select(F.col("id").alias(f"c{i}"), F.col("label").alias(f"l{i}")), f"c{i}")
        wanted = [p.labels[v] for v in u.vertices]
        options = [F.when(_all([F.col(f"l{w[i]}") == wanted[i] for i in range(k) if wanted[i] is not None]), F.struct(*(F.col(f"c{w[i]}").alias(f"v{v}") for i, v in enumerate(u.vertices)))) for w in ways]
        each = rows.select(F.explode(F.array(*options)).alias("m")).where(F.col("m").isNotNull())
    elif len(ways) == 1:
        return rows.select(*(F.col(f"c{ways[0][i]}").alias(f"v{v}") for i, v in enumerate(u.vertices)))
    else:
        each = rows.select(F.explode(F.array(*(F.struct(*(F.col(f"c{w[i]}").alias(f"v{v}") for i, v in enumerate(u.vertices))) for w in ways))).alias("m"))
    return each.select(*(f"m.v{v}" for v in u.vertices))


def unit_matches(src: Source, p: Pattern, u: Unit, order=frozenset(), semantics: str = "iso", slice_: Slice | None = None) -> DataFrame:
    """Matches of one unit."""
    if u.kind == "clique" and semantics == "iso":
        rows = clique_matches(src, p, u, order)
        return rows.where(slice_.holds(f"v{slice_.vertex}")) if slice_ is not None and slice_.vertex in u.vertices else rows
    return star_matches(src, p, u, order, semantics, slice_)


# --- joins ------------------------------------------------------------------------------------------------------------


def _join_on(left: DataFrame, right: DataFrame, key: Iterable[int], conditions: list[Column], hint: str | None = None) -> DataFrame:
    names = [f"v{k}" for k in key]
    right = right.withColumnsRenamed({n: f"{n}_r" for n in names})
    if hint:
        right = right.hint(hint)
    cond = _all([*(F.col(n) == F.col(f"{n}_r") for n in names), *conditions])
    return left.join(right, cond, "inner").drop(*(f"{n}_r" for n in names))


def join_matches(left: DataFrame, right: DataFrame, node: Join, p: Pattern, order=frozenset(), semantics: str = "iso", hint: str | None = None) -> DataFrame:
    """Natural join on the shared vertices; order and injectivity between the sides are part of the join's condition."""
    out = _join_on(left, right, node.key, checks(p, order, semantics, node.left.vertices, node.right.vertices), hint)
    return out.select(*(f"v{v}" for v in node.vertices))


class Run:
    """Rows of one key, read back batch by batch; what exceeds ``limit`` rows waits in a scratch file of the task."""

    def __init__(self, batch: int, limit: int):
        self.batch, self.limit, self.held, self.parts, self.file, self.spilled = batch, limit, 0, [], None, 0

    def add(self, rows: np.ndarray) -> None:
        if not len(rows):
            return
        self.parts.append(rows)
        self.held += len(rows)
        if self.held > self.limit:
            self.file = self.file or tempfile.TemporaryFile()  # gone with the task
            for x in self.parts:
                np.save(self.file, x)
                self.spilled += 1
            self.parts, self.held = [], 0

    def __iter__(self) -> Iterator[np.ndarray]:
        if self.file is not None:
            self.file.seek(0)
            for _ in range(self.spilled):
                yield from self._cut(np.load(self.file))
            self.file.seek(0, 2)
        for x in self.parts:
            yield from self._cut(x)

    def _cut(self, x: np.ndarray) -> Iterator[np.ndarray]:
        for at in range(0, len(x), self.batch):
            yield x[at : at + self.batch]


def merge_sorted(chunks: Iterable[np.ndarray], keys: int, params: BatchParams) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of left and right rows with equal keys, about ``batch_rows`` at a time.

    Rows come sorted, in chunks of any size: side (0 left, 1 right) in the first column, then the key, then the rest; of a key
    the left side comes first.  Keys that fit into a batch are paired many at a time; of a larger one the left side becomes
    a ``Run``, and every batch of its right side goes over it.  So one batch of either side is at hand, whatever a key holds.
    """
    size = params.batch_rows

    def spread(rows: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """All pairs of whole keys, in slices of about a batch."""
        if not len(rows):
            return
        edge = np.flatnonzero(np.r_[True, (rows[1:, 1 : keys + 1] != rows[:-1, 1 : keys + 1]).any(axis=1)])
        ends = np.r_[edge[1:], len(rows)]
        lefts = np.add.reduceat(rows[:, 0] == 0, edge)
        rights = ends - edge - lefts
        made = np.cumsum(lefts * rights)
        lo = 0
        while lo < len(edge):
            hi = max(lo + 1, int(np.searchsorted(made, (made[lo - 1] if lo else 0) + size, side="right")))
            start, nl, nr = edge[lo:hi], lefts[lo:hi], rights[lo:hi]
            each = np.repeat(nr, nl)  # partners of every left row
            left = np.repeat(start, nl) + np.arange(nl.sum()) - np.repeat(np.cumsum(nl) - nl, nl)
            first = np.repeat(start + nl, nl)
            right = np.repeat(first, each) + np.arange(each.sum()) - np.repeat(np.cumsum(each) - each, each)
            if len(right):
                yield rows[np.repeat(left, each)], rows[right]
            lo = hi

    def feed(run: Run, own: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """More rows of a run's key: left ones are kept, right ones meet all of them."""
        run.add(own[own[:, 0] == 0])
        right = own[own[:, 0] == 1]
        for left in run if len(right) else ():
            step = max(1, size // len(left))
            for k in range(0, len(right), step):
                part = right[k : k + step]
                yield np.repeat(left, len(part), axis=0), np.tile(part, (len(left), 1))

    buffer, run, key = None, None, None
    for chunk in chunks:
        for at in range(0, len(chunk), size):
            buffer = chunk[at : at + size] if buffer is None or not len(buffer) else np.concatenate([buffer, chunk[at : at + size]])
            if run is not None:
                mine = (buffer[:, 1 : keys + 1] == key).all(axis=1)
                yield from feed(run, buffer[mine])
                buffer = buffer[~mine]
                if not len(buffer):
                    continue
                run = None
            cut = int(np.argmax((buffer[:, 1 : keys + 1] == buffer[-1, 1 : keys + 1]).all(axis=1)))
            yield from spread(buffer[:cut])
            buffer = buffer[cut:]
            if len(buffer) >= size:
                run, key = Run(size, params.spill_threshold), buffer[0, 1 : keys + 1].copy()
                yield from feed(run, buffer)
                buffer = buffer[:0]
    if buffer is not None:
        yield from spread(buffer)


def batched_join(left: DataFrame, right: DataFrame, node: Join, p: Pattern, params: BatchParams, rows: float, order=frozenset(), semantics: str = "iso", passes: int = 1, tally=None) -> DataFrame:
    """A join in bounded memory: both sides dealt by key over so many partitions that each holds about the threshold, sorted
    there by Spark (which spills), and merged batch by batch (``merge_sorted``).  With ``passes`` the key space is cut once
    more: both sides are written once by pass, and each pass reads only its own part.  ``tally``, an accumulator, counts
    the batches handed on."""
    names = [f"v{k}" for k in node.key]
    only_left, only_right = ([f"v{v}" for v in side.vertices if v not in node.key] for side in (node.left, node.right))
    columns = [*names, *only_left, *only_right]
    blank = lambda cs: [F.lit(0).cast("long").alias(c) for c in cs]
    both = left.select(F.lit(0).cast("long").alias("side"), *names, *only_left, *blank(only_right)).unionByName(right.select(F.lit(1).cast("long").alias("side"), *names, *blank(only_left), *only_right))
    parts = max(int(left.sparkSession.conf.get("spark.sql.shuffle.partitions")), min(100_000, math.ceil(max(rows, 1) / params.spill_threshold)))
    apart = _apart(p, order, semantics, node)
    k, at = len(names), {c: i for i, c in enumerate(["side", *columns])}

    def merge(batches):
        def chunks():
            for b in batches:
                yield np.column_stack([b.column(i).to_numpy(zero_copy_only=False) for i in range(b.num_columns)]).astype(np.int64)

        for x, y in merge_sorted(chunks(), k, params):
            out = np.concatenate([x[:, 1 : 1 + k + len(only_left)], y[:, 1 + k + len(only_left) :]], axis=1)
            keep = np.ones(len(out), dtype=bool)
            for a, sign, b in apart:
                u, v = out[:, at[a] - 1], out[:, at[b] - 1]
                keep &= u < v if sign == "<" else u != v
            if tally is not None:
                tally.add(1)
            out = out[keep]
            if len(out):
                yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(out[:, i])) for i in range(out.shape[1])], columns)

    def joined(rows_: DataFrame) -> DataFrame:
        return rows_.repartition(parts, *names).sortWithinPartitions(*names, "side").mapInArrow(merge, ", ".join(f"{c} long" for c in columns)).select(*(f"v{v}" for v in node.vertices))

    if passes <= 1:
        return joined(both)
    spark, path, out = left.sparkSession, shared_path(left.sparkSession, "pass-input"), shared_path(left.sparkSession, "passes")
    both.withColumn("pass", F.pmod(F.xxhash64(*names), F.lit(passes))).write.partitionBy("pass").parquet(path)
    stored = spark.read.parquet(path)
    for k_pass in range(passes):
        joined(stored.where(F.col("pass") == k_pass).drop("pass")).write.mode("append").parquet(out)
    return spark.read.parquet(out)


def _apart(p: Pattern, order, semantics: str, node: Join) -> list[tuple[str, str, str]]:
    """The conditions of ``checks`` as (column, < or !=, column)."""
    left, right = set(node.left.vertices), set(node.right.vertices)
    pairs = [(a, b) for a in sorted(left - right) for b in sorted(right - left)]
    out = [(f"v{a}", "<", f"v{b}") for a, b in sorted(order) if (a, b) in pairs or (b, a) in pairs]
    if semantics == "iso":
        out += [(f"v{a}", "!=", f"v{b}") for a, b in pairs if (a, b) not in order and (b, a) not in order]
    return out


def settle_round(df: DataFrame, policy: str, copies: int = 1, kept: list | None = None) -> DataFrame:
    """memory: nothing; cache: kept by executors; checkpoint and disk: written to the shared folder and read again; ``copies``
    writes as many times as a replicating file system would, and without compression.  ``kept`` gets what there is to let
    go of: paths and cached DataFrames."""
    kept = [] if kept is None else kept
    if policy == "memory":
        return df
    if policy == "cache":
        kept.append(df.persist(StorageLevel.MEMORY_AND_DISK))
        return kept[-1]
    if policy in ("disk", "checkpoint"):
        path = shared_path(df.sparkSession, policy)
        kept += [path, *(f"{path}-copy{k}" for k in range(copies - 1))]
        if copies > 1:
            df.write.option("compression", "none").parquet(path)
            for k in range(copies - 1):
                df.sparkSession.read.schema(df.schema).parquet(path).write.option("compression", "none").parquet(f"{path}-copy{k}")
        else:
            df.write.parquet(path)
        return df.sparkSession.read.schema(df.schema).parquet(path)
    raise ValueError(f"unknown policy {policy!r}")


def compile_plan(plan: Plan, src: Source, order=frozenset(), semantics: str = "iso", materialize: str = "memory", batch: BatchParams | None = None, estimate: Estimator | None = None, hint: str | None = None, passes: int = 1, observed: dict | None = None, copies: int = 1, tally=None, slice_: Slice | None = None, kept: list | None = None) -> DataFrame:
    """The plan, or a slice of it, as one DataFrame.  Units of equal shape read equal subplans, whose exchanges Spark reuses."""
    p = plan.pattern

    def build(node: Node, top: bool) -> DataFrame:
        if isinstance(node, Unit):
            return watch(unit_matches(src, p, node, order, semantics, slice_), node)
        left, right = build(node.left, False), build(node.right, False)
        if batch is not None:
            rows = max(estimate(node.left.mask), estimate(node.right.mask)) if estimate else 0
            out = batched_join(left, right, node, p, batch, rows, order, semantics, passes, tally)
        else:
            out = join_matches(left, right, node, p, order, semantics, hint if hint != "broadcast" or broadcast_fits(node, estimate, slice_) else None)
        out = watch(out, node)
        return out if top else settle_round(out, materialize, copies, kept)

    def watch(df: DataFrame, node: Node) -> DataFrame:
        if observed is None:
            return df
        from pyspark.sql import Observation

        observed[node.mask] = seen = Observation(f"n{node.mask}_{uuid.uuid4().hex[:8]}")
        return df.observe(seen, F.count(F.lit(1)).alias("rows"))

    return build(plan.tree, True)


def slicing(plan: Plan, estimate: Estimator, stored: bool = True) -> tuple[int, int]:
    """The query vertex to slice a plan by, and into how many slices: by the vertex that leaves the fewest values in the sides
    of its joins, so that these are about ``SLICE_VALUES`` in one slice.  One slice where the matches, if ``stored``, would
    take more room than a slice's sides."""
    joins = plan.rounds()
    parts = [(n.vertices, len(n.vertices) * estimate(n.mask)) for j in joins for n in (j.left, j.right)]
    total = sum(x for _, x in parts)
    if total <= SLICE_VALUES or stored and plan.pattern.n * estimate(plan.tree.mask) > SLICE_VALUES:
        return 0, 1
    size = {v: sum(x for vs, x in parts if v not in vs) for v in range(plan.pattern.n)}
    best = min(size, key=lambda v: (size[v], v))
    return best, max(1, math.ceil((total - size[best]) / SLICE_VALUES))


def broadcast_fits(node: Join, estimate: Estimator | None, slice_: Slice | None) -> bool:
    """Whether the right side of a join, or its part in a slice, is small enough to be broadcast; as asked where nothing is known."""
    of = slice_.of if slice_ is not None and slice_.vertex in node.right.vertices else 1
    return estimate is None or estimate(node.right.mask) <= BROADCAST_ROWS * of


def broadcast_slicing(plan: Plan, estimate: Estimator) -> tuple[int, int]:
    """The query vertex to slice a plan by, and into how many slices, so that the right sides of its joins can be broadcast
    slice by slice: by the vertex that leaves the fewest rows in sides without it."""
    joins = plan.rounds()
    without = lambda v, sides: sum(estimate(n.mask) for n in sides if v not in n.vertices)
    best = min(range(plan.pattern.n), key=lambda v: (without(v, [j.right for j in joins]), without(v, [j.left for j in joins]), v))
    most = max((estimate(j.right.mask) for j in joins if best in j.right.vertices), default=0)
    return best, max(1, math.ceil(most / BROADCAST_ROWS))


def run_sliced(spark, out_of, vertex: int, slices: int) -> DataFrame:
    """Matches slice by slice, written down one after another: of each slice's own files only the matches stay.  ``out_of``
    makes the DataFrame of a slice and adds what it keeps to the list it is given."""
    path = shared_path(spark, "slices")
    schema = None
    for k in range(slices):
        kept: list = []
        one = out_of(Slice(vertex, k, slices), kept)
        one.write.mode("append").parquet(path)
        schema = one.schema
        for x in kept:
            if isinstance(x, DataFrame):
                x.unpersist(True)
        paths = [x for x in kept if isinstance(x, str)]
        del one, kept
        let_go(spark, *paths)
    return spark.read.schema(schema).parquet(path)


def apply_induced(df: DataFrame, g: Graph, p: Pattern) -> DataFrame:
    """Only matches without edges between vertices that the query does not join."""
    e = g.edges.select("src", "dst").distinct()
    for a in range(p.n):
        for b in range(a + 1, p.n):
            if frozenset((a, b)) not in p.pairs:
                lo, hi = F.least(f"v{a}", f"v{b}"), F.greatest(f"v{a}", f"v{b}")
                df = df.join(e, (lo == F.col("src")) & (hi == F.col("dst")), "left_anti")
    return df


def match(graph: Graph, p: Pattern, plan: Plan | None = None, *, order="auto", semantics: str = "iso", induced: bool = False, output: str = "tuples", materialize: str = "memory", batch: BatchParams | None = None, join_hint: str | None = None, limit: int | None = None, model: str | None = None, shape: str = "bushy", overlap: bool = True, store: str = "clique", cost: str = "tuples", stats: Stats | None = None, passes: int = 1, star: str = "combos", observed: dict | None = None, source: Source | None = None, decode: bool = False, shortcut: bool = True, copies: int = 1, hub_degree: int = HUB_DEGREE, tally=None) -> DataFrame:
    """All subgraphs isomorphic to the pattern, each once.

    ``order`` is "auto" (symmetry breaking), a set of pairs, or None.  ``semantics`` "homo" lets vertices coincide.
    ``output`` is tuples, count, per_vertex or sets.  ``decode`` gives original ids in place of ranks.  Counts of small shapes
    that degrees or common neighbours tell are not enumerated, unless ``shortcut`` is off or an option asks for a plan.
    ``star`` "lazy" has a schedule of its own and takes no option of plans' joins.
    """
    if semantics == "homo":
        order, store = frozenset(), "star"
    auto = order == "auto"
    order = p.order if auto else frozenset(order or ())
    lazy = star == "lazy"
    if lazy and (batch is not None or passes > 1 or join_hint or materialize != "memory" or observed is not None):
        raise ValueError("lazy stars take no batch, passes, join_hint, materialize or observed")
    planned = plan is not None or batch is not None or passes > 1 or join_hint or materialize != "memory" or observed is not None or lazy
    if output == "count" and shortcut and auto and semantics == "iso" and not induced and limit is None and not planned and not (graph.directed or graph.edge_labelled):
        from .reductions import count_fast, counted_shape

        if (name := counted_shape(p)) is not None:
            return count_fast(graph, name)
    estimate = None
    if plan is None or batch is not None:
        model = model or ("labelled" if any(x is not None for x in p.labels) else "power_law")
        widest = max(len(p.neighbours(v)) for v in range(p.n))
        stats = stats or collect_stats(graph, upto=max(2, p.n), pairs=model == "label_pair", pair_arity=widest)
        estimate = Estimator(p, stats, model, ordered=bool(order))
        plan = plan or find_plan(p, estimate, cost, shape, overlap, store)
    src = source or Source(graph)
    if stats is not None and graph.packed and stats.max_degree >= hub_degree:
        src = Source(src.graph, hub_degree, src._kept)
    if lazy:
        out = lazy_star_match(src, plan, order, semantics, stats)
    else:
        compiled = lambda slice_=None, kept=None: compile_plan(plan, src, order, semantics, materialize, batch, estimate, join_hint, passes, observed, copies, tally, slice_, kept)
        # A limit stops early and observations belong to one run, so these are not sliced; batched joins bound themselves.
        vertex, slices = slicing(plan, estimate, output != "count") if estimate is not None and batch is None and limit is None and observed is None else (0, 1)
        if join_hint == "broadcast" and estimate is not None and batch is None and limit is None and observed is None:
            vertex, slices = max(broadcast_slicing(plan, estimate), (vertex, slices), key=lambda x: x[1])
        if slices > 1 and output == "count":
            each = lambda slice_, kept: shape_output(apply_induced(compiled(slice_, kept), graph, p) if induced else compiled(slice_, kept), p, output)
            return run_sliced(graph.edges.sparkSession, each, vertex, slices).agg(F.sum("matches").alias("matches"))
        out = run_sliced(graph.edges.sparkSession, compiled, vertex, slices) if slices > 1 else compiled()
    columns = [f"v{v}" for v in range(p.n)]
    out = out.select(*columns)
    if induced:
        out = apply_induced(out, graph, p)
    if limit is not None:
        out = out.limit(limit)
    if decode and output in ("tuples", "sets"):
        out = decode_ids(out, graph, columns)
    out = shape_output(out, p, output)
    return decode_ids(out, graph, ["id"]) if decode and output == "per_vertex" else out


def shape_output(out: DataFrame, p: Pattern, output: str) -> DataFrame:
    if output == "tuples":
        return out
    if output == "count":
        return out.agg(F.count(F.lit(1)).alias("matches"))
    members = F.array(*(f"v{v}" for v in range(p.n)))
    if output == "per_vertex":
        return out.select(F.explode(members).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("matches"))
    if output == "sets":
        return out.select(F.sort_array(members).alias("members")).distinct()
    raise ValueError(f"unknown output {output!r}")


def waiting_leaves(p: Pattern, units: Iterable[Unit], stats: Stats | None) -> tuple[Unit, Unit, int, list[int]] | None:
    """Two stars that share leaves, the leaf to join them on and those that can wait as lists until then, because label-pair
    statistics say that the lists are short.  The stars are joined on the leaf that makes the fewest pairs of roots."""
    if stats is None or not stats.pair:
        return None
    known = lambda v, *near: stats.pair.get((p.labels[v], tuple(sorted(p.labels[x] for x in near))))
    best = None
    for one, two in permutations([u for u in units if u.kind == "star" and all(p.labels[v] is not None for v in u.vertices)], 2):
        leaves = sorted(set(one.vertices) & set(two.vertices) - {one.root, two.root})
        if one.mask > two.mask or one.root in two.vertices or two.root in one.vertices or len(leaves) < 2:
            continue
        for leaf in leaves:
            waiting = [x for x in leaves if x != leaf]
            lengths = [(known(u.root, leaf, x), known(u.root, leaf)) for u in (one, two) for x in waiting]
            pairs = known(leaf, one.root, two.root)
            if pairs is not None and all(n and total is not None and total <= LAZY_LIST * n for total, n in lengths) and (best is None or pairs < best[0]):
                best = pairs, (one, two, leaf, waiting)
    return best and best[1]


def meet_waiting(src: Source, p: Pattern, one: Unit, two: Unit, leaf: int, waiting: list[int], order, semantics: str) -> tuple[DataFrame, int]:
    """Both stars joined on a leaf while the other shared leaves are lists beside it, of which only what both have is opened;
    also the edges that are done then."""
    edges = {(u.root, v): k for u in (one, two) for k in _edges_of(p, u) for v in p.edges[k] if v != u.root}

    def edge(u: Unit, v: int) -> DataFrame:
        return star_matches(src, p, Unit(1 << edges[u.root, v], "star", u.root, tuple(sorted((u.root, v)))), order, semantics)

    def half(u: Unit) -> DataFrame:
        rows = edge(u, leaf)
        for v in waiting:
            rows = rows.join(edge(u, v).groupBy(f"v{u.root}").agg(F.collect_list(f"v{v}").alias(f"list{v}")), f"v{u.root}")
        return rows

    right = half(two).withColumnsRenamed({f"list{v}": f"list{v}_r" for v in waiting})
    out = _join_on(half(one), right, [leaf], checks(p, order, semantics, [one.root], [two.root]))
    bound = [one.root, leaf, two.root]
    for v in waiting:
        out = out.withColumn(f"v{v}", F.explode(F.array_intersect(f"list{v}", f"list{v}_r"))).drop(f"list{v}", f"list{v}_r")
        if (apart := _all(checks(p, [x for x in order if not set(x) <= {v, one.root} and not set(x) <= {v, two.root}], semantics, bound, [v]))) is not None:
            out = out.where(apart)
        bound.append(v)
    return out.select(*(f"v{v}" for v in sorted(bound))), sum(1 << edges[u.root, v] for u in (one, two) for v in (leaf, *waiting))


def lazy_star_match(src: Source, plan: Plan, order, semantics: str, stats: Stats | None = None) -> DataFrame:
    """Stars opened only as far as the join needs: the part already bound meets the arcs of the root leaf by leaf, those
    with both ends bound first, so that no star is ever spelt out by itself.  Two stars that share leaves are joined on one of
    them while the others wait as lists, where these are short (``waiting_leaves``)."""
    p = plan.pattern
    parts = sorted(plan.units, key=lambda u: (u.kind != "clique", u.mask))
    first, rest = parts[0], [e for u in parts[1:] for e in _edges_of(p, u)]
    pair = waiting_leaves(p, parts, stats) if first.kind == "star" and semantics == "iso" and not (p.directed or src.graph.edge_labelled) else None
    if pair is not None:
        out, done = meet_waiting(src, p, *pair, order, semantics)
        bound, rest = [int(c[1:]) for c in out.columns], _edges_of(p, first) + rest
    else:
        if first.kind == "star":
            k, rest = min(_edges_of(p, first)), _edges_of(p, first) + rest
            first = Unit(1 << k, "star", p.edges[k][0], tuple(sorted(p.edges[k])))
        out, bound, done = unit_matches(src, p, first, order, semantics), list(first.vertices), first.mask
    todo = [k for k in dict.fromkeys(rest) if not done >> k & 1]
    while todo:
        k = min((k for k in todo if set(p.edges[k]) & set(bound)), key=lambda k: (len(set(p.edges[k]) - set(bound)), k))
        todo.remove(k)
        a, b = p.edges[k]
        root = a if a in bound else b
        edge = Unit(1 << k, "star", root, tuple(sorted((a, b))))
        shared = [v for v in (a, b) if v in bound]
        out = _join_on(out, star_matches(src, p, edge, order, semantics), shared, checks(p, order, semantics, bound, (a, b)))
        bound = sorted({*bound, a, b})
    return out


def _edges_of(p: Pattern, u: Unit) -> list[int]:
    return [k for k in range(len(p.edges)) if u.mask >> k & 1]


def match_many(graph: Graph, patterns: dict[str, Pattern], **options) -> dict[str, DataFrame]:
    """Several queries over one set of arcs and local graphs, which are written once and shared."""
    shared = Source(graph)
    shared._kept["arcs"] = settle(graph.arcs(), "arcs")
    shared._kept["fwd"] = settle(shared.forward_maps(), "local-graphs")
    stats = collect_stats(graph, upto=max(max(p.n for p in patterns.values()), 2))
    out = {}
    for name, p in patterns.items():
        model = "labelled" if any(x is not None for x in p.labels) else "power_law"
        plan = find_plan(p, Estimator(p, stats, model), **options)
        out[name] = compile_plan(plan, shared, p.order).select(*(f"v{v}" for v in range(p.n)))
    return out
