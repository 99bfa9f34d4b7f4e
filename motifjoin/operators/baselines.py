"""The other ways to match: each returns v0, v1, ... like ``engine.match``.

All take the opened graph's ``source`` and ``stats``, as the engine does, so that times differ by method alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifjoin.graph import Graph, Stats, collect_stats, degrees
from motifjoin.plans.estimate import Estimator
from motifjoin.plans.pattern import Pattern, unlabelled
from motifjoin.plans.search import Unit, find_plan

from .engine import Source, _join_on, checks, clique_tuples, compile_plan, match, star_matches


def _columns(df: DataFrame, p: Pattern) -> DataFrame:
    return df.select(*(f"v{v}" for v in range(p.n)))


def disk_rounds(g: Graph, p: Pattern, source: Source | None = None, stats: Stats | None = None, copies: int = 1) -> DataFrame:
    """The predecessor: same units and bushy plans, label-blind cost with input and output between rounds, each round
    through the file system, ``copies`` times where it replicates."""
    return match(g, p, model="power_law", cost="rounds_io", materialize="disk", source=source, stats=stats, copies=copies)


def _edge_order(p: Pattern) -> list[int]:
    out, bound = [0], set(p.edges[0])
    while len(out) < len(p.edges):
        k = min((k for k, e in enumerate(p.edges) if k not in out and set(e) & bound), key=lambda k: (len(set(p.edges[k]) - bound), k))
        out.append(k)
        bound |= set(p.edges[k])
    return out


def edge_join(g: Graph, p: Pattern, source: Source | None = None, stats: Stats | None = None) -> DataFrame:
    """The edge relation joined once for every query edge, in a connected order."""
    src, out, bound = source or Source(g), None, []
    for k in _edge_order(p):
        a, b = p.edges[k]
        one = star_matches(src, p, Unit(1 << k, "star", a, tuple(sorted((a, b)))), p.order)
        out = one if out is None else _join_on(out, one, [v for v in (a, b) if v in bound], checks(p, p.order, "iso", bound, (a, b)))
        bound = sorted({*bound, a, b})
    return _columns(out, p)


def star_join(g: Graph, p: Pattern, source: Source | None = None, stats: Stats | None = None) -> DataFrame:
    """Stars only, joined one after another."""
    return match(g, p, store="star", shape="left_deep", overlap=False, source=source, stats=stats)


def twin_star_join(g: Graph, p: Pattern, source: Source | None = None, stats: Stats | None = None) -> DataFrame:
    """Stars of at most two edges, joined one after another in the order that the uniform model finds cheapest."""
    est = Estimator(p, stats or collect_stats(g, upto=max(2, p.n)), "er")
    plan = find_plan(p, est, shape="left_deep", overlap=False, store="star", most_leaves=2)
    return _columns(compile_plan(plan, source or Source(g), p.order), p)


def _vertex_order(p: Pattern) -> list[int]:
    out = [max(range(p.n), key=lambda v: (len(p.neighbours(v)), -v))]
    while len(out) < p.n:
        out.append(max((v for v in range(p.n) if v not in out), key=lambda v: (len(p.neighbours(v) & set(out)), -v)))
    return out


def _start(g: Graph, p: Pattern, v: int) -> DataFrame:
    rows = g.vertices if p.labels[v] is None else g.vertices.where(F.col("label") == p.labels[v])
    return rows.select(F.col("id").alias(f"v{v}"))


def vertex_expand(g: Graph, p: Pattern, source: Source | None = None, stats: Stats | None = None) -> DataFrame:
    """Partial matches grow by one vertex at a time along the arcs of one bound neighbour; the other edges are looked up."""
    turn, src = _vertex_order(p), source or Source(g)
    out, bound = _start(g, p, turn[0]), [turn[0]]
    for v in turn[1:]:
        first, *others = sorted(p.neighbours(v) & set(bound), key=bound.index)
        k = p.edges.index((min(first, v), max(first, v)))
        one = star_matches(src, p, Unit(1 << k, "star", first, tuple(sorted((first, v)))), p.order)
        out = _join_on(out, one, [first], checks(p, p.order, "iso", bound, (first, v)))
        for w in others:
            out = _look_up(out, g, v, w)
        bound.append(v)
    return _columns(out, p)


def _look_up(df: DataFrame, g: Graph, v: int, w: int) -> DataFrame:
    e = g.edges.select("src", "dst")
    return df.join(e, (F.least(f"v{v}", f"v{w}") == F.col("src")) & (F.greatest(f"v{v}", f"v{w}") == F.col("dst")), "left_semi")


def wco_extend(g: Graph, p: Pattern, source: Source | None = None, stats: Stats | None = None) -> DataFrame:
    """Worst-case optimal extension: the next vertex comes from the bound neighbour with the fewest arcs, and is looked up
    at the others.  Only degrees travel to the partial matches, and then the shortest list; no other list is attached."""
    turn, src = _vertex_order(p), source or Source(g)
    arcs = src.arcs().select("v", "n").distinct() if g.edge_labelled else src.arcs().select("v", "n")
    label, size = g.vertices.select(F.col("id").alias("x"), "label"), degrees(g)
    out, bound = _start(g, p, turn[0]), [turn[0]]
    for v in turn[1:]:
        near = sorted(p.neighbours(v) & set(bound))
        if len(near) == 1:
            out = out.withColumn("by", F.col(f"v{near[0]}"))
        else:
            for w in near:
                out = out.join(size.select(F.col("id").alias(f"v{w}"), F.col("degree").alias(f"d{w}")), f"v{w}")
            out = out.withColumn("by", F.array_min(F.array(*(F.struct(F.col(f"d{w}").alias("d"), F.col(f"v{w}").alias("v")) for w in near)))["v"])
        out = out.join(arcs.select(F.col("v").alias("by"), F.col("n").alias(f"v{v}")), "by").select(*(f"v{u}" for u in bound), f"v{v}")
        for c in checks(p, p.order, "iso", bound, (v,)):
            out = out.where(c)
        for w in near if len(near) > 1 else ():
            out = _look_up(out, g, v, w)
        if p.labels[v] is not None:
            out = out.join(label.where(F.col("label") == p.labels[v]).select(F.col("x").alias(f"v{v}")), f"v{v}", "left_semi")
        bound.append(v)
    return _columns(out, p)


#: Arcs that a cell of a hypercube should hold at most, partial matches it makes at once, and arcs dealt at once.
CELL_ARCS, CELL_BATCH, DEAL_ARCS = 8_000_000, 200_000, 250_000


def cell_shares(p: Pattern, arcs: list[int], most: int) -> tuple[int, ...]:
    """Shares of the query vertices, 2 each and more where a cell would hold over ``most`` arcs; ``arcs`` by query edge."""
    held = lambda shares: sum(n / (shares[a] * shares[b]) for n, (a, b) in zip(arcs, p.edges, strict=True))
    shares = (2,) * p.n
    while held(shares) > most:
        more = [tuple(s + (i == v) for i, s in enumerate(shares)) for v in range(p.n)]
        shares = min(more, key=lambda x: (held(x), x))
    return shares


def _hash(ids: np.ndarray, seed: int) -> np.ndarray:
    x = ids.astype(np.uint64) + np.uint64((seed + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _pack(ids: np.ndarray) -> bytes:
    """Byte by byte, all first bytes first: the shuffle's compression finds the upper ones alike."""
    return np.ascontiguousarray(ids.astype("<i8").view(np.uint8).reshape(-1, 8).T).tobytes()


def _unpack(data: pa.BinaryScalar) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(data.as_buffer(), np.uint8).reshape(8, -1).T).view("<i8").ravel()


def cell_matches(p: Pattern, arcs: list[tuple[np.ndarray, np.ndarray]], batch: int) -> Iterator[np.ndarray]:
    """Matches within a cell, a row for each query vertex; ``arcs`` (ends at a, ends at b) by query edge (a, b), emptied on the way.

    Vertices are numbered in the order of their ids, an arc is one number, and partial matches are made ``batch`` at a time.
    """
    ids = np.zeros(0, dtype=np.int64)
    for pair in arcs:
        for x in pair:
            ids = np.union1d(ids, x)
    turn, n, bound, steps = _vertex_order(p), len(ids), [], []
    for v in turn:
        ends = []
        for k, e in enumerate(p.edges):
            if v in e and set(e) <= {v, *bound}:
                root = e[0] if e[1] == v else e[1]
                mine, other = arcs[k] if e[0] == root else arcs[k][::-1]
                arcs[k] = None
                keys = np.searchsorted(ids, mine) * n
                del mine
                keys += np.searchsorted(ids, other)
                del other
                keys.sort()
                ends.append((root, keys if (keys[1:] > keys[:-1]).all() else np.unique(keys)))
        ends.sort(key=lambda x: len(x[1]))
        rules = [(x, "<", v) if (x, v) in p.order else (v, "<", x) if (v, x) in p.order else (x, "!", v) for x in bound]
        lists = np.searchsorted(ends[0][1], np.arange(n + 1, dtype=np.int64) * n) if ends else None
        steps.append((v, ends, lists, rules))
        bound.append(v)

    def grow(at: int, rows: dict[int, np.ndarray]) -> Iterator[np.ndarray]:
        if at == len(steps):
            yield np.stack([ids[rows[v]] for v in range(p.n)])
            return
        v, ends, lists, rules = steps[at]
        root, keys = ends[0]
        first = lists[rows[root]]
        size = lists[rows[root] + 1] - first
        upto = np.cumsum(size)
        for lo in range(0, int(upto[-1]) if len(upto) else 0, batch):
            place = np.arange(lo, min(lo + batch, int(upto[-1])))
            of = np.searchsorted(upto, place, side="right")
            new = keys[first[of] + place - (upto[of] - size[of])] % n
            keep = np.ones(len(new), dtype=bool)
            for x, sign, y in rules:
                left, right = (new if z == v else rows[z][of] for z in (x, y))
                keep &= left < right if sign == "<" else left != right
            of, new = of[keep], new[keep]
            for x, known in ends[1:]:
                want = rows[x][of] * n + new
                there = known[np.minimum(np.searchsorted(known, want), len(known) - 1)] == want if len(known) else np.zeros(len(want), dtype=bool)
                of, new = of[there], new[there]
            if len(new):
                yield from grow(at + 1, {**{x: r[of] for x, r in rows.items()}, v: new})

    starts = np.arange(n, dtype=np.int64)
    for lo in range(0, n, batch):
        yield from grow(1, {turn[0]: starts[lo : lo + batch]})


def hypercube(g: Graph, p: Pattern, source: Source | None = None, stats: Stats | None = None, shares: tuple[int, ...] | None = None) -> DataFrame:
    """One round: every edge goes to all cells of a grid that agree with its ends' hashes, and each cell matches alone.

    Arcs travel packed, many in a row.  The grid grows with the graph, so that a cell's arcs stay within ``CELL_ARCS``, and
    a cell makes ``CELL_BATCH`` partial matches at a time, so that nothing else in it grows.
    """
    arcs = (source or Source(g)).arcs().select("v", "n", "vlabel", "nlabel")
    wanted = []
    for a, b in p.edges:
        conds = [F.lit(True)]
        conds += [F.col(c) == p.labels[x] for c, x in (("vlabel", a), ("nlabel", b)) if p.labels[x] is not None]
        conds += [F.col("v") < F.col("n")] if (a, b) in p.order else [F.col("n") < F.col("v")] if (b, a) in p.order else []
        wanted.append(reduce(lambda x, y: x & y, conds))
    if shares is None:
        counts = arcs.agg(*(F.count(F.when(w, 1)).alias(f"e{k}") for k, w in enumerate(wanted))).first()
        shares = cell_shares(p, list(counts), CELL_ARCS)
    cells = [1]
    for s in shares:
        cells.append(cells[-1] * s)
    marked = arcs.select("v", "n", reduce(lambda x, y: x.bitwiseOR(y), (F.when(w, 1 << k).otherwise(0) for k, w in enumerate(wanted))).cast("long").alias("edges")).where("edges > 0")
    most, deal_arcs = CELL_BATCH, DEAL_ARCS

    def deal(batches):
        def out(parts):
            v, n, edges = (np.concatenate(x) for x in zip(*parts, strict=True))
            turn = np.argsort(v, kind="stable")
            v, n, edges = v[turn], n[turn], edges[turn]
            for k, (a, b) in enumerate(p.edges):
                mine = (edges >> k & 1).astype(bool)
                x, y = v[mine], n[mine]
                hx, hy = (_hash(ids, i) % np.uint64(shares[i]) for ids, i in ((x, a), (y, b)))
                free = [sum(c * cells[i] for i, c in combo) for combo in product(*([(i, c) for c in range(shares[i])] for i in range(p.n) if i not in (a, b)))]
                for i, j in product(range(shares[a]), range(shares[b])):
                    here = (hx == i) & (hy == j)
                    if here.any():
                        packed = _pack(x[here]), _pack(y[here])
                        at = [i * cells[a] + j * cells[b] + c for c in free]
                        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array([k] * len(at), pa.int32()), *(pa.array([data] * len(at), pa.binary()) for data in packed)], ["cell", "edge", "v", "n"])

        parts, held = [], 0
        for b in batches:
            parts.append([b.column(i).to_numpy(zero_copy_only=False) for i in range(3)])
            held += b.num_rows
            if held >= deal_arcs:
                yield from out(parts)
                parts, held = [], 0
        if held:
            yield from out(parts)

    names = [f"v{v}" for v in range(p.n)]

    def solve(batches):
        def found(parts):
            if any(not x for x in parts):
                return
            for k, x in enumerate(parts):
                parts[k] = tuple(np.concatenate(y) for y in zip(*x, strict=True))
                x.clear()
            for m in cell_matches(p, parts, most):
                yield pa.RecordBatch.from_arrays([pa.array(m[i]) for i in range(p.n)], names)

        cell, parts = None, [[] for _ in p.edges]
        for b in batches:
            for c, k, v, n in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3), strict=True):
                if c != cell:
                    yield from found(parts)
                    cell, parts = c, [[] for _ in p.edges]
                parts[k].append((_unpack(v), _unpack(n)))
        yield from found(parts)

    dealt = marked.mapInArrow(deal, "cell int, edge int, v binary, n binary")
    # Hashes of cells may meet in a partition: more partitions than cells leave few that do.
    return dealt.repartition(2 * cells[-1], "cell").sortWithinPartitions("cell").mapInArrow(solve, ", ".join(f"{c} long" for c in names))


# --- fixed plans, one per query ---------------------------------------------------------------------------------------


def _square(g: Graph, src: Source) -> DataFrame:
    """Two 2-stars between the same opposite corners, v0 the smallest corner."""
    a = g.arcs().select("v", "n")
    up = a.where("n > v").select(F.col("v").alias("v0"), "n")
    half = up.select("v0", F.col("n").alias("m")).join(a.select(F.col("v").alias("m"), F.col("n").alias("v2")), "m").where("v2 > v0")
    return half.withColumnRenamed("m", "v1").join(half.withColumnRenamed("m", "v3"), ["v0", "v2"]).where("v1 < v3").select("v0", "v1", "v2", "v3")


def _chordal(g: Graph, src: Source) -> DataFrame:
    """Two triangles on an edge."""
    t = clique_tuples(src, 3)
    corner = t.select(F.explode(F.array(F.struct(F.col("c0").alias("v1"), F.col("c1").alias("v3"), F.col("c2").alias("x")), F.struct(F.col("c0").alias("v1"), F.col("c2").alias("v3"), F.col("c1").alias("x")), F.struct(F.col("c1").alias("v1"), F.col("c2").alias("v3"), F.col("c0").alias("x")))).alias("t")).select("t.*")
    return corner.withColumnRenamed("x", "v0").join(corner.withColumnRenamed("x", "v2"), ["v1", "v3"]).where("v0 < v2").select("v0", "v1", "v2", "v3")


def _clique(k: int):
    return lambda g, src: clique_tuples(src, k).toDF(*(f"v{i}" for i in range(k)))


def _house(g: Graph, src: Source) -> DataFrame:
    """A triangle and a square on the edge (v1, v4): paths that close no square are never rows."""
    way = lambda *c: F.struct(*(F.col(x).alias(y) for x, y in zip(c, ("v1", "v2", "v3", "v4"), strict=True)))
    up = lambda a, b, c, d: F.when(F.col(a) < F.col(d), way(a, b, c, d)).otherwise(way(d, c, b, a))
    square = _square(g, src).toDF("s0", "s1", "s2", "s3")
    walls = square.select(F.explode(F.array(up("s0", "s3", "s2", "s1"), up("s1", "s0", "s3", "s2"), up("s2", "s1", "s0", "s3"), up("s3", "s2", "s1", "s0"))).alias("w")).select("w.*")
    t = clique_tuples(src, 3)
    roof = t.select(F.explode(F.array(*(F.struct(F.col(a).alias("v1"), F.col(b).alias("v4"), F.col(c).alias("v0")) for a, b, c in (("c0", "c1", "c2"), ("c0", "c2", "c1"), ("c1", "c2", "c0"))))).alias("t")).select("t.*")
    return walls.join(roof, ["v1", "v4"]).where("v0 <> v2 and v0 <> v3").select("v0", "v1", "v2", "v3", "v4")


#: The predecessor's style: one fixed program for each unlabelled query.
HANDWRITTEN = {"uq1": _square, "uq2": _chordal, "uq3": _clique(4), "uq4": _house, "uq5": _clique(5)}
#: All baselines by name.
BASELINES = {"disk_rounds": disk_rounds, "edge_join": edge_join, "star_join": star_join, "twin_star_join": twin_star_join, "vertex_expand": vertex_expand, "wco_extend": wco_extend, "hypercube": hypercube}


def handwritten(g: Graph, name: str, source: Source | None = None) -> DataFrame:
    return _columns(HANDWRITTEN[name](g, source or Source(g)), unlabelled(name))
