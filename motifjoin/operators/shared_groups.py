"""Counts in the graph of classes that share a group, from lists of groups: no pair of classes is ever a row.

A class of weight w stands for w twins, who are neighbours of each other and of the same others.  Every task holds the lists
of groups of all classes, packed as arrays, and works on a part of the classes or of their pairs.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifjoin.sources.files import settle

#: Classes of a block; pairs of two blocks are counted together.
BLOCK_CLASSES = 8_192
#: Blocks that one task meets with its own.
STRIP_BLOCKS = 4
#: Groups up to which the neighbours that each class of a block has in each group are held.
DENSE_GROUPS = 4_096
#: Whole numbers up to which float32 and float64 are exact.
EXACT32, EXACT64 = 1 << 24, 1 << 53
#: Vertices from which triangles are counted by halves.
SPLIT = 128

PACKED = "block int, w binary, sizes binary, names binary, codes binary"


def spans(at: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the entries of some rows, one row after another, and the number of entries of each."""
    first = at[rows]
    sizes = at[rows + 1] - first
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(first - ends + sizes, sizes), sizes


def starts(keys: np.ndarray, n: int) -> np.ndarray:
    """Where the entries of each of n keys begin, in the order of keys."""
    return np.concatenate(([0], np.cumsum(np.bincount(keys, minlength=n))))


@dataclass
class Lists:
    """Weights ``w``, groups ``of`` class v from ``at[v]`` on, classes ``member`` of group g from ``group_at[g]`` on, and where
    each block of classes begins."""

    w: np.ndarray
    at: np.ndarray
    of: np.ndarray
    begin: np.ndarray

    def __post_init__(self):
        self.n, self.groups = len(self.w), int(self.of.max(initial=-1)) + 1
        self.singles = bool((self.w == 1).all())
        self.owner = np.repeat(np.arange(self.n), np.diff(self.at))
        self.member = self.owner[np.argsort(self.of, kind="stable")].astype("i4")
        self.group_at = starts(self.of, self.groups)

    @staticmethod
    def unpack(rows: pd.DataFrame) -> Lists:
        rows = rows.sort_values("block")
        read = lambda column, kind: [np.frombuffer(x, kind) for x in rows[column]]
        w, sizes, names, codes = read("w", "i8"), read("sizes", "i8"), read("names", "i8"), read("codes", "i4")
        known, dense = np.unique(np.concatenate(names), return_inverse=True)
        first = np.cumsum([0, *map(len, names)])
        of = np.concatenate([dense[first[i] :][x] for i, x in enumerate(codes)])
        return Lists(np.concatenate(w), np.concatenate(([0], np.cumsum(np.concatenate(sizes)))), of, np.cumsum([0, *map(len, w)]))

    def sorted_by_reach(self) -> Lists:
        """Classes in the order of the sizes of their groups, in one block."""
        reach = np.bincount(self.owner, weights=np.diff(self.group_at)[self.of], minlength=self.n)
        order = np.argsort(reach, kind="stable")
        places, sizes = spans(self.at, order)
        return Lists(self.w[order], np.concatenate(([0], np.cumsum(sizes))), self.of[places], np.array([0, self.n]))

    def groups_of(self, v: int) -> np.ndarray:
        return self.of[self.at[v] : self.at[v + 1]]

    def near(self, v: int) -> np.ndarray:
        """Classes that share groups with class v, itself included, in order, each as often as it shares one."""
        return np.sort(np.concatenate([self.member[self.group_at[g] : self.group_at[g + 1]] for g in self.groups_of(v)]))

    def neighbours(self, v: int) -> np.ndarray:
        """Classes that share groups with class v, itself included, in order."""
        near = self.near(v)
        return near[np.concatenate(([True], near[1:] != near[:-1]))]


def packed(classes: DataFrame, blocks: int) -> DataFrame:
    """Blocks of (id, w, groups) as rows of arrays."""

    def pack(rows: pd.DataFrame) -> pd.DataFrame:
        names, codes = np.unique(np.concatenate([np.asarray(g, "i8") for g in rows["groups"]]), return_inverse=True)
        arrays = {"w": rows["w"].to_numpy("i8"), "sizes": rows["groups"].map(len).to_numpy("i8"), "names": names, "codes": codes.astype("i4")}
        return pd.DataFrame({"block": [int(rows["block"].iloc[0])], **{k: [x.tobytes()] for k, x in arrays.items()}})

    dealt = classes.select("id", "w", "groups", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int").alias("block"))
    return settle(dealt.groupBy("block").applyInPandas(pack, PACKED), "packed-groups")


def to_each(blocks: DataFrame, tasks: int) -> DataFrame:
    """All blocks for each task, a task in each partition."""
    return blocks.select("*", F.explode(F.sequence(F.lit(0), F.lit(tasks - 1))).alias("task")).repartitionByRange(tasks, "task").groupBy("task")


# --- common neighbours ------------------------------------------------------------------------------------------------


@dataclass
class Block:
    """Of a block's classes: ``at``, ``other``: the classes with which each shares several groups, itself included, as often as it
    shares one more; ``into``: by class and group, the sum of their weights over the group's classes."""

    at: np.ndarray
    other: np.ndarray
    into: np.ndarray | None


def _block(m: Lists, lo: int, hi: int, dense: bool, kind: type) -> Block:
    others, into = [], np.zeros((hi - lo, m.groups), kind) if dense else None
    for v in range(lo, hi):
        near = m.near(v)
        other = near[1:][near[1:] == near[:-1]]
        others.append(other)
        if dense and len(other):
            places, sizes = spans(m.at, other)
            into[v - lo] = np.bincount(m.of[places], weights=None if m.singles else np.repeat(m.w[other], sizes), minlength=m.groups)
    return Block(np.concatenate(([0], np.cumsum([len(x) for x in others]))), np.concatenate(others), into)


def _both(m: Lists, kind: type) -> np.ndarray:
    """By pair of groups, the weight of the classes in both."""
    both = np.zeros((m.groups, m.groups), kind)
    for g in range(m.groups):
        us = m.member[m.group_at[g] : m.group_at[g + 1]]
        places, sizes = spans(m.at, us)
        both[g] = np.bincount(m.of[places], weights=np.repeat(m.w[us], sizes), minlength=m.groups)
    return both


def _total(n: np.ndarray, c: np.ndarray) -> int:
    """The sum of products, exact."""
    bound = int(np.abs(n).max(initial=0)) * int(np.abs(c).max(initial=0)) * len(n)
    return int(n @ c) if bound < 1 << 62 else sum(int(x) * int(y) for x, y in zip(n, c, strict=True))


def common_sums(m: Lists, a: int, bs: list[int]) -> tuple[int, int]:
    """Sums, over the edges between members of block ``a`` and of later blocks ``bs`` (or within it), of common neighbours and of
    their pairs.

    Two classes share x groups; with y = max(x - 1, 0), x - y says whether they are neighbours.  Paths of two edges then come
    from sums over groups, and only classes that share several groups are met one by one.
    """
    most = int(np.diff(m.at).max())
    kind = np.float32 if int(m.w.sum()) * most < EXACT32 else np.float64
    dense = m.groups <= DENSE_GROUPS
    lo, hi = m.begin[a], m.begin[a + 1]
    mine = _block(m, lo, hi, dense, kind)
    if dense:
        both = _both(m, kind)
        summed = kind if most * both.max() < EXACT32 else np.float64
    one = two = 0
    for b in bs:
        start, end = m.begin[b], m.begin[b + 1]
        n = end - start
        theirs = mine if a == b else _block(m, start, end, dense, kind)
        # The other block's members by group, and its classes by those they share several groups with.
        of = m.of[m.at[start] : m.at[end]]
        at = m.at[start : end + 1] - m.at[start]
        member, member_at = np.repeat(np.arange(n), np.diff(at))[np.argsort(of, kind="stable")], starts(of, m.groups)
        if dense:
            into = np.ascontiguousarray(theirs.into.T)
            into_summed = kind if most * into.max() < EXACT32 else np.float64
            back = np.repeat(np.arange(n), np.diff(theirs.at))[np.argsort(theirs.other, kind="stable")]
            back_at = starts(theirs.other, m.n)
        for u in range(lo, hi):
            gs = m.groups_of(u)
            js = np.flatnonzero(np.bincount(np.concatenate([member[member_at[g] : member_at[g + 1]] for g in gs]), minlength=n))
            if a == b:
                js = js[js >= u - lo]
            if not len(js):
                continue
            places, sizes = spans(at, js)
            ends = np.cumsum(sizes) - sizes
            if dense:
                near = both[gs].sum(axis=0, dtype=summed).astype(np.float64) - mine.into[u - lo]
                c = np.add.reduceat(near[of[places]], ends)
                c -= into[gs].sum(axis=0, dtype=into_summed)[js]
                ts = mine.other[mine.at[u - lo] : mine.at[u - lo + 1]]
                there, sizes = spans(back_at, ts)
                c += np.bincount(back[there], weights=None if m.singles else np.repeat(m.w[ts], sizes), minlength=n)[js]
            else:
                ts = m.neighbours(u)
                x = np.zeros(m.n)
                x[ts] = m.w[ts]
                there, counts = spans(m.at, ts)
                near = np.bincount(m.of[there], weights=np.repeat(x[ts], counts), minlength=m.groups)
                c = np.add.reduceat(near[of[places]], ends)
                there, sizes = spans(theirs.at, js)
                c -= np.bincount(np.repeat(np.arange(len(js)), sizes), weights=x[theirs.other[there]], minlength=len(js))
            c = np.rint(c).astype("i8") - 2
            w = int(m.w[u])
            edges = m.w[start + js]
            if a == b:  # the first is the class itself
                one += w * (w - 1) // 2 * int(c[0])
                two += w * (w - 1) // 2 * math.comb(max(int(c[0]), 0), 2)
                c, edges = c[1:], edges[1:]
            one += w * _total(edges, c)
            two += w * _total(edges, c * (c - 1) // 2)
    return one, two


def triangle_sums(m: Lists, a: int, bs: list[int]) -> int:
    """A part of six times the number of triangles; the parts of all pairs of blocks add up.

    Closed walks of three steps, with a loop at every member, are traces of products of W and D, where W has the number of groups
    two classes share and D those beyond one: only in the walks on D alone are classes met one by one.
    """
    if m.groups > DENSE_GROUPS:
        return 2 * common_sums(m, a, bs)[0]
    lo, hi = m.begin[a], m.begin[a + 1]
    mine, total = _block(m, lo, hi, a in bs, np.float64), 0
    if a in bs:
        both = _both(m, np.float64)
        if a == 0:
            total += sum(_total(np.rint(x).astype("i8"), np.rint(y).astype("i8")) for x, y in zip(both @ both, both, strict=True))
        for u in range(lo, hi):
            w, gs, into = int(m.w[u]), m.groups_of(u), mine.into[u - lo]
            total += 3 * w * (int(into @ into) - int(both[gs].sum(axis=0) @ into))
            total += 2 * w - 3 * w * int(m.w[m.neighbours(u)].sum())  # walks that stay somewhere
            ts, n = np.unique(mine.other[mine.at[u - lo] : mine.at[u - lo + 1]], return_counts=True)
            more, rest = len(gs) - 1, ts != u
            total -= (w * more) ** 3 + 3 * w * w * more * _total(m.w[ts[rest]], n[rest] ** 2)
    x = np.zeros(m.n, "i8")
    for b in bs:
        start, end = m.begin[b], m.begin[b + 1]
        theirs = mine if a == b else _block(m, start, end, False, np.float64)
        later = theirs.other > np.repeat(np.arange(start, end), np.diff(theirs.at))
        other, at = theirs.other[later], np.concatenate(([0], np.cumsum(later)))[theirs.at]
        for u in range(lo, hi):
            vs = mine.other[mine.at[u - lo] : mine.at[u - lo + 1]]
            vs = vs[np.searchsorted(vs, u, "right") :]
            ts = vs[slice(*np.searchsorted(vs, (start, end)))]
            if not len(ts):
                continue
            known, n = np.unique(vs, return_counts=True)
            x[known] = n * m.w[known]
            there, sizes = spans(at, ts - start)
            met = x[other[there]]
            total -= 6 * int(m.w[u]) * (int(met.sum()) if m.singles else _total(np.repeat(m.w[ts], sizes), met))
            x[known] = 0
    return total


def _on_pairs(classes: DataFrame, sums: Callable[[Lists, int, list[int]], tuple[int, ...]], names: list[str]) -> DataFrame:
    """``names`` (decimal): what ``sums`` finds for each block and some of the blocks from it on, until all pairs are met."""
    size, cores = classes.count(), classes.sparkSession.sparkContext.defaultParallelism
    blocks = max(math.ceil(size / BLOCK_CLASSES), min(math.ceil(math.sqrt(8 * cores)), size // 100), 1)
    # Hashes may leave blocks empty, so they are numbered by what there is.
    kept = packed(classes, blocks)
    n = kept.count()
    strip = STRIP_BLOCKS if n > 2 * STRIP_BLOCKS else 1
    tasks = [(a, list(range(b, min(b + strip, n)))) for a in range(n) for b in range(a, n, strip)]

    def found(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({name: [str(x)] for name, x in zip(names, sums(Lists.unpack(rows), *tasks[key[0]]), strict=True)})

    out = to_each(kept, max(len(tasks), 1)).applyInPandas(found, ", ".join(f"{name} string" for name in names))
    return out.select(*(F.col(name).cast("decimal(38,0)").alias(name) for name in names))


def count_common(classes: DataFrame) -> DataFrame:
    """one, two (decimal): the sums, over all edges between members, of common neighbours and of pairs of them.  ``classes``:
    id, w, groups, none empty."""
    return _on_pairs(classes, common_sums, ["one", "two"])


def count_triangles(classes: DataFrame) -> DataFrame:
    """n (decimal): parts of six times the number of triangles of members.  ``classes`` as in ``count_common``."""
    return _on_pairs(classes, lambda *task: (triangle_sums(*task),), ["n"])


# --- cliques ----------------------------------------------------------------------------------------------------------


def _triangles(near: np.ndarray) -> int:
    """Triangles of a graph of single vertices; halves are cheaper than the whole product."""
    n = len(near)
    if n <= SPLIT:
        return int(np.einsum("ij,ij->i", near @ near, near).sum(dtype=np.float64)) // 6
    a, b, c = near[: n // 2, : n // 2], near[: n // 2, n // 2 :], near[n // 2 :, n // 2 :]
    mixed = np.einsum("ij,ij->i", a @ b, b).sum(dtype=np.float64) + np.einsum("ij,ij->i", b @ c, b).sum(dtype=np.float64)
    return _triangles(a) + _triangles(c) + int(mixed) // 2


def _cliques(near: np.ndarray, k: int) -> int:
    """k-cliques of a graph of single vertices."""
    n = len(near)
    if n < k or k <= 1:
        return 1 if k == 0 else n if k == 1 else 0
    if k == 2:
        return int(near.sum(axis=1).sum(dtype=np.float64)) // 2
    if k == 3:
        return _triangles(near)
    total = 0
    for i in range(n - k + 1):
        later = np.flatnonzero(near[i, i + 1 :]) + i + 1
        if len(later) >= k - 1:
            total += _cliques(near[later][:, later], k - 1)
    return total


def _draws(near: np.ndarray, w: np.ndarray, most: int) -> list[int]:
    """For 0 to ``most``: the ways to draw so many members from the cliques of a graph of weighted classes.

    Up to three members come from a product of matrices; more are counted at their first class.
    """
    if not len(w):
        return [1] + [0] * most
    if most <= 3:
        s = int(w.sum())
        if s * s >= EXACT64:
            raise OverflowError("weights too large for exact products")
        near = near.astype(np.float32 if s * s < EXACT32 else np.float64)
        v, pairs = w.astype(near.dtype), w * (w - 1) // 2
        y = np.rint(near @ v).astype("i8")
        closed = np.rint(((near * v) @ near * near) @ v).astype("i8") if most > 2 else y
        triples = sum(math.comb(int(x), 3) for x in w[w > 2])
        return [1, s, int(pairs.sum()) + _total(w, y) // 2, triples + _total(pairs, y) + _total(w, closed) // 6][: most + 1]
    total = [1] + [0] * most
    for i in range(len(w)):
        later = np.flatnonzero(near[i, i + 1 :]) + i + 1
        below = _draws(near[later][:, later], w[later], most - 1)
        for d in range(1, min(most, int(w[i])) + 1):
            ways = math.comb(int(w[i]), d)
            for r in range(most - d + 1):
                total[d + r] += ways * below[r]
    return total


def cliques_from(m: Lists, vs: range, k: int) -> int:
    """k-cliques of members whose first class is one of ``vs``."""
    total = 0
    for v in vs:
        later = m.neighbours(v)
        later = later[later > v]
        n = len(later)
        there, sizes = spans(m.at, later)
        rows, of = np.repeat(np.arange(n), sizes), m.of[there]
        # Groups as they are met here, then each class with all of each of its groups.
        order = np.argsort(of, kind="stable")
        met, of = np.unique(of, return_inverse=True)
        sets, sets_at = rows[order], starts(of, len(met))
        there, counts = spans(sets_at, of)
        near = np.zeros((n, n), np.float32)
        near[np.repeat(rows, counts), sets[there]] = 1
        np.fill_diagonal(near, 0)
        if m.w[v] == 1 and (m.w[later] == 1).all():
            total += _cliques(near, k - 1)
            continue
        below = _draws(near, m.w[later], k - 1)
        total += sum(math.comb(int(m.w[v]), d) * below[k - d] for d in range(1, k + 1))
    return total


def count_cliques(classes: DataFrame, k: int) -> DataFrame:
    """n (decimal): k-cliques of members.  ``classes``: id, w, groups, none empty."""
    n, cores = classes.count(), classes.sparkSession.sparkContext.defaultParallelism
    kept = packed(classes, max(math.ceil(n / BLOCK_CLASSES), 1))
    tasks = max(1, min(n // 20, max(8 * cores, n // 500)))

    def found(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        m = Lists.unpack(rows).sorted_by_reach()
        return pd.DataFrame({"n": [str(cliques_from(m, range(key[0], m.n, tasks), k))]})

    return to_each(kept, tasks).applyInPandas(found, "n string").select(F.col("n").cast("decimal(38,0)").alias("n"))
