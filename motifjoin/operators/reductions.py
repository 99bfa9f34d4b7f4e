"""Counts without tuples, filters on candidates, merged twins, path indexes, and search over many small graphs."""

from __future__ import annotations

import math
from bisect import bisect_right
from collections import defaultdict
from collections.abc import Callable
from dataclasses import dataclass
from itertools import permutations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from motifjoin.graph import Graph, adjacency, degrees, forward_triangles
from motifjoin.plans.pattern import Pattern, unlabelled
from motifjoin.sources.files import settle
from motifjoin.sources.tables import pairs_within

from .baselines import _edge_order
from .engine import _all, clique_tuples  # noqa: F401  (tests watch that no clique becomes a row)
from .shared_groups import count_cliques, count_common, count_triangles

#: Shapes whose count needs no tuples.
COUNTED = ("wedge", "star3", "triangle", "uq1", "uq2", "uq3")


def counted_shape(p: Pattern) -> str | None:
    """The name of the unlabelled shape in ``COUNTED`` that the pattern has, if any."""
    if p.n > 4 or p.directed or any(x is not None for x in (*p.labels, *p.elabels)):
        return None
    form = lambda q: min(tuple(sorted(tuple(sorted((m[a], m[b]))) for a, b in q.edges)) for m in permutations(range(q.n)))
    mine = form(p)
    return next((name for name in COUNTED if (q := unlabelled(name)).n == p.n and form(q) == mine), None)


# --- counts -----------------------------------------------------------------------------------------------------------


def count_fast(g: Graph, name: str) -> DataFrame:
    """``matches`` of wedge, star3, triangle, square, chordal square or 4-clique, without a tuple for each match."""
    d = degrees(g)
    if name == "wedge":
        return d.agg(F.coalesce(F.sum(F.expr("degree * (degree - 1) div 2")), F.lit(0)).cast("long").alias("matches"))
    if name == "star3":
        return d.agg(F.coalesce(F.sum(F.expr("degree * (degree - 1) * (degree - 2) div 6")), F.lit(0)).cast("long").alias("matches"))
    if name == "triangle":
        return forward_triangles(g).agg(F.coalesce(F.sum(F.size("thirds")), F.lit(0)).cast("long").alias("matches"))
    if name == "uq1":
        # A square has two pairs of opposite corners; count it at the pair that holds its smallest vertex.
        a = g.arcs().select("v", "n")
        ways = a.where("n > v").select(F.col("v").alias("s"), F.col("n").alias("m")).join(a.select(F.col("v").alias("m"), F.col("n").alias("t")), "m").where("t > s").groupBy("s", "t").agg(F.count(F.lit(1)).alias("c"))
        return ways.agg(F.coalesce(F.sum(F.expr("c * (c - 1) div 2")), F.lit(0)).cast("long").alias("matches"))
    if name == "uq2":
        # Common neighbours per edge, from triangles seen from their three edges.
        t = forward_triangles(g).select("src", "dst", F.explode("thirds").alias("t"))
        sides = t.select(F.explode(F.array(F.struct(F.col("src").alias("a"), F.col("dst").alias("b")), F.struct(F.col("src").alias("a"), F.col("t").alias("b")), F.struct(F.col("dst").alias("a"), F.col("t").alias("b")))).alias("e"))
        c = sides.groupBy("e").agg(F.count(F.lit(1)).alias("c"))
        return c.agg(F.coalesce(F.sum(F.expr("c * (c - 1) div 2")), F.lit(0)).cast("long").alias("matches"))
    if name == "uq3":
        t = forward_triangles(g)
        third = t.select("src", "dst", F.explode("thirds").alias("x"), "thirds")
        out = adjacency(g, "forward").select(F.col("v").alias("x"), "out")
        return third.join(out, "x").agg(F.coalesce(F.sum(F.size(F.array_intersect("thirds", "out"))), F.lit(0)).cast("long").alias("matches"))
    raise ValueError(f"no short cut for {name!r}")


@dataclass(frozen=True)
class Classes:
    """The graph of members that share a group, with members of the same groups folded: ``edges`` (src, dst) of the classes
    that share a group, and ``weights`` (id, w), the number of members of each class."""

    edges: DataFrame
    weights: DataFrame

    def weighed(self, rows: DataFrame, *columns: str) -> DataFrame:
        """The rows with ``w_<column>``, the weight of the class in each column."""
        for c in columns:
            rows = rows.join(self.weights.select(F.col("id").alias(c), F.col("w").alias(f"w_{c}")), c)
        return rows


def _classes(members: DataFrame, group: str, member: str) -> DataFrame:
    """groups, id, w: members of the same groups, named by the smallest of them, and their number."""
    rows = members.select(group, member).where(F.col(group).isNotNull() & F.col(member).isNotNull())
    each = rows.groupBy(member).agg(F.sort_array(F.collect_set(group)).alias("groups"))
    return settle(each.groupBy("groups").agg(F.min(member).cast("long").alias("id"), F.count(F.lit(1)).alias("w")), "classes")


def group_classes(members: DataFrame, group: str, member: str) -> Classes:
    """Members of the same groups are neighbours of each other and of the same others, so they become one weighted vertex,
    named by the smallest of them."""
    classes = _classes(members, group, member)
    edges = settle(pairs_within(classes.select("id", F.explode("groups").alias("g")), "g", "id"), "class-edges")
    return Classes(edges, classes.select("id", "w"))


def _listed(members: DataFrame, group: str, member: str) -> tuple[DataFrame, DataFrame]:
    """Classes (id, w, groups) that share a group with others, and the weights w of those that share none."""
    coded = _coded(_without_nested(_coded(_classes(members, group, member))))
    return coded.where("home is not null").select("id", "w", "groups"), coded.where("home is null").select("w")


def _draws_within(alone: DataFrame, ways: Callable[[int], int]) -> DataFrame:
    """n: the sum over classes of a number of ways that follows from the weight."""
    found = alone.mapInPandas(lambda parts: (pd.DataFrame({"n": [str(sum(ways(int(w)) for w in rows["w"]))]}) for rows in parts), "n string")
    return found.select(F.col("n").cast("decimal(38,0)").alias("n"))


def count_group_cliques(members: DataFrame, group: str, member: str, k: int) -> DataFrame:
    """``matches`` of the k-clique in the graph of members that share a group, exact for groups of any size.

    A clique of classes stands for all ways to draw k members from them, at least one from each; neither classes' pairs nor
    cliques are rows.  Triangles are counted six times, as closed walks.
    """
    classes, alone = _listed(members, group, member)
    times = 6 if k == 3 else 1
    found = count_triangles(classes) if k == 3 else count_cliques(classes, k)
    total = found.unionByName(_draws_within(alone, lambda w: times * math.comb(w, k)))
    return total.agg((F.coalesce(F.sum("n"), F.lit(0)) / F.lit(times)).cast("long").alias("matches"))


def clique_series(adjacent: list[int], weights: list[int], first: list[int]) -> int:
    """The last coefficient of ``first`` times the generating function of a graph's cliques, where a vertex of weight w stands
    for w twins: a clique has the factor (1 + z)^w - 1 for each of its vertices.  ``adjacent`` has bit sets.

    Cliques without a vertex that a pivot does not see may have the pivot or not, so it becomes a factor; those with one are
    counted at the first of them.  A clique thus costs one step for all of its subsets, not one for each.
    """
    k, total = len(first) - 1, 0
    todo = [((1 << len(weights)) - 1, 0, first)]
    while todo:
        rest, free, held = todo.pop()
        low = next((d for d, c in enumerate(held) if c), k + 1)
        while rest and low < k - 1:
            size, pivot, most, bits, seen_by_all = rest.bit_count(), -1, -1, rest, 0
            while bits:
                bit = bits & -bits
                bits ^= bit
                v = bit.bit_length() - 1
                near = (adjacent[v] & rest).bit_count()
                if near == size - 1:
                    seen_by_all |= bit
                    free += weights[v]
                elif near > most:
                    pivot, most = v, near
            if seen_by_all:
                rest ^= seen_by_all
                continue
            apart = rest & ~adjacent[pivot] & ~(1 << pivot)
            while apart:
                v = (apart & -apart).bit_length() - 1
                apart &= apart - 1
                rest &= ~(1 << v)
                ways = [0, *(math.comb(weights[v], d) for d in range(1, k + 1))]
                todo.append((rest & adjacent[v], free, [sum(held[i] * ways[d - i] for i in range(d)) for d in range(k + 1)]))
            free += weights[pivot]
            rest &= adjacent[pivot]
        while rest and low < k:  # of the last factor only the sum of weights counts
            free += weights[(rest & -rest).bit_length() - 1]
            rest &= rest - 1
        total += sum(c * math.comb(free, k - d) for d, c in enumerate(held) if c)
    return total


def bundle_cliques(rows: pd.DataFrame, k: int) -> int:
    """k-cliques whose first class is one of a bundle's own.  ``rows``: id, w, home_n, groups (the home first), own; with an own
    class come all later ones of its groups.

    Classes stand in the order of home's size, home and id, so what a class meets later is the rest of its home, a clique, and
    outsiders, who share smaller groups with it.  Outsiders of the same groups are one vertex, and so are members of the home
    that see the same outsiders.
    """
    rows = rows.drop_duplicates("id")
    rows = rows.assign(home=[g[0] if len(g) else -1 for g in rows["groups"]]).sort_values(["home_n", "home", "id"])
    weights, groups, own = rows["w"].tolist(), [list(map(int, g)) for g in rows["groups"]], rows["own"].tolist()
    members: dict[int, list[int]] = defaultdict(list)
    for v, gs in enumerate(groups):
        for g in gs:
            members[g].append(v)
    homes: dict[int, tuple[set[int], dict[int, int], dict[int, list[int]]]] = {}
    total = 0
    for v, gs in enumerate(groups):
        if not own[v]:
            continue
        ways = [0, *(math.comb(weights[v], d) for d in range(1, k + 1))]
        if not gs:
            total += ways[k]
            continue
        home = gs[0]
        if home not in homes:
            after, within = 0, defaultdict(list)
            behind = {}
            for u in reversed(members[home]):
                behind[u] = after
                after += weights[u]
            for u in members[home]:
                for g in groups[u]:
                    if g != home:
                        within[g].append(u)
            homes[home] = set(members[home]), behind, within
        inside, behind, within = homes[home]
        outside = {u for g in gs[1:] for u in members[g][bisect_right(members[g], v) :]} - inside
        if not outside:
            total += sum(ways[d] * math.comb(behind[v], k - d) for d in range(1, k + 1))
            continue
        seen: dict[int, int] = defaultdict(int)
        for u in outside:
            for g in groups[u]:
                seen[g] += 1
        later = {g: within[g][at:] for g in seen if g in within and (at := bisect_right(within[g], v)) < len(within[g])}
        twins: dict[tuple[int, ...], int] = defaultdict(int)
        lonely = []
        for u in outside:
            if kind := tuple(g for g in groups[u] if seen[g] > 1 or g in later):
                twins[kind] += weights[u]
            else:
                lonely.append(weights[u])
        at_group: dict[int, int] = defaultdict(int)
        for i, kind in enumerate(twins):
            for g in kind:
                at_group[g] |= 1 << i
        sees: dict[int, int] = defaultdict(int)
        for g, us in later.items():
            for u in us:
                sees[u] |= at_group[g]
        kinds: dict[int, int] = defaultdict(int)
        for u, mask in sees.items():
            kinds[mask] += weights[u]
        kinds[0] += behind[v] - sum(kinds.values())
        n, all_kinds = len(twins), (1 << len(kinds)) - 1
        adjacent = []
        for i, kind in enumerate(twins):
            near = sum(1 << t for t, mask in enumerate(kinds) if mask >> i & 1) << n
            for g in kind:
                near |= at_group[g]
            adjacent.append(near)
        adjacent += [mask | all_kinds << n for mask in kinds]
        total += clique_series([near & ~(1 << i) for i, near in enumerate(adjacent)], [*twins.values(), *kinds.values()], ways)
        total += sum(ways[d] * math.comb(w, k - d) for w in lonely for d in range(1, k))
    return total


#: Classes of a home that one bundle has, and classes of a bundle on the average.
BUNDLE_CLASSES = 500


def _coded(classes: DataFrame) -> DataFrame:
    """id, w, home_n, home, groups: classes with numbers in place of groups' names, the group of most classes, the home, first.
    Groups of one class are left out; without any, home is null."""
    each = classes.select("id", "w", F.explode("groups").alias("g"))
    # Numbers are drawn when written, so once.
    known = settle(each.groupBy("g").agg(F.count(F.lit(1)).alias("n")).where("n > 1").withColumn("code", F.monotonically_increasing_id()), "group-codes")
    lists = each.join(known, "g").select("id", "w", F.struct("n", "code").alias("x")).unionByName(classes.select("id", "w", F.lit(None).alias("x")))
    lists = lists.groupBy("id", "w").agg(F.sort_array(F.collect_list("x"), asc=False).alias("gs"))
    home = F.expr("get(gs, 0)")
    return settle(lists.select("id", "w", F.coalesce(home["n"], F.lit(0)).alias("home_n"), home["code"].alias("home"), F.col("gs.code").alias("groups")), "coded-classes")


def _without_nested(coded: DataFrame) -> DataFrame:
    """groups, id, w: a group whose classes all have the same other group as home joins none that the home doesn't, so it goes,
    and classes that only such groups told apart become one."""
    each = coded.select("id", "w", "home", F.explode("groups").alias("g"))
    wide = each.groupBy("g").agg(F.min("home").alias("lo"), F.max("home").alias("hi")).where("lo < hi or lo = g").select("g")
    lists = each.join(wide, "g").groupBy("id", "w").agg(F.sort_array(F.collect_list("g")).alias("groups"))
    folded = lists.groupBy("groups").agg(F.min("id").alias("id"), F.sum("w").alias("w"))
    return settle(folded.unionByName(coded.where("home is null").select("groups", "id", "w")), "classes")


def count_nested_cliques(members: DataFrame, group: str, member: str, k: int, kind: str = "long") -> DataFrame:
    """``matches``, of type ``kind``, of the k-clique in the graph of members that share a group, exact for groups of any size.

    For groups that mostly lie within larger ones, as repeated lines do: no pair of classes and no clique is ever a row.  The
    home of a class is its largest group.  Classes of the same home are bundled with the later members of their groups, and
    each counts the cliques it is the first class of (``bundle_cliques``).  Large homes are dealt over several bundles, each
    with all that come later, so classes are folded as far as they go before.
    """
    coded = _coded(_without_nested(_coded(_classes(members, group, member))))
    spark = members.sparkSession
    bundles = max(4 * spark.sparkContext.defaultParallelism, math.ceil(coded.count() / BUNDLE_CLASSES))
    share = F.pmod(F.xxhash64("id"), F.ceil(F.greatest("home_n", F.lit(1)) / F.lit(BUNDLE_CLASSES)))
    coded = coded.withColumn("bundle", F.pmod(F.xxhash64(F.coalesce("home", "id"), share), F.lit(bundles)).cast("int"))
    spread = coded.select("id", "w", "home_n", "groups", F.col("bundle").alias("at"), F.explode("groups").alias("g"))
    touched = spread.groupBy(F.col("at").alias("bundle"), "g").agg(F.min("home_n").alias("least"))
    together = touched.join(spread, "g").where("home_n >= least").select("bundle", "id", "w", "home_n", "groups", (F.col("at") == F.col("bundle")).alias("own"))
    alone = coded.where("home is null").select("bundle", "id", "w", "home_n", "groups", F.lit(True).alias("own"))
    # So many partitions that their number stays: bundles take more time than their bytes tell.
    found = together.unionByName(alone).repartition(bundles, "bundle").groupBy("bundle").applyInPandas(lambda rows: pd.DataFrame({"n": [str(bundle_cliques(rows, k))]}), "n string")
    return found.agg(F.coalesce(F.sum(F.col("n").cast("decimal(38,0)")), F.lit(0)).cast(kind).alias("matches"))


def count_group_chordal(members: DataFrame, group: str, member: str) -> DataFrame:
    """``matches`` of the chordal square (uq2) in the graph of members that share a group: pairs of common neighbours of each
    edge, where an edge of two classes, or within one, stands for all edges between their members."""
    classes, alone = _listed(members, group, member)
    found = count_common(classes).select(F.col("two").alias("n"))
    total = found.unionByName(_draws_within(alone, lambda w: 6 * math.comb(w, 4)))
    return total.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("matches"))


def _class_degrees(classes: Classes) -> DataFrame:
    """id, w, degree: the neighbours that each member of a class has."""
    both = classes.edges.unionByName(classes.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    far = classes.weighed(both, "dst").groupBy(F.col("src").alias("id")).agg(F.sum("w_dst").alias("far"))
    return classes.weights.join(far, "id", "left").select("id", "w", (F.col("w") - 1 + F.coalesce("far", F.lit(0))).alias("degree"))


def group_stats(members: DataFrame, group: str, member: str) -> DataFrame:
    """``graph_stats`` of the graph of members that share a group, from its classes."""
    d = _class_degrees(group_classes(members, group, member)).where("degree > 0")
    one = d.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("n"), F.expr("cast(coalesce(sum(cast(w as decimal(38,0)) * degree), 0) div 2 as bigint)").alias("m"), F.max("degree").alias("max_degree"))
    return one.select(F.col("n").alias("n_vertices"), F.col("m").alias("n_edges"), F.round(2 * F.col("m") / F.col("n"), 4).alias("avg_degree"), F.round(F.col("m") / F.col("n"), 4).alias("edge_vertex_ratio"), "max_degree", F.lit(1).cast("long").alias("n_labels"))


# --- candidates -------------------------------------------------------------------------------------------------------


def candidate_filter(g: Graph, p: Pattern) -> DataFrame:
    """(q, id): data vertices that may stand for query vertex q, by label, degree and neighbours of each label."""
    near = g.arcs().groupBy("v", "nlabel").agg(F.count(F.lit(1)).alias("d"))
    by = near.groupBy("v").agg(F.sum("d").alias("degree"), F.map_from_entries(F.collect_list(F.struct("nlabel", "d"))).alias("of"))
    rows = g.vertices.join(by, F.col("id") == F.col("v"))
    out = None
    for q in range(p.n):
        want: dict[int, int] = {}
        for w in p.neighbours(q):
            if p.labels[w] is not None:
                want[p.labels[w]] = want.get(p.labels[w], 0) + 1
        conds = [F.col("degree") >= len(p.neighbours(q))]
        conds += [F.col("label") == p.labels[q]] if p.labels[q] is not None else []
        conds += [F.coalesce(F.try_element_at("of", F.lit(label)), F.lit(0)) >= c for label, c in sorted(want.items())]
        one = rows.where(_all(conds)).select(F.lit(q).alias("q"), "id")
        out = one if out is None else out.unionByName(one)
    return out


def restrict(g: Graph, candidates: DataFrame) -> Graph:
    """The graph without vertices that are a candidate for nothing."""
    keep = candidates.select("id").distinct()
    e = g.edges.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return Graph(e, g.vertices.join(keep, "id", "left_semi"), g.directed, g.labelled, g.edge_labelled)


def merge_twins(g: Graph) -> tuple[Graph, DataFrame]:
    """Vertices of equal label and equal neighbours become the smallest of them; also (id, twin) for all vertices.

    Lists of neighbours are told apart by their SHA-256, so that none of them is a key.
    """
    lists = adjacency(g).select("v", F.sha2(F.concat_ws(",", F.col("out").cast("array<string>")), 256).alias("near")).join(g.vertices.withColumnRenamed("id", "v"), "v")
    first = lists.groupBy("label", "near").agg(F.min("v").alias("twin"))
    twin = lists.join(first, ["label", "near"]).select(F.col("v").alias("id"), "twin")
    keep = twin.where("id = twin").select("id")
    return restrict(g, keep), twin


def count_with_twins(matches: DataFrame, twin: DataFrame, p: Pattern) -> DataFrame:
    """``matches`` with injective maps counted for the whole graph, from homomorphic-free maps into the merged one.

    Query vertices on the same merged vertex need different twins: a class of c twins taken by k query vertices gives
    c (c - 1) ... (c - k + 1) choices.  Twins are never adjacent, so only unjoined query vertices can share a class.
    """
    size = twin.groupBy("twin").agg(F.count(F.lit(1)).alias("c"))
    rows, total = matches, F.lit(1).cast("long")  # whole numbers, whose overflow raises
    for v in range(p.n):
        rows = rows.join(size.select(F.col("twin").alias(f"v{v}"), F.col("c").alias(f"c{v}")), f"v{v}")
        taken = F.lit(0)
        for u in range(v):
            taken = taken + (F.col(f"v{u}") == F.col(f"v{v}")).cast("int")
        total = total * F.greatest(F.col(f"c{v}") - taken, F.lit(0).cast("long"))
    return rows.agg(F.coalesce(F.sum(total.cast("decimal(38,0)")), F.lit(0)).cast("long").alias("matches"))


def path_index(g: Graph, p: Pattern) -> DataFrame:
    """(q, parent, id, parent_id): candidate edges along a spanning tree of the query, pruned upwards and then downwards."""
    # Every step is written down: each reads the one before twice, and plans would double with each.
    cand = settle(candidate_filter(g, p), "candidates")
    parent, turn = {}, [0]
    for k in _edge_order(p):
        for a, b in (p.edges[k], p.edges[k][::-1]):
            if a in turn and b not in turn:
                parent[b] = a
                turn.append(b)
    arcs = g.arcs().select(F.col("v").alias("parent_id"), F.col("n").alias("id"))
    of = {q: cand.where(F.col("q") == q).select("id") for q in range(p.n)}
    for q in reversed(turn[1:]):  # a parent needs a candidate below in each of its children
        below = arcs.join(of[q], "id", "left_semi").select(F.col("parent_id").alias("id")).distinct()
        of[parent[q]] = settle(of[parent[q]].join(below, "id", "left_semi"), "candidates")
    out = None
    for q in turn[1:]:  # a child needs a candidate above
        e = settle(arcs.join(of[q], "id", "left_semi").join(of[parent[q]].withColumnRenamed("id", "parent_id"), "parent_id", "left_semi"), "candidate-edges")
        of[q] = e.select("id").distinct()
        rows = e.select(F.lit(q).alias("q"), F.lit(parent[q]).alias("parent"), "id", "parent_id")
        out = rows if out is None else out.unionByName(rows)
    return out


# --- many small graphs ------------------------------------------------------------------------------------------------


def features(db: DataFrame) -> DataFrame:
    """graph_id, feature, n: how often each pair of labels is joined in each graph."""
    pair = F.concat_ws("-", F.least("slabel", "dlabel"), F.greatest("slabel", "dlabel"))
    return db.groupBy("graph_id", pair.alias("feature")).agg(F.count(F.lit(1)).alias("n"))


def wanted_features(p: Pattern) -> dict[str, int]:
    out: dict[str, int] = {}
    for a, b in p.edges:
        lo, hi = sorted((p.labels[a], p.labels[b]))
        out[f"{lo}-{hi}"] = out.get(f"{lo}-{hi}", 0) + 1
    return out


def contains(db: DataFrame, p: Pattern, approx: float | None = None) -> DataFrame:
    """graph_id of the graphs that contain the pattern: those with enough of each feature are verified by joins within
    the graph.  With ``approx`` no verification: graphs with at least that share of the query's features, and the share."""
    want = wanted_features(p)
    have = features(db)
    enough = F.lit(0)
    for f, c in want.items():
        enough = enough + F.least(F.max(F.when(F.col("feature") == f, F.col("n")).otherwise(0)), F.lit(c))
    share = have.groupBy("graph_id").agg((enough / F.lit(float(sum(want.values())))).alias("share"))
    if approx is not None:
        return share.where(F.col("share") >= approx)
    pool = db.join(share.where("share >= 1").select("graph_id"), "graph_id", "left_semi")
    arcs = pool.select("graph_id", F.col("src").alias("v"), F.col("slabel").alias("vl"), F.col("dst").alias("n"), F.col("dlabel").alias("nl"))
    arcs = arcs.unionByName(arcs.select("graph_id", F.col("n").alias("v"), F.col("nl").alias("vl"), F.col("v").alias("n"), F.col("vl").alias("nl")))
    out, bound = None, []
    for k in _edge_order(p):
        a, b = p.edges[k]
        one = arcs.where((F.col("vl") == p.labels[a]) & (F.col("nl") == p.labels[b])).select("graph_id", F.col("v").alias(f"v{a}"), F.col("n").alias(f"v{b}"))
        out = one if out is None else out.join(one, ["graph_id", *(f"v{v}" for v in (a, b) if v in bound)])
        for v in (a, b):
            if v not in bound:
                for u in bound:
                    out = out.where(F.col(f"v{u}") != F.col(f"v{v}")) if u != v else out
                bound.append(v)
        if len(bound) == 2 and k == _edge_order(p)[0]:
            out = out.where(F.col(f"v{a}") != F.col(f"v{b}"))
    return out.select("graph_id").distinct()
