"""Query graphs: text form, shape tests, automorphisms, symmetry breaking, adaptation of richer queries."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import cached_property
from itertools import combinations, permutations
from math import factorial


@dataclass(frozen=True)
class Pattern:
    """``n`` vertices 0..n-1; edges as pairs (i < j unless directed); labels are None where any will do."""

    n: int
    edges: tuple[tuple[int, int], ...]
    labels: tuple[int | None, ...] = ()
    elabels: tuple[int | None, ...] = ()
    directed: bool = False
    names: tuple[str, ...] = ()

    def __post_init__(self):
        norm = [(a, b) if self.directed or a < b else (b, a) for a, b in self.edges]
        if any(a == b or not (0 <= a < self.n and 0 <= b < self.n) for a, b in norm) or len(set(norm)) < len(norm):
            raise ValueError("edges must join two different vertices, once")
        el = self.elabels or (None,) * len(norm)
        order = sorted(range(len(norm)), key=lambda k: norm[k])
        object.__setattr__(self, "edges", tuple(norm[k] for k in order))
        object.__setattr__(self, "elabels", tuple(el[k] for k in order))
        object.__setattr__(self, "labels", self.labels or (None,) * self.n)
        object.__setattr__(self, "names", self.names or tuple(f"v{i}" for i in range(self.n)))

    @staticmethod
    def of(text: str, **kw) -> Pattern:
        """From ``"01 12 02"``: one digit per vertex."""
        edges = tuple((int(a), int(b)) for a, b in text.split())
        return Pattern(1 + max(max(e) for e in edges), edges, **kw)

    @staticmethod
    def parse(text: str, label_codes: dict[str, int] | None = None, edge_codes: dict[str, int] | None = None) -> Pattern:
        """From ``"a:order-p:part, a-s:supplier"``; ``->`` makes it directed, ``-[x]-`` and ``-[x]->`` give edge labels."""
        names: list[str] = []
        labels: dict[str, int | None] = {}
        edges, elabels, directed = [], [], False
        for part in filter(None, map(str.strip, text.split(","))):
            m = re.fullmatch(r"(\w+)(?::(\w+))?\s*-(?:\[(\w+)\]-)?(>?)\s*(\w+)(?::(\w+))?", part)
            if not m:
                raise ValueError(f"cannot read {part!r}")
            for name, label in ((m[1], m[2]), (m[5], m[6])):
                if name not in names:
                    names.append(name)
                    labels[name] = None
                if label is not None:
                    labels[name] = (label_codes or {}).get(label, int(label) if label.isdigit() else None)
                    if labels[name] is None:
                        raise ValueError(f"unknown label {label!r}")
            directed |= bool(m[4])
            edges.append((names.index(m[1]), names.index(m[5])))
            elabels.append(None if m[3] is None else (edge_codes or {}).get(m[3], int(m[3]) if m[3].isdigit() else None))
        return Pattern(len(names), tuple(edges), tuple(labels[x] for x in names), tuple(elabels), directed, tuple(names))

    @cached_property
    def pairs(self) -> frozenset[frozenset[int]]:
        return frozenset(map(frozenset, self.edges))

    def neighbours(self, v: int) -> set[int]:
        return {b if a == v else a for a, b in self.edges if v in (a, b)}

    def connected(self) -> bool:
        return spans_connected(self.edges) and {v for e in self.edges for v in e} == set(range(self.n))

    def is_clique(self) -> bool:
        return len(self.pairs) == self.n * (self.n - 1) // 2

    def star_roots(self) -> list[int]:
        return [v for v in range(self.n) if self.edges and all(v in e for e in self.edges)]

    def is_star(self) -> bool:
        return bool(self.star_roots())

    @cached_property
    def automorphisms(self) -> list[tuple[int, ...]]:
        """Vertex permutations that keep edges, directions and labels; found by extension, vertex by vertex."""
        kind = {e: l for e, l in zip(self.edges, self.elabels, strict=True)}
        if not self.directed:
            kind |= {(b, a): l for (a, b), l in kind.items()}
        found: list[tuple[int, ...]] = []

        def extend(image: list[int]) -> None:
            v = len(image)
            if v == self.n:
                found.append(tuple(image))
                return
            for u in range(self.n):
                if u in image or self.labels[u] != self.labels[v]:
                    continue
                if all(kind.get((w, v), -1) == kind.get((image[w], u), -1) and kind.get((v, w), -1) == kind.get((u, image[w]), -1) for w in range(v)):
                    extend([*image, u])

        extend([])
        return found

    @cached_property
    def order(self) -> frozenset[tuple[int, int]]:
        """Pairs (i, j) with f(i) < f(j) that leave one match per subgraph: fix the vertices of orbits one after another."""
        group, out = self.automorphisms, set()
        while len(group) > 1:
            v = min(v for v in range(self.n) if len({a[v] for a in group}) > 1)
            out |= {(v, u) for u in {a[v] for a in group} - {v}}
            group = [a for a in group if a[v] == v]
        return frozenset(out)

    def sub(self, mask: int) -> tuple[tuple[int, int], ...]:
        return tuple(e for k, e in enumerate(self.edges) if mask >> k & 1)


def spans_connected(edges: Iterable[tuple[int, int]]) -> bool:
    edges = list(edges)
    if not edges:
        return False
    seen, grown = set(edges[0]), True
    while grown:
        more = {v for e in edges if seen & set(e) for v in e} - seen
        seen |= more
        grown = bool(more)
    return all(seen >= set(e) for e in edges)


def order_share(vertices: Iterable[int], order: Iterable[tuple[int, int]]) -> float:
    """The share of the arrangements of the vertices that an order allows."""
    vs = sorted(vertices)
    rules = [(a, b) for a, b in order if a in vs and b in vs]
    if not rules:
        return 1.0
    touched = sorted({x for r in rules for x in r})
    below = [sum(1 << touched.index(a) for a, b in rules if b == v) for v in touched]
    # Ways to lay the vertices down one after another, each behind those that must stand before it.
    ways = [1] + [0] * ((1 << len(touched)) - 1)
    for laid, n in enumerate(ways):
        for k, need in enumerate(below) if n else ():
            if not laid >> k & 1 and need & ~laid == 0:
                ways[laid | 1 << k] += ways[laid]
    return ways[-1] / factorial(len(touched))


@dataclass(frozen=True)
class RawPattern:
    """A richer query: directed labelled edges with hop counts, negated edges, property conditions."""

    labels: dict[str, int | None]
    edges: tuple[tuple[str, str, int | None, int], ...]  # from, to, edge label, hops
    negated: tuple[tuple[str, str], ...] = ()
    properties: dict[str, str] = field(default_factory=dict)


def adapt(raw: RawPattern, keep_direction: bool = False, keep_edge_labels: bool = False) -> Pattern:
    """The four rules: no directions or edge labels, one hop for many, no negated edges, no properties but the type."""
    names = list(raw.labels)
    edges: dict[tuple[int, int], int | None] = {}
    for a, b, label, _hops in raw.edges:
        i, j = names.index(a), names.index(b)
        key = (i, j) if keep_direction else (min(i, j), max(i, j))
        edges.setdefault(key, label if keep_edge_labels else None)
    return Pattern(len(names), tuple(edges), tuple(raw.labels.values()), tuple(edges.values()), keep_direction, tuple(names))


def connected_patterns(n: int) -> list[Pattern]:
    """All connected graphs on n vertices, one of each kind."""
    pairs, seen, out = list(combinations(range(n), 2)), set(), []
    for size in range(n - 1, len(pairs) + 1):
        for edges in combinations(pairs, size):
            p = Pattern(n, edges)
            if not p.connected():
                continue
            form = min(tuple(sorted(tuple(sorted((q[a], q[b]))) for a, b in edges)) for q in permutations(range(n)))
            if form not in seen:
                seen.add(form)
                out.append(Pattern(n, form))
    return out


#: Fixed shapes: the unlabelled queries, and more for tests.
UNLABELLED = {
    "uq1": "01 12 23 03",
    "uq2": "01 12 23 03 13",
    "uq3": "01 02 03 12 13 23",
    "uq4": "01 12 23 34 04 14",
    "uq5": "01 02 03 04 12 13 14 23 24 34",
    "wedge": "01 02",
    "star3": "01 02 03",
    "triangle": "01 02 12",
    "tailed_triangle": "01 02 12 03",
    "cycle5": "01 12 23 34 04",
    "cycle6": "01 12 23 34 45 05",
    "bow_tie": "01 02 12 03 04 34",
    "bipartite23": "02 03 04 12 13 14",
    "clique5_less_edge": "01 02 03 04 12 13 14 23 24",
    "wheel4": "01 12 23 03 04 14 24 34",
    "strip6": "01 02 12 13 23 24 34 35 45",
}

#: Labels of the entity graph, in the order of their codes.
ENTITY_LABELS = ("order", "part", "customer", "supplier", "brand", "nation", "ptype", "segment", "region", "priority", "status")

#: Fixed shapes: the labelled queries on the entity graph.
LABELLED = {
    "lq1": "a:order-p:part, b:order-p, a-s:supplier, b-s",
    "lq2": "o:order-p:part, o-s:supplier, p-s",
    "lq3": "n:nation-c:customer, c-o:order, o-s:supplier, s-n",
    "lq4": "r:region-n:nation, n-c:customer, c-o:order",
    "lq5": "n:nation-c:customer, c-o:order, o-p:part, p-q:order, q-d:customer, d-n",
    "lq6": "o:order-p:part, o-s:supplier, p-s, p-b:brand, s-n:nation",
}


def unlabelled(name: str) -> Pattern:
    return Pattern.of(UNLABELLED[name])


def labelled(name: str) -> Pattern:
    return Pattern.parse(LABELLED[name], {x: k for k, x in enumerate(ENTITY_LABELS)})
