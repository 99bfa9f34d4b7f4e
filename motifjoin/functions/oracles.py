"""Independent answers: SQL made from a pattern edge by edge, and backtracking."""

from __future__ import annotations

from collections import defaultdict

from motifjoin.plans.pattern import Pattern
from motifjoin.sources.tables import ranked_sql


def pattern_sql(p: Pattern, order=None, semantics: str = "iso", induced: bool = False, edges: str = "gb") -> str:
    """SELECT of v0, v1, ... from a table of both directions of all edges (src, dst, sl, dl)."""
    triangle = any(p.neighbours(a) & p.neighbours(b) for a, b in p.edges)
    if triangle or p.n > 4 and all(x is None for x in p.labels):
        return stepwise_sql(p, order, semantics, induced, edges)
    order = p.order if order is None else order
    at: dict[int, str] = {}
    joins, conds = [], []
    left = list(range(len(p.edges)))
    while left:
        k = next((k for k in left if set(p.edges[k]) & at.keys()), left[0])
        left.remove(k)
        a, b = p.edges[k]
        if b in at and a not in at and not p.directed:
            a, b = b, a
        on = [f"e{k}.{end} = {at[v]}" for v, end in ((a, "src"), (b, "dst")) if v in at]
        joins.append(f"{edges} e{k}" if not joins else f"JOIN {edges} e{k} ON {' AND '.join(on)}")
        for v, end, label in ((a, "src", "sl"), (b, "dst", "dl")):
            if v not in at:
                at[v] = f"e{k}.{end}"
                if p.labels[v] is not None:
                    conds.append(f"e{k}.{label} = {p.labels[v]}")
        if p.elabels[k] is not None:
            conds.append(f"e{k}.el = {p.elabels[k]}")
    conds += [f"{at[a]} < {at[b]}" for a, b in sorted(order)] if semantics == "iso" else []
    if semantics == "iso":
        conds += [f"{at[a]} <> {at[b]}" for a in range(p.n) for b in range(a + 1, p.n)]
    if induced:
        conds += [f"NOT EXISTS (SELECT 1 FROM {edges} x WHERE x.src = {at[a]} AND x.dst = {at[b]})" for a in range(p.n) for b in range(a + 1, p.n) if frozenset((a, b)) not in p.pairs]
    cols = ", ".join(f"{at[v]} AS v{v}" for v in range(p.n))
    return f"SELECT {cols} FROM {' '.join(joins)}" + (f" WHERE {' AND '.join(conds)}" if conds else "")


def stepwise_sql(p: Pattern, order=None, semantics: str = "iso", induced: bool = False, edges: str = "gb") -> str:
    """Like ``pattern_sql``, one step per query vertex, each written down before the next, so that DuckDB cannot put off an
    edge that closes a cycle: a step joins the new vertex along one edge and looks the others up.
    """
    order = p.order if order is None else order
    turn = [max(range(p.n), key=lambda v: (len(p.neighbours(v)), p.labels[v] is not None, -v))]
    while len(turn) < p.n:
        turn.append(max((v for v in range(p.n) if v not in turn and p.neighbours(v) & set(turn)), key=lambda v: (len(p.neighbours(v) & set(turn)), p.labels[v] is not None, -v)))

    def ends(k: int, v: int) -> tuple[str, str, str]:
        """Columns of edge k at the new vertex, at the bound one, and the label at the new one."""
        away = p.edges[k][1] == v
        return ("dst", "src", "dl") if away or not p.directed else ("src", "dst", "sl")

    steps, root = [], turn[0]
    first = f"SELECT DISTINCT src AS v{root} FROM {edges}" + (f" WHERE sl = {p.labels[root]}" if p.labels[root] is not None else "")
    if p.directed:
        first = f"SELECT DISTINCT id AS v{root} FROM (SELECT src AS id, sl AS l FROM {edges} UNION ALL SELECT dst, dl FROM {edges})" + (f" WHERE l = {p.labels[root]}" if p.labels[root] is not None else "")
    steps.append(f"s0 AS MATERIALIZED ({first})")
    for i, v in enumerate(turn[1:], 1):
        bound, joins, conds, at = turn[:i], [], [], ""
        for k, e in enumerate(p.edges):
            if v not in e or not set(e) - {v} <= set(bound):
                continue
            w = e[0] if e[1] == v else e[1]
            new, old, label = ends(k, v)
            mine = [f"{label} = {p.labels[v]}"] if p.labels[v] is not None else []
            mine += [f"el = {p.elabels[k]}"] if p.elabels[k] is not None else []
            if at:
                conds.append(f"(s.v{w}, {at}) IN (SELECT ({old}, {new}) FROM {edges}{' WHERE ' if mine else ''}{' AND '.join(mine)})")
                continue
            joins.append(f"JOIN {edges} e{k} ON e{k}.{old} = s.v{w}")
            at = f"e{k}.{new}"
            conds += [f"e{k}.{x}" for x in mine]
        if semantics == "iso":
            conds += [f"s.v{a} < {at}" if b == v else f"{at} < s.v{b}" for a, b in sorted(order) if v in (a, b) and {a, b} - {v} <= set(bound)]
            conds += [f"s.v{u} <> {at}" for u in bound]
        if induced:
            conds += [f"NOT EXISTS (SELECT 1 FROM {edges} x WHERE x.src = s.v{u} AND x.dst = {at})" for u in bound if frozenset((u, v)) not in p.pairs]
        where = f" WHERE {' AND '.join(conds)}" if conds else ""
        steps.append(f"s{i} AS MATERIALIZED (SELECT {', '.join(f's.v{u}' for u in bound)}, {at} AS v{v} FROM s{i - 1} s {' '.join(joins)}{where})")
    cols = ", ".join(f"v{v}" for v in range(p.n))
    return f"SELECT {cols} FROM (WITH {', '.join(steps)} SELECT {cols} FROM s{p.n - 1})"


def match_sql(graph: str, p: Pattern, output: str = "tuples", **kw) -> str:
    body = pattern_sql(p, **kw)
    if output == "count":
        body = f"SELECT count(*) AS matches FROM ({body})"
    elif output == "per_vertex":
        each = " UNION ALL ".join(f"SELECT v{v} AS id FROM m" for v in range(p.n))
        return f"{ranked_sql(graph)}, m AS ({body}) SELECT id, count(*) AS matches FROM ({each}) GROUP BY id"
    return f"{ranked_sql(graph)} {body}"


def backtrack(edges, p: Pattern, order=None, labels: dict[int, int] | None = None, mode: str = "connected", filtered: bool = False) -> list[tuple[int, ...]]:
    """All matches by extending a map vertex by vertex; for small graphs on the driver, as a test oracle.

    ``mode`` naive takes query vertices as numbered, connected always one next to those mapped; ``filtered`` keeps only
    candidates with enough neighbours of each label.
    """
    order = p.order if order is None else order
    near: dict[int, set[int]] = defaultdict(set)
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    label = labels or {}
    turn = list(range(p.n))
    if mode == "connected":
        turn = [0]
        while len(turn) < p.n:
            turn.append(next(v for v in range(p.n) if v not in turn and p.neighbours(v) & set(turn)))
    pool = {v: [u for u in near if p.labels[v] is None or label.get(u) == p.labels[v]] for v in range(p.n)}
    if filtered:
        def enough(u: int, v: int) -> bool:
            if len(near[u]) < len(p.neighbours(v)):
                return False
            want: dict[int, int] = defaultdict(int)
            for w in p.neighbours(v):
                if p.labels[w] is not None:
                    want[p.labels[w]] += 1
            return all(sum(label.get(x) == l for x in near[u]) >= c for l, c in want.items())

        pool = {v: [u for u in us if enough(u, v)] for v, us in pool.items()}
    out, image = [], {}

    def step(k: int) -> None:
        if k == p.n:
            out.append(tuple(image[v] for v in range(p.n)))
            return
        v = turn[k]
        bound = [w for w in p.neighbours(v) if w in image]
        options = set.intersection(*(near[image[w]] for w in bound)) & set(pool[v]) if bound else pool[v]
        for u in options:
            if u in image.values():
                continue
            if any((a == v and b in image and u >= image[b]) or (b == v and a in image and image[a] >= u) for a, b in order):
                continue
            image[v] = u
            step(k + 1)
            del image[v]

    step(0)
    return out
