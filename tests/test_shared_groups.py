"""Counts from lists of groups against brute force over members."""

from itertools import combinations

import numpy as np
import pytest

from motifjoin import workloads
from motifjoin.operators import reductions, shared_groups
from motifjoin.operators.shared_groups import Lists


def tangled(seed: int, most: int) -> Lists:
    rng = np.random.default_rng(seed)
    sets = [np.unique(rng.integers(0, 7, rng.integers(1, 5))) for _ in range(12)]
    of = np.unique(np.concatenate(sets), return_inverse=True)[1]
    return Lists(rng.integers(1, most + 1, 12), np.concatenate(([0], np.cumsum([len(x) for x in sets]))), of, np.array([0, 5, 9, 12]))


def copied(m: Lists) -> list[list[bool]]:
    of = [set(map(int, m.groups_of(v))) for v in range(m.n) for _ in range(m.w[v])]
    return [[i != j and bool(a & b) for j, b in enumerate(of)] for i, a in enumerate(of)]


@pytest.mark.parametrize("seed", range(6))
@pytest.mark.parametrize("most", [1, 3])
def test_common_neighbours_and_cliques_of_classes(monkeypatch, seed, most):
    m = tangled(seed, most)
    near = np.array(copied(m)).astype(int)
    common = (near @ near)[np.triu(near, 1) > 0]
    tasks = [(0, [0, 1]), (0, [2]), (1, [1, 2]), (2, [2])]
    for dense in (shared_groups.DENSE_GROUPS, 0):
        monkeypatch.setattr(shared_groups, "DENSE_GROUPS", dense)
        found = [shared_groups.common_sums(m, *t) for t in tasks]
        assert [sum(x) for x in zip(*found, strict=True)] == [common.sum(), (common * (common - 1) // 2).sum()]
        assert sum(shared_groups.triangle_sums(m, *t) for t in tasks) == 2 * common.sum()
    monkeypatch.setattr(shared_groups, "SPLIT", 2)
    for k in (2, 3, 4, 5) if len(near) < 25 else (3,):
        want = sum(all(near[a, b] for a, b in combinations(c, 2)) for c in combinations(range(len(near)), k))
        assert sum(shared_groups.cliques_from(m.sorted_by_reach(), range(r, m.n, 3), k) for r in range(3)) == want


@pytest.mark.parametrize("k", [4, 5])
def test_no_pair_or_clique_of_classes_is_a_row(spark, monkeypatch, k):
    for name in ("pairs_within", "clique_tuples"):
        monkeypatch.setattr(reductions, name, lambda *a: pytest.fail("pairs or cliques are spelt out"))
    # Members of one large group, each in a group with the next one besides, so that no two are alike; three without others.
    rows = [(0, m) for m in range(40)] + [(1 + m, (m + d) % 40 if m % 2 else 100 + m // 2 * d) for m in range(40) for d in (0, 1)] + [(99, m) for m in (200, 201, 202, 203, 204)]
    sets: dict[int, set[int]] = {}
    for g, m in rows:
        sets.setdefault(m, set()).add(g)
    near = {m: {n for n in sets if n != m and sets[m] & sets[n]} for m in sets}
    count = lambda pool, j: len(pool) if j == 1 else sum(count({n for n in pool if n > m} & near[m], j - 1) for m in pool)
    found = reductions.count_group_cliques(spark.createDataFrame(rows, "g int, m long"), "g", "m", k)
    assert found.first()["matches"] == count(set(sets), k)


@pytest.mark.parametrize("name", ["triangle", "uq2"])
def test_common_neighbours_without_pairs_as_rows(spark, monkeypatch, name):
    for step in ("pairs_within", "forward_triangles"):
        monkeypatch.setattr(reductions, step, lambda *a: pytest.fail("pairs or triangles are spelt out"))
    m = tangled(7, 3)
    near = np.array(copied(m)).astype(int)
    common = (near @ near)[np.triu(near, 1) > 0]
    rows = [(int(g), i) for i, v in enumerate(np.repeat(np.arange(m.n), m.w)) for g in m.groups_of(v)] + [(90, 100 + i) for i in range(6)]
    table = spark.createDataFrame(rows, "g int, m long")
    if name == "triangle":
        assert reductions.count_group_cliques(table, "g", "m", 3).first()["matches"] == common.sum() // 3 + 20
    else:
        assert reductions.count_group_chordal(table, "g", "m").first()["matches"] == (common * (common - 1) // 2).sum() + 15 * 6


def test_pairs_of_documents_classes_are_never_broadcast(spark, tmp_path, monkeypatch):
    for step in ("pairs_within", "forward_triangles"):
        monkeypatch.setattr(reductions, step, lambda *a: pytest.fail("pairs or triangles are spelt out"))
    line, rings = "a line that thirty documents have", ["a line of two neighbours, number %03d" % k for k in range(30)]
    texts = [f"{line}\n{rings[k]}\n{rings[(k + 1) % 30]}" for k in range(30)] + [rings[0], f"{rings[0]}\n{rings[7]}"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    sets = [set(t.split("\n")) for t in texts]
    near = np.array([[i != j and bool(a & b) for j, b in enumerate(sets)] for i, a in enumerate(sets)]).astype(int)
    common = (near @ near)[np.triu(near, 1) > 0]
    assert workloads.queries()["shared_line_all_uq2_count"](spark, str(tmp_path)).first()["matches"] == (common * (common - 1) // 2).sum()
