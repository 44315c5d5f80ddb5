"""The rule table, the plan and the kernels against brute force on random graphs."""

from itertools import combinations
from math import comb

import numpy as np
import pytest

from quadlets.operators import kernels
from quadlets.operators.baselines import Pattern, match_local
from quadlets.plans import catalogue, measures
from quadlets.schemas import PATTERN_EDGES, SPANNING, TYPES, inverse_spanning


def brute(edges):
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    out = {}
    for four in combinations(sorted(near), 4):
        deg = sorted(len(near[x] & set(four)) for x in four)
        kind = {(1, 1, 2, 2): "path", (1, 1, 1, 3): "star", (2, 2, 2, 2): "square", (1, 2, 2, 3): "tailed", (2, 2, 3, 3): "diamond", (3, 3, 3, 3): "k4"}.get(tuple(deg))
        if kind:
            out[four] = kind
    return out


def random_graph(seed):
    rng = np.random.default_rng(seed)
    n = int(rng.integers(4, 10))
    return [(a, b) for a, b in combinations(range(n), 2) if rng.random() < rng.uniform(0.2, 0.9)]


def local(edges):
    e = np.array(edges, np.int64).reshape(-1, 2)
    return kernels.quads_local(e[:, 0], e[:, 1])


def listed(g, blocks):
    out = []
    for f in blocks:
        ids = np.sort(g.ids[np.stack([f.u, f.v, f.w, f.z])], 0).T
        out += [(tuple(i), TYPES[c]) for i, c in zip(ids.tolist(), f.code.tolist())]
    return out


@pytest.mark.parametrize("seed", range(120))
def test_one_pass_kernel(seed):
    edges = random_graph(seed)
    if not edges:
        return
    found = listed(*local(edges))
    assert len(found) == len(set(found))
    assert dict(found) == brute(edges)


@pytest.mark.parametrize("seed", range(60))
@pytest.mark.parametrize("rho", [1, 2, 3, 5])
def test_tasks_find_each_once(seed, rho):
    """Every task on its own arcs with random colours: all together find every graphlet once."""
    edges = random_graph(seed)
    if not edges:
        return
    e = np.array(edges)
    a, b = np.concatenate([e[:, 0], e[:, 1]]), np.concatenate([e[:, 1], e[:, 0]])
    deg = np.bincount(a, minlength=10)
    color = np.random.default_rng(seed).integers(0, rho, 10)
    found = []
    for colors in catalogue.task_colors(rho):
        sets = catalogue.task_arcs(colors)
        pick = np.array([(x, y) in sets for x, y in zip(color[a], color[b])])
        if pick.any():
            g = kernels.LocalGraph.build(a[pick], b[pick], deg[a[pick]], deg[b[pick]], color[a[pick]], color[b[pick]])
            found += listed(g, kernels.quads(g, TYPES, catalogue.task_tuples(colors, rho)))
    assert len(found) == len(set(found))
    assert dict(found) == brute(edges)


def count(edges):
    g, blocks = local(edges)
    n = np.zeros(6, int)
    for f in blocks:
        n += np.bincount(f.code, minlength=6)
    return dict(zip(TYPES, n.tolist()))


def only(**k):
    return {t: k.get(t, 0) for t in TYPES}


def test_toys():
    assert count([(1, 4), (2, 4), (3, 4), (4, 5), (4, 6), (5, 6)]) == only(star=7, tailed=3)
    assert count(list(combinations(range(7), 2))) == only(k4=comb(7, 4))
    assert count([(0, i) for i in range(1, 8)]) == only(star=comb(7, 3))
    assert count([(i, (i + 1) % 6) for i in range(6)]) == only(path=6)
    assert count([(0, 1), (1, 2), (2, 3), (0, 3)]) == only(square=1)
    a, b = 4, 5
    assert count([(x, a + y) for x in range(a) for y in range(b)]) == only(square=comb(a, 2) * comb(b, 2), star=a * comb(b, 3) + b * comb(a, 3))


def test_type_mask():
    edges = random_graph(7)
    g, blocks = kernels.quads_local(np.array(edges)[:, 0], np.array(edges)[:, 1], ("k4", "square"))
    assert dict(listed(g, blocks)) == {k: t for k, t in brute(edges).items() if t in ("k4", "square")}


@pytest.mark.parametrize("rho", range(1, 9))
def test_catalogue(rho):
    tasks = catalogue.tasks(rho)
    assert sum(len(t) for _, t in tasks) == rho**4
    assert [c for c, _ in tasks] == sorted(catalogue.task_colors(rho)) or rho == 1
    assert catalogue.n_tasks(rho) == (len(tasks) if rho != 1 else 1)
    for colors, tuples in tasks:
        assert sorted(map(tuple, catalogue.task_tuples(colors, rho).tolist())) == sorted(tuples)
        assert catalogue.unpack_colors(catalogue.pack_colors(colors)) == colors


def test_plan_facts():
    assert catalogue.color_set((2, 0, 1, 0)) == (0, 1, 2)
    assert [catalogue.n_tasks(r) for r in (8, 12, 16, 20, 25)] == [154, 781, 2500, 6175, 15250]
    assert len(catalogue.task_tuples((0, 1, 2, 3), 8)) == 24 and len(catalogue.task_tuples((0, 1, 2), 8)) == 36
    assert [len(catalogue.task_arcs(c)) for c in ((0, 1, 2, 3), (0, 1, 2), (0, 1))] == [12, 9, 4]
    assert catalogue.reads(4, 403, 302) == 1814 and catalogue.group_reads(4, 403) == 1209
    assert abs(measures.expected_duplicates(16)["k4"] - 35.9) < 0.1


def test_matrix_inverse():
    assert (np.array(SPANNING) @ np.array(inverse_spanning()) == np.eye(6, dtype=int)).all()


@pytest.mark.parametrize("name", TYPES)
def test_matcher_counts_spanning_copies(name):
    edges = random_graph(11)
    e = np.array(edges)
    g, _ = kernels.quads_local(e[:, 0], e[:, 1])
    found = sum(r.shape[1] for r in match_local(g, PATTERN_EDGES[name]))
    induced = {t: list(brute(edges).values()).count(t) for t in TYPES}
    assert found == sum(f * induced[t] for f, t in zip(SPANNING[TYPES.index(name)], TYPES))


def test_pattern_constraints_leave_one():
    assert len(Pattern.named("k4").automorphisms()) == 24
    assert len(Pattern(5, tuple(combinations(range(5), 2))).automorphisms()) == 120
