"""Local kernels against brute force and published facts."""

import hashlib
import itertools
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from cliquespark.functions import timemodel
from cliquespark.operators import kernel as K
from cliquespark.operators import splitters

NINE = [(1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4), (4, 5), (4, 6), (5, 6), (6, 7), (7, 8), (8, 9), (1, 9), (5, 7)]


def md5_random(n, density, seed=42):
    limit = f"{int(density * 2**32):08x}"
    return K.BitGraph.from_edges([(u, v) for u in range(n) for v in range(u + 1, n) if hashlib.md5(f"{seed}:{u}:{v}".encode()).hexdigest()[:8] < limit], range(n))


def coding(n, d):
    return K.BitGraph.from_edges([(a, b) for a in range(1 << n) for b in range(a + 1, 1 << n) if (a ^ b).bit_count() >= d], range(1 << n))


def by_trial(g):
    return max(len(s) for k in range(g.n + 1) for s in itertools.combinations(range(g.n), k) if all(g.adj[a] >> b & 1 for a, b in itertools.combinations(s, 2)))


def test_nine_vertices():
    g = K.BitGraph.from_edges(NINE)
    order = K.degree_order(g.adj, g.everything)
    assert [g.ids[v] for v in order] == [4, 3, 2, 1, 6, 5, 7, 9, 8]
    assert {g.ids[v]: c for v, c in K.greedy_colors(g.adj, order).items()} == {1: 4, 2: 3, 3: 2, 4: 1, 5: 3, 6: 2, 7: 1, 8: 2, 9: 1}
    assert [g.ids[v] for v in K.color_order(g.adj, g.everything)] == [1, 2, 5, 3, 6, 8, 4, 7, 9]
    assert K.all_maximum(g) == [[1, 2, 3, 4]]


@pytest.mark.parametrize("edges,n,omega,ways", [
    ([], 0, 0, 0), ([], 1, 1, 1), ([], 5, 1, 5), (list(itertools.combinations(range(7), 2)), 7, 7, 1), ([(i, (i + 1) % 5) for i in range(5)], 5, 2, 5),
    ([(a, b) for a in range(4) for b in range(4, 8)], 8, 2, 16), ([*itertools.combinations(range(4), 2), *itertools.combinations(range(3, 7), 2)], 7, 4, 2),
    ([(a, b) for a, b in itertools.combinations(range(10), 2) if a // 2 != b // 2], 10, 5, 32)])
def test_hand_graphs(edges, n, omega, ways):
    g = K.BitGraph.from_edges(edges, range(n))
    assert len(K.solve_local(g)) == omega
    assert len(K.all_maximum(g)) == ways


@settings(max_examples=120, deadline=None)
@given(st.integers(0, 9), st.floats(0, 1), st.integers(0, 10**6))
def test_solvers_agree_with_trial(n, p, seed):
    rng = random.Random(seed)
    g = K.BitGraph.from_edges([(a, b) for a in range(n) for b in range(a + 1, n) if rng.random() < p], range(n))
    want = by_trial(g)
    for name in K.SOLVERS:
        q = K.solve_local(g, name)
        assert len(q) == want and all(g.adj[a] >> b & 1 for a, b in itertools.combinations(q, 2)), name
    assert len(K.solve_local(g, recolor="inherit")) == want
    assert K.color_bound(g.adj, g.everything) >= want
    assert len(K.greedy_clique(g.adj, g.everything)) <= want
    if n:
        colors = K.optimal_colors(g.adj, K.degree_order(g.adj, g.everything))
        assert max(colors.values()) >= want and all(colors[a] != colors[b] for a in range(n) for b in K.bits(g.adj[a]))


@pytest.mark.parametrize("n,d,size", [(5, 3, 4), (6, 3, 8), (6, 4, 4), (7, 4, 8), (7, 5, 2)])
def test_code_sizes(n, d, size):
    assert len(K.solve_local(coding(n, d))) == size


@pytest.mark.parametrize("n,density,size,omega", [(100, 0.1, 483, 4), (100, 0.5, 2467, 10), (100, 0.7, 3498, 15), (200, 0.5, 10015, 11)])
def test_random_graphs(n, density, size, omega):
    g = md5_random(n, density)
    assert (g.m, len(K.solve_local(g))) == (size, omega)


def test_incumbent_path_and_budget():
    g = md5_random(100, 0.5)
    assert K.colour_bound_search(g.adj, g.everything, 10).best is None
    assert len(K.colour_bound_search(g.adj, g.everything, 9).best) == 10
    assert K.colour_bound_search(g.adj, g.everything, 12, 2).best is None
    assert len(K.colour_bound_search(g.adj, g.everything, 11, 3).best) == 10
    assert not K.colour_bound_search(g.adj, g.everything, budget=5).proved


def test_splitters():
    blocks = np.kron(np.eye(4, dtype=np.int64), np.ones((16, 16), np.int64)) - np.eye(64, dtype=np.int64)
    side = splitters.swap_bisection(blocks[:32, :32])
    assert side.sum() == 16 and len(set(side[:16])) == 1
    part = splitters.spectral_parts(blocks, 4)
    assert sorted(np.bincount(part)) == [16] * 4
    found = splitters.description_clusters(blocks)
    assert found.max() + 1 >= 2 and all(len(set(found[k * 16: k * 16 + 16])) == 1 for k in range(4))
    assert splitters.description_clusters(np.ones((12, 12), np.int64) - np.eye(12, dtype=np.int64)).max() == 0
    assert sorted(set(splitters.multilevel_parts(blocks, 4))) == [0, 1, 2, 3]


def test_time_model_recovers_itself():
    truth = timemodel.EXAMPLE_MODEL
    grid = [(n, d) for n in range(100, 1001, 50) for d in np.arange(0.1, 0.7, 0.05)]
    n, d = np.array(grid).T
    sec = truth.predict(n, d)
    keep = (sec > 1e-5) & (sec < 1e8)
    model = timemodel.fit_time_model(n[keep], d[keep], sec[keep], 1)
    error = np.log(model.predict(n[keep], d[keep])) - np.log(sec[keep])
    assert np.sqrt((error**2).mean()) < 0.2
    assert timemodel.TimeModel.from_json(model.to_json()).predict(300, 0.4) == model.predict(300, 0.4)
