"""Fixtures and properties of the shard kernel."""

import math

import numpy as np
import pytest

from setlens.functions import hashing, theory
from setlens.operators import index, kernel
from setlens.plans import sizing

FIGURE = [(0, 1, True), (2, 4, True), (3, 4, False)]


def coloured(n, edges, small=kernel.SMALL_CORE):
    u, v, p = (np.array(x) for x in zip(*edges, strict=True))
    return kernel.colour_graph(n, u, v, p, small)[0], u, v, p.astype(bool)


def test_worked_construction():
    colour, u, v, p = coloured(5, FIGURE)
    assert ((colour[u] != colour[v]) == p).all() and len(set(colour)) <= 2


def test_worked_insertion_and_migration():
    graph = kernel.LiveGraph(5, {k: e for k, e in enumerate(FIGURE)}, np.array([1, 0, 0, 1, 1]))
    before = graph.colour.copy()
    graph.insert(3, 1, 2, True)
    changed = np.flatnonzero(graph.colour != before)
    assert not graph.failed and len(changed) == 1 and changed[0] in (1, 2) and graph.colour[1] != graph.colour[2]
    graph.migrate(1, False)
    assert graph.colour[2] == graph.colour[4] == graph.colour[3] and graph.colour[1] != graph.colour[2] and graph.colour[0] != graph.colour[1]


def test_clique_fails_and_octahedron_needs_the_small_case():
    clique = [(a, b, True) for a in range(5) for b in range(a)]
    assert coloured(5, clique)[0] is None
    octahedron = [(a, b, True) for a in range(6) for b in range(a) if a - b != 3]
    assert coloured(6, octahedron)[0] is not None and coloured(6, octahedron, small=0)[0] is None


def test_collision_and_shared_edge():
    u, v, p = np.array([0, 1, 0]), np.array([1, 2, 2]), np.array([False, False, True])
    colour, _, collided, _, _ = kernel.colour_graph(3, u, v, p)
    assert collided.tolist() == [True] and colour[0] == colour[2]
    graph = kernel.LiveGraph(2, {"a": (0, 1, 1), "b": (0, 1, 1)}, np.array([0, 1]))
    graph.delete("a")
    graph.repair(0)
    assert graph.colour[0] != graph.colour[1]


def test_path_and_star_peel():
    removed, core = kernel.peel(4, np.array([0, 1, 2]), np.array([1, 2, 3]))
    assert removed.tolist() == [0] * 4 and not core.any()
    removed, _ = kernel.peel(7, np.zeros(6, int), np.arange(1, 7))
    assert removed.tolist() == [1] + [0] * 6


def test_all_negative_is_one_colour():
    colour, u, v, p = coloured(6, [(0, 1, False), (1, 2, False), (3, 4, False)])
    assert ((colour[u] != colour[v]) == p).all()


@pytest.mark.parametrize("rho,share", [(1.2, 0.5), (0.8, 0.25), (0.45, 0.0)])
def test_random_graphs_obey_rules(rho, share):
    rng = np.random.default_rng(4)
    for m in (10, 300, 5000):
        n = sizing.nodes_for(m, rho)
        u = rng.integers(0, n, m)
        v = (u + 1 + rng.integers(0, n - 1, m)) % n
        p = rng.random(m) >= share
        colour, root, collided, _, _ = kernel.colour_graph(n, u, v, p)
        assert colour is not None
        wrong = (colour[u] != colour[v]) != p
        assert (wrong[p] == collided).all() and not wrong[~p].any()
        literal = kernel.colour_literally(n, u, v, p)
        assert literal is not None and (((literal[u] != literal[v]) != p)[p] == collided).all()


def test_core_threshold_without_negative_edges():
    rng = np.random.default_rng(7)
    for rho, works in ((0.36, False), (0.42, True)):
        n = int(20000 * rho)
        u = rng.integers(0, n, 20000)
        v = (u + 1 + rng.integers(0, n - 1, 20000)) % n
        assert (kernel.colour_graph(n, u, v, np.ones(20000, bool))[0] is not None) == works
    assert abs(theory.core_threshold() - 0.389) < 1e-3


def test_many_insertions_and_deletions_keep_the_rules():
    rng = np.random.default_rng(11)
    m, n = 600, 1200
    u = rng.integers(0, n, m)
    v = (u + 1 + rng.integers(0, n - 1, m)) % n
    p = rng.random(m) < 0.5
    graph = kernel.LiveGraph(n, {}, np.zeros(n, int))
    for k in range(m):
        graph.insert(k, int(u[k]), int(v[k]), bool(p[k]))
        if k % 7 == 3:
            graph.delete(k - 2)
        if k % 11 == 5:
            graph.migrate(k, not p[k])
    assert not graph.failed
    root = kernel.contract(n, *(np.array([e[i] for e in graph.edges.values() if not e[2]]) for i in (0, 1)))
    for a, b, positive in graph.edges.values():
        if positive:
            assert (graph.colour[a] != graph.colour[b]) or root[a] == root[b]
        else:
            assert graph.colour[a] == graph.colour[b]


def test_packing_and_ladder_windows():
    cells = np.random.default_rng(0).integers(0, 4, 101)
    assert (kernel.unpack(kernel.pack(cells), 101) == cells).all()
    fields = np.random.default_rng(1).integers(0, 1 << 10, 50)
    assert (kernel.unpack(kernel.pack(fields, index.per_word(5), 10), 50, index.per_word(5), 10) == fields).all()
    assert index.plane_bits(np.array([5]), 3)[:, 0].tolist() == [1, 0, 1]
    (n, u, v, positive, _) = next(index.edges_of("ladder", 100, 3, np.array([10]), np.array([20]), np.array([5]), 0))
    assert n == 102 and (u - u[0]).tolist() == (v - v[0]).tolist() == [0, 1, 2] and positive.tolist() == [True, False, True]


def test_masks_bound_the_negative_share():
    code = np.repeat(np.arange(5), 60)
    mask = index.majority_mask(code, 3)
    assert (index.plane_bits(code ^ mask, 3).mean(axis=1) >= 0.5).all()


@pytest.mark.parametrize("rho,bound,clear", [(1.10, 4.545, 0.0106), (1.15, 2.899, 0.0551), (1.30, 1.282, 0.2775), (1.40, 0.893, 0.4095), (1.50, 0.667, 0.5134)])
def test_theory_values(rho, bound, clear):
    m = 10**7
    assert abs(theory.expect_general(m / 2, m / 2, rho * m) - bound) < 2e-3
    assert abs(theory.clear_general(m / 2, m / 2, rho * m) - clear) < 2e-3


def test_memory_figures():
    for method, m, s, bits in (("set", 10**6, 16, 29.6), ("set", 10**3, 16, 15.2), ("code", 10**6, 16, 50.8), ("code", 10**6, 2, 11.3 * 2)):
        if s > 2:
            assert abs(theory.bloom_bits(method, m, s) - bits) < 1.5
    assert abs(theory.index_bits(16) - 8.8) < 1e-9 and theory.reads_per_query("ladder", 16) == 2
    with pytest.raises(ValueError):
        theory.expect_general(10, 60, 100)
    assert math.isclose(theory.implied_edges(10, 100, 3), 2 * 100 / 100)


def test_observed_collisions_follow_the_bound():
    rng = np.random.default_rng(5)
    m, seen = 4000, []
    n = int(1.3 * m)
    for _ in range(30):
        u = rng.integers(0, n, m)
        v = (u + 1 + rng.integers(0, n - 1, m)) % n
        seen.append(kernel.colour_graph(n, u, v, np.arange(m) < m // 2)[2].sum())
    bound = theory.expect_general(m / 2, m / 2, n)
    assert abs(np.mean(seen) - bound) < 4 * math.sqrt(bound / 30) + 0.2


def test_seeds_change_nodes():
    b = np.arange(1000)
    assert hashing.affine(0) == (1, 0, 1, 0)
    one, two = (kernel.seeded_nodes(b, b, 5000, s) for s in (1, 2))
    assert (one[0] != two[0]).mean() > 0.9 and (one[0] != one[1]).all()
