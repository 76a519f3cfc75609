"""Hand-sized fixtures with known answers, exact baselines and invariants of the array algorithms."""

from itertools import permutations, product

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from forestbalance.partition import kernel as K


def grid(n, w=None):
    v = np.arange(n * n)
    src = np.concatenate([v[v // n < n - 1], v[v % n < n - 1]])
    dst = np.concatenate([v[v // n < n - 1] + n, v[v % n < n - 1] + 1])
    return K.Graph.build(np.ones(n * n, np.int64) if w is None else w, src, dst, np.ones(len(src)), np.stack([v // n, v % n], 1).astype(float))


def objective(g, home, part, p, alpha=0.1, beta=0.8):
    load = K.loads(g, part, p)
    return K.cut(g, part) + alpha * g.vw[home != part].sum() + beta * ((load - load.mean()) ** 2).sum()


def test_quadrants_and_stripes():
    g = grid(4)
    x, y = np.arange(16) // 4, np.arange(16) % 4
    assert K.cut(g, x // 2 * 2 + y // 2) == 8
    assert K.cut(g, x) == 12


def test_gain_is_the_fall_of_the_objective():
    g = grid(4, np.arange(1, 17))
    home = np.arange(16) % 4
    made = []
    K.local_search(g, home, home, 4, passes=1, trace=made)
    part = home.copy()
    for v, a, b, gain in made:
        before = objective(g, home, part, 4)
        assert part[v] == a
        part[v] = b
        assert gain / 10 == pytest.approx(before - objective(g, home, part, 4))
    assert len({v for v, *_ in made}) == len(made)


def test_first_move_is_the_best_legal_one():
    g = grid(3, np.array([5, 1, 2, 4, 3, 1, 2, 6, 1]))
    home = np.arange(9) % 3
    made = []
    K.local_search(g, home, home, 3, passes=1, trace=made)
    load, best = K.loads(g, home, 3), None
    for v in range(9):
        near = {int(home[u]) for u in g.nbr[g.ptr[v] : g.ptr[v + 1]]} - {int(home[v])}
        for b in near:
            if load[b] + g.vw[v] > load.mean() * 1.01 and not load[b] + g.vw[v] < load[home[v]]:
                continue
            moved = home.copy()
            moved[v] = b
            gain = objective(g, home, home, 3) - objective(g, home, moved, 3)
            if best is None or (gain, -v, -b) > best:
                best = (gain, -v, -b)
    v, _, b, gain = made[0]
    assert (v, b) == (-best[1], -best[2]) and gain / 10 == pytest.approx(best[0])


@settings(max_examples=25, deadline=None)
@given(st.integers(2, 5), st.integers(0, 10**6))
def test_search_never_ends_worse(p, seed):
    r = np.random.default_rng(seed)
    g = grid(6, r.integers(1, 9, 36))
    home = r.integers(0, p, 36)
    new = K.local_search(g, home, home, p)
    over = lambda part: max(0, K.loads(g, part, p).max() - 1.01 * g.vw.sum() / p)
    assert (over(new), objective(g, home, new, p)) <= (over(home) + 1e-9, objective(g, home, home, p) + 1e9 * (over(new) < over(home)))
    assert set(new) <= set(range(p))


def test_contraction_keeps_weight_and_projected_cut():
    g = grid(6, np.arange(1, 37))
    part = (np.arange(36) // 6) // 3
    graphs, maps = K.series(g, 6, within=part)
    inherited = part
    for coarse, number in zip(graphs[1:], maps):
        down = np.zeros(coarse.n, np.int64)
        down[number] = inherited
        inherited = down
        assert coarse.vw.sum() == g.vw.sum() and K.cut(coarse, inherited) == K.cut(g, part)


def test_matching_is_disjoint_and_maximal():
    g = grid(5)
    mate = K.match(g)
    assert (mate[mate] == np.arange(25)).all()
    a, b, _ = g.edges()
    assert not ((mate[a] == a) & (mate[b] == b)).any()


def test_spectral_finds_known_optima():
    path = K.Graph.build(np.ones(8, np.int64), np.arange(7), np.arange(1, 8), np.ones(7))
    assert K.cut(path, K.spectral(path, 2)) == 1
    cliques = [(a, b) for a in range(4) for b in range(a)] + [(a + 4, b + 4) for a in range(4) for b in range(a)] + [(0, 4)]
    g = K.Graph.build(np.ones(8, np.int64), *np.array(cliques).T, np.ones(len(cliques)))
    assert K.cut(g, K.spectral(g, 2)) == 1
    assert K.cut(g, K.kl_swap(g, np.array([0, 1] * 4))) == 1
    # A square has two equal eigenvalues; a 8 x 4 rectangle has one optimum.
    v = np.arange(32)
    src, dst = np.concatenate([v[v < 28], v[v % 4 < 3]]), np.concatenate([v[v < 28] + 4, v[v % 4 < 3] + 1])
    box = K.Graph.build(np.ones(32, np.int64), src, dst, np.ones(len(src)))
    assert K.cut(box, K.multilevel(box, 2)) == 4


def test_large_fiedler_vector_splits_a_long_grid():
    n = 900
    ladder = K.Graph.build(np.ones(n, np.int64), np.concatenate([np.arange(0, n - 2), np.arange(0, n, 2)]), np.concatenate([np.arange(2, n), np.arange(1, n, 2)]), np.ones(n - 2 + n // 2))
    assert K.cut(ladder, K.spectral(ladder, 2)) <= 4


@settings(max_examples=30, deadline=None)
@given(st.integers(1, 5), st.integers(0, 10**6))
def test_hungarian_equals_brute_force(p, seed):
    gain = np.random.default_rng(seed).integers(0, 20, (p, p))
    best = max(gain[np.arange(p), list(s)].sum() for s in permutations(range(p)))
    assert gain[np.arange(p), K.relabel(gain)].sum() == best == gain[np.arange(p), K.relabel(gain, "brute")].sum()
    assert gain[np.arange(p), K.relabel(gain, "greedy")].sum() >= np.trace(gain)


def test_crossed_labels_cost_nothing():
    assert list(K.relabel(np.array([[0, 5], [7, 0]]))) == [1, 0]


def test_diffusive_flow_on_a_path():
    assert K.diffusive_flow(4, np.array([[0, 1], [1, 2], [2, 3]]), np.array([9.0, 3, 3, 1])) == pytest.approx([5, 4, 3])


def test_repartition_moves_little_and_keeps_what_is_even():
    g = grid(8)
    even = (np.arange(64) // 8) // 2
    assert (K.repartition(g, even, 4, beta=0.8) == even).sum() >= 60
    w = np.ones(64, np.int64)
    w[:8] = 3
    grown = grid(8, w)
    new = K.repartition(grown, even, 4)
    scratch = K.spectral(grown, 4)
    label = K.relabel(K.overlap(grown.vw, even, scratch, 4))
    assert grown.vw[new != even].sum() <= max(grown.vw[label[scratch] != even].sum(), 20)
    assert K.loads(grown, new, 4).max() <= 1.2 * grown.vw.sum() / 4


def test_search_reaches_the_optimum_of_a_tiny_graph_within_reason():
    g = grid(3, np.array([3, 1, 1, 1, 2, 1, 1, 1, 3]))
    home = np.array([0, 0, 0, 0, 0, 1, 1, 1, 1])
    best = min(objective(g, home, np.array(s), 2) for s in product(range(2), repeat=9))
    found = objective(g, home, K.repartition(g, home, 2), 2)
    assert best <= found <= objective(g, home, home, 2)


def test_edges_are_made_canonical():
    g = K.Graph.build([1, 1, 1], [0, 1, 1, 2], [1, 0, 1, 1], [2, 3, 9, 1])
    assert g.edges()[2].tolist() == [5, 1]


def test_one_part_isolated_vertices_and_empty_parts():
    g = K.Graph.build([1, 2, 0], [], [], [])
    assert set(K.multilevel(g, 1)) == {0}
    assert len(K.local_search(g, np.zeros(3, np.int64), np.zeros(3, np.int64), 2)) == 3
