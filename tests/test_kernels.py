"""Worked instance, invariants and bounds of the in-memory solvers."""

from collections import Counter

import numpy as np
import pytest

from anonclust.operators import hardness, kernels as K, kanon

X = np.array([[20, 100], [22, 100], [70, 503], [70, 500], [70, 497]], float)


def distances(x):
    return np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1))


D, W, Z = distances(X), np.ones(5, np.int64), np.zeros(5)


def test_gather_depends_on_the_order():
    assert K.gather_at(D, W, 3, 2) is None
    assert K.gather(D, W, 2)[0] == 6
    assert K.gather(D, W, 2, order="dense")[0] == 3
    assert K.gather(D, W, 2, search="scan")[0] == 6


def test_outliers_on_the_worked_instance():
    T, rows, kept = K.outliers(D, W, 2, "0.4")
    assert T == 3 and kept.all() and max(D[p, c] for p, c, _, _ in rows) == 6
    T, _, kept = K.outliers(D, W, 2, "0.6")
    assert T == 2 and kept.tolist() == [True, True, False, False, False]


def test_bounded_and_member_centres():
    assert K.bounded_centres(D, W, 1, 2)[0] == pytest.approx(406.0899, abs=1e-3)
    assert K.bounded_centres(D, W, 2, 2)[0] == 6
    assert K.member_centres(D, W, 2, "0")[0] == 3


def test_clock_certificate():
    _, alpha, opened, _ = K.clock(D, Z, 2)
    assert alpha.tolist() == [4, 4, 5, 5, 5] and opened == [(0, 2.0), (3, 3.0)]
    owner, dual, _ = K.rcellular(D, Z, 2)
    assert dual == 23 and K.cellular_cost(D, owner, Z) == (13.0, 0.0)
    assert K.dual_feasible(D, Z, alpha, 2) == 0


def test_unsharing_borrows_or_merges():
    line = np.abs(np.subtract.outer(np.arange(7.0), np.arange(7.0)))
    a = {"centre": 1, "radius": 1.0, "members": {1, 2, 3, 4}}
    b = {"centre": 5, "radius": 2.0, "members": {4, 5, 6}}
    got = K.unshare([a, b], 3, line)
    assert sorted(map(len, (m for _, m in got))) == [3, 3]
    got = K.unshare([a | {"members": {1, 2, 4}}, b], 3, line)
    assert got == [(5, [5, 6, 1, 2, 4])]
    got = K.unshare([a, {"centre": 4, "radius": 2.0, "members": {3, 4}}], 3, line)
    assert got == [(1, [1, 2, 3, 4])]


@pytest.mark.parametrize("seed", range(25))
def test_factors_against_the_optimum(seed):
    rng = np.random.RandomState(seed)
    n, r = rng.randint(4, 8), rng.randint(1, 4)
    dist, wt = distances(rng.randint(0, 12, (n, 2)).astype(float)), np.ones(n, np.int64)
    best = K.exact(dist, r)
    T, rows, _, lo = K.gather(dist, wt, r)
    assert max(dist[p, c] for p, c, _, _ in rows) <= 2 * best + 1e-9 and lo <= T + 1e-9 <= 4 * lo + 1e-6
    assert min(Counter(c for _, c, _, _ in rows).values()) >= r
    lo, rows = K.gather_disjoint(dist, wt, r)
    assert max(dist[p, c] for p, c, _, _ in rows) <= 4 * best + 1e-9
    f = rng.randint(1, 9, n).astype(float)
    owner, dual, _ = K.cellular(dist, f)
    assert sum(K.cellular_cost(dist, owner, f)) <= 4 * dual + 1e-6 and dual <= K.exact(dist, 1, "cellular", f) + 1e-6
    owner, dual, _ = K.rcellular(dist, f, r)
    assert min(Counter(owner.tolist()).values()) >= r
    assert sum(K.cellular_cost(dist, owner, f)) <= 80 * K.exact(dist, r, "cellular", f) + 1e-6


def test_weighted_points_equal_repeated_rows():
    rng = np.random.RandomState(4)
    x, wt = rng.randint(0, 9, (12, 2)).astype(float), rng.randint(1, 5, 12)
    big = np.repeat(x, wt, axis=0)
    assert K.rth_distance(distances(x), wt, 4).max() == K.rth_distance(distances(big), np.ones(len(big), np.int64), 4).max()
    T, rows, _, _ = K.gather(distances(x), wt, 4)
    assert sum(u for _, _, u, _ in rows) == wt.sum()
    units = Counter()
    for _, c, u, _ in rows:
        units[c] += u
    assert min(units.values()) >= 4


def test_degenerate_inputs():
    with pytest.raises(K.Infeasible):
        K.gather(D, W, 6)
    same = np.zeros((6, 6))
    assert K.gather(same, np.ones(6, np.int64), 3)[0] == 0
    with pytest.raises(K.TooLargeForExact):
        K.exact(np.zeros((11, 11)), 2)
    with pytest.raises(K.NotAMetric):
        K.audit_metric(distances(np.array([[0.0], [1.0], [2.0]])) ** 2)
    K.audit_metric(D)


def test_hard_instances():
    names, edges = hardness.from_cnf([[1, 2, 3], [-1, -2, 3]], 7)
    assert len(names) == 23 and hardness.radius_one([[1, 2, 3], [-1, -2, 3]])
    names, edges = hardness.from_cnf([[1], [-1]], 7)
    dist = hardness.shortest_paths(names, edges)
    assert len(names) == 9 and not hardness.radius_one([[1], [-1]])
    T, rows, _, _ = K.gather(dist, np.ones(9, np.int64), 7)
    assert max(dist[p, c] for p, c, _, _ in rows) <= 4


def test_suppression_baselines():
    rows = np.array([["20", "a"], ["22", "a"], ["70", "b"], ["70", "c"], ["70", "d"]])
    assert kanon.exact_stars(rows, 2)[0] == 5
    assert all(len(b) >= 2 for b in kanon.greedy_blocks(rows, 2))


def test_readmission_grows_no_radius():
    rng = np.random.RandomState(7)
    for _ in range(10):
        dist = distances(rng.randint(0, 30, (25, 2)).astype(float))
        one = np.ones(25, np.int64)
        T, rows, kept = K.outliers(dist, one, 3, "0.3")
        T2, more, back = K.outliers(dist, one, 3, "0.3", readmit=True)
        widest = lambda x: {c: max(dist[p, q] for p, q, _, _ in x if q == c) for _, c, _, _ in x if c >= 0}
        assert T == T2 and (back | ~kept).all() and widest(rows) == widest(more)
        assert sorted(p for p, *_ in more) == list(range(25))


def test_capped_clock_equals_the_whole_one():
    rng = np.random.RandomState(9)
    for _ in range(8):
        dist = distances(rng.randint(0, 40, (12, 2)).astype(float))
        cost = rng.randint(0, 6, 12).astype(float)
        for r in (None, 3):
            whole = K.clock(dist, cost, r)
            (assigned, alpha, opened, _), cap = K.clock_capped(dist, cost, r)
            assert np.allclose(alpha, whole[1]) and opened == whole[2] and assigned.tolist() == whole[0].tolist()


def test_lemmas_hold():
    rng = np.random.RandomState(10)
    for _ in range(12):
        dist = distances(rng.randint(0, 20, (14, 2)).astype(float))
        cost = rng.randint(1, 30, 14).astype(float)
        assert K.lemma_audit(dist, cost) == (0, 0, 0) and K.lemma_audit(dist, cost, 3) == (0, 0, 0)


def test_radius_one_clusterings():
    for clauses in ([[1, 2, 3], [-1, -2, 3]], [[1], [-1]], [[1, 2], [-1, 2], [1, -2]], [[1, 2], [-1, 2], [1, -2], [-1, -2]]):
        names, edges = hardness.from_cnf(clauses, 7)
        assert hardness.clustering_of_radius(hardness.shortest_paths(names, edges), 7) == hardness.radius_one(clauses)
    assert hardness.dominating_number([(k, (k + 1) % 9) for k in range(9)]) == 3
