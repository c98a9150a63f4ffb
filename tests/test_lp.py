import itertools

import numpy as np
import pytest

from equicenter.functions import bounds as B
from equicenter.lp import fair
from equicenter.lp.assign import assign, excess, overlap
from equicenter.lp.rounding import Flow, Residual, residual, round_flow, round_iterative, span


def instance(seed, n, k, ng, delta=0.05, overlap_=False, heavy=50):
    rng = np.random.default_rng(seed)
    d = np.linalg.norm(rng.random((n, 2))[:, None] - rng.random((k, 2)), axis=2)
    member = np.eye(ng)[rng.integers(0, ng, n)]
    if overlap_:
        member = np.concatenate([member, np.eye(2)[rng.integers(0, 2, n)]], axis=1)
    weight = rng.integers(1, heavy, n)
    p = weight @ member / weight.sum()
    return fair.Weighted(d, member, weight, p * (1 - delta), np.minimum(1, p / (1 - delta)))


@pytest.mark.parametrize("seed", range(12))
def test_whole_amounts_keep_all_guarantees(seed):
    p = instance(seed, 20 + 10 * seed, 2 + seed % 5, 2 + seed % 3)
    for rounding in ("flow", "iterative"):
        a = assign(p, rounding=rounding)
        assert (a.amount.sum(1) == p.weight).all() and (a.amount >= 0).all()
        assert (p.dist[a.amount > 0] <= a.radius).all()
        assert excess(a.amount, p.member, p.lower, p.upper) < (2 if rounding == "flow" else 7)


def test_radius_is_the_smallest_and_feasibility_is_monotone():
    p = instance(3, 40, 4, 2)
    best = assign(p).radius
    feasible = [fair.fractional(p, r) is not None for r in np.unique(p.dist)]
    assert feasible == sorted(feasible) and np.unique(p.dist)[feasible.index(True)] == best
    assert assign(p, best * 0.999999) is None


def test_against_enumeration_of_two_points_and_centers():
    """Whole solutions of unit weights, by trying all maps: the program is feasible wherever one exists."""
    rng = np.random.default_rng(1)
    for _ in range(40):
        n, k = 6, 2
        d, member = rng.random((n, k)), np.eye(2)[rng.integers(0, 2, n)]
        if member.sum(0).min() == 0:
            continue
        share = member.mean(0)
        p = fair.Weighted(d, member, np.ones(n, int), share * 0.5, np.minimum(1, share * 1.6))
        best = np.inf
        for to in itertools.product(range(k), repeat=n):
            amount = np.eye(k, dtype=int)[list(to)]
            if excess(amount, member, p.lower, p.upper) < 1e-9:
                best = min(best, max(d[i, c] for i, c in enumerate(to)))
        try:
            assert fair.smallest_radius(p)[0] <= best + 1e-12
        except B.Infeasible:
            assert best == np.inf


def test_infeasible_radius_has_positive_violation():
    reach = np.ones((2, 2), bool)
    reach[0, 1] = reach[1, 0] = False  # one group per center
    member = np.eye(2)
    a = np.concatenate([member - 0.6, 0.4 - member], axis=1)
    _, gap = fair.solve(reach, a, np.array([10, 10]))
    assert gap > 0.1


def test_merged_and_unmerged_programs_agree():
    p = instance(5, 60, 3, 2)
    r = assign(p).radius
    a = p.coefficients()
    assert fair.solve(p.dist <= r, a, p.weight)[1] < 1e-6
    below = np.unique(p.dist)[np.searchsorted(np.unique(p.dist), r) - 1]
    if (p.dist <= below).any(1).all():
        assert fair.solve(p.dist <= below, a, p.weight)[1] > 1e-6


def test_overlapping_groups():
    p = instance(7, 50, 3, 3, 0.1, overlap_=True)
    a = assign(p)
    assert excess(a.amount, p.member, p.lower, p.upper) <= 4 * 2 + 3
    with pytest.raises(ValueError):
        round_flow(Residual(a.amount, np.zeros(a.amount.shape), p.weight * 0), p.member)


def test_large_weights_stay_exact():
    p = instance(9, 30, 3, 2, heavy=2**40)
    a = assign(p)
    assert (a.amount.sum(1) == p.weight).all()
    total = p.weight.sum()
    assert excess(a.amount, p.member, p.lower, p.upper) < 1e-6 * total


def test_residuals_and_spans():
    z = np.array([[1.5, 2.5], [0.0, 3.0]])
    r = residual(z, np.array([4, 3]))
    assert r.whole.tolist() == [[1, 2], [0, 3]] and r.left.tolist() == [1, 0]
    low, high = span(np.array([0.5, 2.0, 1.9999999]))
    assert low.tolist() == [0, 2, 2] and high.tolist() == [1, 2, 2]


def test_both_roundings_move_totals_by_less_than_one():
    rng = np.random.default_rng(2)
    for _ in range(20):
        z = rng.random((12, 3)) * 3
        weight = np.ceil(z.sum(1)).astype(int)
        z *= (weight / z.sum(1))[:, None]
        member = np.eye(2)[rng.integers(0, 2, 12)]
        r = residual(z, weight)
        out = round_flow(r, member)
        assert (abs(out.sum(0) - z.sum(0)) < 1 + 1e-6).all() and (abs(out.T @ member - z.T @ member) < 1 + 1e-6).all()
        assert (round_iterative(r, member).sum(1) == weight).all()


def test_flow_and_overlap():
    f = Flow(4)
    f.edge(0, 1, 3), f.edge(0, 2, 2), f.edge(1, 3, 2), f.edge(2, 3, 3), f.edge(1, 2, 5)
    assert f.most(0, 3) == 5
    i, j, n = overlap(np.array([3, 0, 4]), np.array([2, 5]))
    assert list(zip(i.tolist(), j.tolist(), n.tolist())) == [(0, 0, 2), (0, 1, 1), (2, 1, 4)]
