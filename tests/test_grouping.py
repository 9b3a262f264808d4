"""The grouping engines against brute force and the soundness they promise."""

import itertools

import numpy as np
import pytest

from panelgroup.functions import grouping as g


def space(n, seed=0):
    x = np.random.default_rng(seed).normal(size=(n, 3))
    return np.sqrt(((x[:, None] - x[None]) ** 2).sum(-1))


COUNTS = np.ones((24, 12), np.int64)


def test_move_changes_cost_by_twice_its_weight():
    d, spec = space(12), g.GroupingSpec(k=3)
    member = g.one_hot(np.arange(12) % 3, 3)
    state = g._State(d, member, COUNTS[:12], spec)
    weight, target = state.offers(member.argmax(1))
    i = int(weight.argmax())
    before = g.cost(d, member)
    state.move(i, int(member[i].argmax()), int(target[i]))
    assert g.cost(d, state.member) == pytest.approx(before - 2 * weight[i])
    assert state.cost == pytest.approx(g.cost(d, state.member))


@pytest.mark.parametrize("seed", range(5))
@pytest.mark.parametrize("gap", [0, 0.2, 3])
def test_relocation_is_sound(seed, gap):
    d = space(24, seed)
    spec = g.GroupingSpec(k=4, low=3, high=9, need=3, gap=gap, seed=seed)
    start = g.initial_groups(d, COUNTS, spec)
    out = g.relocate(d, start, COUNTS, spec)
    assert g.feasible(out.member, COUNTS, spec) == []
    assert all(b <= a + 1e-9 for a, b in zip(out.trace, out.trace[1:]))
    assert out.trace[-1] == pytest.approx(g.cost(d, out.member))
    assert g.relocate(d, start, COUNTS, spec).trace == out.trace


def test_overlap_never_repeats_a_group():
    d = space(24, 3)
    spec = g.GroupingSpec(k=4, low=3, high=12, lam=0.1, allow_drop=True)
    member = g.one_hot(np.arange(24) % 4, 4)
    member[::5, 0] = True
    out = g.relocate(d, member, COUNTS, spec)
    assert out.member.any(1).all() and out.member.sum(0).min() >= 3


def test_frozen_gainers_do_not_spin():
    d = np.array([[0, 1, 5, 5], [1, 0, 5, 5], [5, 5, 0, 1], [5, 5, 1, 0]], float)
    out = g.relocate(d, g.one_hot(np.array([0, 1, 0, 1]), 2), COUNTS[:4], g.GroupingSpec(k=2, low=1, gap=50, max_iter=1000))
    assert out.moves < 1000


def test_local_minimum_is_bounded_by_the_optimum():
    d = space(8, 4)
    best = min(g.cost(d, g.one_hot(np.array(label), 2)) for label in itertools.product((0, 1), repeat=8) if 2 <= sum(label) <= 6)
    spec = g.GroupingSpec(k=2, low=2, high=6)
    ends = [g.relocate(d, g.random_groups(8, g.with_options(spec, seed=s)), COUNTS[:8], g.with_options(spec, seed=s)).trace[-1] for s in range(8)]
    assert min(ends) >= best - 1e-9 and min(ends) == pytest.approx(best, rel=0.2)


def test_twin_and_baselines_do_not_get_worse():
    d = space(24, 6)
    spec = g.GroupingSpec(k=4, low=2, high=12)
    start = g.initial_groups(d, COUNTS, spec)
    assert g.best_prefix(d, start, COUNTS, spec).trace[-1] <= g.cost(d, start) + 1e-9
    label, trace = g.kmedoids(d, start.argmax(1), 4)
    assert all(b[0] <= a[0] + 1e-9 for a, b in zip(trace, trace[1:]))
    _, _, steps = g.pam(d, g.farthest_first(d, 4))
    assert all(b < a for a, b in zip(steps, steps[1:]))


def test_swap_gain_sign():
    d = space(8, 7)
    side = np.arange(8) % 2 == 0
    out, trace = g.kernighan_lin(d, side)
    assert out.sum() == 4 and trace[-1] <= trace[0]
    best = min(d[np.ix_(s, s)].sum() + d[np.ix_(~s, ~s)].sum() for c in itertools.combinations(range(8), 4) for s in [np.isin(np.arange(8), c)])
    assert trace[-1] == pytest.approx(best, rel=0.15)


def test_kernel_step_matches_explicit_kernel():
    rng = np.random.default_rng(8)
    a = rng.uniform(0, 1, (10, 10))
    a = (a + a.T) / 2
    np.fill_diagonal(a, 1)
    label = np.arange(10) % 3
    w = a.sum(1)
    kernel = a / np.outer(w, w)
    want = np.empty((10, 3))
    for c in range(3):
        own = label == c
        want[:, c] = np.diag(kernel) - 2 * (kernel[:, own] * w[own]).sum(1) / w[own].sum() + (kernel[np.ix_(own, own)] * np.outer(w[own], w[own])).sum() / w[own].sum() ** 2
    got, _ = g.kernel_kmeans(a, label, 3, max_iter=1)
    assert (got == want.round(12).argmin(1)).all()


def test_infeasible_inputs_are_refused():
    with pytest.raises(ValueError):
        g.initial_groups(space(6), COUNTS[:6], g.GroupingSpec(k=2, high=2))
    with pytest.raises(ValueError):
        g.initial_groups(space(3), COUNTS[:3], g.GroupingSpec(k=4))


def test_repair_sizes():
    d = space(24, 9)
    label = np.array([0] * 20 + [1, 2, 2, 3])
    sizes = np.bincount(g.repair_sizes(d, label, 3, 8))
    assert sizes.max() <= 8
