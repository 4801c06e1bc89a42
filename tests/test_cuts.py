"""Cutting rules: worked examples, bounds and equivalences; no Spark needed."""

import numpy as np
import pytest

from hetgrid.operators.adapt import split_boxes
from hetgrid.operators.balance import diffusive, walk, walk_blocks, walk_optimal
from hetgrid.operators.baselines import longest_first, tiling
from hetgrid.rd.kernel import check_dt, heun_array, react, subcycle

HOT4 = np.array([1, 1, 1, 1, 1, 1, 1, 4, 9, 1, 1, 1, 1, 5, 1, 1])


def prefix(loads, p):
    before = np.cumsum(loads) - loads
    return np.minimum(p - 1, (2 * before + loads) * p // (2 * loads.sum()))


def by_owner(loads, owners, p):
    return [int(loads[owners == k].sum()) for k in range(p)]


def random_lists(n, seed=0):
    rng = np.random.default_rng(seed)
    for _ in range(n):
        yield np.maximum(1, (rng.pareto(1.2, 4 ** rng.integers(2, 5)) * 20).astype(np.int64)), int(rng.integers(2, 40))


def test_worked_example():
    assert by_owner(HOT4, prefix(np.ones(16, int), 4), 4) == [4, 7, 12, 8]
    assert by_owner(HOT4, prefix(HOT4, 4), 4) == [7, 4, 12, 8]
    for rule in ("strict", "half", "optimal"):
        assert by_owner(HOT4, walk(HOT4, 4, rule), 4) == [7, 4, 10, 10]


def test_bounds_coverage_and_order():
    for loads, p in random_lists(300):
        mean, most = loads.sum() / p, loads.max()
        for rule in ("prefix", "strict", "half", "optimal"):
            owners = prefix(loads, p) if rule == "prefix" else walk(loads, p, rule)
            got = by_owner(loads, owners, p)
            assert sum(got) == loads.sum() and (np.diff(owners) >= 0).all() and 0 <= owners.min() and owners.max() < p
            if rule == "prefix":
                assert max(got) <= mean + most
            if rule == "strict":
                assert max(got) <= max(most, mean + most * sum(1 / k for k in range(1, p)))
            if rule == "optimal":
                assert max(got) <= min(max(by_owner(loads, walk(loads, p, r), p)) for r in ("strict", "half"))


def test_equal_weights_and_scaling():
    flat = np.ones(64, np.int64)
    for p in (2, 4, 8, 16, 32):
        want = np.arange(64) * p // 64
        assert (prefix(flat, p) == want).all() and (walk(flat, p, "strict") == want).all() and (walk(flat, p, "half") == want).all()
    for loads, p in random_lists(50, 1):
        for rule in ("strict", "half"):
            assert (walk(loads, p, rule) == walk(loads * 7, p, rule)).all()
        assert (prefix(loads, p) == prefix(loads * 7, p)).all()


def test_whole_blocks_give_the_owners_of_grains_under_strict():
    fewer = 0
    for loads, p in random_lists(200, 2):
        owners, visits = walk_blocks(loads, p, "strict")
        assert (owners == walk(loads, p, "strict")).all()
        fewer += visits < len(loads)
    assert fewer > 20


def test_optimal_against_dynamic_programming():
    for loads, p in random_lists(12, 3):
        loads, p = loads[:24], min(p, 6)
        ahead = np.concatenate([[0], np.cumsum(loads)])
        best = ahead.astype(float)
        for _ in range(1, p):
            best = np.array([min(max(best[j], ahead[i] - ahead[j]) for j in range(i + 1)) for i in range(len(ahead))])
        assert max(by_owner(loads, walk_optimal(loads, p), p)) == best[-1]


def test_a_giant_grain_stands_alone_and_processors_may_stay_empty():
    loads = np.array([1, 1, 100, 1, 1])
    owners = walk(loads, 3, "strict")
    assert by_owner(loads, owners, 3)[owners[2]] == 100
    assert set(walk(np.ones(2, np.int64), 4, "strict")) <= {0, 1, 2, 3}


def test_longest_first_and_tiling():
    assert by_owner(np.array([7, 5, 4, 4, 3, 1]), longest_first(np.array([7, 5, 4, 4, 3, 1]), 3), 3) == [8, 8, 8]
    assert tiling(16) == (4, 4) and tiling(8) == (2, 4) and tiling(7) == (1, 7)


def test_neighbourhood_rounds_never_raise_the_largest_load():
    for loads, p in random_lists(30, 4):
        start = np.arange(len(loads)) * p // len(loads)
        held = dict(enumerate(by_owner(loads, start, p)))
        after = np.array(diffusive(held, list(zip(start.tolist(), loads.tolist(), strict=True)), 50))
        assert max(by_owner(loads, after, p)) <= max(held.values()) and (np.diff(after) >= 0).all()


def test_boxes_cover_tags():
    rng = np.random.default_rng(5)
    tags = {(int(a), int(b)) for a, b in rng.integers(0, 30, (60, 2))} | {(i, j) for i in range(3, 9) for j in range(4, 9)}
    boxes = split_boxes(sorted(tags))
    assert all(sum(a <= i <= c and b <= j <= d for a, b, c, d in boxes) == 1 for i, j in tags)


def test_stability_and_subcycles():
    check_dt(0.25, 1.0, 1.0)
    with pytest.raises(ValueError):
        check_dt(0.25, 1.0, 1.0, levels=2)
    check_dt(0.125, 1.0, 1.0, levels=2)
    assert subcycle(3) == [0, 1, 2, 2, 1, 2, 2]


def test_diffusion_is_second_order_and_conserves():
    errors = []
    for n in (16, 32, 64):
        h = 1 / n
        mode = np.cos(np.pi * (np.arange(n) + 0.5) / n)[:, None] * np.ones(n)
        dt, u = 0.1 * h * h, mode.copy()
        for _ in range(round(0.02 / dt)):
            u = heun_array(u, dt, h)
        errors.append(np.abs(u - mode * np.exp(-np.pi**2 * dt * round(0.02 / dt))).max())
    assert 3.5 < errors[0] / errors[1] < 4.5 and 3.5 < errors[1] / errors[2] < 4.5
    spots = np.random.default_rng(0).random((20, 20))
    assert abs(heun_array(spots, 0.2).sum() - spots.sum()) < 1e-9


def test_reaction_variants_agree():
    temp, y = np.linspace(1.0, 2.2, 40), np.full(40, 1.0)
    fine = temp.copy(), y.copy()
    for _ in range(400):
        fine = react(*fine, 0.02 / 400)[:2]
    implicit = react(temp, y, 0.02, "bdf3")
    explicit = react(temp, y, 0.02)
    assert np.abs(implicit[1] - fine[1]).max() < 0.02 and np.abs(explicit[1] - fine[1]).max() < 0.05
    assert (explicit[2] >= 1).all() and explicit[2][-1] > explicit[2][0]
    for t, fuel, _ in (implicit, explicit):
        assert np.allclose(t + 1.2 * fuel, temp + 1.2 * y)  # heat and fuel together stay
