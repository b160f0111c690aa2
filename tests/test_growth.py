"""The hand-worked toy and a plain re-statement of growth."""

import numpy as np
import pytest

from cocluster.operators.growth import Packed, Settings, grow_leaf
from cocluster.operators.partition import choose_leader, leader_order, partition_arrays

TOY = [(0, 0, 4), (0, 1, 2), (1, 0, 2), (1, 1, 4), (2, 2, 3), (2, 3, 3), (3, 1, 1), (3, 2, 5)]


def toy() -> Packed:
    r, c, v = map(np.array, zip(*TOY))
    return Packed(r, c, v.astype(float), 4, 4)


@pytest.mark.parametrize("jump", [True, False])
def test_toy_keep(jump):
    leaves, of = partition_arrays(toy(), np.array([10.0, 9, 8, 7]), np.arange(4), Settings(alpha=2, jump=jump))
    (lead, first), (lead2, second) = leaves
    assert (lead, first.rows.tolist(), first.cols.tolist(), first.cycles, first.stop_reason) == (0, [0, 1, 3], [0, 1], 22, "density")
    assert first.density == pytest.approx(13 / 6)
    assert (lead2, second.rows.tolist(), second.cols.tolist(), second.stop_reason) == (2, [2], [2, 3], "exhausted")
    assert of.tolist() == [0, 0, 1, 0]


def test_toy_rollback():
    leaves, _ = partition_arrays(toy(), np.array([10.0, 9, 8, 7]), np.arange(4), Settings(alpha=2, overshoot="rollback"))
    assert [(x.rows.tolist(), x.cols.tolist()) for _, x in leaves] == [([0, 1], [0, 1]), ([2], [2, 3]), ([3], [2])]
    assert leaves[0][1].density == pytest.approx(3.0)


def plain_growth(m: np.ndarray, leader: int, alpha: float, decay: float, cap: int):
    """The definition, on a dense matrix, nothing kept between cycles."""
    target = alpha * m.mean()
    rows, cols, t_row = {leader}, set(), target
    for cycle in range(1, cap + 1):
        before = (len(rows), len(cols))
        cols |= {c for c in range(m.shape[1]) if m[sorted(rows), c].sum() > 0 and m[sorted(rows), c].mean() >= target}
        if cycle == 1 and not cols:
            cols = {int(m[leader].argmax())}
        rows |= {r for r in range(m.shape[0]) if m[r, sorted(cols)].sum() > 0 and m[r, sorted(cols)].mean() >= t_row}
        if m[np.ix_(sorted(rows), sorted(cols))].mean() < target:
            break
        if (len(rows), len(cols)) == before:
            if not any(m[r, sorted(cols)].sum() > 0 for r in range(m.shape[0]) if r not in rows):
                break
            t_row *= decay
    return rows, cols, cycle


@pytest.mark.parametrize("seed", range(6))
def test_growth_against_definition(seed):
    random = np.random.default_rng(seed)
    m = random.random((30, 20)) * (random.random((30, 20)) < 0.25)
    r, c = np.nonzero(m)
    packed = Packed(r, c, m[r, c], 30, 20)
    for leader in (0, 7, 19):
        if m[leader].sum():
            leaf = grow_leaf(packed, leader, Settings(alpha=3.0))
            rows, cols, cycles = plain_growth(m, leader, 3.0, 0.9, 500)
            assert (set(leaf.rows.tolist()), set(leaf.cols.tolist()), leaf.cycles) == (rows, cols, cycles)


def test_scaling_changes_nothing():
    random = np.random.default_rng(3)
    m = random.random((25, 15)) * (random.random((25, 15)) < 0.3)
    r, c = np.nonzero(m)
    one, other = (grow_leaf(Packed(r, c, m[r, c] * s, 25, 15), 2, Settings(alpha=2.0)) for s in (1.0, 8.0))
    assert one.rows.tolist() == other.rows.tolist() and one.cols.tolist() == other.cols.tolist() and one.cycles == other.cycles


def test_max_cycles_and_seed():
    leaf = grow_leaf(toy(), 0, Settings(alpha=2, max_cycles=5))
    assert leaf.cycles == 5 and leaf.stop_reason == "max_cycles"
    high = grow_leaf(toy(), 0, Settings(alpha=50))
    assert high.stop_reason == "seeded" and high.cols.tolist() == [0]


def test_leader_ties_and_pool():
    length, ids = np.array([5.0, 5, 3, 0]), np.array([9, 4, 2, 1])
    order = leader_order(length, ids)
    assert order.tolist() == [1, 0, 2, 3]
    assert choose_leader(order, np.ones(4, bool), np.zeros(4), length) == 1
    assert choose_leader(order, np.array([False, False, False, True]), np.zeros(4), length) == -1


@pytest.mark.parametrize("seed", range(3))
def test_partition_is_one(seed):
    random = np.random.default_rng(seed)
    m = random.random((60, 40)) * (random.random((60, 40)) < 0.2)
    r, c = np.nonzero(m)
    leaves, of = partition_arrays(Packed(r, c, m[r, c], 60, 40), m.sum(1), np.arange(60), Settings(alpha=4))
    seen = np.concatenate([x.rows for _, x in leaves])
    assert len(seen) == len(set(seen.tolist())) and (of >= 0).sum() == len(seen) >= 0.8 * 60
    assert all(lead in x.rows and len(x.cols) for lead, x in leaves)
