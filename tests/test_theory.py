"""Identifier logic, round counts, cost model and lengths (no Spark)."""

import math
from collections import Counter

import pytest
from hypothesis import given
from hypothesis import strategies as st

from walkrank.plans import cost, ids
from walkrank.rng import draw_local, geom_tail, geometric_lengths, walk_count


def test_worked_example():
    assert ids.segment_count(17, 3) == 6 and ids.last_length(17, 3) == 2
    assert ids.id_sequence(6) == [6, 3, 2, 1]
    assert ids.composition(6) == [1, 6, 3, 4, 2, 5] and ids.composition(5) == [1, 5, 3, 2, 4]
    assert ids.rounds_doubling(17, 3) == 6
    assert min(ids.rounds_sequential(17, t)["executed"] for t in range(1, 18)) == 8
    assert min(ids.rounds_sequential(17, t)["printed"] for t in range(1, 18)) == 9


@given(st.integers(1, 5000))
def test_identifier_sequence_length(eta):
    t = ids.id_sequence(eta)
    assert len(t) == 1 + math.ceil(math.log2(eta)) and all(a > b for a, b in zip(t, t[1:])) and t[-1] == 1


@given(st.integers(1, 500))
def test_every_segment_is_used_once(eta):
    assert sorted(ids.composition(eta)) == list(range(1, eta + 1))


@given(st.integers(1, 300), st.integers(1, 20))
def test_lengths_add_up_and_trees_are_valid(lam, theta):
    theta = min(theta, lam)
    assert theta * (ids.segment_count(lam, theta) - 1) + ids.last_length(lam, theta) == lam
    for method in ("doubling", "sequential", "stepwise"):
        tree = ids.plan_tree(lam, method, theta)
        assert tree.label == lam and tree.valid() and tree.levels >= ids.min_rounds(lam)


def test_lower_bound_is_reached_at_theta_one():
    for lam in range(1, 200):
        assert ids.tree_levels(lam) == ids.min_rounds(lam) == ids.rounds_doubling(lam, 1)
    assert all(ids.best_theta_rounds(lam) == 1 for lam in range(1, 60))
    assert abs(ids.best_theta_rounds(100, "sequential") - 10) <= 3


def test_plan_checks():
    with pytest.raises(ValueError):
        ids.make_plan([3], [0])
    with pytest.raises(ValueError):
        ids.id_sequence(0)
    assert ids.make_plan([2], [9])[0].theta == 2


def test_item_model_prefers_the_derived_thetas():
    for lam, theta in ((8, 2), (5, 3), (9, 5), (10, 3), (20, 3)):
        assert cost.choose_theta([lam], 1000, 0) == [theta]
    assert set(cost.choose_theta([8, 20], 1, 10**9)) == {1}
    assert cost.choose_theta([8, 20], 1000, 10, model="asymptotic") == [1, 1]
    assert cost.choose_theta([2, 9], 5, 5, 3) == [2, 3]
    with pytest.raises(ValueError):
        cost.choose_theta([1], 1, 1, "best")


def test_choice_equals_exhaustive_search():
    import itertools

    lengths = [3, 5, 8]
    for n, m in ((10, 5), (10, 50), (10, 500)):
        def total(thetas, n=n, m=m):
            return 3 * m * max(thetas) + n * sum(cost.items_per_node(lam, t) for lam, t in zip(lengths, thetas))

        best = min(total(t) for t in itertools.product(*[range(1, lam + 1) for lam in lengths]))
        assert total(cost.choose_theta(lengths, n, m)) == best


def test_item_counts_by_hand():
    # n = 1, theta = 2, lam = 4: two segments; steps write 1 then 2 items each and read 0 then 1; one merge
    assert cost.io_items("doubling", 1, 0, 4, 2) == 2 * (1 + 3) + 2 * 4
    assert cost.io_items("stepwise", 1, 1, 3) == 3 * 3 + (1 + 3 + 5)
    ledger = cost.IoLedger()
    ledger.reduce(3, 2)
    ledger.combine(1, 2, 3)
    assert ledger.total == 11
    for lam in (8, 32, 100):
        assert cost.io_doubling(1, 0, lam, 1) < cost.io_sequential(1, 0, lam, 1)
        assert 0.2 < cost.io_items("doubling", 1, 0, lam, 1) / cost.io_doubling(1, 0, lam, 1) < 3


def test_bounds():
    assert cost.io_rounding(2, 3, 0.5) == 20 and cost.walk_budget(math.e**2, 0.5) == pytest.approx(4)
    assert not cost.density_favours_walks(112_000_000, 513_000_000, 0.2)
    assert cost.density_favours_walks(2100, 2100 * 48, 0.2)
    assert cost.io_doubling_ppr_bound(10, 5, 0.2) > 5 and cost.io_floor(3, 4) == 12
    assert cost.length_spread([4, 8], 10) == pytest.approx(0.2)


def test_lengths_follow_the_geometric_law():
    xs = geometric_lengths(20000, 0.2, 1)
    assert min(xs) == 1 and abs(sum(xs) / len(xs) - 5) < 0.1
    c = Counter(x > 10 for x in xs)
    assert abs(c[True] / len(xs) - geom_tail(0.2, 10)) < 0.01
    assert geom_tail(0.2, 10) == pytest.approx(0.107, abs=1e-3) and geom_tail(0.2, 20) == pytest.approx(0.0115, abs=1e-3)
    strat = geometric_lengths(100, 0.2, 1, "stratified")
    assert abs(sum(strat) - 500) < 25 and sorted(strat) == strat[::-1]
    assert geometric_lengths(3, 1.0, 1) == [1, 1, 1] and walk_count(1, 0.2) == 1
    with pytest.raises(ValueError):
        geometric_lengths(3, 0.0, 1)
    assert 0 <= draw_local(42, 1, 2) < 1 << 52
