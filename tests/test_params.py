import math

import pytest

from votemine.plans import params as p


@pytest.mark.parametrize(
    ("eps", "delta", "d", "n", "w"),
    [(0.05, 0.01, 5, 46, 6580), (0.05, 0.01, 6, 45, 7533), (0.05, 0.01, 7, 45, 8333), (0.05, 0.01, 10, 44, 10931), (0.05, 0.01, 20, 42, 19659), (0.1, 0.1, 5, 25, 1648), (0.1, 0.1, 6, 25, 1848), (0.1, 0.1, 7, 24, 2130), (0.1, 0.1, 10, 24, 2730)],
)
def test_known_plans(eps, delta, d, n, w):
    plan = p.plan_min_transfer(eps, delta, d, 64)
    assert (plan.n_samples, plan.sample_rows) == (n, w)
    assert plan.min_votes == (n // 2 + 1 if n % 2 == 0 else (n + 3) // 2)
    assert plan.window_votes == (n // 2 if n % 2 == 0 else (n + 1) // 2)
    assert plan.window_votes <= plan.min_votes


def test_known_topk_and_rule_plans():
    assert (p.plan_min_transfer(0.05, 0.01, 6, kind="topk").n_samples, p.plan_min_transfer(0.05, 0.01, 6, kind="topk").sample_rows) == (45, 30130)
    rules = p.plan_min_transfer(0.1, 0.1, 6, kind="rules", theta=0.2, gamma=0.4)
    assert (rules.n_samples, rules.sample_rows) == (24, 20391)
    assert p.sample_size_rules(0.05, 0.1, 0.5, 10, 0.01) == 473180


def test_memory_bound_plan():
    plan = p.plan_min_transfer(0.05, 0.01, 10, 512, 9000)
    assert (plan.n_samples, plan.sample_rows, plan.min_votes) == (154, 8999, 78)
    with pytest.raises(p.InfeasiblePlan):
        p.plan_min_transfer(0.05, 0.01, 10, 512, 8400)


@pytest.mark.parametrize(("delta", "n"), [(0.01, 41), (0.1, 23), (0.05, 28), (0.001, 60), (0.5, 10)])
def test_least_samples(delta, n):
    assert p.least_samples(delta) == n
    with pytest.raises(p.InfeasiblePlan, match=str(n)):
        p.plan_min_transfer(0.05, delta, 6, n - 1)


@pytest.mark.parametrize("n", [41, 60, 200])
@pytest.mark.parametrize("delta", [0.01, 0.1])
def test_phi_max_solves_the_vote_condition(n, delta):
    phi = p.phi_max(n, delta)
    assert math.isclose(p.vote_threshold(n, phi, delta), n / 2 + 1, rel_tol=1e-9)
    low, high = 0.0, 1.0
    for _ in range(100):
        mid = (low + high) / 2
        good = n * (1 - mid)
        ok = good > 2 * math.log(1 / delta) and p.vote_threshold(n, mid, delta) >= n / 2 + 1
        low, high = (mid, high) if ok else (low, mid)
    assert math.isclose(low, phi, abs_tol=1e-9)


def test_plans_meet_their_conditions():
    for eps in (0.02, 0.05, 0.1):
        for d in (3, 10, 25):
            plan = p.plan_min_transfer(eps, 0.01, d, 100, 200_000)
            assert plan.n_samples <= 100 and plan.sample_rows <= 200_000
            assert plan.phi >= p.phi_min("itemsets", eps, d, 200_000)
            assert plan.vote_threshold >= plan.n_samples / 2 + 1 - 1e-9


def test_inverse_plans():
    eps = p.plan_min_eps(64, 10931, 0.01, 10)
    assert eps <= 0.05 and p.plan_min_transfer(eps + 1e-4, 0.01, 10, 64, 10931)
    assert p.plan_min_memory(64, 0.05, 0.01, 10) <= 10931
    slots = p.plan_min_slots(9000, 0.05, 0.01, 10)
    assert p.plan_min_transfer(0.05, 0.01, 10, slots, 9000) and slots > 41
    with pytest.raises(p.InfeasiblePlan):
        p.plan_min_transfer(0.05, 0.01, 10, slots - 1, 9000)
    delta = p.plan_min_delta(160, 9000, 0.05, 10)
    assert delta <= 0.01


def test_failure_bound_holds_for_the_exact_chance():
    for n, phi, q in [(45, 0.0329, 23), (24, 0.05, 12), (154, 0.287, 78)]:
        assert p.vote_failure_exact(n, phi, q) <= p.vote_failure_bound(n, phi, q) + 1e-12
    plan = p.plan_min_transfer(0.05, 0.01, 6)
    assert p.vote_failure_bound(plan.n_samples, plan.phi, plan.vote_threshold) <= 0.01 + 1e-9


def test_monotone_sizes_and_errors():
    assert p.sample_size_itemsets(0.05, 10, 0.1) < p.sample_size_itemsets(0.04, 10, 0.1)
    assert p.sample_size_itemsets(0.05, 10, 0.1) < p.sample_size_itemsets(0.05, 11, 0.1)
    assert p.sample_size_itemsets(0.05, 10, 0.2) < p.sample_size_itemsets(0.05, 10, 0.1)
    with pytest.raises(ValueError):
        p.plan_min_transfer(0.05, 0.01, 6, theta=0.02)
    with pytest.raises(ValueError):
        p.rule_constants(0.1, 0.2, 0.4, c=3.0)
    assert p.plan_fixed_rows(19000, 0.05, 0.01, 10, 60).n_samples == 60


@pytest.mark.parametrize("kind", ["itemsets", "topk", "rules"])
def test_inverse_plans_of_every_kind_agree_with_the_plan(kind):
    rest = {"theta": 0.2, "gamma": 0.4} if kind == "rules" else {}
    plan = p.plan_min_transfer(0.1, 0.05, 6, 64, kind=kind, **rest)
    least = p.plan_min_memory(64, 0.1, 0.05, 6, kind, **rest)
    assert least <= plan.sample_rows
    eps = p.plan_min_eps(64, least, 0.05, 6, kind, **rest)
    assert abs(eps - 0.1) < 1e-3 and p.plan_min_eps(64, 4 * least, 0.05, 6, kind, **rest) < eps
    assert p.plan_min_delta(64, least, 0.1, 6, kind, **rest) <= 0.05 * 1.01
    assert p.plan_min_slots(plan.sample_rows, 0.1, 0.05, 6, kind=kind, **rest) <= plan.n_samples
