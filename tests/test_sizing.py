from __future__ import annotations

import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from veiljoin.functions import sizing as s
from veiljoin.plans import planner


def test_worked_numbers():
    assert s.likelihood_ratio(1e6, 1e5) == pytest.approx(10.508, abs=1e-3)
    assert s.likelihood_ratio(1e6, 1e5, 4) == pytest.approx(3.033, abs=1e-3)
    assert s.likelihood_ratio(1e6, 1e5, 4, 4) == pytest.approx(84.65, abs=1e-2)
    assert s.likelihood_ratio(1e6, 1e5, 2, 2) == pytest.approx(30.43, abs=1e-2)
    assert s.expected_retrieval(1e6, 1e6, 1e5) == pytest.approx(95163, abs=1)
    assert s.expected_retrieval(1e6, 1e6, 1e5, 4) == pytest.approx(329680, abs=1)
    assert s.fp_min(1e6, 1e6, 1e5) is None  # its own condition fails in the worked example
    assert s.fp_min(1e9, 1e6, 1e5) == pytest.approx(0.09507, abs=1e-5)
    assert s.fp_any_of(1e6, 1e5, 4, "shared") == pytest.approx(0.798, abs=1e-3)
    assert s.fp_any_of(1e6, 1e5, 4, "per_rule") == pytest.approx(0.330, abs=1e-3)
    assert (s.bits_for(2, 1e5), round(s.range_for(2, 1e5))) == (17, 144270)
    assert s.posterior(0.03, 1, 1 / 10) == pytest.approx(0.236, abs=1e-3)


@given(st.floats(1.01, 500), st.integers(1, 10**7), st.integers(1, 6))
@settings(max_examples=200, deadline=None)
def test_identities(lam, m, k):
    n = s.range_for(lam, m, k)
    assert s.likelihood_ratio(n, m, k) == pytest.approx(lam, rel=1e-6)
    assert s.retrieval_share(lam) * lam == pytest.approx(1)
    if n > 4:  # the width rounds down: the real ratio stays at or below the target
        assert s.likelihood_ratio(2.0 ** s.bits_for(lam, m, k), m, k) <= lam * (1 + 1e-9)


@given(st.integers(2, 10**9), st.integers(1, 10**6), st.integers(1, 5))
@settings(max_examples=100, deadline=None)
def test_occupancy_moves_with_each_parameter(n, m, k):
    o = s.occupancy(n, m, k)
    assert 0 <= o <= 1
    assert s.occupancy(n * 2, m, k) <= o <= s.occupancy(n, m + 1, k) + 1e-15
    assert sum(s.fp_at_least(n, m, k, j) - s.fp_at_least(n, m, k, j + 1) for j in range(k + 1)) == pytest.approx(1)
    assert s.fp_at_least(n, m, k, k) == pytest.approx(s.fp_all_of(n, m, k, k))


def test_edges():
    assert s.range_for(1, 100) == 1.0 and s.range_for(5, 0) == 1.0
    assert s.occupancy(1, 5) == 1.0 and s.occupancy(16, 0) == 0.0
    assert s.likelihood_ratio(16, 0) == math.inf
    with pytest.raises(ValueError):
        s.range_for(0.5, 10)
    assert s.choose_repr(2**20, 10) == "list" and s.choose_repr(2**10, 1000) == "bitmap"


def test_negative_result_of_many_codes():
    """Held at ten against the intruder who demands all codes, a filter of four codes removes next to nothing."""
    assert s.range_for_attack(10, 1e5, 1)[1] == pytest.approx(0.1)
    assert s.range_for_attack(10, 1e5, 4)[1] == pytest.approx(0.963, abs=1e-3)


def test_policy():
    big = planner.policy(1, 1_000_000, "trusted", 100_000, target=10.0)
    assert big.action == planner.FILTER and big.lam_worst <= 10
    assert planner.policy(2, 1_000_000, "none", 100_000).action == planner.SHIP_ALL
    assert planner.policy(3, 0, "normal", 100).action == planner.SKIP
    assert planner.policy(4, 1000, "normal", 100, filter_allowed=False).action == planner.SHIP_ALL
    assert planner.policy(5, 1_000_000, "trusted", 100_000, target=10.0, k=4).lam_worst <= 10 * 1.001
    few, many = planner.policy(6, 20_000, "normal", 1000), planner.policy(6, 900_000, "normal", 1000)
    assert few.lam_single <= many.lam_single  # a smaller site learns less
    assert planner.enumerate_orders({"a": 1000, "b": 10, "c": 100}, {1: 5000}, lambda m: s.range_for(3, m))[0][1][0] == "b"
