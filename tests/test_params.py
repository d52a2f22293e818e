import math

import pytest

from quorate.plans import params as P
from quorate.plans.planner import choose, explain


def test_check_values():
    assert P.zero_prob(8, 1, 5) == pytest.approx(0.535, abs=1e-3)
    assert P.worst_error(30, 1, 3, 8) == pytest.approx(0.16698, abs=1e-5)
    assert P.tuned_k(30, 1, 3) == 7
    assert P.worst_error(30, 1, 7, 3) == pytest.approx(0.00819, abs=1e-5)
    assert P.tuned_m(0.03, 1, 8) == pytest.approx(58.388, abs=1e-3)
    assert P.tuned_k_from_error(0.03) == 5
    m, k = P.safe_tuned(0.01, 10**6, 8)
    assert (k, round(m / 10**6, 3)) == (7, 76.744)
    m, p, e = P.sparse_from_budget(10e6, 1e6, 8)
    assert m / 1e6 == pytest.approx(380.16, abs=0.01)
    assert e == pytest.approx(0.02082, abs=1e-5)
    m, p, z = P.sparse_from_error(0.03, 10**6, 8)
    assert (round(m / 1e6, 2), round(z / 1e6, 3)) == (262.65, 9.462)
    assert 2 * 10 * P.tuned_m(0.03, 500_000, 8) / 1e6 == pytest.approx(583.9, abs=0.1)


def test_error_is_least_at_the_tuned_optimum():
    for alpha in (2, 3, 8):
        p = 0.5 ** (1 / alpha)
        assert P.beta_slope(p, alpha) == pytest.approx(0, abs=1e-9)
        assert P.beta(p, alpha) <= min(P.beta(q / 1000, alpha) for q in range(1, 1000)) + 1e-12


def test_rounding_slips():
    """Rounding k down breaks the cap; rounding it up is not always best."""
    for cap in (0.005, 0.01, 0.02, 0.05):
        m = P.tuned_m(cap, 10**6, 8)
        assert P.worst_error(m, 10**6, P.tuned_k_from_error(cap), 8) > cap
        m, k = P.safe_tuned(cap, 10**6, 8)
        assert P.worst_error(m, 10**6, k, 8) <= cap
    assert P.tuned_k(15, 1, 8, "ceil") == 2 and P.tuned_k(15, 1, 8, "best") == 1


def test_one_hash_is_best_under_compression():
    for alpha in (2, 3, 8, 33):
        errors = [P.sparse_from_budget(10.0, 1.0, alpha, k)[2] for k in range(1, 9)]
        assert errors[0] == min(errors)
        gap = 1e-6  # near p = 1 the exponent is (ln alpha - L) / (L + 1) with L = -ln(1 - p): it nears -1 only as 1 / L
        far = -math.log(gap)
        assert P.gamma(1 - gap, alpha) == pytest.approx((math.log(alpha) - far) / (far + 1), rel=1e-3)
        assert P.gamma(1 - 1e-12, alpha) < P.gamma(1 - gap, alpha) < 0
    assert P.error_floor(10, 1) == pytest.approx(0.000977, abs=1e-6)


def test_general_support_error():
    assert P.support_error([0.9] * 8, 1, 3) == pytest.approx((1 - 0.9**8) ** 3)
    assert P.support_error([0.9] * 8, 2, 1) < P.support_error([0.9] * 8, 1, 1)
    assert P.support_error([], 0, 1) == 1.0


@pytest.mark.parametrize("w", [0, 11])
def test_quorum_guard(w):
    with pytest.raises(ValueError):
        P.slack(10, w)


def test_other_guards():
    for cap in (0, 1):
        with pytest.raises(ValueError):
            P.tuned_m(cap, 10, 2)
    with pytest.raises(ValueError):
        P.tuned_k(10, 10, 2)
    with pytest.raises(ValueError):
        P.sparse_from_budget(10, 10, 2)
    with pytest.raises(ValueError):
        P.make_plan("tuned", 10, 100, 3)
    with pytest.raises(ValueError):
        P.make_plan("unheard", 10, 100, 3, error=0.1)


def test_budget_forms_agree():
    one = P.make_plan("tuned", 10, 1000, 3, bits_per_item=15)
    assert one.m == P.make_plan("tuned", 10, 1000, 3, budget_bits=150_000).m == P.make_plan("tuned", 10, 1000, 3, budget_bits=300_000, cap_counts="both").m


def test_planner_prices_raw_exchange_too():
    priced = choose([500_000] * 10, 3, error=0.03)
    by = {p.method: p for p in priced}
    assert by["tuned"].bits == pytest.approx(583.9e6, rel=0.01)
    assert priced[0].method == "sparse"
    assert by["exact"].bits == 64 * 500_000 * 10 * 2 > by["tuned"].bits and not by["tuned"].note
    half = {p.method: p for p in choose([500_000] * 10, 3, error=0.03, quorum_share=0.5)}
    assert half["exact"].bits == 480e6 < half["tuned"].bits and half["tuned"].note
    assert choose([100] * 10, 1, error=0.03)[0].method == "identity"
    assert "sparse" in explain(priced)
    assert all(p.method != "tuned" for p in choose([10**12] * 1000, 500, error=0.01))
    assert math.isfinite(priced[0].bits)
