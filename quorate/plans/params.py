"""Parameter algebra of the filter protocols: plain arithmetic on the driver.

Names: a sites, quorum w, slack = a - w + 1, n the largest site set, m bits, k hash functions, z bits of a compressed
filter, p the chance that a bit of the largest filter stays zero.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

MAX_HASHES = 32


def _positive(**values: float) -> None:
    for name, v in values.items():
        if not v > 0:
            raise ValueError(f"{name} must be positive, got {v}")


def slack(a: int, w: int) -> int:
    if not 1 <= w <= a:
        raise ValueError(f"the quorum must lie between 1 and {a} sites, got {w}")
    return a - w + 1


def check_error(error: float) -> float:
    if not 0 < error < 1:
        raise ValueError(f"the error cap must lie between 0 and 1, got {error}")
    return error


def zero_prob(m: float, n: float, k: float, exact: bool = False) -> float:
    """Chance that a bit of a filter of n items stays zero."""
    _positive(m=m, k=k)
    return (1 - 1 / m) ** (k * n) if exact else math.exp(-k * n / m)


def filter_error(m: float, n: float, k: int, exact: bool = False) -> float:
    """Chance that an ordinary filter claims an item it does not hold."""
    return (1 - zero_prob(m, n, k, exact)) ** k


def classic_k(m: float, n: float, rounding: str = "nearest") -> int:
    """The textbook number of hash functions, ln 2 * m / n."""
    _positive(m=m, n=n)
    exact = math.log(2) * m / n
    rule = {"nearest": lambda v: math.floor(v + 0.5), "floor": math.floor, "ceil": math.ceil}[rounding]
    return max(1, rule(exact))


def worst_error(m: float, n: float, k: int, alpha: int) -> float:
    """Bound of the wrong-report ratio: support w - 1, all sites of the largest size."""
    return (1 - zero_prob(m, n, k) ** alpha) ** k


def support_error(zero_probs: list[float], missing: int, k: int) -> float:
    """Wrong-report ratio of an item that lacks ``missing`` sites for the quorum, given the other sites' zero chances.

    At each of k positions at least ``missing`` of the other filters must have a one; their ones are independent with
    different chances, so their number has a Poisson-binomial distribution.
    """
    if missing <= 0:
        return 1.0
    tail = [1.0] + [0.0] * len(zero_probs)
    for p in zero_probs:
        for i in range(len(tail) - 1, 0, -1):
            tail[i] = tail[i] * p + tail[i - 1] * (1 - p)
        tail[0] *= p
    return sum(tail[missing:]) ** k


def beta(p: float, alpha: int) -> float:
    """Exponent of the tuned error: smaller is better; least where p ** alpha is one half."""
    return -math.log(p) * math.log(1 - p**alpha)


def beta_slope(p: float, alpha: int) -> float:
    q = p**alpha
    return (q * math.log(q) - (1 - q) * math.log(1 - q)) / (p * (1 - q))


def tuned_k(m: float, n: float, alpha: int, rule: str = "best") -> int:
    """Hash functions of least worst error for m bits: ``ceil`` of the real optimum, or the ``best`` integer."""
    if not m > n:
        raise ValueError("a filter needs more bits than the largest site has items")
    if rule == "ceil":
        return max(1, math.ceil(math.log(2) * m / (alpha * n)))
    if rule != "best":
        raise ValueError(f"unknown rule {rule}")
    return min(range(1, MAX_HASHES + 1), key=lambda k: (worst_error(m, n, k, alpha), k))


def tuned_error(m: float, n: float, alpha: int) -> float:
    """Worst error at the real-valued optimum."""
    return 0.5 ** (math.log(2) * m / (alpha * n))


def tuned_m(error: float, n: float, alpha: int) -> float:
    """Bits that reach an error at the real-valued optimum."""
    return -alpha * math.log(check_error(error)) / math.log(2) ** 2 * n


def tuned_k_from_error(error: float) -> int:
    return max(1, math.floor(-math.log(check_error(error)) / math.log(2)))


def safe_tuned(error: float, n: float, alpha: int) -> tuple[int, int]:
    """(m, k) of least m that keeps the error at an integer k; rounding the real optimum down would break the cap."""
    check_error(error)
    sizes = {k: math.ceil(-alpha * k * n / math.log(1 - error ** (1 / k))) for k in range(1, MAX_HASHES + 1)}
    k = min(sizes, key=lambda k: (sizes[k], k))
    return sizes[k], k


def binary_entropy(p: float) -> float:
    return 0.0 if p <= 0 or p >= 1 else -p * math.log2(p) - (1 - p) * math.log2(1 - p)


def gamma(p: float, alpha: int) -> float:
    """Exponent of the error for a compressed budget; falls with p for alpha > 1 and tends to -1 as p tends to 1."""
    return math.log(p) * math.log(1 - p**alpha) / (p * math.log(p) + (1 - p) * math.log(1 - p))


def error_floor(z: float, n: float) -> float:
    """Limit of the error for z compressed bits, whatever the quorum."""
    return 0.5 ** (z / n)


def sparse_from_budget(z: float, n: float, alpha: int, k: int = 1) -> tuple[int, float, float]:
    """(m, p, worst error) for z compressed bits a filter: p solves H(p) / -ln p = z / (k n), by bisection."""
    if not z > n:
        raise ValueError("a compressed filter needs more bits than the largest site has items")
    target, low, high = z / (k * n), 1e-9, 1 - 1e-15
    for _ in range(200):
        p = (low + high) / 2
        if binary_entropy(p) / -math.log(p) < target:
            low = p
        else:
            high = p
    m = math.floor(-k * n / math.log(p))
    return m, p, (1 - p**alpha) ** k


def sparse_from_error(error: float, n: float, alpha: int, k: int = 1) -> tuple[int, float, float]:
    """(m, p, z) that keep an error cap with k hash functions; k = 1 is best under compression."""
    check_error(error)
    p = (1 - error ** (1 / k)) ** (1 / alpha)
    m = math.ceil(-k * n / math.log(p))
    return m, p, m * binary_entropy(p)


def raw_bits(sizes: list[int], answers: list[int], id_bits: int = 64) -> int:
    """Traffic of sending items themselves to the merger, and the answers back."""
    return id_bits * (sum(sizes) + sum(answers))


@dataclass(frozen=True)
class FilterPlan:
    """Everything that all sites and the merger must agree on."""

    method: str
    w: int
    a: int
    n_max: int
    m: int
    k: int
    family: str = "xxhash"
    seed: int = 0
    compressed: bool = False
    z: float | None = None
    error_bound: float | None = None

    @property
    def alpha(self) -> int:
        return slack(self.a, self.w)

    @property
    def zero_prob(self) -> float:
        return zero_prob(self.m, max(1, self.n_max), self.k)

    @property
    def traffic_bound(self) -> float:
        """Bits through the merger, up and down."""
        return 2 * self.a * (self.z if self.compressed and self.z else self.m)

    def with_(self, **changes) -> FilterPlan:
        return replace(self, **changes)


def make_plan(method: str, a: int, n_max: int, w: int, *, budget_bits: float | None = None, bits_per_item: float | None = None, error: float | None = None, k: int | None = None, k_rule: str | None = None, rounding: str = "nearest", cap_counts: str = "up", family: str = "xxhash", seed: int = 0) -> FilterPlan:
    """Parameters of ``classic``, ``tuned``, ``sparse`` or ``unanimous`` filters.

    A budget is either bits an item of the largest site, or total bits at the merger (``cap_counts`` says whether the
    total counts one direction, ``up``, or ``both``).
    """
    alpha, n = slack(a, w), max(1, n_max)
    own = dict(method=method, w=w, a=a, n_max=n, family=family, seed=seed)
    if budget_bits is not None:
        bits = budget_bits / a / (2 if cap_counts == "both" else 1)
    else:
        bits = bits_per_item * n if bits_per_item is not None else None
    if (bits is None) == (error is None) and method != "classic":
        raise ValueError("give either a budget or an error cap")
    if method == "classic":
        m = math.floor(bits if bits is not None else 8 * n)
        k = k or classic_k(m, n, rounding)
        return FilterPlan(m=m, k=k, error_bound=worst_error(m, n, k, alpha), **own)
    if method in ("tuned", "unanimous"):
        if error is None:
            m = math.floor(bits)
            k = k or tuned_k(m, n, alpha, k_rule or "best")
        elif k is not None:
            m = math.ceil(-alpha * k * n / math.log(1 - check_error(error) ** (1 / k)))  # the m that keeps the cap with this k
        elif (k_rule or "safe") == "safe":
            m, k = safe_tuned(error, n, alpha)
        else:
            m, k = math.ceil(tuned_m(error, n, alpha)), k or tuned_k_from_error(error)
        return FilterPlan(m=m, k=k, error_bound=worst_error(m, n, k, alpha), **own)
    if method == "sparse":
        if error is None:
            m, p, bound = sparse_from_budget(bits, n, alpha, k or 1)
            return FilterPlan(m=m, k=k or 1, compressed=True, z=bits, error_bound=bound, **own)
        m, p, z = sparse_from_error(error, n, alpha, k or 1)
        return FilterPlan(m=m, k=k or 1, compressed=True, z=z, error_bound=worst_error(m, n, k or 1, alpha), **own)
    raise ValueError(f"unknown method {method}")
