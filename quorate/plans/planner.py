"""Prices the methods for given site sizes and picks one."""

from __future__ import annotations

from dataclasses import dataclass

from quorate.plans.params import FilterPlan, binary_entropy, make_plan, slack, zero_prob

DENSE_CEILING_BITS = 8 * 10**12


@dataclass(frozen=True)
class Priced:
    method: str
    bits: float
    error_bound: float
    plan: FilterPlan | None
    note: str = ""


def choose(sizes: list[int], w: int, *, error: float | None = None, bits_per_item: float | None = None, budget_bits: float | None = None, id_bits: int = 64, quorum_share: float = 1.0, dense_ceiling: float = DENSE_CEILING_BITS, **shape) -> list[Priced]:
    """All methods that meet the goal, cheapest first; the first is the recommendation.

    The goal is an error cap (then bits decide) or a budget, in bits an item or in bits at the merger (then the error
    bound decides); ``shape`` goes to every plan (k, k_rule, family, seed, cap_counts). Raw exchange is priced
    too: it is exact, and for short items and large slack it may move fewer bits than plain filters.
    """
    a = len(sizes)
    alpha, n = slack(a, w), max([1, *sizes])
    raw = Priced("exact", id_bits * sum(sizes) * (1 + quorum_share), 0.0, None, "items themselves; exact")
    if w == 1:
        return [Priced("identity", 0.0, 0.0, None, "every item qualifies"), raw]
    out = [raw]
    if error is not None:
        goal = {"error": error}
    else:
        goal = {"budget_bits": budget_bits} if budget_bits is not None else {"bits_per_item": bits_per_item or 10}
    for method in ("classic", "tuned", "sparse"):
        if method == "classic" and error is not None:
            continue  # it cannot promise a cap
        try:
            plan = make_plan(method, a, n, w, **goal, **shape)
        except ValueError:
            continue  # the budget is too small for this method
        if plan.compressed:
            up = sum(plan.m * binary_entropy(zero_prob(plan.m, s, plan.k)) for s in sizes)
            out.append(Priced(method, 2 * up, plan.error_bound, plan, "compressed at the entropy limit"))
        else:
            note = "refused: beyond the ceiling for dense filters" if plan.traffic_bound > dense_ceiling else ""
            out.append(Priced(method, plan.traffic_bound, plan.error_bound, plan, note or ("moves more bits than the items themselves" if plan.traffic_bound > raw.bits else "")))
    fit = [p for p in out if not p.note.startswith("refused")]
    if error is not None:
        return sorted(fit, key=lambda p: (p.bits, p.error_bound))
    return sorted(fit, key=lambda p: (p.plan is None, p.error_bound, p.bits))


def explain(priced: list[Priced]) -> str:
    rows = [f"{'method':<10}{'Mb at merger':>14}{'error bound':>14}  m / k / note"]
    for p in priced:
        shape = f"m={p.plan.m} k={p.plan.k} " if p.plan else ""
        rows.append(f"{p.method:<10}{p.bits / 1e6:>14.3f}{p.error_bound:>14.6f}  {shape}{p.note}")
    return "\n".join(rows)
