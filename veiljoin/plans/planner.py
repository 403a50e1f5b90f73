"""Site policies: from size and trust to a target ratio, code width and action; fusion plans."""

from __future__ import annotations

import itertools
from dataclasses import asdict, dataclass

from ..functions import sizing

SHIP_ALL, FILTER, SKIP = "ship_all", "filter", "skip"
#: Ratio allowed by trust (a default; the direction follows size and trust).
TARGETS = {"trusted": 10.0, "normal": 3.0, "weak": 1.5}


@dataclass(frozen=True)
class SitePlan:
    """What a site gets, and what that costs and reveals."""

    site_id: int
    action: str
    n: float
    bits: int
    lam_single: float
    lam_worst: float
    expected_rows: float
    bytes_out: float


def policy(site_id: int, people: int, trust: str, m: int, k: int = 1, selectivity: float = 1.0, row_bytes: float = 100.0, target: float | None = None, filter_allowed: bool = True, layout: str = "shared") -> SitePlan:
    """Plan of one site.

    Small sites get a smaller ratio than large ones of the same trust; with several codes
    per person the filter is sized against the intruder who demands all of them.
    """
    everything = people * selectivity
    none = SitePlan(site_id, SHIP_ALL, 1.0, 0, 1.0, 1.0, everything, everything * row_bytes)
    if people == 0 or m == 0:  # nobody to find, or nobody to look for
        return SitePlan(site_id, SKIP, 1.0, 0, 1.0, 1.0, 0.0, 0.0)
    if not filter_allowed or trust == "none":
        return none
    if target is None:
        target = 1 + (TARGETS[trust] - 1) * min(1.0, people / 1_000_000)
    if target <= 1:
        return none
    n = sizing.range_for(target, m) if k == 1 else sizing.range_for_attack(target, m, k, layout)[0]
    bits = int(sizing.math.floor(sizing.math.log2(max(1.0, n)) + 1e-12))
    if bits < 1:
        return none
    real = 2.0**bits
    share = sizing.occupancy(real, m) if k == 1 else sizing.fp_any_of(real, m, k, layout)
    cost = sizing.transfer_cost(real, m, k, people, selectivity, row_bytes)
    sent = cost["filter"] + people * share * selectivity * row_bytes
    if sent >= everything * row_bytes:
        return none
    return SitePlan(site_id, FILTER, real, bits, sizing.likelihood_ratio(real, m, k), sizing.likelihood_ratio(real, m, k, k), people * share * selectivity, sent)


def at_width(plan: SitePlan, bits: int, m: int, people: int, row_bytes: float, k: int = 1) -> SitePlan:
    """A filter plan at the width that the site already has."""
    n = 2.0**bits
    sent = people * sizing.occupancy(n, m, k)
    return SitePlan(plan.site_id, FILTER, n, bits, sizing.likelihood_ratio(n, m, k), sizing.likelihood_ratio(n, m, k, k), sent, sizing.transfer_cost(n, m, k, people, 1.0, row_bytes)["filter"] + sent * row_bytes)


def audit(plans: list[SitePlan]) -> list[dict]:
    """Rows of the audit table."""
    return [asdict(p) for p in plans]


def order_conditions(sizes: dict[str, int]) -> list[str]:
    """Conditions, rare first: each one's cohort is the filter of the next."""
    return sorted(sizes, key=lambda c: (sizes[c], c))


def enumerate_orders(sizes: dict[str, int], sites: dict[int, int], n_of_m, row_bytes: float = 100.0) -> list[tuple[float, tuple[str, ...]]]:
    """(bytes, order) of the semi-join strategy for every order of up to six conditions, else the greedy one.

    ``n_of_m`` gives the code values for a cohort of m; the cohort shrinks with each condition.
    """
    orders = itertools.permutations(sizes) if len(sizes) <= 6 else [tuple(order_conditions(sizes))]
    total = sum(sites.values())
    out = []
    for order in orders:
        m, cost = sizes[order[0]], sizes[order[0]] * row_bytes
        for c in order[1:]:
            n = n_of_m(m)
            cost += len(sites) * n / 8 + total * sizing.occupancy(n, m) * sizes[c] / max(1, total) * row_bytes
            m = min(m, sizes[c])
        out.append((cost, tuple(order)))
    return sorted(out)
