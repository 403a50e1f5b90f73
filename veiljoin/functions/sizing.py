"""Sizing and privacy measures of shortened semi-join filters.

n: code values, m: distinct members, k: codes per member, M: people at the site, lam:
likelihood ratio.  Scalars on the driver; ``*_col`` are the same measures as expressions.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def occupancy(n: float, m: float, k: int = 1) -> float:
    """Expected share of code values in use after m members with k codes each."""
    if n <= 1:
        return 1.0 if m * k > 0 else 0.0
    return -math.expm1(k * m * math.log1p(-1.0 / n))


def occupancy_col(n: Column, m: Column, k: Column | int = 1) -> Column:
    k = k if isinstance(k, Column) else F.lit(k)
    return F.when(n <= 1, F.when(m * k > 0, 1.0).otherwise(0.0)).otherwise(-F.expm1(k * m * F.log1p(F.lit(-1.0) / F.greatest(n, F.lit(1.0000001)))))


def expected_retrieval(M: float, n: float, m: float, k: int = 1, held: float = 0) -> float:
    """People that pass the filter: ``held`` true members always, the others by chance."""
    return held + (M - held) * occupancy(n, m, k)


def fp_min(M: float, n: float, m: float) -> float | None:
    """False-positive share if the site holds every member; None outside its condition."""
    passed = M * occupancy(n, m)
    return (passed - m) / (M - m) if passed >= m and M > m else None


def fp_max(n: float, m: float, k: int = 1) -> float:
    """False-positive share if the site holds no member."""
    return occupancy(n, m, k)


def transfer_cost(n: float, m: float, k: int, M: float, selectivity: float, row_bytes: float, held: float = 0) -> dict[str, float]:
    """Bytes of shipping the filter and its hits, against shipping all that match the predicate."""
    bits = max(1, math.ceil(math.log2(max(2, n))))
    filter_bytes = min(n / 8, occupancy(n, m, k) * n * bits / 8)
    return {"filter": filter_bytes, "semi_join": filter_bytes + expected_retrieval(M, n, m, k, held) * selectivity * row_bytes, "select_all": M * selectivity * row_bytes}


def odds(p: float) -> float:
    return p / (1 - p)


def posterior(prior: float, hit_if_positive: float, hit_if_negative: float) -> float:
    """Probability of the condition after a hit in the filter."""
    up = hit_if_positive * prior
    return up / (up + hit_if_negative * (1 - prior))


def posterior_odds(lam: float, prior: float) -> float:
    return lam * odds(prior)


def likelihood_ratio(n: float, m: float, k: int = 1, l: int = 1) -> float:  # noqa: E741
    """How much a hit on l demanded codes multiplies the odds, if members always hit."""
    share = occupancy(n, m, k)
    return math.inf if share == 0 else share**-l


def range_for(lam: float, m: float, k: int = 1) -> float:
    """Code values n at which the ratio is ``lam``; 1 lets everybody pass."""
    if lam < 1:
        raise ValueError("a likelihood ratio is at least 1")
    if lam == 1 or m * k == 0:
        return 1.0
    return -1.0 / math.expm1(math.log1p(-1.0 / lam) / (k * m))


def bits_for(lam: float, m: float, k: int = 1) -> int:
    """Code width whose ratio does not exceed ``lam``: rounded down."""
    return int(math.floor(math.log2(range_for(lam, m, k)) + 1e-12))


def load_for_retrieval(share: float, k: int, layout: str) -> float:
    """Filter load at which an outsider passes with chance ``share`` under the any-rule decision."""
    return 1 - (1 - share) ** (1 / k) if layout == "shared" else share


def range_for_retrieval(share: float, m: float, k: int, layout: str) -> float:
    """Code values for a target retrieval share.

    ``per_rule``: k filters of n each, whose joint load is that of k*m insertions;
    ``shared``: one filter probed with k codes.
    """
    return range_for(1 / load_for_retrieval(share, k, layout), m, k)


def range_for_attack(lam: float, m: float, k: int, layout: str = "shared") -> tuple[float, float]:
    """Code values that hold the all-k attack at ``lam``, and the retrieval share they entail."""
    load = lam ** (-1 / k)
    n = range_for(1 / load, m, k if layout == "shared" else 1)
    return n, 1 - (1 - load) ** k


def retrieval_share(lam: float) -> float:
    return 1 / lam


def fp_all_of(n: float, m: float, k: int, l: int) -> float:  # noqa: E741
    """Chance that l demanded codes of an outsider are all in a shared filter."""
    return occupancy(n, m, k) ** l


def fp_at_least(n: float, m: float, k: int, j: int) -> float:
    """Chance that at least j of an outsider's k codes are in a shared filter."""
    p = occupancy(n, m, k)
    return sum(math.comb(k, i) * p**i * (1 - p) ** (k - i) for i in range(j, k + 1))


def fp_any_of(n: float, m: float, k: int, layout: str = "shared") -> float:
    """Chance that any of an outsider's codes hits, by filter layout."""
    if layout == "shared":
        return 1 - (1 - occupancy(n, m, k)) ** k
    return 1 - (1 - occupancy(n, m, 1)) ** k


def bits_per_member(lam: float) -> float:
    """Bit-field bits per member at a target ratio, for large m."""
    return 1 / math.log(lam / (lam - 1))


def choose_repr(n: float, m: float, k: int = 1) -> str:
    """``list`` if the listed codes are smaller than the bit field, else ``bitmap``."""
    bits = max(1, math.ceil(math.log2(max(2, n))))
    return "list" if occupancy(n, m, k) * bits < 1 else "bitmap"
