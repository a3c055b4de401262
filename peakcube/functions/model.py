"""Analytic cost models: expected probes, raises and lowers, storage. Plain columns and plain numbers.

Where the printed formula and its own derivation differ, both are offered: as_printed and
corrected. A bound that is empty (no sub-block of three cells a side) is null.
"""

from __future__ import annotations

from math import comb, log

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Euler's constant.
GAMMA = 0.5772156649015329


def naive_accesses(sides: list[int]) -> int:
    """Cells of a box."""
    out = 1
    for s in sides:
        out *= max(0, s)
    return out


def partial_bound(w: list[Column]) -> Column:
    """Most partial children of a box that meets w[i] children by dimension: all less the inner ones."""
    every, inner = F.lit(1), F.lit(1)
    for x in w:
        every, inner = every * x, inner * F.greatest(x - 2, F.lit(0))
    return every - inner


def p_improve(m: int, d: int, h: int, r: int, w: int) -> float | None:
    """Bound on the chance that a rank-r part beats all inner full blocks of rank h-1."""
    inner = max(w - 2, 0) ** d
    return None if not inner else float(m) ** (r * d) / (inner * float(m) ** ((h - 1) * d))


def inside_counts(m: int, d: int) -> list[tuple[int, int, float]]:
    """(k, blocks on the border in k dimensions, chance that a point of such a block is inside)."""
    return [(k, comb(d, k) * 2**k * max(m - 2, 0) ** (d - k), 0.5**k) for k in range(1, d + 1)]


def p_inside(m: int, d: int, how: str = "corrected") -> float:
    """Chance that a partial child's peak is inside: from counts, or the printed approximation (1 - 1/m)**d."""
    if how == "as_printed":
        return (1 - 1 / m) ** d
    counts = inside_counts(m, d)
    return sum(n * p for _, n, p in counts) / sum(n for _, n, _ in counts)


def k_bound(m: int, d: int, h: int, r: int, w: int, how: str = "corrected") -> float | None:
    """Bound on children that must be opened: partial children x improving x peak outside.

    as_printed multiplies by the chance that the peak is inside, corrected by its complement.
    """
    improve = p_improve(m, d, h, r, w)
    if improve is None:
        return None
    third = p_inside(m, d, "as_printed") if how == "as_printed" else 1 - p_inside(m, d)
    return (w**d - max(w - 2, 0) ** d) * improve * third


def cost_bound(m: int, d: int, h: int, c: float) -> float:
    """The recurrence cost(r) = m**d + c * m**((r + 1 - h) * d) * cost(r - 1) from cost(0) = 0 up to h."""
    cost = 0.0
    for r in range(1, h + 1):
        cost = m**d + c * float(m) ** ((r + 1 - h) * d) * cost
    return cost


def raise_model(m: int, d: int) -> dict[str, float]:
    """Chance that a raise goes one rank up (printed and exact), and mean ranks touched."""
    n = m**d
    p = (d * log(m) + GAMMA) / n
    exact = sum(1 / k for k in range(1, n + 1)) / n
    return {"p": p, "p_exact": exact, "as_printed": 1 / (1 - p) ** 2 if p < 1 else float("inf"), "corrected": 1 / (1 - exact) if exact < 1 else float("inf")}


def storage_asymptote(m: int, d: int) -> float:
    return 1 / (m**d - 1)
