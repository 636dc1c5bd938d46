"""Analytic costs and sample sizes, of numbers or, with ``on=F`` (Spark's functions), of columns."""

from __future__ import annotations

import math
from types import ModuleType


def expected_candidates(n: int, k: int, r: float, on: ModuleType = math) -> float:
    """Objects that the region filter leaves, for uniform centres in a unit square and balls of radius r."""
    return n * math.pi * (on.sqrt(k / (math.pi * n)) + 4 * r) ** 2


def expected_leaf_io(n: int, m: int, f: int, k: int, r: float, score: str = "expected", on: ModuleType = math) -> float:
    """Leaves of object trees that exact refinement reads, in the same setting."""
    side = r * on.sqrt(2 * math.pi * f / m)
    centre = on.sqrt(k / (math.pi * n))
    if score == "expected":
        near, far = centre - r - side, centre + r + side
    else:
        near, far = centre - 1.5 * side, centre + 1.5 * side
    near = max(side / 2, near) if on is math else on.greatest(side / 2, near)
    return n * m * math.pi / f * ((far + side / 2) ** 2 - (near - side / 2) ** 2)


def expected_sample_io(n: int, k: int, r: float, s: int, f: int) -> dict[str, float]:
    """What the sampled method reads: entries, and leaves of f entries."""
    left = expected_candidates(n, k, r)
    entries = s * n * math.pi * (math.sqrt(left / (math.pi * n)) + math.sqrt(f / (2 * n))) ** 2
    return {"entries": entries, "leaves": entries / f}


def samples_for_error(eps: float, delta: float, on: ModuleType = math) -> int:
    """Worlds for which an expected rank is off by over eps * n with a chance of at most delta (two-sided)."""
    return on.ceil(on.log(2 / delta) / (2 * eps**2))


def samples_for_precision(eps: float, delta: float, k: int, n: int, on: ModuleType = math) -> int:
    """Worlds for the wanted precision with a chance of at least 1 - delta, if the rank gap is eps * n."""
    return on.ceil(2 / eps**2 * on.log(k * n / delta))


def swap_probability(gap: float, n: int, s: int, on: ModuleType = math) -> float:
    """Bound on the chance that two objects whose ranks differ by ``gap`` come out in the wrong order."""
    return on.exp(-s * gap**2 / (2 * n**2))


def choose_plan(n: int, m: int, k: int, r: float, f: int = 32, score: str = "expected", samples: int | None = None, ratio: float = 4.0) -> str:
    """``scan``, ``refine`` or ``sample``: refinement if it reads several times fewer rows than a scan of contributors,
    sampling if the caller accepts it and it reads fewer still."""
    scan, refine = expected_candidates(n, k, r) * m, expected_leaf_io(n, m, f, k, r, score) * f
    if samples is not None and expected_candidates(n, k, r) * samples < min(scan, refine):
        return "sample"
    return "refine" if refine * ratio < scan else "scan"
