"""Critical values of the normal distribution."""

from __future__ import annotations

from statistics import NormalDist


def critical(confidence: float, sided: str = "two") -> float:
    """x with so much of the standard normal within (-x, x), or below x if one-sided; infinite at confidence 1."""
    if sided not in ("one", "two"):
        raise ValueError(f"unknown side {sided}")
    below = (1 + confidence) / 2 if sided == "two" else confidence
    return NormalDist().inv_cdf(below) if below < 1 else float("inf")


def lower_bound(share: float, n: int, z: float, kind: str = "wald") -> float:
    """Lower confidence bound of a share observed in n draws."""
    if kind == "wald":
        return share - z * (share * (1 - share) / n) ** 0.5
    if kind == "wilson":
        middle = share + z * z / (2 * n)
        return (middle - z * (share * (1 - share) / n + z * z / (4 * n * n)) ** 0.5) / (1 + z * z / n)
    raise ValueError(f"unknown bound {kind}")
