"""Choice of the access path by predicted selectivity."""

from __future__ import annotations

from ..operators.dimension import FractalFit, expected_count

SCAN_RATIO = 0.3


def candidate_ratio(fit: FractalFit, n: int, r: float, m: int) -> float:
    """Predicted share of objects the foci leave: the region of a ball is about that of a ball of a radius grown by the missing foci."""
    if n < 2:
        return 1.0
    lack = max(1.0, (fit.d2 + 1) / max(1, m))
    return min(1.0, expected_count(fit, n, r * (1 + lack)) / n)


def choose(fit: FractalFit, n: int, r: float, m: int) -> str:
    """plain, focal_scan or box_index."""
    ratio = candidate_ratio(fit, n, r, m)
    if m < 1 or ratio > SCAN_RATIO:
        return "plain"
    return "focal_scan" if ratio > 0.05 or n < 10_000 else "box_index"
