"""Support thresholds and the population they refer to."""

from __future__ import annotations

from decimal import ROUND_CEILING, Decimal


def min_count(minsup: float | int | str | Decimal, n: int) -> int:
    """Least number of customers: an int is that number, a fraction is rounded up exactly (0.07 of 100 is 7)."""
    if isinstance(minsup, int) and not isinstance(minsup, bool):
        if minsup < 1:
            raise ValueError("an absolute support must be at least 1")
        return minsup
    share = Decimal(str(minsup))
    if not 0 < share <= 1:
        raise ValueError("a support fraction must be in (0, 1]")
    return max(1, int((share * n).to_integral_value(ROUND_CEILING)))

