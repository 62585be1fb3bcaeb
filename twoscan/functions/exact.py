"""Thresholds as exact fractions, so that no ceiling depends on binary rounding."""

from __future__ import annotations

from decimal import Decimal
from fractions import Fraction

Ratio = str | int | Fraction | Decimal


def ratio(x: Ratio) -> Fraction:
    """``"0.0075"``, ``"3/400"``, ``Decimal`` or ``Fraction``, from 0 (not included) to 1; binary floats are refused."""
    if isinstance(x, float):
        raise TypeError("give the ratio as a string, Decimal or Fraction")
    r = Fraction(x)
    if not 0 < r <= 1:
        raise ValueError(f"{r} is not in (0, 1]")
    return r


def percent(x: Ratio) -> Fraction:
    """``percent("0.75")`` is 3/400."""
    return ratio(Fraction(x) / 100)


def least_count(share: Fraction, n: int) -> int:
    """Smallest count that is at least ``share`` of ``n``."""
    return -(-share.numerator * n // share.denominator)
