"""Thresholds as exact rationals: no floating point ever decides membership."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal
from fractions import Fraction


@dataclass(frozen=True)
class Threshold:
    """A share ``num/den`` of total utility, or an absolute utility that becomes a share once the total is known."""

    num: int
    den: int
    absolute: int | None = None

    @classmethod
    def of(cls, value=None, *, delta=None, percent=None, min_util=None) -> Threshold:
        """Exactly one form: a Threshold, ``delta`` (fraction), ``percent`` or ``min_util`` (absolute)."""
        if isinstance(value, Threshold):
            return value
        if value is not None:
            delta = value
        given = [x is not None for x in (delta, percent, min_util)]
        if sum(given) != 1:
            raise ValueError("give exactly one of delta, percent, min_util")
        if min_util is not None:
            if min_util <= 0:
                raise ValueError("min_util must be positive")
            return cls(0, 1, int(min_util))
        share = _exact(delta) if percent is None else _exact(percent) / 100
        if not 0 <= share <= 1:
            raise ValueError(f"threshold share {share} is outside [0, 1]")
        return cls(share.numerator, share.denominator)

    def resolve(self, total: int) -> Threshold:
        """The share this threshold means for a database of utility ``total``."""
        if self.absolute is None:
            return self
        share = Fraction(self.absolute, max(total, 1))
        return Threshold(share.numerator, share.denominator)

    def min_util(self, total: int) -> int:
        """Smallest integer utility that meets the share of ``total``; at least 1 (patterns have positive utility)."""
        return max(1, -(-self.num * total // self.den))


def _exact(x) -> Fraction:
    return x if isinstance(x, Fraction) else Fraction(Decimal(str(x)))
