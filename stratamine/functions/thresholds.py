"""Support and confidence thresholds by level, exact."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal
from fractions import Fraction


def exact(value) -> Fraction:
    """A share given as text, Decimal or Fraction; a float by its shortest decimal form."""
    return Fraction(Decimal(str(value))) if not isinstance(value, Fraction) else value


@dataclass(frozen=True)
class Thresholds:
    """``minsup`` and ``minconf`` by level: an ``int`` is a count, anything else a share of 1."""

    minsup: tuple
    minconf: tuple = ()

    @classmethod
    def percent(cls, *minsup, minconf=()) -> "Thresholds":
        share = lambda x: exact(x) / 100
        return cls(tuple(map(share, minsup)), tuple(map(share, minconf)))

    @property
    def levels(self) -> int:
        return len(self.minsup)

    def upto(self, levels: int | None) -> "Thresholds":
        """Those of the upper levels; of all, if None."""
        return Thresholds(self.minsup[:levels], self.minconf[:levels])

    def count(self, level: int, n: int) -> int:
        """The least count that reaches the level's threshold among ``n`` baskets."""
        value = self.minsup[level - 1]
        if isinstance(value, int):
            return max(value, 1)
        f = exact(value)
        return max(-(-f.numerator * n // f.denominator), 1)

    def confidence(self, level: int) -> Fraction:
        return exact(self.minconf[min(level, len(self.minconf)) - 1]) if self.minconf else Fraction(0)
