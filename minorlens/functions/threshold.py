"""Exact probability bars: integer tests, so ties at the bar always count as probable."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F

LONG = 2**62


@dataclass(frozen=True)
class Bar:
    """A resolved bar: pos / n >= num / den. Counts are at most `total`."""

    num: int
    den: int
    total: int

    @property
    def value(self) -> float:
        return self.num / self.den

    def test(self, n: Column, pos: Column) -> Column:
        """pos * den >= num * n, in longs where they suffice for this total, else in decimals."""
        if max(self.num, self.den) * max(self.total, 1) < LONG:
            return pos * F.lit(self.den) >= n * F.lit(self.num)
        wide = "decimal(38,0)"
        return pos.cast(wide) * F.lit(str(self.den)).cast(wide) >= n.cast(wide) * F.lit(str(self.num)).cast(wide)

    def passes(self, n: int, pos: int) -> bool:
        return pos * self.den >= self.num * n


@dataclass(frozen=True)
class Threshold:
    """A bar as the user states it: absolute, or a multiple of the overall rate."""

    ratio: Fraction
    relative: bool = False

    @staticmethod
    def absolute(value: str | Fraction) -> Threshold:
        return Threshold(Fraction(value))

    @staticmethod
    def lift(value: str | Fraction) -> Threshold:
        return Threshold(Fraction(value), True)

    def resolve(self, n: int, pos: int) -> Bar:
        """The bar over a table of n rows, pos of them in the class.

        A multiple of a rate of zero is zero; it would admit all cells, so such a bar
        lies above one and admits none.
        """
        if not self.relative:
            ratio = self.ratio
        else:
            ratio = self.ratio * pos / n if n and pos else Fraction(2)
        return Bar(ratio.numerator, ratio.denominator, n)


def prob(n: Column, pos: Column) -> Column:
    """The class's share of a cover, for display; tests use Bar."""
    return (pos / n).cast("double")
