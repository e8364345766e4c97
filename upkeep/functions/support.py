"""Support and confidence thresholds as exact fractions, and the integer cut-offs that tests against them become."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction


@dataclass(frozen=True)
class Support:
    """A threshold num/den in (0, 1]. Tests compare counts with whole numbers that are worked out here, so rounding of
    doubles can't drop an itemset that lies on the threshold; n and g may be negative."""

    num: int
    den: int

    def __post_init__(self):
        if not 0 < self.num <= self.den:
            raise ValueError("a threshold lies above 0 and is at most 1")

    @staticmethod
    def of(value: Support | Fraction | str | int) -> Support:
        if isinstance(value, Support):
            return value
        if isinstance(value, float):
            raise TypeError("give a threshold as a fraction or text such as '1/100' or '0.01', a float isn't exact")
        f = Fraction(value)
        return Support(f.numerator, f.denominator)

    @property
    def fraction(self) -> Fraction:
        return Fraction(self.num, self.den)

    def at_least(self, n: int) -> int:
        """Smallest x with x >= s * n; x < s * n is x < this."""
        return -((-n * self.num) // self.den)

    def at_most(self, n: int) -> int:
        """Largest x with x <= s * n."""
        return (n * self.num) // self.den

    def below(self, n: int) -> int:
        """Largest x with x < s * n."""
        return self.at_least(n) - 1
