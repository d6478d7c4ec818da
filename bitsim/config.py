"""Settings of a search: exact thresholds, slice plans and bit orders."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal
from fractions import Fraction

#: The thresholds of the reported experiments.
THRESHOLDS = ("1.00", "0.95", "0.90", "0.85", "0.80", "0.75", "0.70")
WORD = 64


@dataclass(frozen=True)
class Threshold:
    """A similarity threshold as an exact ratio; a double never enters a predicate."""

    num: int
    den: int

    @classmethod
    def parse(cls, value: Threshold | Fraction | Decimal | str | float | int) -> Threshold:
        if isinstance(value, Threshold):
            return value
        ratio = Fraction(str(value)) if isinstance(value, (float, str, Decimal)) else Fraction(value)
        if not 0 <= ratio <= 1:
            raise ValueError(f"a threshold lies in [0, 1], not {value}")
        return cls(ratio.numerator, ratio.denominator)

    @property
    def value(self) -> float:
        return self.num / self.den

    def __str__(self) -> str:
        return f"{self.value:.4g}"


@dataclass(frozen=True)
class SlicePlan:
    """``m`` bits cut into ``k`` stripes of equal width (the last may be shorter), each in its own 64-bit words.

    ``unit`` rounds the stripe width up, e.g. to whole 32-bit integers.
    """

    m: int
    k: int = 1
    unit: int = 1

    def __post_init__(self) -> None:
        if self.m < 1 or self.k < 1 or self.unit < 1:
            raise ValueError("m, k and unit are positive")

    @property
    def width(self) -> int:
        w = -(-self.m // self.k)
        return -(-w // self.unit) * self.unit

    def bits(self, j: int) -> int:
        """Bits of stripe j (0-based)."""
        return max(0, min(self.width, self.m - j * self.width))

    def words(self, j: int) -> int:
        return max(1, -(-self.bits(j) // WORD))

    @property
    def word_columns(self) -> list[list[str]]:
        return [[f"s{j + 1}_w{i}" for i in range(self.words(j))] for j in range(self.k)]

    @property
    def all_words(self) -> list[str]:
        return [c for cs in self.word_columns for c in cs]

    @property
    def counts(self) -> list[str]:
        return [f"c{j + 1}" for j in range(self.k)]

    def place(self, pos: int) -> int:
        """Bit index of a (rearranged) position in the concatenated words."""
        j = pos // self.width
        return sum(self.words(i) for i in range(j)) * WORD + pos - j * self.width


@dataclass(frozen=True)
class BitOrder:
    """Old position -> new position, shared by the database and its queries."""

    new_of: tuple[int, ...]

    def __post_init__(self) -> None:
        if sorted(self.new_of) != list(range(len(self.new_of))):
            raise ValueError("a bit order is a bijection of 0..m-1")

    @classmethod
    def identity(cls, m: int) -> BitOrder:
        return cls(tuple(range(m)))

    @classmethod
    def densest_first(cls, frequencies: list[int]) -> BitOrder:
        """Highest frequency first; ties keep the lower original position first."""
        old = sorted(range(len(frequencies)), key=lambda p: (-frequencies[p], p))
        new = [0] * len(old)
        for n, o in enumerate(old):
            new[o] = n
        return cls(tuple(new))

    @property
    def old_order(self) -> list[int]:
        out = [0] * len(self.new_of)
        for o, n in enumerate(self.new_of):
            out[n] = o
        return out
