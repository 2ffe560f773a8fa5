"""Exact size, prefix and acceptance bounds; all arithmetic is on integers, thresholds are ratios."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from math import isqrt

from pyspark.sql import Column
from pyspark.sql import functions as F


def _ceil(x: Fraction) -> int:
    return -(-x.numerator // x.denominator)


def _floor(x: Fraction) -> int:
    return x.numerator // x.denominator


@dataclass(frozen=True)
class Tau:
    """A threshold num/den; for the overlap measure it is the least number of common tokens."""

    num: int
    den: int = 1

    @classmethod
    def parse(cls, value: object) -> Tau:
        """From "0.8", 0.8 (through its decimal form), Decimal, a Fraction or a pair."""
        if isinstance(value, Tau):
            return value
        f = Fraction(*value) if isinstance(value, tuple) else Fraction(str(value))
        if f <= 0:
            raise ValueError("a threshold is positive")
        return cls(f.numerator, f.denominator)

    @property
    def ratio(self) -> Fraction:
        return Fraction(self.num, self.den)


@dataclass(frozen=True)
class Bounds:
    """What a string of n tokens asks of a similar one. printed: floor and ceiling of the size range; tight: the other way round, same results."""

    tau: Tau
    measure: str = "jaccard"
    bounds: str = "printed"

    def _low(self, n: int) -> Fraction:
        t = self.tau.ratio
        return {"jaccard": lambda: t * n, "dice": lambda: t * n / (2 - t), "cosine": lambda: t * t * n, "overlap": lambda: t}[self.measure]()

    def _high(self, n: int) -> Fraction | None:
        t = self.tau.ratio
        return {"jaccard": lambda: n / t, "dice": lambda: (2 - t) * n / t, "cosine": lambda: n / (t * t), "overlap": lambda: None}[self.measure]()

    def min_size(self, n: int) -> int:
        low = self._low(n)
        return max(1, _floor(low) if self.bounds == "printed" and self.measure != "overlap" else _ceil(low))

    def max_size(self, n: int, limit: int | None = None) -> int:
        high = self._high(n)
        if high is None:
            if limit is None:
                raise ValueError("the overlap measure needs max_window")
            return limit
        out = _ceil(high) if self.bounds == "printed" else _floor(high)
        return out if limit is None else min(out, limit)

    def need(self, n: int) -> int:
        """Tokens of a string of n that a similar string shares at least."""
        return max(1, _ceil(self._low(n)))

    def prefix_len(self, n: int) -> int:
        """Rarest tokens of a string of n of which a similar string holds one; 0 if no string is similar."""
        return max(0, n - self.need(n) + 1)

    def compatible(self, n_e: int, n_s: int, limit: int | None = None) -> bool:
        return self.min_size(n_e) <= n_s <= self.max_size(n_e, limit)

    def accepts(self, overlap: int, n_e: int, n_s: int) -> bool:
        a, b = self.tau.num, self.tau.den
        if self.measure == "jaccard":
            return overlap > 0 and b * overlap >= a * (n_e + n_s - overlap)
        if self.measure == "dice":
            return overlap > 0 and 2 * b * overlap >= a * (n_e + n_s)
        if self.measure == "cosine":
            return overlap > 0 and (b * overlap) ** 2 >= a * a * n_e * n_s
        return b * overlap >= a

    def required_overlap(self, n_e: int, n_s: int) -> int:
        a, b = self.tau.num, self.tau.den
        if self.measure == "jaccard":
            return -(-a * (n_e + n_s) // (a + b))
        if self.measure == "dice":
            return -(-a * (n_e + n_s) // (2 * b))
        if self.measure == "cosine":
            x = isqrt((a * a * n_e * n_s) // (b * b))
            return x if self.accepts(x, n_e, n_s) else x + 1
        return -(-a // b)

    def accept_column(self, overlap: Column, n_e: Column, n_s: Column) -> Column:
        a, b = F.lit(self.tau.num).cast("long"), F.lit(self.tau.den).cast("long")
        if self.measure == "jaccard":
            return (overlap > 0) & (b * overlap >= a * (n_e + n_s - overlap))
        if self.measure == "dice":
            return (overlap > 0) & (2 * b * overlap >= a * (n_e + n_s))
        if self.measure == "cosine":
            return (overlap > 0) & ((b * overlap) * (b * overlap) >= a * a * n_e * n_s)
        return b * overlap >= a

    def column(self, what: str, n: Column, most: int, limit: int | None = None) -> Column:
        """min_size, max_size, need or prefix_len of a column of sizes from 0 to `most`, from the same definition as for integers."""
        f = getattr(self, what)
        values = [f(k, limit) if what == "max_size" else f(k) for k in range(1, most + 1)]
        return F.get(F.array(F.lit(0), *map(F.lit, values)), n.cast("int"))


def window_range(bounds: Bounds, shortest: int, longest: int, limit: int | None = None) -> tuple[int, int]:
    """Least and greatest number of tokens of a window for forms of shortest to longest tokens."""
    return min(bounds.min_size(shortest), bounds.min_size(longest)), bounds.max_size(longest, limit)


def count_prefix_operations(n_tokens: int, low: int, high: int) -> dict[str, int]:
    """Extend and migrate steps with shared work; prefixes from scratch of all substrings, and of those in the range only."""
    return {
        "shared": n_tokens * (high - low),
        "all_substrings": n_tokens * (n_tokens + 1) // 2,
        "in_range": sum(max(0, n_tokens - l + 1) for l in range(low, high + 1)),
    }
