"""Thresholds as exact rationals. No test ever multiplies a float with a count.

With ``t = p/q`` and integer counts, "more than ceil(t * total)" is ``(f - 1) * q >= p * total``;
"reaches t * total" is ``f * q >= p * total``; "below" is ``f * q < p * total``.
"""

from __future__ import annotations

import warnings
from dataclasses import dataclass, field, replace
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Largest denominator whose products with counts up to 10^13 stay in a BIGINT.
MAX_DENOMINATOR = 10_000


def ratio(value: str | int | Fraction) -> Fraction:
    """A rational from a decimal string such as '0.1'. Floats are refused: they are not what was written."""
    if isinstance(value, float):
        raise TypeError("give thresholds as strings")
    out = Fraction(value)
    if out.denominator > MAX_DENOMINATOR:
        raise ValueError("at most four decimals")
    return out


def passes(f: Column, total: Column, t: Fraction | tuple[Column, Column], comparator: str = "strict") -> Column:
    """The report test as integer arithmetic; ``t`` may be a pair of columns."""
    p, q = (F.lit(t.numerator), F.lit(t.denominator)) if isinstance(t, Fraction) else t
    f, total = f.cast("long"), total.cast("long")
    return ((f - 1) if comparator == "strict" else f) * q >= p * total


def passes_int(f: int, total: int, t: Fraction, comparator: str = "strict") -> bool:
    return ((f - 1) if comparator == "strict" else f) * t.denominator >= t.numerator * total


@dataclass(frozen=True)
class Thresholds:
    """Both thresholds, the reduced one, error rates and the comparator. Unset values follow the experiment's rules."""

    phi: str = "0.1"
    psi: str = "0.1"
    phi_r: str | None = None
    eps: str | None = None
    eta: str | None = None
    comparator: str = "strict"
    min_hits: int = 0
    x_groups: DataFrame | None = field(default=None, compare=False)
    y_groups: DataFrame | None = field(default=None, compare=False)
    #: Counters of a summary of each side, where they do not follow from the error rates.
    own_m: int | None = None
    own_n: int | None = None

    def __post_init__(self):
        if self.comparator not in ("strict", "inclusive"):
            raise ValueError("comparator is 'strict' or 'inclusive'")
        for t in (self.x, self.y):
            if not 0 < t <= 1:
                raise ValueError("thresholds lie in (0, 1]")
        if not self.error_x <= self.reduced <= self.x:
            raise ValueError("eps <= phi_r <= phi must hold")
        if not (self.reduced / 10 <= self.error_x or self.error_x >= self.x / 100):
            warnings.warn("eps is outside the suggested range", stacklevel=2)

    @property
    def x(self) -> Fraction:
        return ratio(self.phi)

    @property
    def y(self) -> Fraction:
        return ratio(self.psi)

    @property
    def reduced(self) -> Fraction:
        return ratio(self.phi_r) if self.phi_r is not None else self.x / 2

    @property
    def error_x(self) -> Fraction:
        return ratio(self.eps) if self.eps is not None else self.x / 10

    @property
    def error_y(self) -> Fraction:
        return ratio(self.eta) if self.eta is not None else self.y / 10

    @property
    def m(self) -> int:
        """Counters of an x-side summary."""
        return self.own_m or size_for(self.error_x)

    @property
    def n(self) -> int:
        """Counters of a y-side summary."""
        return self.own_n or size_for(self.error_y)

    def by_group(self, x_groups: DataFrame | None = None, y_groups: DataFrame | None = None) -> Thresholds:
        """Own thresholds per key: tables ``(key, p, q)``; keys that are not listed keep the general threshold."""
        return replace(self, x_groups=x_groups, y_groups=y_groups)


def size_for(error: Fraction | str) -> int:
    """Counters that keep a summary's error within ``error`` of its entries."""
    e = ratio(error)
    return -(-e.denominator // e.numerator)
