"""Exact arithmetic for supports and error parameters: fractions and whole numbers, never doubles.

``theta`` is a support level in (0, 1). ``eps_rel`` is relative to it (elimination miners), ``eps_abs`` is absolute (lossy
segment counting); they are never the same argument. ``boundary`` is ``gt`` (support over theta * N) or ``ge``.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from fractions import Fraction

Number = str | int | float | Fraction


def fraction(x: Number) -> Fraction:
    return x if isinstance(x, Fraction) else Fraction(str(x))


def support_level(theta: Number) -> Fraction:
    t = fraction(theta)
    if not 0 < t < 1:
        raise ValueError(f"theta must lie between 0 and 1, not {theta}")
    return t


def relative_error(eps_rel: Number) -> Fraction:
    e = fraction(eps_rel)
    if not 0 < e <= 1:
        raise ValueError(f"eps_rel must lie in (0, 1], not {eps_rel}")
    return e


def min_count(level: Number, n: int, boundary: str = "gt") -> int:
    """The smallest count that is frequent among n."""
    t = fraction(level) * n
    if boundary == "gt":
        return math.floor(t) + 1
    if boundary == "ge":
        return math.ceil(t)
    raise ValueError(f"boundary must be 'gt' or 'ge', not {boundary!r}")


def max_missed(level: Number, n: int) -> int:
    return math.floor(fraction(level) * n)


@dataclass(frozen=True)
class Limits:
    """Thresholds of the elimination miners."""

    theta: Fraction
    eps_rel: Fraction = Fraction(1)
    boundary: str = "gt"

    @classmethod
    def of(cls, theta: Number, eps_rel: Number = 1, boundary: str = "gt") -> Limits:
        return cls(support_level(theta), relative_error(eps_rel), boundary)

    @property
    def per_elimination(self) -> int:
        """Occurrences that each elimination removes at least, for each pair of a transaction: ceil(1 / (theta * eps))."""
        return math.ceil(1 / (self.theta * self.eps_rel))

    def min_count(self, n: int) -> int:
        return min_count(self.theta, n, self.boundary)

    def keep(self, n: int, c: int) -> int:
        """The smallest reported count: true support may be ``c`` higher than the count."""
        return self.min_count(n) - c

    def floor(self, n: int) -> int:
        """The smallest true support that a reported set may have."""
        return min_count((1 - self.eps_rel) * self.theta, n, self.boundary)

    def most_eliminations(self, n: int) -> Fraction:
        return self.theta * self.eps_rel * n


def pairs(length: int) -> int:
    return length * (length - 1) // 2


def chernoff_error(theta: Number, delta: Number, n: int) -> float:
    """Running error of the false-negative miner after n observations."""
    return math.sqrt(2 * float(fraction(theta)) * math.log(2 / float(fraction(delta))) / n)


def chernoff_observations(theta: Number, delta: Number) -> int:
    """Observations that the false-negative miner gathers before it prunes."""
    return math.ceil((2 + 2 * math.log(2 / float(fraction(delta)))) / float(fraction(theta)))
