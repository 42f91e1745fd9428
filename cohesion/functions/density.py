"""Exact density arithmetic, pattern predicates and their Column forms.

The least density gamma is a fraction, never a float: ``ceil(gamma * x)`` must be exact, and
0.56 * 25 already fails in floating point.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column
from pyspark.sql import functions as F


def fraction(value: str | int | float | Fraction) -> Fraction:
    """An exact fraction of a number, a decimal text or a percentage like ``"60%"``."""
    if isinstance(value, str) and value.endswith("%"):
        return Fraction(value[:-1]) / 100
    return Fraction(str(value)) if isinstance(value, float) else Fraction(value)


def density(gamma: str | float | Fraction) -> Fraction:
    """A checked density: between one half and one, so that dense groups have diameter 2 at most."""
    g = fraction(gamma)
    if not Fraction(1, 2) <= g <= 1:
        raise ValueError(f"gamma must lie in [0.5, 1], not {gamma}")
    return g


def degree_floor(gamma: Fraction, others: int) -> int:
    """ceil(gamma * others)."""
    return -(-gamma.numerator * others // gamma.denominator)


def degree_floor_column(gamma: Fraction, others: Column) -> Column:
    """``degree_floor`` as an integer expression."""
    return F.floor((F.lit(gamma.numerator) * others + (gamma.denominator - 1)) / gamma.denominator).cast("long")


def least_support(min_sup: int | str | Fraction, graphs: int) -> int:
    """An absolute threshold; percentages and fractions below one are shares of ``graphs``."""
    relative = isinstance(min_sup, (str, Fraction))
    out = -(-fraction(min_sup) * graphs // 1) if relative else min_sup
    if out < 1 and graphs:
        raise ValueError(f"min_sup must be at least one graph, not {min_sup}")
    return int(out)


def min_cut_bound(n: int) -> int:
    """Fewest edges between two parts of an n-vertex group of density one half or more."""
    return n // 2


def tokens(pattern: Column) -> Column:
    """Occurrence tokens ``label#1, label#2 ...``: multiset inclusion becomes set inclusion."""
    return F.transform(pattern, lambda x, i: F.concat_ws("#", x, (F.size(F.filter(F.slice(pattern, 1, i + 1), lambda y: y == x))).cast("string")))


def is_subpattern(small: Column, large: Column) -> Column:
    """Whether the multiset ``small`` lies in the multiset ``large``."""
    return F.size(F.array_except(tokens(small), tokens(large))) == 0


def same_pattern(one: Column, other: Column) -> Column:
    """Whether two vertex groups with these labels are the same pattern, whatever their edges."""
    return F.array_sort(one) == F.array_sort(other)


def last_label(pattern: Column) -> Column:
    """The greatest label of a canonical pattern; without it, the pattern is its parent."""
    return F.element_at(pattern, -1)


def is_dense(degrees: Column, gamma: Fraction) -> Column:
    """Whether a group whose members have these degrees inside it reaches the density."""
    return F.array_min(degrees) >= degree_floor_column(gamma, F.size(degrees) - 1)


def pattern_text(pattern: str | Column) -> Column:
    """A pattern's labels joined by ``|``; a bar or backslash inside a label gets a backslash before it."""
    column = F.col(pattern) if isinstance(pattern, str) else pattern
    return F.array_join(F.transform(F.array_sort(column), lambda x: F.regexp_replace(x, r"([|\\])", r"\\$1")), "|")
