"""Predicates over scalars and sets of merged objects."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Operand:
    """A column and whether it holds a set."""

    column: Column
    is_set: bool = False


def eq(a: Operand, b: Operand) -> Column:
    """Equality where either side may be a set: membership, or two sets with a common value. An empty set or a null equals nothing."""
    if a.is_set and b.is_set:
        return F.coalesce(F.arrays_overlap(a.column, b.column), F.lit(False))
    if a.is_set or b.is_set:
        held, one = (a, b) if a.is_set else (b, a)
        return F.coalesce(F.array_contains(held.column, one.column), F.lit(False))
    return F.coalesce(a.column == b.column, F.lit(False))


#: Comparisons of a merged number with a constant.
COMPARE = {
    "=": lambda x, c: x == c,
    "<": lambda x, c: x < c,
    "<=": lambda x, c: x <= c,
    ">": lambda x, c: x > c,
    ">=": lambda x, c: x >= c,
    "<>": lambda x, c: x != c,
    "between": lambda x, c: (x >= c[0]) & (x <= c[1]),
}


def compare(x: Column, op: str, const) -> Column:
    """Of a scalar; a null satisfies nothing."""
    return F.coalesce(COMPARE[op](x, const), F.lit(False))


#: Whether some value within [lo, hi] can satisfy the comparison.
MAY = {
    "=": lambda lo, hi, c: (lo <= c) & (hi >= c),
    "<": lambda lo, hi, c: lo < c,
    "<=": lambda lo, hi, c: lo <= c,
    ">": lambda lo, hi, c: hi > c,
    ">=": lambda lo, hi, c: hi >= c,
    "<>": lambda lo, hi, c: ~((lo == c) & (hi == c)),
    "between": lambda lo, hi, c: (lo <= c[1]) & (hi >= c[0]),
}


def may(lo: Column, hi: Column, op: str, const) -> Column:
    """Of a range signature; a block without values satisfies nothing."""
    return F.coalesce(MAY[op](lo, hi, const), F.lit(False))
