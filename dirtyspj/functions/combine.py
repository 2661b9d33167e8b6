"""Combine functions: commutative and associative folds of the values of one object. Nulls add nothing."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Combine functions by kind of attribute.
LEGAL = {
    "numeric": ("ADD", "AVG", "MAX", "MIN"),
    "categorical": ("UNION", "EXEMPLAR"),
    "identifier": ("UNION",),
    "reference": ("UNION",),
}


@dataclass(frozen=True)
class CombineFn:
    """An analyst's own way to merge numbers: an aggregate that doesn't depend on the order of its rows.

    ``bounds`` gives the least and greatest value that any part of a block can merge to; by default a merged
    number lies between the least and the greatest of its parts.
    """

    name: str
    make: Callable[[Column], Column]
    type_of: Callable[[T.DataType], T.DataType]
    bounds: Callable[[Column], tuple[Column, Column]] = lambda c: (F.min(c), F.max(c))


def longest_first(c: Column) -> Column:
    """The default choice of an exemplar: the longest value, then the last in order."""
    return F.struct(F.length(c), c)


def combine(name: str | CombineFn, c: Column, policy=longest_first) -> Column:
    """The aggregate over all rows of an object."""
    if isinstance(name, CombineFn):
        return name.make(c)
    return {
        "ADD": lambda: F.sum(c),
        "AVG": lambda: F.avg(c),  # a mean over the whole cluster: means of means depend on the order
        "MAX": lambda: F.max(c),
        "MIN": lambda: F.min(c),
        "UNION": lambda: F.array_sort(F.collect_set(c)),
        "EXEMPLAR": lambda: F.max_by(c, F.when(c.isNotNull(), policy(c))),
    }[name]()


def merged_type(name: str | CombineFn, kind: T.DataType) -> T.DataType:
    """The type of the merged attribute."""
    if isinstance(name, CombineFn):
        return name.type_of(kind)
    if name == "UNION":
        return T.ArrayType(kind, False)
    if name == "AVG":
        return T.DecimalType(min(38, kind.precision + 4), min(18, kind.scale + 4)) if isinstance(kind, T.DecimalType) else T.DoubleType()
    if name == "ADD":
        if isinstance(kind, T.DecimalType):
            return T.DecimalType(min(38, kind.precision + 10), kind.scale)
        return T.LongType() if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)) else T.DoubleType()
    return kind
