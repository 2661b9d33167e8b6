"""Resolve functions: tests of whether two entities co-refer."""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import functions as F

from dirtyspj.model import ResolveFn


def edit_match(column: str, percent: int = 12, longest: int | None = None, unit_cost: float = 0.0) -> ResolveFn:
    """Edit distance of at most so many hundredths of the longer value.

    Lengths that differ by more can't match and are not compared. With ``longest``, the length that no
    value exceeds, the distance is computed only up to the bound that follows.
    """

    def match(left, right):
        a, b = left(column), right(column)
        room = F.greatest(F.length(a), F.length(b)) * percent
        close = F.abs(F.length(a) - F.length(b)) * 100 <= room
        if longest is None:
            return close & (F.levenshtein(a, b) * 100 <= room)
        distance = F.levenshtein(a, b, longest * percent // 100)
        return close & (distance >= 0) & (distance * 100 <= room)

    return ResolveFn(match, (column,), unit_cost)


def jaro_winkler(a: str, b: str, scale: float = 0.1, most: int = 4) -> float:
    """The similarity of two strings, from 0 to 1.

    An odd number of moved characters counts as the even one below it, and only values that are alike by over 0.7 gain from
    a common prefix. The gain is added with one rounding, as DuckDB does: a value on the threshold is decided by its last bit.
    """
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(0, max(len(a), len(b)) // 2 - 1)
    taken, common = [False] * len(b), []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not taken[j] and b[j] == c:
                taken[j] = True
                common.append(c)
                break
    if not common:
        return 0.0
    swapped = sum(x != y for x, y in zip(common, (c for c, t in zip(b, taken, strict=True) if t), strict=True)) // 2
    m = len(common)
    jaro = (m / len(a) + m / len(b) + (m - swapped) / m) / 3
    if jaro <= 0.7:
        return jaro
    prefix = 0
    for x, y in zip(a[:most], b[:most], strict=False):
        if x != y:
            break
        prefix += 1
    return math.fma(prefix * scale, 1 - jaro, jaro)


def _jaro_winkler(a: pa.Array, b: pa.Array) -> pa.Array:
    return pa.array([None if x is None or y is None else jaro_winkler(x, y) for x, y in zip(a.to_pylist(), b.to_pylist(), strict=True)], pa.float64())


def jaro_winkler_match(column: str, threshold: float = 0.92, unit_cost: float = 0.0) -> ResolveFn:
    """Jaro-Winkler similarity of at least the threshold, in Arrow batches.

    With m common characters the similarity is at most 0.4 + 0.6 (m/|a| + m/|b| + 1)/3, and m is at most
    the shorter length; pairs whose lengths alone rule out the threshold are not compared.
    """

    def match(left, right):
        a, b = left(column), right(column)
        small, large = F.least(F.length(a), F.length(b)), F.greatest(F.length(a), F.length(b))
        possible = 0.4 + 0.6 * (2.0 + small / F.greatest(large, F.lit(1))) / 3.0 >= threshold - 1e-9
        return possible & (F.arrow_udf(_jaro_winkler, "double")(a, b) >= threshold)

    return ResolveFn(match, (column,), unit_cost)


def exact_match(*columns: str, unit_cost: float = 0.0) -> ResolveFn:
    """All of these attributes are equal."""
    if not columns:
        raise ValueError("an exact match needs a column: without one everything would co-refer")

    def match(left, right):
        out = F.lit(True)
        for c in columns:
            out = out & (left(c) == right(c))
        return out

    return ResolveFn(match, columns, unit_cost)


def token_jaccard_match(column: str, threshold: float = 0.8, unit_cost: float = 0.0, fold: bool = True) -> ResolveFn:
    """Jaccard similarity of the words of two values, which ASCII white space parts."""

    def words(c):
        return F.split(F.lower(c) if fold else c, r"[ \t\n\x0B\f\r]+")

    def match(left, right):
        a, b = (F.array_distinct(words(x(column))) for x in (left, right))
        return F.size(F.array_intersect(a, b)) >= threshold * F.size(F.array_union(a, b))

    return ResolveFn(match, (column,), unit_cost, words, threshold)


def cosine_match(column: str, threshold: float = 0.95, unit_cost: float = 0.0) -> ResolveFn:
    """Cosine similarity of two vectors."""

    def dot(x, y):
        return F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)

    def match(left, right):
        a, b = left(column), right(column)
        return dot(a, b) >= threshold * F.sqrt(dot(a, a) * dot(b, b))

    return ResolveFn(match, (column,), unit_cost)


def known_groups(column: str, size: int) -> ResolveFn:
    """The truth where it is known: runs of so many ids, from 0, are the same thing."""
    group = lambda x: F.floor(x / size)
    return ResolveFn(lambda left, right: group(left(column)) == group(right(column)), (column,))


def never(unit_cost: float = 0.0) -> ResolveFn:
    """Nothing co-refers, as in the synthetic sets."""
    return ResolveFn(lambda left, right: F.lit(False), (), unit_cost)


def spin(match: ResolveFn, micros: int) -> ResolveFn:
    """The same test at a real price of so many microseconds a call, for benches."""

    def burn(flags: pa.Array) -> pa.Array:
        import time

        until = time.perf_counter() + micros * 1e-6 * len(flags)
        while time.perf_counter() < until:
            pass
        return flags

    return ResolveFn(lambda left, right: F.arrow_udf(burn, "boolean")(match.match(left, right)), match.columns, match.unit_cost)
