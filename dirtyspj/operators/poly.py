"""Polymorphic selections and joins over items: sketches of blocks, and objects.

An object is an item whose ranges are single values and whose sets are its own, so one expression tests
both kinds. Where an object takes part its values are compared exactly; where a block does, by signature.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from itertools import combinations
from operator import or_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirtyspj.functions.predicates import may
from dirtyspj.model import EntitySet
from dirtyspj.operators.joins import range_join, theta_join


def select_condition(es: EntitySet, attr: str, op: str, const, mode: str | None = None) -> Column:
    """Whether an item passes: exact for objects, never false for a block with a passing potential object.

    Null tests are for relations without duplicates, whose items are objects only.
    """
    if op in ("is_null", "not_null"):
        empty = F.col(f"lo_{attr}").isNull() if es.attrs[attr].is_range else F.size(f"set_{attr}") == 0
        return empty if op == "is_null" else ~empty
    if es.attrs[attr].is_range:
        return may(F.col(f"lo_{attr}"), F.col(f"hi_{attr}"), op, const)
    constants = list(const) if op == "in" else [const]
    if op not in ("=", "in"):
        raise ValueError(f"{op} is not defined for {attr}: values that are not numbers are compared by equality only")
    wanted = [(F.xxhash64(es.key_of(F.lit(str(c))) if mode == "BKV" else F.lit(str(c))), str(c)) for c in constants]
    met = lambda x: reduce(or_, ((x["h"] == h) & (x["v"].isNull() | (x["v"] == v)) for h, v in wanted))
    return F.coalesce(F.exists(f"set_{attr}", met), F.lit(False))


def poly_select(items: DataFrame, es: EntitySet, predicates: list[tuple[str, str, object]], modes: dict[str, str] | None = None) -> DataFrame:
    """The items that pass all predicates; a block is tested predicate by predicate."""
    for attr, op, const in predicates:
        items = items.where(select_condition(es, attr, op, const, (modes or {}).get(attr)))
    return items


ITEM = ("kind", "ref", "n", "block_id")


def _item() -> Column:
    return F.struct(*ITEM)


def poly_join(left: DataFrame, right: DataFrame, left_attr: str, right_attr: str, exhaustive: bool = False, plain: bool = False) -> DataFrame:
    """(l, r) of the item pairs that may join, once each: block-block, block-object, object-block and object-object in one join.

    Sets meet in a hash join on their entries; two objects must also have the same value. With ``plain``,
    for sides whose entries all have their strings, any two items must. With ``exhaustive`` all pairs with a
    block are tested by comparing strings one by one: the deliberately dear baseline, whose results are those of ``plain``.
    """
    if exhaustive:
        kinds = lambda df: (df.where("kind = 'B'"), df.where("kind = 'O'"))
        (lb, lo), (rb, ro) = kinds(left), kinds(right)
        return _every_pair(lb, right, left_attr, right_attr).unionByName(_every_pair(lo, rb, left_attr, right_attr)).unionByName(poly_join(lo, ro, left_attr, right_attr))
    if f"set_{left_attr}" not in left.columns:
        one = left.select(_item().alias("l"), F.col(f"lo_{left_attr}").alias("a"), F.col(f"hi_{left_attr}").alias("b"))
        other = right.select(_item().alias("r"), F.col(f"lo_{right_attr}").alias("c"), F.col(f"hi_{right_attr}").alias("d"))
        return range_join(one, other, ("a", "b"), ("c", "d")).select("l", "r")
    one, other = left.select(_item().alias("l"), F.col(f"set_{left_attr}").alias("x")), right.select(_item().alias("r"), F.col(f"set_{right_attr}").alias("y"))
    one, other = one.select("l", F.explode("x").alias("x")), other.select("r", F.explode("y").alias("y"))
    same = F.col("x.h") == F.col("y.h")
    if plain:
        return one.join(other, same & (F.col("x.v") == F.col("y.v"))).select("l", "r").distinct()
    exact = F.col("x.v").isNull() | F.col("y.v").isNull() | (F.col("x.v") == F.col("y.v"))
    return one.join(other, same & (exact | (F.col("l.kind") == "B") | (F.col("r.kind") == "B"))).select("l", "r").distinct()


def _every_pair(left: DataFrame, right: DataFrame, left_attr: str, right_attr: str) -> DataFrame:
    """(l, r) by a nested loop over all pairs, in time of the product of the sides."""
    width = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    one, other = (side.select(_item().alias(k), F.transform(f"set_{a}", lambda e: e["v"]).alias(v)) for side, k, v, a in ((left, "l", "x", left_attr), (right, "r", "y", right_attr)))
    return theta_join(one.repartition(width), other, F.arrays_overlap("x", "y")).select("l", "r")


def potential_objects(rows: list[dict], merge: Callable[[list[dict]], dict]) -> list[dict]:
    """Every merge of a non-empty subset of a block; exponential, for tests of small blocks."""
    return [merge(list(some)) for k in range(1, len(rows) + 1) for some in combinations(rows, k)]
