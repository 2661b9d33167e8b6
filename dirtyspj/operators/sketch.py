"""Sketches: one row for each block, with signatures which never miss an answer."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirtyspj.functions.combine import CombineFn
from dirtyspj.model import EntitySet

MODES = ("BKV", "U1", "U2")


def add_range(c: Column) -> tuple[Column, Column]:
    """Bounds of the sums of all non-empty subsets: the plain least value and total where none is negative."""
    lo = F.coalesce(F.sum(F.when(c < 0, c)), F.min(c))
    hi = F.coalesce(F.sum(F.when(c > 0, c)), F.max(c))
    return lo, hi


def printed_add_range(c: Column) -> tuple[Column, Column]:
    """The range for sums of values none of which is negative; it misses answers otherwise."""
    return F.min(c), F.sum(c)


def _entry(key_of=None):
    """A value as a signature's entry, hashed by its block where blocks are compared."""
    return lambda x: F.struct(F.xxhash64(key_of(x) if key_of else x).alias("h"), x.alias("v"))


def build_sketches(es: EntitySet, attrs: list[str], modes: dict[str, str] | None = None) -> DataFrame:
    """(block_id, n, signatures) with only these attributes: lo_, hi_ for ranges; set_ for sets.

    modes: BKV (the block's key stands for the blocking attribute), U1 (hashes, the default) or U2 (plain
    strings). Signatures are folds, so they are built with map-side partial aggregation.
    """
    modes = modes or {}
    folds = [F.count("*").alias("n")]
    for a in attrs:
        if es.attrs[a].is_range:
            fn = es.attrs[a].combine
            lo, hi = fn.bounds(F.col(a)) if isinstance(fn, CombineFn) else add_range(F.col(a)) if fn == "ADD" else (F.min(a), F.max(a))
            folds += [lo.alias(f"lo_{a}"), hi.alias(f"hi_{a}")]
        elif modes.get(a) != "BKV":
            value = F.col(a).cast("string")
            folds.append(F.collect_set(value if modes.get(a) == "U2" else F.when(value.isNotNull(), F.xxhash64(value))).alias(f"raw_{a}"))
    made = es.blocked().groupBy("block_id").agg(*folds)
    for a in attrs:
        if es.attrs[a].is_range:
            continue
        if modes.get(a) == "BKV":
            made = made.withColumn(f"set_{a}", F.array(F.struct(F.xxhash64("block_id").alias("h"), F.lit(None).cast("string").alias("v"))))
        elif modes.get(a) == "U2":
            made = made.withColumn(f"set_{a}", F.transform(f"raw_{a}", lambda x: F.struct(F.xxhash64(x).alias("h"), x.alias("v")))).drop(f"raw_{a}")
        else:
            made = made.withColumn(f"set_{a}", F.transform(f"raw_{a}", lambda h: F.struct(h.alias("h"), F.lit(None).cast("string").alias("v")))).drop(f"raw_{a}")
    return made


def block_items(es: EntitySet, sketches: DataFrame, attrs: list[str]) -> DataFrame:
    """Sketches as items."""
    return sketches.select(F.lit("B").alias("kind"), F.col("block_id").alias("ref"), F.col("n").cast("bigint").alias("n"), "block_id", *_signature_columns(es, attrs))


def _signature_columns(es: EntitySet, attrs: list[str]) -> list[str]:
    return [c for a in attrs for c in ([f"lo_{a}", f"hi_{a}"] if es.attrs[a].is_range else [f"set_{a}"])]


def object_items(es: EntitySet, objects: DataFrame, attrs: list[str], modes: dict[str, str] | None = None) -> DataFrame:
    """Objects as degenerate items: a range of one value, a set of an object's own values."""
    modes = modes or {}
    out = [F.lit("O").alias("kind"), F.col("obj_id").cast("string").alias("ref"), F.size("members").cast("bigint").alias("n"), F.col("block_id")]
    for a in attrs:
        if es.attrs[a].is_range:
            out += [F.col(a).alias(f"lo_{a}"), F.col(a).alias(f"hi_{a}")]
            continue
        values = F.col(a) if es.attrs[a].is_set else F.array_compact(F.array(a))
        texts = F.transform(values, lambda x: x.cast("string"))
        out.append(F.transform(texts, _entry(es.key_of if modes.get(a) == "BKV" else None)).alias(f"set_{a}"))
    return objects.select(*out)


def too_large(es: EntitySet, attrs: list[str]) -> Column:
    """Whether a sketch's set signatures exceed the cap; cleaning such blocks at once is always safe."""
    sets = [c for c in _signature_columns(es, attrs) if c.startswith("set_")]
    test = F.lit(False)
    for c in sets:
        test = test | (F.size(c) > es.sketch_cap)
    return test
