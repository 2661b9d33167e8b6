"""Blocking keys."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from dirtyspj.operators.components import components


def prefix_key(n: int) -> Callable[[Column], Column]:
    """The first n characters of a value."""
    return lambda c: F.substring(c, 1, n)


def soundex_key() -> Callable[[Column], Column]:
    """Values that sound alike."""
    return lambda c: F.soundex(c)


def expr_key(*columns: str, fn: Callable[..., Column] | None = None) -> Column:
    """A key from several attributes; by default their lower-cased letters and digits side by side."""
    if fn is not None:
        return fn(*(F.col(c) for c in columns))
    return F.concat_ws("|", *(F.regexp_replace(F.lower(F.col(c).cast("string")), "[^a-z0-9]", "") for c in columns))


def token_keys(column: str, least: int = 1) -> Column:
    """Overlapping keys: each word of at least so many characters."""
    return F.filter(F.array_distinct(F.split(F.lower(F.col(column)), r"\s+")), lambda w: F.length(w) >= least)


def multi_key(*keys: Column) -> Column:
    """Overlapping keys: each of several; nulls give no block."""
    return F.array_distinct(F.array_compact(F.array(*(k.cast("string") for k in keys))))


def key_udtf(make: Callable[[str], list[str]]):
    """A table function of the blocking keys of a value, for keys that expressions can't say."""

    @udtf(returnType="block_id: string")
    class Keys:
        def eval(self, value: str):
            for key in dict.fromkeys(make(value) if value is not None else []):
                yield (key,)

    return Keys


def merge_overlapping_blocks(blocked: DataFrame, id_col: str) -> DataFrame:
    """Blocks that share an entity become one: the entities with the least block id of their component, once each.

    Clusters may then span the blocks they came from, and a merged block's sketch is the sum of theirs.
    """
    hub = blocked.groupBy(id_col).agg(F.min("block_id").alias("hub"))
    edges = blocked.join(hub, id_col).where("block_id <> hub").select(F.col("block_id").alias("a"), F.col("hub").alias("b")).distinct()
    roots = components(edges).select(F.col("id").alias("block_id"), F.col("root").alias("__root"))
    return blocked.join(roots, "block_id", "left").withColumn("block_id", F.coalesce("__root", "block_id")).drop("__root").dropDuplicates([id_col])
