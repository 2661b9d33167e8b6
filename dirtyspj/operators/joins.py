"""Joins that the methods are built from, and others which a user of them needs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of a side that may be broadcast.
BROADCAST_BYTES = 64 << 20
#: Bytes that a row takes in a broadcast table besides its values.
ROW_BYTES = 32


def plan_bytes(df: DataFrame) -> int:
    """What the optimizer expects of a frame's size."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().__str__())


def row_bytes(df: DataFrame) -> int:
    """What a frame's rows take in memory, counted: the optimizer goes by the size of files, which are packed."""
    fixed = (T.NumericType, T.BooleanType, T.DateType, T.TimestampType, T.TimestampNTZType)
    sized = [F.coalesce(F.octet_length(F.col(f"`{f.name}`").cast("string")), F.lit(0)) for f in df.schema if not isinstance(f.dataType, fixed)]
    each = F.lit(ROW_BYTES + 8 * len(df.columns))
    for c in sized:
        each = each + c
    return df.agg(F.sum(each.cast("bigint"))).first()[0] or 0


def hash_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """Shuffled hash join; the right side's partitions must fit in memory."""
    return left.join(right.hint("shuffle_hash"), on, how)


def sort_merge_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    return left.join(right.hint("merge"), on, how)


def broadcast_join(left: DataFrame, right: DataFrame, on, how: str = "inner", limit: int = BROADCAST_BYTES) -> DataFrame:
    """Broadcasts the right side if its expected size and then its counted one are within the limit; else the optimizer chooses, or sorts what it took for small."""
    if plan_bytes(right) > limit:
        return left.join(right, on, how)
    return left.join(F.broadcast(right) if row_bytes(right) <= limit else right.hint("merge"), on, how)


def theta_join(left: DataFrame, right: DataFrame, condition: Column, how: str = "inner") -> DataFrame:
    """Any condition, in time of the product of the sizes; for the exhaustive baseline."""
    return left.join(right, condition, how)


def semi_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti_join(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_anti")


def overlap_join(left: DataFrame, right: DataFrame, left_id: str, right_id: str, left_set: str, right_set: str) -> DataFrame:
    """(left_id, right_id) of rows whose sets have a common value, once each: a hash join on the values, not a nested loop."""
    a = left.select(left_id, F.explode(F.array_distinct(left_set)).alias("__v"))
    b = right.select(right_id, F.explode(F.array_distinct(right_set)).alias("__v"))
    return a.join(b, "__v").select(left_id, right_id).distinct()


def _bins(lo: Column, hi: Column, width: float) -> Column:
    """The bins that an interval touches, that of its lower end first; one with its ends reversed is met at its lower end only."""
    at = lambda x: F.floor(x.cast("double") / width)
    return F.when(lo.isNotNull() & hi.isNotNull(), F.sequence(at(lo), F.greatest(at(lo), at(hi))))


def _spans(df: DataFrame, lo: str, hi: str, ours: bool) -> DataFrame:
    x, y = F.col(lo).cast("double"), F.col(hi).cast("double")
    return df.where(x.isNotNull() & y.isNotNull()).select((F.col(hi) - F.col(lo)).cast("double").alias("s"), x.alias("lo"), F.greatest(x, y).alias("hi"), F.lit(ours).alias("ours"))


def _dealt(df: DataFrame, pieces: str) -> Column:
    """A row's piece, the same whenever it is made again; maps have no hash."""
    return F.pmod(F.xxhash64(*(F.col(f"`{f.name}`") for f in df.schema if "map<" not in f.dataType.simpleString())), F.col(pieces)).cast("int")


def range_join(left: DataFrame, right: DataFrame, left_range: tuple[str, str], right_range: tuple[str, str], width: float | None = None, most_bins: int = 1024, cell: int = 512, cells: int = 16) -> DataFrame:
    """Rows whose closed intervals overlap.

    Both sides are dealt to equal-width bins and joined by bin. A pair is made in the bin where the later of its
    intervals begins: left rows that begin in a bin meet all right rows there, the others only those that begin there. By default the
    width is the median interval length, or more where the widest interval would need over ``most_bins`` bins.

    So that few bins don't leave their pairs to few tasks, each bin is cut into a grid of cells. There are about ``cells`` of them for each shuffle
    partition over all bins, by the pairs that they test, and none has under ``cell`` rows a side: a row is sent about as often as the root
    of their number, and what is shuffled doesn't grow with the pairs. Column names of the two sides must differ.
    """
    (a, b), (c, d) = left_range, right_range
    spans = _spans(left, a, b, True).unionByName(_spans(right, c, d, False))
    middle, most, low, high, n, both = spans.agg(F.percentile_approx("s", 0.5), F.max("s"), F.min("lo"), F.max("hi"), F.count_if("ours"), F.count("*")).first()
    m = both - n
    if width is None:
        width = max(middle or 0.0, (most or 0.0) / most_bins) or 1.0
    parts = int(left.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    total = max(1, min(cells * parts, -(-n // cell) * -(-m // cell)))
    one = left.select("*", F.posexplode(_bins(F.col(a), F.col(b), width)).alias("__pos", "__bin")).withColumn("__begins", F.col("__pos") == 0).drop("__pos")
    meets = F.when(F.col("__pos") == 0, F.array(F.lit(True), F.lit(False))).otherwise(F.array(F.lit(True)))
    other = right.select("*", F.posexplode(_bins(F.col(c), F.col(d), width)).alias("__pos", "__bin")).withColumn("__begins", F.explode(meets)).drop("__pos")
    group = ["__bin", "__begins"]
    sizes = one.groupBy(group).agg(F.count("*").cast("double").alias("n")).join(other.groupBy(group).agg(F.count("*").cast("double").alias("m")), group)
    most_of = lambda x, most: F.least(F.greatest(F.ceil(x), F.lit(1)), most)
    grid = sizes.crossJoin(sizes.agg(F.sum(F.col("n") * F.col("m")).alias("all"))).withColumn("k", F.ceil(F.col("n") * F.col("m") * total / F.col("all")))
    grid = grid.withColumn("__ls", most_of(F.sqrt(F.col("k") * F.col("n") / F.col("m")), F.least("k", F.ceil(F.col("n") / cell))))
    grid = grid.withColumn("__rs", most_of(F.col("k") / F.col("__ls"), F.ceil(F.col("m") / cell))).select(*group, "__ls", "__rs")
    if both and 2 * ((high - low) / width + 2) * (ROW_BYTES + 8 * len(grid.columns)) <= BROADCAST_BYTES:  # joined by shuffle, a bin's rows would all be in one task
        grid = F.broadcast(grid)
    each = lambda pieces: F.explode(F.sequence(F.lit(0), F.col(pieces).cast("int") - 1))
    one = one.join(grid, group).withColumn("__l", _dealt(left, "__ls")).withColumn("__r", each("__rs")).drop("__ls", "__rs")
    other = other.join(grid, group).withColumn("__r", _dealt(right, "__rs")).withColumn("__l", each("__ls")).drop("__ls", "__rs")
    # dealt out by number: few bytes make many pairs, and partitions coalesced by bytes would leave them to one task
    by = [*group, "__l", "__r"]
    one, other = (side.repartition(max(parts, total), *by) for side in (one, other))
    return one.join(other, by).where((F.col(a) <= F.col(d)) & (F.col(c) <= F.col(b))).drop(*by)


def asof_join(left: DataFrame, right: DataFrame, by: list[str], time: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the last right row of its group at or before its time: a union, a sort and a running last value."""
    sides = left.select("*", F.lit(1).alias("__side"), *(F.lit(None).cast(right.schema[v].dataType).alias(f"last_{v}") for v in values))
    other = right.select(*(F.col(c) if c in {*by, time} else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), F.lit(0).alias("__side"), *(F.col(v).alias(f"last_{v}") for v in values))
    over = Window.partitionBy(*by).orderBy(time, "__side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = sides.unionByName(other)
    for v in values:
        both = both.withColumn(f"last_{v}", F.last(f"last_{v}", ignorenulls=True).over(over))
    return both.where("__side = 1").drop("__side")
