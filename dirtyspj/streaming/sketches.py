"""Sketches, exact copies and lazy queries over streams."""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from dirtyspj.operators.sketch import add_range


def sketch_folds(numbers: list[str] = (), sums: list[str] = (), sets: list[str] = ()) -> list[Column]:
    """Signature aggregates; they are folds, so batch and stream give the same."""
    out = [F.count("*").alias("n")]
    for a in numbers:
        out += [F.min(a).alias(f"lo_{a}"), F.max(a).alias(f"hi_{a}")]
    for a in sums:
        lo, hi = add_range(F.col(a))
        out += [lo.alias(f"lo_{a}"), hi.alias(f"hi_{a}")]
    return out + [F.array_sort(F.collect_set(F.xxhash64(a))).alias(f"set_{a}") for a in sets]


def stream_sketches(rows: DataFrame, block: str, time: str, folds: list[Column], window: str, slide: str | None = None, gap: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Sketches of each block in tumbling or sliding windows, or in sessions that end after ``gap`` without rows.

    On a stream, rows later than the watermark are dropped; the progress of the query counts them. Times
    without a zone are read in the session's on a stream, whose watermarks need one, and given back without.
    """
    plain = rows.schema[time].dataType.typeName() == "timestamp_ntz"
    watched = _watched(rows, time, late) if rows.isStreaming else rows
    span = F.session_window(time, gap) if gap else F.window(time, window, slide) if slide else F.window(time, window)
    made = watched.groupBy(span.alias("span"), F.col(block).alias("block_id")).agg(*folds)
    edge = lambda c: F.col(c).cast("timestamp_ntz") if plain else F.col(c)
    return made.select(edge("span.start").alias("start"), edge("span.end").alias("end"), *[c for c in made.columns if c != "span"])


def _watched(rows: DataFrame, time: str, late: str) -> DataFrame:
    return rows.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, late)


def drop_exact_copies(rows: DataFrame, keys: list[str], time: str, late: str = "10 minutes") -> DataFrame:
    """The first row of each key; on a stream the state of a key goes with the watermark."""
    if not rows.isStreaming:
        return rows.dropDuplicates(keys)
    return _watched(rows, time, late).dropDuplicatesWithinWatermark(keys)


def dropped_late(query) -> int:
    """Rows that a query's stateful operators dropped so far because of the watermark."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for progress in query.recentProgress for op in json.loads(progress.json)["stateOperators"])


def block_store(rows: DataFrame, block: str, value: str) -> DataFrame:
    """A running range and count of each block, kept as state and given out whenever the block gets rows."""

    def update(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, lo, hi = state.get if state.exists else (0, None, None)
        for pdf in batches:
            values = pdf["v"].dropna()
            n += len(pdf)
            if len(values):
                lo = float(values.min()) if lo is None else min(lo, float(values.min()))
                hi = float(values.max()) if hi is None else max(hi, float(values.max()))
        state.update((n, lo, hi))
        yield pd.DataFrame({"block_id": [key[0]], "n": [n], "lo": [lo], "hi": [hi]})

    layout = "block_id string, n bigint, lo double, hi double"
    named = rows.select(F.col(block).cast("string").alias("block_id"), F.col(value).cast("double").alias("v"))
    return named.groupBy("block_id").applyInPandasWithState(update, layout, "n bigint, lo double, hi double", "update", GroupStateTimeout.NoTimeout)


def query_each_batch(rows: DataFrame, run: Callable[[DataFrame, int], None], checkpoint: str, once: bool = True):
    """Hands each micro-batch to a batch function, such as a lazy query over what arrived."""
    writer = rows.writeStream.foreachBatch(run).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()
