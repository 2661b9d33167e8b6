"""What the operators share."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.operators.lineage import checkpointed

__all__ = ["all_of", "ascii_lower", "checkpointed", "fresh", "held_out", "id_filter", "shuffle_width", "table"]

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def shuffle_width(spark: SparkSession) -> int:
    """Partitions for a shuffle whose rows are hashed blocks, from the session."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def ascii_lower(c: Column) -> Column:
    """A-Z as a-z, nothing else changed."""
    return F.translate(c, UPPER, LOWER)


def held_out(doc_id: Column, fold: int, of: int = 5) -> Column:
    """Whether the crc32 of the id as text falls in this fold; a null id is in none."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(of)) == fold, F.lit(False))


def fresh(df: DataFrame, name: str) -> str:
    """A column name that the frame doesn't have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def all_of(df: DataFrame) -> list[Column]:
    """The frame's columns, whatever they are called."""
    return [F.col("`" + c.replace("`", "``") + "`") for c in df.columns]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def id_filter(ids: DataFrame, column: str, bits: int = 1 << 26) -> np.ndarray:
    """A Bloom filter of 64-bit words over the ids, of a fixed size however many ids there are.

    Each task fills its own filter and gives its segments that are not empty; these are united by
    segment and then sent to the driver, ``bits`` bits in all.
    """
    words, per_segment = bits // 64, 1 << 12

    def fill(batches):
        own = np.zeros(words, np.uint64)
        for batch in batches:
            where, mask = _places(batch.column(0).to_numpy(zero_copy_only=False), words)
            np.bitwise_or.at(own, where, mask)
        parts = own.reshape(-1, min(per_segment, words))
        some = np.flatnonzero(parts.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(some), tk.packed([parts[k] for k in some])], ["segment", "words"])

    def unite(batches):
        held: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, part in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                part = np.frombuffer(part, np.uint64)
                held[k] = held[k] | part if k in held else part
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int64()), tk.packed(list(held.values()))], ["segment", "words"])

    layout = "segment bigint, words binary"
    rows = ids.select(F.col(column).cast("bigint")).where(F.col(column).isNotNull()).mapInArrow(fill, layout).repartition("segment").mapInArrow(unite, layout)
    out = np.zeros((-(-words // per_segment), min(per_segment, words)), np.uint64)
    for r in rows.collect():
        out[r["segment"]] = np.frombuffer(r["words"], np.uint64)
    return out.reshape(-1)


def _places(ids: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    h = tk.mix(ids.astype(np.int64).view(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
    one = np.uint64(1)
    return (h >> np.uint64(32)) % np.uint64(words), one << (h & np.uint64(63)) | one << (h >> np.uint64(6) & np.uint64(63)) | one << (h >> np.uint64(12) & np.uint64(63))


def maybe_in(filter_words: np.ndarray, ids: np.ndarray) -> np.ndarray:
    """False only for ids that are not in the filter."""
    where, mask = _places(ids, len(filter_words))
    return filter_words[where] & mask == mask
