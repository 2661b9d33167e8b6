"""Line de-duplication with two Bloom filters, one of keys seen once and one of keys seen twice.

First pass: tasks hash the keys of lines and send sorted runs of hashes, packed by filter segment.
The owner of a segment folds the runs in: a hash that the once-filter already holds goes into the
twice-filter. Only the twice-filter is sent on; its size depends on a parameter and the number of
documents up to a fixed bound. A fuller filter costs more suspects, never a wrong result.

Second pass: texts without suspected lines are finished where they are read. For the others, the
keys' digests are shuffled, counted exactly over distinct documents, and the document that keeps a
repeated line is chosen.

A line's key is the line stripped of white space with A-Z lower-cased. Keys of at least ``min_chars``
code points found in at least ``min_docs`` documents lose all their lines except in the largest id
that holds them. Null and empty texts are one empty line. Rows that repeat an id count as one
document; rows with a null id keep all lines and count for no key.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.llm.shared import ascii_lower, checkpointed

_U = np.uint64
MIN_CHARS, MIN_DOCS = 20, 3
#: Filter bits for each document, and their bounds as powers of 2.
BITS_PER_DOC, LEAST_BITS, MOST_BITS = 256, 20, 30
SEGMENT_WORDS = 1 << 14
#: Hashes that a task gathers before it sends them.
RUN = 1 << 20
STRIP = b" \t\n\x0b\x0c\r"


def keys(data: np.ndarray, off: np.ndarray, min_chars: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, start, end, hash) of each line whose key is long enough; the span is the stripped line."""
    starts, ends, first = tk.lines(data, off)
    ink = np.append(np.flatnonzero(tk.NONSPACE[data]), len(data))
    a, b = np.searchsorted(ink, starts), np.searchsorted(ink, ends) - 1
    some = a <= b
    s, e, owner = ink[a[some]], ink[b[some]] + 1, tk.owners(first)[some]
    leads = np.concatenate([[0], np.cumsum(tk.LEAD[data], dtype=np.int64)])
    enough = leads[e] - leads[s] >= min_chars
    s, e, owner = s[enough], e[enough], owner[enough]
    return owner, s, e, tk.span_hashes(tk.prefix_sums(data), s, e)


class Seen:
    """A pair of blocked Bloom filters over one segment of the hash space."""

    def __init__(self, words: int):
        self.once, self.twice = np.zeros(words, _U), np.zeros(words, _U)

    @staticmethod
    def places(hashes: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
        """The filter's word is the top of the hash, the three bits are from its bottom."""
        one, six = _U(1), _U(63)
        shift = _U(64 - (words.bit_length() - 1))
        at = (hashes >> shift).astype(np.int64) if words > 1 else np.zeros(len(hashes), np.int64)
        return at, one << (hashes & six) | one << (hashes >> _U(6) & six) | one << (hashes >> _U(12) & six)

    @staticmethod
    def put(bits: np.ndarray, at: np.ndarray, mask: np.ndarray) -> None:
        """at ascends."""
        if len(at):
            begin = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
            bits[at[begin]] |= np.bitwise_or.reduceat(mask, begin)

    def fold(self, once: np.ndarray, twice: np.ndarray, words: int, base: int) -> None:
        at, mask = self.places(once, words)
        at -= base
        again = self.once[at] & mask == mask
        self.put(self.twice, at[again], mask[again])
        self.put(self.once, at, mask)
        at, mask = self.places(twice, words)
        self.put(self.twice, at - base, mask)


def _merged(runs: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """One sorted run of the hashes of several, and those that are in two or more texts."""
    every, n = np.unique(np.concatenate([a for a, _ in runs]), return_counts=True)
    return every, np.unique(np.concatenate([every[n > 1], *(b for _, b in runs)]))


def twice_filter(docs: DataFrame, words: int, min_chars: int = MIN_CHARS, text_col: str = "text") -> np.ndarray:
    """The filter of keys which two or more texts may hold."""
    per_segment = min(SEGMENT_WORDS, words)
    segments = words // per_segment
    layout = "segment int, once binary, twice binary"

    def send(once, twice):
        edges = np.arange(1, segments, dtype=_U) << _U(64 - (segments.bit_length() - 1)) if segments > 1 else np.zeros(0, _U)
        parts = [np.split(x, np.searchsorted(x, edges)) for x in (once, twice)]
        some = [k for k in range(segments) if len(parts[0][k])]
        return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), *(tk.packed([p[k] for k in some]) for p in parts)], ["segment", "once", "twice"])

    def gather(batches):
        runs, held = [], 0
        for batch in batches:
            for _, _, data, off in tk.chunks(batch.column(0)):
                owner, _, _, hashes = keys(data, off, min_chars)
                order = np.lexsort((owner, hashes))
                h, o = hashes[order], owner[order]
                fresh = np.ones(len(h), bool)
                fresh[1:] = (h[1:] != h[:-1]) | (o[1:] != o[:-1])
                every, n = np.unique(h[fresh], return_counts=True)
                runs.append((every, every[n > 1]))
                held += len(every)
                if held >= RUN:
                    yield send(*_merged(runs))
                    runs, held = [], 0
        if held:
            yield send(*_merged(runs))

    def fold(batches):
        filters: dict[int, Seen] = {}
        for batch in batches:
            for k, once, twice in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                filters.setdefault(k, Seen(per_segment)).fold(np.frombuffer(once, _U), np.frombuffer(twice, _U), words, k * per_segment)
        some = [k for k, f in filters.items() if f.twice.any()]
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), tk.packed([filters[k].twice for k in some])], ["segment", "bits"])

    rows = docs.select(text_col).mapInArrow(gather, layout).repartition("segment").mapInArrow(fold, "segment int, bits binary")
    out = np.zeros((segments, per_segment), _U)
    for r in rows.collect():  # at most 2**MOST_BITS bits
        out[r["segment"]] = np.frombuffer(r["bits"], _U)
    return out.reshape(-1)


def _digest(line: bytes) -> bytes:
    return hashlib.md5(line.strip(STRIP).lower(), usedforsecurity=False).digest()


def _kept_lines(text: Column, gone: Column, min_chars: int) -> Column:
    """The lines whose keys are not among the digests to drop."""
    lines = F.split(text, "\n", -1)
    key = lambda line: F.btrim(line, F.lit(STRIP.decode()))
    kept = F.filter(lines, lambda line: (F.length(key(line)) < min_chars) | ~F.array_contains(gone, F.unhex(F.md5(ascii_lower(key(line)).cast("binary")))))
    return F.when(gone.isNull(), lines).otherwise(kept)


def dedup(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, keep_text: bool = True, id_col: str = "doc_id", text_col: str = "text", bits_per_doc: int = BITS_PER_DOC) -> DataFrame:
    """(id, n_lines, n_dropped, kept_sha256) and, if asked for, the kept text, for each document."""
    spark = docs.sparkSession
    bits = min(MOST_BITS, max(LEAST_BITS, (bits_per_doc * max(1, docs.count()) - 1).bit_length()))
    words = 1 << bits - 6
    shared = spark.sparkContext.broadcast(twice_filter(docs, words, min_chars, text_col))

    def suspect(batches):
        twice = shared.value
        for batch in batches:
            for lo, hi, data, off in tk.chunks(batch.column(1)):
                owner, s, e, hashes = keys(data, off, min_chars)
                at, mask = Seen.places(hashes, words)
                maybe = np.flatnonzero(twice[at] & mask == mask)
                mine: list[set[bytes] | None] = [None] * (hi - lo)
                for k in maybe:
                    t = owner[k]
                    mine[t] = mine[t] or set()
                    mine[t].add(_digest(data[s[k] : e[k]].tobytes()))
                n_lines = np.diff(tk.lines(data, off)[2])
                texts = [data[off[t] : off[t + 1]].tobytes() for t in range(hi - lo)]
                sha = [None if mine[t] else hashlib.sha256(x).hexdigest() for t, x in enumerate(texts)]
                held = [x.decode() if mine[t] or keep_text else None for t, x in enumerate(texts)]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0)[lo:hi], pa.array(n_lines), pa.array(sha, pa.string()), pa.array(held, pa.string()), pa.array([sorted(m) if m else None for m in mine], pa.list_(pa.binary()))],
                    ["id", "n_lines", "sha", "text", "keys"],
                )

    kind = docs.schema[id_col].dataType.simpleString()
    read = checkpointed(docs.select(id_col, text_col).mapInArrow(suspect, f"id {kind}, n_lines bigint, sha string, text string, keys array<binary>"))
    holders = read.where("id is not null and keys is not null").select("id", F.explode("keys").alias("key")).groupBy("key", "id").agg(F.lit(1).alias("one"))
    repeated = holders.groupBy("key").agg(F.count("*").alias("n"), F.max("id").alias("keeper")).where(F.col("n") >= min_docs)
    gone = holders.join(repeated, "key").where("id <> keeper").groupBy("id").agg(F.collect_set("key").alias("gone"))

    out = [F.col("id").alias(id_col), "n_lines", "n_dropped", F.col("sha").alias("kept_sha256"), *([F.col("text").alias(text_col)] if keep_text else [])]
    finished = read.where("sha is not null").withColumn("n_dropped", F.lit(0).cast("bigint")).select(*out)
    cutting = read.where("sha is null").select("id", "n_lines", "text").join(gone, "id", "left").withColumn("kept", _kept_lines(F.col("text"), F.col("gone"), min_chars))
    cut = cutting.select("id", "n_lines", (F.col("n_lines") - F.size("kept")).alias("n_dropped"), F.array_join("kept", "\n").alias("text")).withColumn("sha", F.sha2(F.col("text").cast("binary"), 256))
    return finished.unionByName(cut.select(*out))
