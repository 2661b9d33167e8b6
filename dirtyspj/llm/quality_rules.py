"""Repetition rules: the share of a text's characters that lie in duplicated n-grams and lines.

Windows of several lengths are hashed by rolling sums in numpy, for all texts of a chunk at once;
a text is kept while every share is within its limit. Words are runs of non-space bytes.

Null and empty texts have no words, zero counts and fail the base rule for short texts. Texts are
judged one by one, so ties, repeated rows and empty tables need no care.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk

_U = np.uint64
#: Largest allowed share of characters: inside the most frequent n-gram; inside repeated n-grams; inside repeated lines.
TOP_LIMITS = {2: 0.20, 3: 0.18, 4: 0.16}
LINE_LIMIT = 0.20
#: Words of repeated lines, which have a limit of their own, are left out of repeated n-grams: one line alone shall not reject a short text.
REPEAT_LIMITS = {5: 0.15, 6: 0.14, 7: 0.13, 8: 0.12, 9: 0.11, 10: 0.10}
#: The base rule of the contract.
LEAST_WORDS, REPEAT_WINDOW, REPEAT_PERCENT = 50, 3, 50
SYMBOLS = tk._class(b"#*$%&|<>")

LONGS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
SHARES = ("line_share", *(f"top_share_{n}" for n in TOP_LIMITS), *(f"repeat_share_{n}" for n in REPEAT_LIMITS))


def _repeats(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order, whether the key at each place of that order equals one before it, start of its group)."""
    order = np.argsort(keys, kind="stable")
    ranked = keys[order]
    same = np.zeros(len(keys), bool)
    same[1:] = ranked[1:] == ranked[:-1]
    return order, same, np.flatnonzero(~same)


def _covered(at: np.ndarray, size: int, n_words: int) -> np.ndarray:
    """Which words lie in windows of this size that start at these words."""
    edge = np.zeros(n_words + 1, np.int32)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + size, -1)
    return np.cumsum(edge[:-1]) > 0


def measure(data: np.ndarray, off: np.ndarray) -> dict[str, np.ndarray]:
    """All counts and shares of the texts of a chunk."""
    n = len(off) - 1
    starts, ends, first = tk.runs(data, off, tk.NONSPACE)
    owner = tk.owners(first)
    leads = np.concatenate([[0], np.cumsum(tk.LEAD[data], dtype=np.int64)])
    chars = leads[ends] - leads[starts]
    sums = tk.prefix_sums(data, fold=False)
    words = tk.span_hashes(sums, starts, ends)
    out = {"n_words": np.diff(first), "word_chars": tk.per_text(chars, first)}
    marks = np.concatenate([[0], np.cumsum(SYMBOLS[data], dtype=np.int64)])
    out["n_symbols"] = marks[off[1:]] - marks[off[:-1]]

    inked = np.concatenate([[0], np.cumsum(tk.NONSPACE[data] & tk.LEAD[data], dtype=np.int64)])
    ls, le, lfirst = tk.lines(data, off)
    lowner = tk.owners(lfirst)
    ink = inked[le] - inked[ls]
    some = np.flatnonzero(ink > 0)
    order, same, _ = _repeats(tk.mix(tk.span_hashes(sums, ls[some], le[some]) + lowner[some].astype(_U) * _U(0x9E3779B97F4A7C15)))
    again = some[order[same]]
    out["n_dup_lines"] = np.bincount(lowner[again], minlength=n)
    total = np.maximum(out["word_chars"], 1)
    out["line_share"] = np.bincount(lowner[again], weights=ink[again], minlength=n) / total
    edge = np.zeros(len(words) + 1, np.int32)
    np.add.at(edge, np.searchsorted(starts, ls[again]), 1)
    np.add.at(edge, np.searchsorted(starts, le[again]), -1)
    first_time = np.cumsum(edge[:-1]) == 0  # words outside repeated lines

    seed = owner.astype(_U) * _U(0xC2B2AE3D27D4EB4F)
    for size in sorted({*TOP_LIMITS, *REPEAT_LIMITS, REPEAT_WINDOW}):
        at, keys = tk.window_hashes(words, first, size)
        order, same, groups = _repeats(keys + seed[at])
        paired = same.copy()
        paired[:-1] |= same[1:]
        if size == REPEAT_WINDOW:
            hit = _covered(at[order[paired]], size, len(words))
            out["n_repeat_words"] = tk.per_text(hit, first)
        if size in TOP_LIMITS:
            best = np.zeros(n)
            if len(groups):
                times = np.diff(np.append(groups, len(keys)))
                lead = at[order[groups]]
                spread = np.concatenate([[0], np.cumsum(chars)])
                held = np.where(times > 1, times * (spread[lead + size] - spread[lead]), 0)
                np.maximum.at(best, owner[lead], held)
            out[f"top_share_{size}"] = np.minimum(best / total, 1.0)
        if size in REPEAT_LIMITS:
            hit = _covered(at[order[same]], size, len(words)) & first_time
            out[f"repeat_share_{size}"] = np.bincount(owner[hit], weights=chars[hit], minlength=n) / total
    return out


MEASURES = "struct<" + ",".join([f"{c}:bigint" for c in LONGS] + [f"{c}:double" for c in SHARES]) + ">"


def _measures(texts: pa.Array) -> pa.Array:
    parts = [measure(data, off) for _, _, data, off in tk.chunks(texts)]
    columns = [np.concatenate([np.zeros(0)] + [p[c] for p in parts]).astype(np.int64 if c in LONGS else np.float64) for c in LONGS + SHARES]
    return pa.StructArray.from_arrays([pa.array(c) for c in columns], list(LONGS + SHARES))


def measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every count and share, for each text."""
    return docs.select(F.col(id_col), F.arrow_udf(_measures, MEASURES)(F.col(text_col)).alias("m")).select(id_col, *(f"m.{c}" for c in LONGS + SHARES))


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``measures`` with base_failed and kept: the base rule, then the limits on the shares."""
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    limits = {"line_share": LINE_LIMIT} | {f"top_share_{n}": v for n, v in TOP_LIMITS.items()} | {f"repeat_share_{n}": v for n, v in REPEAT_LIMITS.items()}
    good = ~F.col("base_failed")
    for column, limit in limits.items():
        good = good & (F.col(column) <= limit)
    return measures(docs, id_col, text_col).withColumn("base_failed", failed).withColumn("kept", good)
