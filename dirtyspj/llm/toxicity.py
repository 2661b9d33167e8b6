"""Toxicity by a weighted lexicon.

A text is folded (lower case, homoglyphs and look-alike digits as letters, zero-width marks gone,
anything else one space) and read once by an Aho-Corasick automaton. Entries are whole words or
beginnings of words, learned from labelled rows: those far more frequent in texts labelled toxic.
Words of unlabelled-toxic texts that an entry would match become exception phrases, which cancel the
match inside them. The weights of the distinct entries found, divided by the logarithm of the
text's length, give the score through a logistic curve fitted on the same rows.

Only text is an input of the score. At most ``max_rows`` labelled rows are learned from, chosen by
a hash of their id, copies of a text counted once. Candidates are all entries in at least ``MIN_SUPPORT``
texts and ``MIN_SHARE`` of the texts labelled toxic, which are at most 1 / ``MIN_SHARE`` times the entries
of an average text; all of them are compared with the clean texts, and the lexicon keeps the
``max_entries`` best supported of those that are far more frequent in toxic ones. All words of clean
texts that an entry matches can become exceptions; there are no more of them than the sample has words.
Null and empty texts score as a text without matches; rows with a null label teach nothing; with
no toxic rows to learn from, every text scores low. Repeated rows of a table are scored alike.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirtyspj.llm.shared import all_of, fresh

MAX_ROWS, MAX_ENTRIES = 20_000, 5_000
PREFIX_LENGTHS = range(4, 9)
#: Ends of entries which count only where so many distinct words begin so.
SEVERAL = {"\x02": 2, "\x03": 3}
#: Support among toxic rows: this many, and this share of them.
MIN_SUPPORT, MIN_SHARE = 4, 0.01
#: How many times likelier in toxic texts an entry must be.
MIN_LIFT = 25.0

#: Look-alike characters and digits, and what they stand for.
LOOKALIKES = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ј": "j", "ѕ": "s", "ԁ": "d", "ո": "n", "к": "k", "м": "m", "т": "t", "в": "b", "н": "h",
    "α": "a", "ο": "o", "ρ": "p", "ν": "v", "ι": "i", "κ": "k", "τ": "t", "υ": "u", "ε": "e", "ı": "i", "ɑ": "a", "ɡ": "g",
    "0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "@": "a", "$": "s",
}
_ZERO_WIDTH = "​‌‍⁠﻿­"
_FOLD = {ord(k): v for k, v in LOOKALIKES.items()} | {ord(c): None for c in _ZERO_WIDTH} | {0xFF21 + i: chr(97 + i) for i in range(26)} | {0xFF41 + i: chr(97 + i) for i in range(26)}
_GAP = re.compile(r"[\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def fold(text: str | None) -> str:
    """Folded words, each with a space on either side."""
    return f" {_GAP.sub(' ', (text or '').lower().translate(_FOLD)).strip()} "


@dataclass
class Lexicon:
    """Entries are folded phrases that begin with a space; those that end with one are whole words, the others beginnings.

    A beginning may carry a mark of ``SEVERAL``: chance words share short beginnings, several of them rarely do.
    """

    weights: dict[str, float] = field(default_factory=dict)
    exceptions: frozenset[str] = frozenset()
    slope: float = 1.0
    bias: float = -2.0
    _automaton: object = None

    def automaton(self):
        if self._automaton is None:
            import ahocorasick

            made = ahocorasick.Automaton()
            for phrase in {*(e.rstrip("".join(SEVERAL)) for e in self.weights), *self.exceptions}:
                made.add_word(phrase, (phrase, len(phrase)))
            if len(made):
                made.make_automaton()
            self._automaton = made
        return self._automaton

    def __getstate__(self):
        return self.__dict__ | {"_automaton": None}

    def feature(self, text: str | None) -> float:
        """Weights of distinct entries outside exception phrases, by length."""
        folded = fold(text)
        automaton = self.automaton()
        if not len(automaton):
            return 0.0
        found, spared = [], []
        for end, (phrase, n) in automaton.iter(folded):
            (spared if phrase in self.exceptions else found).append((end - n + 1, end, phrase))
        if spared:
            begins = {}
            for s, e, _ in spared:
                begins[s] = max(e, begins.get(s, 0))
            found = [(s, e, p) for s, e, p in found if begins.get(s, -1) < e]
        if not found:
            return 0.0
        words: dict[str, set[str]] = {}
        for s, _, p in found:
            words.setdefault(p, set()).add(folded[s : folded.find(" ", s + 1)])
        total = 0.0
        for p, some in words.items():
            total += max([self.weights.get(p, 0.0), *(self.weights.get(p + mark, 0.0) for mark, n in SEVERAL.items() if len(some) >= n)])
        return total / math.log2(8 + folded.count(" "))

    def score(self, feature: float) -> float:
        return 1.0 / (1.0 + math.exp(-max(-30.0, min(30.0, self.bias + self.slope * feature))))


def _entries(text: str | None) -> set[str]:
    """Candidate entries of a text: its words and their beginnings, the latter also by how many words share them."""
    words = set(fold(text).split())
    begins = Counter(f" {w[:k]}" for w in words for k in PREFIX_LENGTHS if len(w) > k)
    return {f" {w} " for w in words} | set(begins) | {p + mark for mark, least in SEVERAL.items() for p, n in begins.items() if n >= least}


def _count(pick):
    """A map over (text, toxic) which counts what ``pick`` gives of each text, by label."""

    def run(batches):
        counts: dict[int, Counter] = {0: Counter(), 1: Counter()}
        for batch in batches:
            for text, toxic in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                counts[toxic].update(pick(text, toxic))
        for toxic, c in counts.items():
            yield pa.RecordBatch.from_arrays([pa.array(list(c), pa.string()), pa.array([toxic] * len(c), pa.int32()), pa.array(list(c.values()), pa.int64())], ["entry", "toxic", "n"])

    return run


def sample(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> DataFrame:
    """(text, toxic) of at most about ``max_rows`` labelled rows, chosen by a hash of the id."""
    known = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max((F.col("toxic") > 0).cast("int")).alias("toxic"))
    total = known.count()
    if total > max_rows:
        known = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(max_rows / total * (1 << 20)))
    rows = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id")
    return rows.groupBy("text").agg(F.max("toxic").alias("toxic"))


def learn(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS, max_entries: int = MAX_ENTRIES) -> Lexicon:
    """A lexicon from the labelled rows of docs."""
    spark = docs.sparkSession
    rows = sample(docs, labels, max_rows).persist()  # bounded by max_rows
    try:
        sizes = {r["toxic"]: r["count"] for r in rows.groupBy("toxic").count().collect()}
        n_toxic, n_clean = sizes.get(1, 0), sizes.get(0, 0)
        if not n_toxic:
            return Lexicon(bias=-4.0)
        support = max(MIN_SUPPORT, math.ceil(MIN_SHARE * n_toxic))
        layout = "entry string, toxic int, n bigint"
        frequent = rows.where("toxic = 1").mapInArrow(_count(lambda text, _: _entries(text)), layout).groupBy("entry").agg(F.sum("n").alias("n")).where(F.col("n") >= support)
        toxic = {r["entry"]: r["n"] for r in frequent.collect()}
        shared = spark.sparkContext.broadcast(frozenset(toxic))
        clean_rows = rows.where("toxic = 0").mapInArrow(_count(lambda text, _: _entries(text) & shared.value), layout).groupBy("entry").agg(F.sum("n").alias("n"))
        clean = {r["entry"]: r["n"] for r in clean_rows.collect()}
        odds = {e: (n + 0.5) / (n_toxic + 1) / ((clean.get(e, 0) + 0.5) / (n_clean + 1)) for e, n in toxic.items()}
        lift = min(MIN_LIFT, 0.5 * support / (n_toxic + 1) * 2 * (n_clean + 1)) if n_clean else 0.0
        good = {e: math.log(o) for e, o in odds.items() if o >= max(5.0, lift) and clean.get(e, 0) <= 0.02 * toxic[e]}
        entries: dict[str, float] = {}
        marks = "".join(SEVERAL)
        for e in sorted(good, key=lambda e: (len(e.rstrip(marks)), len(e), e)):  # a longer or narrower entry adds nothing to one that it lies in
            base = e.rstrip(marks)
            mark = e[len(base) :]
            if not any(base[:k] in entries or (mark and base[:k] + mark in entries) for k in range(5, len(base))) and not (mark and any(base + m in entries for m in ("", *SEVERAL) if m < mark)):
                entries[e] = good[e]
        entries = dict(sorted(entries.items(), key=lambda x: (-toxic[x[0]], x[0]))[:max_entries])

        bare = Lexicon(entries)
        known = spark.sparkContext.broadcast(bare)

        def matched(text, _):
            words = set(fold(text).split())
            return {f" {w} " for w in words if any(f" {w} "[:k] in known.value.weights for k in range(5, len(w) + 3))}

        spared = rows.where("toxic = 0").mapInArrow(_count(matched), layout).groupBy("entry").agg(F.sum("n").alias("n")).collect()
        exceptions = frozenset(r["entry"] for r in spared if r["n"] * n_toxic > toxic.get(r["entry"], 0) * n_clean)
        lexicon = Lexicon(entries, exceptions)
        ready = spark.sparkContext.broadcast(lexicon)

        def measured(batches):
            for batch in batches:
                x = [round(ready.value.feature(t), 2) for t in batch.column(0).to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.float64()), batch.column(1)], ["x", "toxic"])

        points = rows.mapInArrow(measured, "x double, toxic int").groupBy("x", "toxic").count().collect()  # at most max_rows
        lexicon.slope, lexicon.bias = _logistic(np.array([(p["x"], p["toxic"], p["count"]) for p in points], float))
        return lexicon
    finally:
        rows.unpersist()


def _logistic(points: np.ndarray, ridge: float = 0.05) -> tuple[float, float]:
    """Slope and intercept by Newton's method, drawn a little to 0."""
    x, y, n = points.T
    design = np.stack([x, np.ones_like(x)])
    beta = np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(beta @ design, -30, 30)))
        gradient = design @ (n * (y - p)) - ridge * beta
        hessian = (design * (n * p * (1 - p))) @ design.T + ridge * np.eye(2)
        step = np.linalg.solve(hessian, gradient)
        beta = beta + np.clip(step, -3, 3)
        if np.abs(step).max() < 1e-9:
            break
    return float(beta[0]), float(beta[1])


def scorer(spark, lexicon: Lexicon):
    """A column function: text to its score from 0 to 1."""
    shared = spark.sparkContext.broadcast(lexicon)

    @F.arrow_udf("double")
    def score(texts: pa.Array) -> pa.Array:
        model = shared.value
        return pa.array([model.score(model.feature(t)) for t in texts.to_pylist()], pa.float64())

    return score


def reject(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, id_col: str = "doc_id", text_col: str = "text", **bounds) -> DataFrame:
    """The documents that score below the threshold, with all their columns."""
    named = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    score = scorer(docs.sparkSession, learn(named, labels, **bounds))
    name = fresh(docs, "toxicity")
    return docs.withColumn(name, score(F.col(text_col))).where(F.col(name) < threshold).select(*all_of(docs))
