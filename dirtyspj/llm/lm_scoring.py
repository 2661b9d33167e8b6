"""Language-model scores from a log-frequency Bloom filter.

Tokens are words between white space with A-Z lower-cased, and one end token for each text. All
counts come from the whole training part:

1. Word counts are summed exactly by hash and kept as a table. Its most frequent part, of a bounded
   number of entries, is sent to all executors; counts of the other words are joined to the texts
   which hold them.
2. Pairs of consecutive tokens, and words beyond that part, are counted exactly, in runs of 64-bit keys
   packed by segment of the hash space. The owner of a segment turns each count c into its level
   1 + floor(log_b c) and enters the key at all levels up to it. A segment's bits grow with its entries,
   so the share of wrong answers is the same however large the training part is.
3. A text is scored by probing its pairs' keys level by level until one is missing or the greatest level
   is reached. The level gives the pair's count c', and the probability is (c' - D)/c(h) + g P(w), with c(h) the history's count, exact or from its own level, P
   the add-a-half word probability, D the discount for c' from the counts of counts of all pairs, and g the
   share of discounted mass among histories as frequent as h.

A filter of up to ``BROADCAST_BITS`` is sent to all executors. A larger one stays where it is: runs of
texts send their distinct keys to the segments and get levels back. Both ways give the same scores.

A null text is empty and has just its end token. Empty tables give no rows. Rows are scored
one by one; repeated rows count as often as they stand in the training part.
"""

from __future__ import annotations

import io
import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.llm.shared import checkpointed, held_out, shuffle_width

_U = np.uint64
BASE = 1.5
#: Filter bits for each entry, which is a key at a level.
BITS_PER_ENTRY = 10
#: Bits of a filter that is sent to all executors, and about as many that one task of the other way holds.
BROADCAST_BITS, PART_BITS = 1 << 30, 1 << 29
#: Words sent to all executors with their counts, 32 bytes each.
HEAD_WORDS = 1 << 21
#: Keys that a task gathers before it sends them, and training tokens for each segment.
RUN, TOKENS_PER_SEGMENT = 1 << 20, 1 << 20
START, END = _U(0x1D8E4E27C47D124F), _U(0xEB44ACCAB455D165)
KEY_BITS = 58
#: Stands for the history of a word by itself; its class, which no count of a history reaches.
ALONE, ALONE_CLASS = _U(0x60BEE2BEE120FC15), 63


def token_stream(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of all tokens with each text's end token, first token of each text and the total)."""
    starts, ends, first = tk.runs(data, off, tk.NONSPACE)
    words = tk.span_hashes(tk.prefix_sums(data), starts, ends)
    n = len(off) - 1
    out = np.full(len(words) + n, END, dtype=_U)
    out[np.arange(len(words)) + tk.owners(first)] = words
    return out, first + np.arange(n + 1)


def histories(tokens: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The token before each one, the start mark for the first of a text."""
    out = np.empty_like(tokens)
    out[1:] = tokens[:-1]
    out[first[:-1]] = START
    return out


@dataclass
class Words:
    """The most frequent training words: their places by hash and their counts, and the totals of all words."""

    slots: tk.Slots
    counts: np.ndarray
    total: int
    distinct: int
    texts: int

    def count(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(counts, whether they are known here)."""
        at = self.slots.find(hashes)
        there = at >= 0
        return np.where(there, self.counts[at] if len(self.counts) else 0, 0), there

    def before(self, counts: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Counts of the tokens' histories from the tokens' own."""
        n = np.empty_like(counts)
        n[1:] = counts[:-1]
        n[first[:-1]] = self.texts
        return n


def pair_keys(history: np.ndarray, token: np.ndarray, klass: np.ndarray) -> np.ndarray:
    """The class of the history above a hash of the pair; sorting by key doesn't sort by segment."""
    return klass.astype(_U) << _U(KEY_BITS) | tk.mix(history * _U(0x9E3779B97F4A7C15) + token) >> _U(64 - KEY_BITS)


def segment_of(keys: np.ndarray, segments: int) -> np.ndarray:
    return (keys & _U(segments - 1)).astype(np.int64)


def _runs(batches, tokens_of, segments: int):
    """Sorted (key, count) runs of what ``tokens_of`` gives, packed by segment."""
    held, size = [], 0

    def send():
        keys = np.concatenate([k for k, _ in held])
        counts = np.concatenate([n for _, n in held])
        order = np.argsort(keys, kind="stable")
        keys, counts = keys[order], counts[order]
        begin = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        keys, counts = keys[begin], np.add.reduceat(counts, begin)
        segment = segment_of(keys, segments)
        order = np.argsort(segment, kind="stable")
        cut = np.searchsorted(segment[order], np.arange(1, segments))
        parts = [np.split(x[order], cut) for x in (keys, counts.astype(np.uint32))]
        some = [k for k in range(segments) if len(parts[0][k])]
        return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), *(tk.packed([p[k] for k in some]) for p in parts)], ["segment", "keys", "counts"])

    for batch in batches:
        for _, _, data, off in tk.chunks(batch.column(0)):
            keys, n = np.unique(tokens_of(data, off), return_counts=True)
            held.append((keys, n))
            size += len(keys)
            if size >= RUN:
                yield send()
                held, size = [], 0
    if size:
        yield send()


RUNS = "segment int, keys binary, counts binary"


def _summed(runs: DataFrame, spark, per_segment, layout: str) -> DataFrame:
    """``per_segment(segment, keys, counts)`` of the exact counts of each segment."""

    def reduce(table: pa.Table) -> pa.Table:
        keys = np.concatenate([np.frombuffer(x.as_py(), _U) for x in table.column("keys")])
        counts = np.concatenate([np.frombuffer(x.as_py(), np.uint32) for x in table.column("counts")]).astype(np.int64)
        order = np.argsort(keys, kind="stable")
        keys, counts = keys[order], counts[order]
        begin = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        return per_segment(table.column("segment")[0].as_py(), keys[begin], np.add.reduceat(counts, begin))

    return runs.groupBy("segment").applyInArrow(reduce, layout)


def _segments(tokens: int, width: int) -> int:
    return 1 << max(4, math.ceil(math.log2(max(1, tokens / TOKENS_PER_SEGMENT))), math.ceil(math.log2(width)))


def word_table(training: DataFrame, segments: int, text_col: str = "text") -> DataFrame:
    """(word, n): every training token's hash and exact count."""

    def tokens(data, off):
        return token_stream(data, off)[0]

    def rows(_, keys, counts):
        return pa.table([pa.array(keys.view(np.int64)), pa.array(counts)], ["word", "n"])

    return _summed(training.select(text_col).mapInArrow(lambda b: _runs(b, tokens, segments), RUNS), training.sparkSession, rows, "word bigint, n bigint")


def head_of(words: DataFrame, texts: int, most: int = HEAD_WORDS) -> tuple[Words, int]:
    """(the most frequent words, the count from which on they are complete)."""
    sizes = {r["k"]: (r["words"], r["total"]) for r in words.groupBy(F.floor(F.log2("n")).alias("k")).agg(F.count("*").alias("words"), F.sum("n").alias("total")).collect()}
    least, held = 1, 0
    for k in sorted(sizes, reverse=True):
        if held + sizes[k][0] > most:
            least = 1 << k + 1
            break
        held += sizes[k][0]
    got = words.where(F.col("n") >= least).toArrow()
    hashes, counts = (got.column(c).to_numpy() for c in ("word", "n"))
    slots = tk.Slots(len(hashes))  # made once, since each worker would need as much again to make it
    slots.put(hashes.view(_U), np.arange(len(hashes), dtype=np.int32))
    return Words(slots, counts.astype(np.int64), sum(t for _, t in sizes.values()), sum(n for n, _ in sizes.values()), texts), least


def levels(counts: np.ndarray) -> np.ndarray:
    """1 + floor(log_BASE c)."""
    return 1 + np.floor(np.log(counts) / math.log(BASE) + 1e-9).astype(np.int64)


def level_values(most: int = 64) -> np.ndarray:
    """The mean of the counts that share a level; 0 for level 0."""
    out = [0.0]
    for q in range(1, most):
        low, high = math.ceil(BASE ** (q - 1) - 1e-9), math.ceil(BASE**q - 1e-9) - 1
        out.append((low + max(low, high)) / 2)
    return np.array(out)


def _places(keys: np.ndarray, level: int, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(word within the key's segment, three bits of it) for keys at a level; sizes: words of their segments."""
    h = tk.mix(keys + _U((level * 0xD1B54A32D192ED03) & (1 << 64) - 1))
    one, six = _U(1), _U(63)
    return ((h >> _U(32)) * sizes >> _U(32)).astype(np.int64), one << (h & six) | one << (h >> _U(6) & six) | one << (h >> _U(12) & six)


@dataclass
class Filter:
    """Consecutive segments of the filter from number ``low`` on: their words, and where each begins."""

    words: np.ndarray
    begin: np.ndarray
    segments: int
    top: int
    low: int = 0

    @staticmethod
    def filled(keys: np.ndarray, levels: np.ndarray) -> np.ndarray:
        """The words of one segment."""
        size = max(1, -(-int(levels.sum()) * BITS_PER_ENTRY // 64))
        words = np.zeros(size, _U)
        for q in range(1, int(levels.max(initial=0)) + 1):
            some = keys[levels >= q]
            at, mask = _places(some, q, np.full(len(some), size, _U))
            np.bitwise_or.at(words, at, mask)
        return words

    def levels(self, keys: np.ndarray) -> np.ndarray:
        """By probing level after level."""
        out = np.zeros(len(keys), np.uint8)
        segment = segment_of(keys, self.segments) - self.low
        begin, sizes = self.begin[segment], np.diff(self.begin).astype(_U)[segment]
        live = np.flatnonzero(sizes)
        for q in range(1, self.top + 1):
            at, mask = _places(keys[live], q, sizes[live])
            live = live[self.words[begin[live] + at] & mask == mask]
            if not len(live):
                break
            out[live] = q
        return out


@dataclass
class Model:
    """All but the filter."""

    words: Words
    segments: int
    top: int
    discounts: np.ndarray  # for counts 1, 2 and from 3 on
    spare: np.ndarray  # discounted mass by class of history

    def score(self, data: np.ndarray, off: np.ndarray, levels: Callable[[np.ndarray], np.ndarray]) -> tuple:
        """(tokens, first of each text, whether each is a known word, its log10 probability alone, and after the token before it)."""
        tokens, first = token_stream(data, off)
        counts, there = self.words.count(tokens)
        keys, rare, klass = self.keys(tokens, first, counts, there)
        values = level_values(self.top + 2)[levels(keys)]
        pair, alone = values[: len(tokens)], counts.astype(np.float64)
        alone[rare] = values[len(tokens) :]
        floor = self.words.total + 0.5 * (self.words.distinct + 1)
        times = np.maximum(self.words.before(alone, first), 1.0)
        pair = np.minimum(pair, times)
        discount = self.discounts[np.clip(pair.astype(np.int64), 0, 3)]
        after = np.log10(np.minimum(1.0, np.maximum(pair - discount, 0.0) / times + self.spare[klass] * (alone + 0.5) / floor))
        return tokens, first, there, np.log10((counts + 0.5) / floor), after

    def keys(self, tokens: np.ndarray, first: np.ndarray, counts: np.ndarray, there: np.ndarray) -> tuple:
        """(keys of all pairs, then of the words not in the head; those words; classes of histories).

        A history's class is 1 + the binary logarithm of its count, 0 if it isn't in the head.
        """
        times = self.words.before(counts, first)
        klass = np.where(times > 0, np.frexp(times.astype(np.float64))[1], 0).astype(np.int64)
        rare = np.flatnonzero(~there)
        alone = pair_keys(np.full(len(rare), ALONE), tokens[rare], np.full(len(rare), ALONE_CLASS))
        return np.concatenate([pair_keys(histories(tokens, first), tokens, klass), alone]), rare, klass

    def keys_of(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        tokens, first = token_stream(data, off)
        return self.keys(tokens, first, *self.words.count(tokens))[0]


SEGMENT = "segment int, top int, n bigint, words binary, stats array<bigint>"


def learn(training: DataFrame, text_col: str = "text", head_words: int = HEAD_WORDS) -> tuple[Model, DataFrame, DataFrame, int]:
    """(the model, the filter's segments, the table of all words, the count from which on the model holds them)."""
    spark = training.sparkSession
    texts = training.count()
    width = shuffle_width(spark)
    words = checkpointed(word_table(training, _segments(0, width), text_col))
    head, least = head_of(words, texts, head_words)
    segments = _segments(head.total, width)
    bare = spark.sparkContext.broadcast(Model(head, segments, 0, np.zeros(4), np.zeros(64)))

    def fill(segment, keys, counts):
        q = levels(counts)
        klass = (keys >> _U(KEY_BITS)).astype(np.int64)
        few = np.minimum(counts, 5)
        stats = np.zeros((64, 7), np.int64)
        for c in range(1, 6):
            stats[:, c] = np.bincount(klass[few == c], minlength=64)
        stats[:, 6] = np.bincount(klass, weights=counts, minlength=64)
        stats[ALONE_CLASS] = 0
        own = Filter.filled(keys, q)
        return pa.table([pa.array([segment], pa.int32()), pa.array([int(q.max(initial=0))], pa.int32()), pa.array([len(own)]), tk.packed([own]), pa.array([stats.reshape(-1).tolist()], pa.list_(pa.int64()))], ["segment", "top", "n", "words", "stats"])

    runs = training.select(text_col).mapInArrow(lambda b: _runs(b, lambda data, off: bare.value.keys_of(data, off), segments), RUNS)
    rows = checkpointed(_summed(runs, spark, fill, SEGMENT))
    sums = rows.select("top", F.posexplode("stats").alias("k", "x")).groupBy("k").agg(F.sum("x").alias("x"), F.max("top").alias("top")).collect()  # 448 numbers
    stats = np.zeros(64 * 7, np.int64)
    stats[[r["k"] for r in sums]] = [r["x"] for r in sums]
    stats = stats.reshape(64, 7)
    n = stats[:, 1:5].sum(axis=0).astype(float)
    y = n[0] / (n[0] + 2 * n[1]) if n[0] and n[1] else 0.75
    discounts = np.array([0.0, *(min(max(c - (c + 1) * y * n[c] / n[c - 1], 0.3 * c), 0.999 * c) if n[c - 1] else 0.75 * c for c in (1, 2, 3))])
    lost = stats[:, 1] * discounts[1] + stats[:, 2] * discounts[2] + stats[:, 3:6].sum(axis=1) * discounts[3]
    spare = np.where(stats[:, 6] > 0, lost / np.maximum(stats[:, 6], 1), 1.0)
    return Model(head, segments, max((r["top"] for r in sums), default=0), discounts, np.clip(spare, 1e-3, 1.0)), rows, words, least


def gathered(rows: DataFrame, model: Model) -> Filter:
    """The whole filter, its segments put in place one by one."""
    sizes = {r["segment"]: r["n"] for r in rows.select("segment", "n").collect()}
    begin = np.concatenate([[0], np.cumsum([sizes.get(k, 0) for k in range(model.segments)])]).astype(np.int64)
    words = np.zeros(begin[-1] + 1, _U)
    for r in rows.select("segment", "words").toLocalIterator():
        words[begin[r["segment"]] : begin[r["segment"] + 1]] = np.frombuffer(r["words"], _U)
    return Filter(words, begin, model.segments, model.top)


_FIELDS = ("n_tokens", "n_known", "base_score", "score", "rest")


def _columns(model: Model, data: np.ndarray, off: np.ndarray, levels) -> list[pa.Array]:
    """``_FIELDS`` of a chunk's texts; rest are the words whose counts are not in the head."""
    tokens, first, there, *logs = model.score(data, off, levels)
    sums = [np.add.reduceat(x, first[:-1]) for x in logs]  # every text has a token
    some = np.flatnonzero(~there) if model.words.distinct > len(model.words.counts) else np.zeros(0, np.int64)
    rest = pa.ListArray.from_arrays(pa.array(np.searchsorted(some, first), pa.int32()), pa.array(tokens[some].view(np.int64)))
    return [pa.array(np.diff(first)), pa.array(tk.per_text(there, first)), *map(pa.array, sums), rest]


def _scored_here(numbered: DataFrame, model: Model, whole: Filter, layout: str) -> DataFrame:
    shared = numbered.sparkSession.sparkContext.broadcast((model, whole))

    def run(batches):
        m, f = shared.value
        for batch in batches:
            for lo, hi, data, off in tk.chunks(batch.column(3)):
                yield pa.RecordBatch.from_arrays([*(batch.column(k)[lo:hi] for k in range(3)), *_columns(m, data, off, f.levels)], [*batch.schema.names[:3], *_FIELDS])

    return numbered.mapInArrow(run, layout)


def _scored_there(numbered: DataFrame, model: Model, rows: DataFrame, bits: int, layout: str, run_keys: int) -> DataFrame:
    """As ``_scored_here``, with the keys of runs of texts sent to parts of the filter."""
    shared = numbered.sparkSession.sparkContext.broadcast(model)
    parts = min(model.segments, 1 << max(shuffle_width(numbered.sparkSession), bits // PART_BITS).bit_length())
    per_part = model.segments // parts

    def send(batches):
        m, task, number, held, keys, size = shared.value, TaskContext.get().partitionId(), 0, [], [], 0

        def flush():
            file = io.BytesIO()
            with pa.ipc.new_stream(file, held[0].schema) as stream:
                for x in held:
                    stream.write_batch(x)
            every = _by_part(np.unique(np.concatenate(keys)), m.segments, per_part)
            data = [zstandard.compress(file.getvalue(), 1), *(k.tobytes() for _, k in every)]
            return pa.RecordBatch.from_arrays([pa.array([task << 32 | number] * len(data), pa.int64()), pa.array([-1, *(p for p, _ in every)], pa.int32()), pa.array(data, pa.binary())], ["run", "part", "data"])

        for batch in batches:
            for lo, hi, data, off in tk.chunks(batch.column(3)):
                held.append(batch.slice(lo, hi - lo))
                keys.append(np.unique(m.keys_of(data, off)))
                size += len(keys[-1])
                if size >= run_keys:
                    yield flush()
                    number, held, keys, size = number + 1, [], [], 0
        if held:
            yield flush()

    sent = checkpointed(numbered.mapInArrow(send, "run bigint, part int, data binary"))

    def probe(keys: pa.Table, own: pa.Table) -> pa.Table:
        if not keys.num_rows:
            return keys
        part = keys.column("part")[0].as_py()
        words = {k.as_py(): np.frombuffer(w.as_py(), _U) for k, w in zip(own.column("segment"), own.column("words"), strict=True)}
        each = [words.get(k, np.zeros(0, _U)) for k in range(part * per_part, (part + 1) * per_part)]
        held = Filter(np.concatenate([*each, np.zeros(1, _U)]), np.concatenate([[0], np.cumsum([len(w) for w in each])]).astype(np.int64), shared.value.segments, shared.value.top, part * per_part)
        return pa.table([keys.column("run"), keys.column("part"), pa.array([held.levels(np.frombuffer(k.as_py(), _U)).tobytes() for k in keys.column("data")], pa.binary())], ["run", "part", "data"])

    by_part = rows.select((F.col("segment") / per_part).cast("int").alias("part"), "segment", "words")
    answered = sent.where("part >= 0").groupBy("part").cogroup(by_part.groupBy("part")).applyInArrow(probe, "run bigint, part int, data binary")

    def finish(table: pa.Table) -> pa.Table:
        m = shared.value
        found = {p.as_py(): d.as_py() for p, d in zip(table.column("part"), table.column("data"), strict=True)}
        batches = list(pa.ipc.open_stream(zstandard.decompress(found[-1])))
        pieces = [(data, off) for batch in batches for _, _, data, off in tk.chunks(batch.column(3))]
        keys = [np.unique(m.keys_of(*x)) for x in pieces]
        every = _by_part(np.unique(np.concatenate(keys)), m.segments, per_part)
        keys, values = np.concatenate([k for _, k in every]), np.concatenate([np.frombuffer(found[p], np.uint8) for p, _ in every])
        order = np.argsort(keys)
        keys, values = keys[order], values[order]
        columns = [_columns(m, *x, lambda k: values[np.searchsorted(keys, k)]) for x in pieces]
        front = pa.Table.from_batches(batches)
        return pa.table([*(front.column(k) for k in range(3)), *(pa.chunked_array(x) for x in zip(*columns, strict=True))], [*front.schema.names[:3], *_FIELDS])

    return sent.where("part = -1").unionByName(answered).groupBy("run").applyInArrow(finish, layout)


def _by_part(keys: np.ndarray, segments: int, per_part: int) -> list[tuple[int, np.ndarray]]:
    part = segment_of(keys, segments) // per_part
    order = np.argsort(part, kind="stable")
    some, begin = np.unique(part[order], return_index=True)
    return list(zip(some.tolist(), np.split(keys[order], begin[1:]), strict=True))


def score(docs: DataFrame, is_held_out: Column | None = None, id_col: str = "doc_id", text_col: str = "text", head_words: int = HEAD_WORDS, broadcast_bits: int = BROADCAST_BITS, run_keys: int = RUN) -> DataFrame:
    """(id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every text; held-out rows are not learned from."""
    out_of = held_out(F.col(id_col), 1) if is_held_out is None else is_held_out
    model, rows, words, least = learn(docs.where(~out_of), text_col, head_words)
    kind = docs.schema[id_col].dataType.simpleString()
    layout = f"row bigint, `{id_col}` {kind}, held_out boolean, n_tokens bigint, n_known bigint, base_score double, score double, rest array<bigint>"
    numbered = docs.select(F.monotonically_increasing_id().alias("row"), F.col(id_col), out_of.alias("held_out"), F.col(text_col))
    bits = 64 * (rows.agg(F.sum("n")).first()[0] or 0)
    scored = _scored_here(numbered, model, gathered(rows, model), layout) if bits <= broadcast_bits else _scored_there(numbered, model, rows, bits, layout, run_keys)
    plain = [F.col(id_col), "held_out", "n_tokens", "n_known", F.lit(model.words.total).cast("bigint").alias("train_tokens"), "base_score", "score"]
    if model.words.distinct == len(model.words.counts):
        return scored.select(*plain)
    scored = checkpointed(scored)
    tail = words.where(F.col("n") < least)
    found = scored.select("row", F.explode("rest").alias("word")).join(tail, "word")
    gain = F.log10((F.col("n") + 0.5) / 0.5)
    sums = found.groupBy("row").agg(F.count("*").alias("more"), F.sum(gain).alias("gain"))
    joined = scored.drop("rest").join(sums, "row", "left")
    return joined.withColumn("n_known", F.col("n_known") + F.coalesce("more", F.lit(0))).withColumn("base_score", F.col("base_score") + F.coalesce("gain", F.lit(0.0))).select(*plain)
