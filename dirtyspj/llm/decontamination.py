"""Benchmark decontamination: a prefix-filtered join of item windows with the words of documents.

Every run of ``size`` consecutive words of an item is a window; an item with fewer words is one
window. Words are ordered by how rare they are in all documents. As a window occurs only where
all its words do, its rarest word alone is a sufficient prefix: only document words which are the
rarest word of some window are candidates. The place of that word within the window then fixes
where the window would lie, which must be inside the text (length and position bounds); what
remains is compared as a whole, by 64-bit hashes of the window's words in order.

The windows are sent to all executors in blocks of a bounded size. A benchmark beyond one block is
matched block by block over the same documents, and the marks of the blocks are united by document.

Null or wordless texts have no hits and null or wordless items no windows; items with a null id are
ignored, repeated item ids count once. Output has one row for each row of documents.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.llm.shared import all_of, checkpointed, fresh

_U = np.uint64
WINDOW = 10
#: Windows in one broadcast block, of some 40 bytes each.
BLOCK_WINDOWS = 1 << 20


def _words(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    starts, ends, first = tk.runs(data, off, tk.ALNUM)
    return tk.span_hashes(tk.prefix_sums(data), starts, ends), first


def _join(words: np.ndarray, starts: np.ndarray, size: int) -> np.ndarray:
    """Hashes of the windows of this size at these words, as ``window_hashes`` gives them."""
    total, power = words[starts].copy(), 1
    for j in range(1, size):
        power = power * tk._WINDOW & (1 << 64) - 1
        total += words[starts + j] * _U(power)
    return tk.mix(total + _U(size))


@dataclass
class Windows:
    """The windows of a block of items, by (size, hash); ``items`` lists the items of each window."""

    hashes: np.ndarray
    sizes: np.ndarray
    words: list[np.ndarray]
    items: list[list]

    @classmethod
    def of(cls, rows: list[tuple], size: int) -> Windows:
        found: dict[tuple[int, int], tuple[np.ndarray, set]] = {}
        for item, text in rows:
            data = np.frombuffer((text or "").encode(), np.uint8)
            words, _ = _words(data, np.array([0, len(data)]))
            k = min(size, len(words))
            if k == 0:
                continue
            for s, h in enumerate(_join(words, np.arange(len(words) - k + 1), k).tolist()):
                found.setdefault((k, h), (words[s : s + k], set()))[1].add(item)
        return cls(np.array([h for _, h in found], _U), np.array([k for k, _ in found], np.int64), [w for w, _ in found.values()], [sorted(i) for _, i in found.values()])

    def vocabulary(self) -> np.ndarray:
        return np.unique(np.concatenate([np.zeros(0, _U), *self.words]))


@dataclass
class Index:
    """Windows by their rarest word."""

    rare: np.ndarray  # sorted distinct rarest words
    begin: np.ndarray  # for each, its windows in what follows
    offset: np.ndarray
    size: np.ndarray
    hash: np.ndarray
    items: list[list]

    @classmethod
    def of(cls, windows: Windows, frequency: dict[int, int]) -> Index:
        offset = np.array([min(range(len(w)), key=lambda j: (frequency.get(int(w[j]), 0), int(w[j]), j)) for w in windows.words], np.int64)
        rarest = np.array([w[j] for w, j in zip(windows.words, offset, strict=True)], _U)
        order = np.argsort(rarest, kind="stable")
        rare, begin = np.unique(rarest[order], return_index=True)
        return cls(rare, np.append(begin, len(order)), offset[order], windows.sizes[order], windows.hashes[order], [windows.items[k] for k in order])

    def match(self, words: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(start word, window) of all occurrences."""
        place, there = tk.find(self.rare, words)
        at = np.flatnonzero(there)
        starts, found = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        text = np.searchsorted(first, at, "right") - 1
        lo, hi = first[text], first[text + 1]
        depth, base = np.diff(self.begin)[place[at]], self.begin[place[at]]
        for d in range(int(depth.max(initial=0))):
            live = depth > d
            w = base[live] + d
            s = at[live] - self.offset[w]
            fits = (s >= lo[live]) & (s + self.size[w] <= hi[live])
            w, s = w[fits], s[fits]
            for k in np.unique(self.size[w]):
                mine = self.size[w] == k
                same = _join(words, s[mine], int(k)) == self.hash[w[mine]]
                starts.append(s[mine][same])
                found.append(w[mine][same])
        return np.concatenate(starts), np.concatenate(found)


def _frequencies(docs: DataFrame, text_col: str, vocabulary: np.ndarray) -> dict[int, int]:
    """How often each word of the items occurs in all documents."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def count(batches):
        total = np.zeros(len(shared.value), np.int64)
        for batch in batches:
            for _, _, data, off in tk.chunks(batch.column(0)):
                at, there = tk.find(shared.value, _words(data, off)[0])
                total += np.bincount(at[there], minlength=len(total))
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(shared.value[some].view(np.int64)), pa.array(total[some])], ["word", "n"])

    rows = docs.select(text_col).mapInArrow(count, "word bigint, n bigint").groupBy("word").agg(F.sum("n").alias("n")).collect()
    return {r["word"] & (1 << 64) - 1: r["n"] for r in rows}


MARKS = "struct<n_words:bigint,hits:binary,items:array<string>>"


def _marker(spark, index: Index):
    shared = spark.sparkContext.broadcast(index)

    @F.arrow_udf(MARKS)
    def marks(texts: pa.Array) -> pa.Array:
        n_words, hits, items = [], [], []
        for _, _, data, off in tk.chunks(texts):
            words, first = _words(data, off)
            starts, found = shared.value.match(words, first)
            edge = np.zeros(len(words) + 1, np.int32)
            np.add.at(edge, starts, 1)
            np.add.at(edge, starts + shared.value.size[found], -1)
            hit = np.cumsum(edge[:-1]) > 0
            text = np.searchsorted(first, starts, "right") - 1
            mine: dict[int, set] = {}
            for t, w in set(zip(text.tolist(), found.tolist(), strict=True)):
                mine.setdefault(t, set()).update(map(str, shared.value.items[w]))
            n_words.append(np.diff(first))
            hits += [np.packbits(hit[first[t] : first[t + 1]]).tobytes() if t in mine else b"" for t in range(len(off) - 1)]
            items += [sorted(mine.get(t, ())) for t in range(len(off) - 1)]
        return pa.StructArray.from_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *n_words])), pa.array(hits, pa.binary()), pa.array(items, pa.list_(pa.string()))], ["n_words", "hits", "items"])

    return marks


DIGEST = "struct<n_hit:bigint,n_items:bigint,items_sha256:string>"


def _digest(hits: pa.Array, items: pa.Array) -> pa.Array:
    """From lists of the blocks' marks."""
    n_hit, n_items, sha = [], [], []
    for bits, names in zip(hits.to_pylist(), items.to_pylist(), strict=True):
        some = [np.frombuffer(b, np.uint8) for b in bits if b]
        n_hit.append(int(np.unpackbits(np.bitwise_or.reduce(some)).sum()) if some else 0)
        names = sorted({x for part in names for x in part})
        n_items.append(len(names))
        sha.append(hashlib.sha256(",".join(names).encode()).hexdigest())
    return pa.StructArray.from_arrays([pa.array(n_hit, pa.int64()), pa.array(n_items, pa.int64()), pa.array(sha, pa.string())], ["n_hit", "n_items", "items_sha256"])


def blocks(benchmark: DataFrame, id_col: str, text_col: str, size: int, block: int):
    """The items' windows, a bounded number at a time."""
    rows: list[tuple] = []
    held = 0
    for r in benchmark.select(F.col(id_col).alias("i"), F.col(text_col).alias("t")).where("i is not null and t is not null").toLocalIterator(prefetchPartitions=False):
        rows.append((r["i"], r["t"]))
        held += 1 + len(r["t"]) // 2
        if held >= block:
            yield Windows.of(rows, size)
            rows, held = [], 0
    if rows:
        yield Windows.of(rows, size)


def mark(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, block: int = BLOCK_WINDOWS, text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> tuple[DataFrame, list[str]]:
    """docs with a struct of marks for each block of items, and those columns' names."""
    out, names = docs, []
    for k, windows in enumerate(blocks(benchmark, item_col, item_text, size, block)):
        index = Index.of(windows, _frequencies(docs, text_col, windows.vocabulary()))
        if names:  # one block in memory at a time
            out = checkpointed(out)
        names.append(fresh(out, f"marks_{k}"))
        out = out.withColumn(names[-1], _marker(docs.sparkSession, index)(F.col(text_col)))
    if not names:
        empty = Index.of(Windows.of([], size), {})
        names.append(fresh(out, "marks_0"))
        out = out.withColumn(names[-1], _marker(docs.sparkSession, empty)(F.col(text_col)))
    return out, names


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """(id, n_words, n_hit, n_items, items_sha256, contaminated) for each document."""
    marked, names = mark(docs.select(id_col, text_col), benchmark, text_col=text_col, **options)
    digest = F.arrow_udf(_digest, DIGEST)(F.array(*(f"{m}.hits" for m in names)), F.array(*(f"{m}.items" for m in names)))
    return marked.withColumn("d", digest).select(id_col, F.col(f"{names[0]}.n_words").alias("n_words"), "d.n_hit", "d.n_items", "d.items_sha256", (F.col("d.n_hit") > 0).alias("contaminated"))


def clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """The documents in which no item window occurs, with all their columns."""
    marked, names = mark(docs, benchmark, text_col=text_col, **options)
    for m in names:
        marked = marked.where(F.size(f"{m}.items") == 0)
    return marked.select(*all_of(docs))
