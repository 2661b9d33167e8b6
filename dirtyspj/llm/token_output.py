"""Token ids in files of canonical, length-limited Huffman codes.

Texts are dealt out by ranges of their id and sorted, tokenized once, and written as blocks of plain
ids, compressed, with the counts of the ids beside them. The counts give code lengths (package-merge,
at most ``MAX_BITS``); codes follow from the lengths alone. Then each block is packed by itself: its
texts' ids and token counts, a bit offset for every ``STRIDE``-th token, and the bits. The offsets let
a block be decoded from many places at once through one lookup table.

Layout of a block, little-endian: magic ``HTK2``; uint32 texts, uint64 tokens, uint64 tokens of all
texts before it, uint32 stride, uint64 payload bytes; int64 id of each text; uint8 whether it has an
id; uint64 tokens of each text; uint16 bits from each offset to the next; payload, most significant
bit first. The codes are rows (id, bits, n) beside the blocks.

A null text is empty. Null ids come first; rows that repeat an id stand side by side. An empty
table gives no blocks. Texts longer than a block have a block of their own.
"""

from __future__ import annotations

import os
import struct
import zlib
from itertools import accumulate, chain

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dirtyspj.llm import textkernel as tk
from dirtyspj.operators.lineage import remove, scratch_path, shuffles_dropped

_U = np.uint64
END_ID, MAX_BITS, STRIDE, BLOCK_TOKENS = 1, 20, 64, 1 << 17
#: Distinct words whose ids a Python worker remembers, over all its tasks; of more, the half used last stays.
MEMORY_WORDS = 1 << 20
HEADER = struct.Struct("<4sIQQIQ")


_LETTER = tk._class([*range(0x41, 0x5B), *range(0x61, 0x7B)])
_MARK = tk._class(set(range(0x21, 0x7F)) - {*range(0x41, 0x5B), *range(0x61, 0x7B), ord("'")})
#: Second bytes of the two-byte letters that begin with 0xC3; the others there are the signs of multiplication and division.
_SECOND = tk._class(set(range(0x80, 0xC0)) - {0x97, 0xB7})


def piece_cuts(data: np.ndarray, marks: np.ndarray = _MARK) -> np.ndarray:
    """Places between a letter and an ASCII mark or digit. Apostrophes and other characters stay with their neighbours."""
    letter, mark = _LETTER[data], marks[data]
    accented = (data[:-1] == 0xC3) & _SECOND[data[1:]]
    ends, begins = letter.copy(), letter.copy()
    ends[1:] |= accented
    begins[:-1] |= accented
    return np.flatnonzero(ends[:-1] & mark[1:] | mark[:-1] & begins[1:]) + 1


def only_letters(data: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Which of the words laid end to end hold nothing but ASCII letters and two-byte letters that begin with 0xC3."""
    letter = _LETTER[data]
    accented = (data[:-1] == 0xC3) & _SECOND[data[1:]]
    letter[:-1] |= accented
    letter[1:] |= accented
    others = np.concatenate([[0], np.cumsum(~letter, dtype=np.int64)])
    return others[off[1:]] == others[off[:-1]]


def _flat(ids: list[list[int]]) -> tuple[np.ndarray, np.ndarray]:
    sizes = np.fromiter(map(len, ids), np.int64, len(ids))
    return np.fromiter(chain.from_iterable(ids), np.uint32, int(sizes.sum())), sizes


def _grown(array: np.ndarray, n: int) -> np.ndarray:
    """The array with room for n entries at least."""
    return array if n <= len(array) else np.concatenate([array, np.zeros(max(n, 2 * len(array)) - len(array), array.dtype)])


class WordEncoder:
    """Ids of whole texts. Where white space only separates, each distinct word is tokenized once, cut
    at punctuation and with A-Z as a-z where probes show that the tokenizer treats them so."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        probe = ["one", "two,", "'s", "3"]
        joined = self._ids([" ".join(probe), "\t\n".join(probe)])
        apart = [i for ids in self._ids(probe) for i in ids]
        added = "".join(t.content for t in self.tokenizer.get_added_tokens_decoder().values())
        self.special = tk._class({c for c in added.encode() if c < 0x80 and not chr(c).isalnum()})
        plain = all(self.special[list(t.content.encode())].any() for t in self.tokenizer.get_added_tokens_decoder().values())
        self.by_word = joined == [apart, apart] and not self.special[[0x20, *range(0x09, 0x0E)]].any()
        marks = [chr(c) for c in range(0x21, 0x7F) if _MARK[c] and not self.special[c]]
        sides = [self._ids([x])[0] for x in ("ab", "é")]
        self.by_piece = plain and self.by_word and all(self._ids([f"ab{m}é", f"é{m}ab"]) == [sides[0] + alone + sides[1], sides[1] + alone + sides[0]] for m, alone in zip(marks, self._ids(marks), strict=True))
        self.folds = plain and self._ids(["ABCxyzÉ"]) == self._ids(["abcxyzÉ"])
        self.mark = _MARK & ~self.special
        suffix = getattr(self.tokenizer.model, "end_of_word_suffix", None)
        vocabulary = self.tokenizer.get_vocab() if self.by_piece and suffix else {}
        self.ends = np.zeros(max(vocabulary.values(), default=0) + 1, bool)  # ids that end a word
        self.ends[[i for token, i in vocabulary.items() if token.endswith(suffix)]] = True
        self.forget()

    def _ids(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def forget(self) -> None:
        self.slots, self.words, self.clock = tk.Slots(), 0, 0
        self.pool, self.begin, self.used, self.hashes = np.zeros(1 << 12, np.uint32), np.zeros(1 << 12, np.int64), np.zeros(1 << 12, np.int32), np.zeros(1 << 12, _U)

    def _trim(self) -> None:
        """Keeps the half of the words that were used last."""
        live = np.sort(np.argsort(-self.used[: self.words], kind="stable")[: MEMORY_WORDS // 2])
        sizes = self.begin[live + 1] - self.begin[live]
        begin = np.concatenate([[0], np.cumsum(sizes)])
        self.pool = self.pool[np.arange(begin[-1]) + np.repeat(self.begin[live] - begin[:-1], sizes)]
        self.begin, self.used, self.hashes, self.words = begin, self.used[live], self.hashes[live], len(live)
        self.slots = tk.Slots(self.words)
        self.slots.put(self.hashes, np.arange(self.words, dtype=np.int32))

    def _learn(self, hashes: np.ndarray, flat: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Takes in new words; their numbers."""
        numbers = np.arange(self.words, self.words + len(hashes), dtype=np.int32)
        end = int(self.begin[self.words])
        self.words += len(hashes)
        self.pool, self.begin, self.used, self.hashes = _grown(self.pool, end + len(flat)), _grown(self.begin, self.words + 1), _grown(self.used, self.words), _grown(self.hashes, self.words)
        self.pool[end : end + len(flat)] = flat
        self.begin[numbers + 1] = end + np.cumsum(sizes)
        self.hashes[numbers] = hashes
        self.slots.put(hashes, numbers)
        return numbers

    def encode(self, data: np.ndarray, off: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """(all ids with the end id after each text, tokens of each text)."""
        n = len(off) - 1
        if self.by_word:
            flat, counts = self._by_word(data, off)
        else:
            ids = self._ids([data[off[t] : off[t + 1]].tobytes().decode() for t in range(n)])
            counts = np.array([len(x) for x in ids], np.int64)
            flat = np.fromiter((i for x in ids for i in x), np.uint32, int(counts.sum()))
        out = np.full(len(flat) + n, end_id, np.uint32)
        out[np.arange(len(flat)) + np.repeat(np.arange(n), counts)] = flat
        return out, counts + 1

    def _hashes(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Of the words; words with characters of the tokenizer's own marks are told apart by case."""
        hashes = tk.span_hashes(tk.prefix_sums(data, fold=self.folds), starts, ends)
        special = np.flatnonzero(self.special[data]) if self.folds else ()
        if len(special):
            some = np.unique(np.searchsorted(starts, special, "right") - 1)
            some = some[some >= 0]
            marked, off = tk.gather(data, starts[some], ends[some])
            hashes[some] = ~tk.span_hashes(tk.prefix_sums(marked, fold=False), off[:-1], off[1:])
        return hashes

    def _new_words(self, texts: list[str], letters: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words, ids of each). The first ``letters`` words are letters only, one piece each: many are encoded
        as one text and cut where an id ends a word."""
        parts, sizes = [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)]
        if letters and self.ends.any():
            flat, _ = _flat(self._ids([" ".join(texts[k : min(letters, k + 256)]) for k in range(0, letters, 256)]))
            last = np.flatnonzero(self.ends[flat])
            if len(last) == letters and last[-1] == len(flat) - 1:
                parts.append(flat)
                sizes.append(np.diff(last, prepend=-1))
                texts = texts[letters:]
        flat, each = _flat(self._ids(texts))
        return np.concatenate([*parts, flat]), np.concatenate([*sizes, each])

    def _by_word(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        starts, ends, first = tk.runs(data, off, tk.NONSPACE, piece_cuts(data, self.mark) if self.by_piece else None)
        hashes = self._hashes(data, starts, ends)
        if self.words > MEMORY_WORDS:
            self._trim()
        entry = self.slots.find(hashes)
        missing = np.flatnonzero(entry < 0)
        if len(missing):
            fresh, where, which = np.unique(hashes[missing], return_index=True, return_inverse=True)
            words = missing[where]
            spelled, cut = tk.gather(data, starts[words], ends[words])
            whole = only_letters(spelled, cut)
            order = np.concatenate([np.flatnonzero(whole), np.flatnonzero(~whole)])
            raw = spelled.tobytes()
            texts = [raw[s:e].decode() for s, e in zip(cut[order].tolist(), cut[order + 1].tolist(), strict=True)]
            numbers = np.empty(len(fresh), np.int32)
            numbers[order] = self._learn(fresh[order], *self._new_words(texts, int(whole.sum())))
            entry[missing] = numbers[which]
        self.clock += 1
        self.used[entry] = self.clock
        begin = self.begin[entry]
        sizes = self.begin[entry + 1] - begin
        done = np.concatenate([[0], np.cumsum(sizes)])
        flat = self.pool[np.arange(done[-1]) + np.repeat(begin - done[:-1], sizes)]
        return flat, done[first[1:]] - done[first[:-1]]


_ENCODERS: dict[str, WordEncoder] = {}


def encoder_for(path: str) -> WordEncoder:
    """One encoder for each Python worker. A nested function would carry a copy of the table along."""
    return _ENCODERS.get(path) or _ENCODERS.setdefault(path, WordEncoder(path))


def code_lengths(counts: dict[int, int], most: int = MAX_BITS) -> dict[int, int]:
    """Lengths of the best prefix code whose codes have at most ``most`` bits, by package-merge."""
    symbols = sorted((n, s) for s, n in counts.items() if n > 0)
    if not symbols:
        return {}
    if len(symbols) == 1:
        return {symbols[0][1]: 1}
    most = max(most, (len(symbols) - 1).bit_length())
    weights = np.array([n for n, _ in symbols], np.int64)
    packs, picks = np.zeros(0, np.int64), []
    for _ in range(most):  # each row: the coins of one denomination, cheapest first, and which of them are packages
        row = np.concatenate([weights, packs])
        order = np.argsort(row, kind="stable")
        picks.append(order >= len(weights))
        row = row[order]
        packs = row[: len(row) // 2 * 2].reshape(-1, 2).sum(axis=1)
    lengths, take = np.zeros(len(weights), np.int64), 2 * len(weights) - 2
    for is_pack in reversed(picks):
        packages = int(is_pack[:take].sum())
        lengths[: take - packages] += 1
        take = 2 * packages
    return {s: int(k) for (_, s), k in zip(symbols, lengths, strict=True)}


class Code:
    """Canonical codes: by length, then by id."""

    def __init__(self, lengths: dict[int, int]):
        ranked = sorted(lengths.items(), key=lambda x: (x[1], x[0]))
        self.bits = max((k for _, k in ranked), default=1)
        self.symbols = np.array([s for s, _ in ranked], np.uint32)
        self.sizes = np.array([k for _, k in ranked], np.int64)
        width = np.left_shift(1, self.bits - self.sizes) if len(ranked) else self.sizes
        self.firsts = np.concatenate([[0], np.cumsum(width)])[:-1].astype(np.int64)  # left-aligned
        top = int(self.symbols.max(initial=0)) + 1
        self.code, self.size = np.zeros(top, _U), np.zeros(top, np.int64)
        self.code[self.symbols] = self.firsts >> (self.bits - self.sizes)
        self.size[self.symbols] = self.sizes
        self._table = None

    def __getstate__(self):
        return self.__dict__ | {"_table": None}

    def table(self) -> tuple[np.ndarray, np.ndarray]:
        """(id, length) for every string of ``bits`` bits."""
        if self._table is None:
            width = np.left_shift(1, self.bits - self.sizes)
            pad = (1 << self.bits) - int(width.sum())
            self._table = np.concatenate([np.repeat(self.symbols, width), np.zeros(pad, np.uint32)]), np.concatenate([np.repeat(self.sizes, width), np.ones(pad, np.int64)])
        return self._table

    def pack(self, ids: np.ndarray, stride: int = STRIDE) -> tuple[bytes, np.ndarray]:
        """(bits, bit offset of every stride-th id)."""
        size = self.size[ids]
        at = np.cumsum(size) - size
        word, shift = at >> 5, (64 - (at & 31) - size).astype(_U)
        value = self.code[ids] << shift
        n = int(word[-1]) + 2 if len(ids) else 0
        words = np.bincount(word, weights=(value >> _U(32)).astype(np.float64), minlength=n) + np.bincount(word + 1, weights=(value & _U(0xFFFFFFFF)).astype(np.float64), minlength=n)
        total = int(size.sum())
        return words.astype(">u4").tobytes()[: -(-total // 8)], at[::stride]

    def unpack(self, payload: bytes, offsets: np.ndarray, n: int, stride: int = STRIDE) -> np.ndarray:
        """The ids, read from all offsets at once."""
        symbol, length = self.table()
        raw = np.frombuffer(payload + b"\0" * 8, np.uint8).astype(np.int64)
        windows = raw[:-4] << 32 | raw[1:-3] << 24 | raw[2:-2] << 16 | raw[3:-1] << 8 | raw[4:]
        out = np.zeros(len(offsets) * stride, np.uint32)
        grid, at = out.reshape(-1, stride), offsets.astype(np.int64)
        drop, mask = 40 - self.bits, (1 << self.bits) - 1
        last = len(windows) - 1
        for j in range(min(stride, n)):
            peek = windows[np.minimum(at >> 3, last)] >> (drop - (at & 7)) & mask
            grid[:, j] = symbol[peek]
            at = at + length[peek]
        return out[:n]


IDS = "part int, number int, before bigint, n bigint, docs binary, ids binary, counts binary"


def tokenized(docs: DataFrame, tokenizer_path: str, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text", block_tokens: int = BLOCK_TOKENS) -> DataFrame:
    """Blocks of whole texts in ascending order of id over (part, number), and a row of id counts for each part.

    before: tokens of the part's blocks before; docs: ids, whether there is one, and token counts; ids and
    counts as ``shrink`` packs them.
    """

    def run(batches):
        part = TaskContext.get().partitionId()
        encoder, seen = encoder_for(tokenizer_path), np.zeros(0, np.int64)
        number = before = held = 0
        known, names, sizes, lists = [], [], [], []

        def row(number, before, n, docs, ids, counts):
            columns = [pa.array([x], k) for x, k in ((part, pa.int32()), (number, pa.int32()), (before, pa.int64()), (n, pa.int64()), (docs, pa.binary()), (ids, pa.binary()), (counts, pa.binary()))]
            return pa.RecordBatch.from_arrays(columns, ["part", "number", "before", "n", "docs", "ids", "counts"])

        def flush():
            docs = b"".join(np.concatenate(x).tobytes() for x in (names, known, sizes))
            return row(number, before, held, docs, shrink(np.concatenate(lists)), None)

        for batch in batches:
            for lo, hi, data, off in tk.chunks(batch.column(1)):
                ids, counts = encoder.encode(data, off, end_id)
                n = np.bincount(ids)
                seen = _grown(seen, len(n))
                seen[: len(n)] += n
                named = batch.column(0)[lo:hi]
                there, named = named.is_valid().to_numpy(zero_copy_only=False), named.fill_null(0).to_numpy()
                cut, a = np.concatenate([[0], np.cumsum(counts)]), 0
                while a < hi - lo:
                    b = min(hi - lo, max(a + 1, int(np.searchsorted(cut, cut[a] + block_tokens - held))))
                    known.append(there[a:b].astype(np.uint8))
                    names.append(named[a:b].astype("<i8"))
                    sizes.append(counts[a:b].astype("<u8"))
                    lists.append(ids[cut[a] : cut[b]])
                    held += int(cut[b] - cut[a])
                    a = b
                    if held >= block_tokens:
                        yield flush()
                        number, before, held = number + 1, before + held, 0
                        known, names, sizes, lists = [], [], [], []
        if sizes:
            yield flush()
        some = np.flatnonzero(seen)
        if len(some):
            yield row(-1, before, 0, some.astype("<u4").tobytes(), None, zstandard.compress(seen[some].astype("<i8").tobytes(), 1))

    ranged = docs.select(F.col(id_col).cast("bigint").alias("id"), text_col).repartitionByRange("id").sortWithinPartitions("id")
    return ranged.mapInArrow(run, IDS)


def shrink(ids: np.ndarray) -> bytes:
    """A byte for the width, then compressed 16- or 32-bit integers, whichever hold all."""
    width = 2 if not len(ids) or int(ids.max()) < 1 << 16 else 4
    return bytes([width]) + zstandard.compress(ids.astype(f"<u{width}").tobytes(), 1)


def grow(packed: bytes) -> np.ndarray:
    return np.frombuffer(zstandard.decompress(packed[1:]), f"<u{packed[0]}")


def id_counts(blocks: DataFrame) -> dict[int, int]:
    """How often each id occurs; as many numbers as the vocabulary has ids."""

    def run(batches):
        total = np.zeros(0, np.int64)
        for batch in batches:
            for ids, counts in zip(batch.column(0), batch.column(1), strict=True):
                ids = np.frombuffer(ids.as_py(), "<u4")
                total = _grown(total, int(ids[-1]) + 1)
                total[ids] += np.frombuffer(zstandard.decompress(counts.as_py()), "<i8")
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(total[some])], ["id", "n"])

    rows = blocks.where("number = -1").select("docs", "counts").mapInArrow(run, "id bigint, n bigint").groupBy("id").agg(F.sum("n").alias("n")).collect()
    return {r["id"]: r["n"] for r in rows}


def pack_block(code: Code, docs: bytes, ids: np.ndarray, start: int, stride: int = STRIDE) -> bytes:
    payload, offsets = code.pack(ids, stride)
    head = HEADER.pack(b"HTK2", len(docs) // 17, len(ids), start, stride, len(payload))
    return b"".join([head, docs, np.diff(offsets, prepend=0).astype("<u2").tobytes(), payload])


def unpack_block(code: Code, block: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, int, np.ndarray]:
    """(ids of the texts, whether each has one, tokens of each, tokens before the block, all token ids)."""
    magic, n, tokens, start, stride, size = HEADER.unpack_from(block)
    if magic != b"HTK2":
        raise ValueError("not a block of token ids")
    at = HEADER.size
    ids = np.frombuffer(block, "<i8", n, at)
    known = np.frombuffer(block, np.uint8, n, at := at + 8 * n).astype(bool)
    counts = np.frombuffer(block, "<u8", n, at := at + n).astype(np.int64)
    marks = -(-tokens // stride)
    offsets = np.cumsum(np.frombuffer(block, "<u2", marks, at := at + 8 * n), dtype=np.int64)
    payload = block[at + 2 * marks : at + 2 * marks + size]
    return ids, known, counts, start, code.unpack(payload, offsets, tokens, stride)


def write(docs: DataFrame, path: str, tokenizer_path: str, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text", block_tokens: int = BLOCK_TOKENS) -> None:
    """Writes ``path``/blocks and ``path``/codes."""
    spark = docs.sparkSession
    plain = scratch_path(spark, "ids")
    with shuffles_dropped(spark):
        tokenized(docs, tokenizer_path, end_id, id_col, text_col, block_tokens).write.option("compression", "none").option("parquet.block.size", 1 << 24).parquet(plain)
    tokens = spark.read.schema(IDS).parquet(plain)
    counts = id_counts(tokens)
    lengths = code_lengths(counts)
    spark.createDataFrame([(s, k, counts[s]) for s, k in sorted(lengths.items())], "id bigint, bits int, n bigint").coalesce(1).write.parquet(f"{path}/codes")
    blocks = tokens.where("number >= 0")
    per_part = {r["part"]: r["n"] for r in blocks.groupBy("part").agg(F.sum("n").alias("n")).collect()}  # one number a partition
    parts = sorted(per_part)
    shared = spark.sparkContext.broadcast((Code(lengths), dict(zip(parts, accumulate((per_part[p] for p in parts), initial=0), strict=False))))

    def run(batches):
        code, starts = shared.value
        for batch in batches:
            for part, number, before, texts, ids in zip(*(batch.column(k) for k in range(5)), strict=True):
                block = pack_block(code, texts.as_py(), grow(ids.as_py()), starts[part.as_py()] + before.as_py())
                yield pa.RecordBatch.from_arrays([pa.array([part.as_py()], pa.int32()), pa.array([number.as_py()], pa.int32()), pa.array([block], pa.binary())], ["part", "number", "block"])

    packed = blocks.select("part", "number", "before", "docs", "ids").mapInArrow(run, "part int, number int, block binary")
    packed.write.option("compression", "none").option("parquet.block.size", 1 << 24).parquet(f"{path}/blocks")
    remove(spark, plain)


def read(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) and, if asked for, the ids, of each text in the files."""
    lengths = {r["id"]: r["bits"] for r in spark.read.parquet(f"{path}/codes").collect()}
    shared = spark.sparkContext.broadcast(Code(lengths))

    def run(batches):
        for batch in batches:
            for block in batch.column(0):
                ids, known, counts, start, flat = unpack_block(shared.value, block.as_py())
                ends = np.cumsum(counts)
                raw = memoryview(flat.astype("<u4")).cast("B")
                crcs = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip((ends - counts).tolist(), ends.tolist(), strict=True)]
                out = [pa.array(ids, pa.int64(), mask=~known), pa.array(start + ends - counts), pa.array(counts), pa.array(crcs, pa.int64())]
                if with_ids:
                    out.append(pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), pa.array(flat.astype(np.int64))))
                yield pa.RecordBatch.from_arrays(out, ["doc_id", "start", "n_tokens", "ids_crc32", "ids"][: len(out)])

    return spark.read.parquet(f"{path}/blocks").select("block").mapInArrow(run, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint" + (", ids array<bigint>" if with_ids else ""))
