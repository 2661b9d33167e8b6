"""Vectorised byte kernels over Arrow string columns.

A chunk is a run of whole texts laid end to end as bytes, with the offset of each text. Words,
lines and their hashes are found for all texts of a chunk at once in numpy. All character classes
used here treat bytes of multi-byte characters alike, so working on UTF-8 bytes is exact.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text handled at once; a longer text is a chunk of its own.
CHUNK_BYTES = 1 << 19

_U = np.uint64
_MULT = 0x9E3779B97F4A7C15 | 1
_INV = pow(_MULT, -1, 1 << 64)


def _class(members) -> np.ndarray:
    table = np.zeros(256, dtype=bool)
    table[list(members)] = True
    return table


#: Letters a-z and A-Z, digits and everything beyond ASCII.
ALNUM = _class([*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)])
#: Everything but space and \t \n \v \f \r.
NONSPACE = _class(set(range(256)) - {0x20, *range(0x09, 0x0E)})
#: Bytes which begin a code point.
LEAD = _class(x for x in range(256) if x & 0xC0 != 0x80)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x ^ (x >> _U(30))
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def _byte_values(seed: int, fold: bool) -> np.ndarray:
    values = mix(np.arange(1, 257, dtype=_U) * _U(_MULT) + _U(seed))
    if fold:
        values[0x41:0x5B] = values[0x61:0x7B]
    return values


_VALUES: dict[tuple[int, bool], np.ndarray] = {}
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS.get("up", ())) < n:
        for name, base in (("up", _MULT), ("down", _INV)):
            out = np.full(max(n, CHUNK_BYTES + 1), base, dtype=_U)
            out[0] = 1
            _POWERS[name] = np.multiply.accumulate(out)
    return _POWERS["up"], _POWERS["down"]


def prefix_sums(data: np.ndarray, seed: int = 1, fold: bool = True) -> np.ndarray:
    """Running polynomial sums of the bytes; fold: A-Z count as a-z."""
    table = _VALUES.get((seed, fold))
    if table is None:
        table = _VALUES[(seed, fold)] = _byte_values(seed, fold)
    n = len(data)
    out = np.zeros(n + 1, dtype=_U)
    np.multiply(table[data], _powers(n + 1)[0][:n], out=out[1:])
    np.cumsum(out[1:], out=out[1:])
    return out


def span_hashes(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the byte spans [start, end)."""
    down = _powers(len(sums))[1]
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(_U) * _U(0xD6E8FEB86659FD93))


def strings(arr) -> pa.Array:
    """One plain string array without nulls."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    return arr.fill_null("") if arr.null_count else arr


def chunks(arr, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of whole texts; a null is an empty text."""
    arr = strings(arr)
    n = len(arr)
    if not n:
        return
    wide = pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type)
    _, offsets, data = arr.buffers()
    off = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[arr.offset : arr.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = min(n, max(lo + 1, int(np.searchsorted(off, off[lo] + limit, "right")) - 1))
        yield lo, hi, raw[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]
        lo = hi


def runs(data: np.ndarray, off: np.ndarray, table: np.ndarray, cuts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, first word of each text and the total) of maximal runs of a class of bytes within each text.

    cuts: places inside runs where a new run begins.
    """
    inside = table[data]
    first, last = inside.copy(), inside.copy()
    if len(data):
        first[1:] &= ~inside[:-1]
        last[:-1] &= ~inside[1:]
        some = off[1:] > off[:-1]
        at = off[:-1][some]
        first[at] = inside[at]
        at = off[1:][some] - 1
        last[at] = inside[at]
    if cuts is not None and len(cuts):
        first[cuts] = True
        last[cuts - 1] = True
    starts = np.flatnonzero(first)
    return starts, np.flatnonzero(last) + 1, np.searchsorted(starts, off)


def gather(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(the bytes of the spans laid end to end, their offsets)."""
    off = np.concatenate([[0], np.cumsum(ends - starts)])
    return data[np.arange(off[-1]) + np.repeat(starts - off[:-1], ends - starts)], off


def lines(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, first line of each text and the total) of the texts split at newlines; an empty text has one empty line."""
    cut = np.flatnonzero(data == 10)
    per_text = np.searchsorted(cut, off)
    n = np.diff(per_text) + 1
    first = np.concatenate([[0], np.cumsum(n)])
    is_first = np.zeros(first[-1], dtype=bool)
    is_first[first[:-1]] = True
    is_last = np.zeros(first[-1], dtype=bool)
    is_last[first[1:] - 1] = True
    starts, ends = np.empty(first[-1], np.int64), np.empty(first[-1], np.int64)
    starts[is_first], ends[is_last] = off[:-1], off[1:]
    starts[~is_first], ends[~is_last] = cut + 1, cut
    return starts, ends, first


def owners(first: np.ndarray) -> np.ndarray:
    """The text that each word or line belongs to."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


_WINDOW = 0xA24BAED4963EE407 | 1


def window_hashes(words: np.ndarray, first: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(start words, hashes) of all windows of ``size`` consecutive words within a text."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, _U)
    end = np.repeat(first[1:], np.diff(first))[:n]
    at = np.flatnonzero(np.arange(size, n + size) <= end)
    total = words[at].copy()
    power = 1
    for j in range(1, size):
        power = power * _WINDOW & (1 << 64) - 1
        total += words[at + j] * _U(power)
    return at, mix(total + _U(size))


def hash_text(text: str, seed: int = 1, fold: bool = True) -> int:
    """The hash that ``span_hashes`` gives to a word or line of this text."""
    data = np.frombuffer(text.encode(), dtype=np.uint8)
    return int(span_hashes(prefix_sums(data, seed, fold), np.array([0]), np.array([len(data)]))[0])


def per_text(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of one value for each word or line, by text."""
    sums = np.concatenate([[0], np.cumsum(values, dtype=np.int64)])
    return sums[first[1:]] - sums[first[:-1]]


def packed(rows: list[np.ndarray]) -> pa.Array:
    """Arrays as a binary column."""
    return pa.array([x.tobytes() for x in rows], pa.binary())


def find(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(places in the sorted table, whether each key is there)."""
    if not len(table):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    at = np.searchsorted(table, keys)
    at[at == len(table)] = 0
    return at, table[at] == keys


class Slots:
    """Numbers by 64-bit hash, in an open table at most half full; all operations take whole arrays."""

    def __init__(self, n: int = 0):
        self.mask = (1 << max(12, (2 * n).bit_length())) - 1
        self.keys, self.values, self.n = np.zeros(self.mask + 1, _U), np.full(self.mask + 1, -1, np.int32), 0

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """The number of each hash, -1 where it is not here."""
        at = (hashes & _U(self.mask)).astype(np.int64)
        out = self.values[at]
        live = np.flatnonzero((out >= 0) & (self.keys[at] != hashes))
        at = at[live]
        while len(live):
            at = (at + 1) & self.mask
            found = self.values[at]
            out[live] = found
            on = (found >= 0) & (self.keys[at] != hashes[live])
            live, at = live[on], at[on]
        return out

    def put(self, hashes: np.ndarray, values: np.ndarray) -> None:
        """Distinct hashes that are not here yet, with distinct numbers."""
        if 2 * (self.n + len(hashes)) > self.mask:
            held = np.flatnonzero(self.values >= 0)
            keys, numbers = self.keys[held], self.values[held]
            self.__init__(2 * (self.n + len(hashes)))
            self.put(keys, numbers)
        self.n += len(hashes)
        at = (hashes & _U(self.mask)).astype(np.int64)
        while len(hashes):
            free = self.values[at] < 0
            self.keys[at[free]], self.values[at[free]] = hashes[free], values[free]
            rest = ~(free & (self.values[at] == values))  # of several that wanted one place the last has it
            hashes, values, at = hashes[rest], values[rest], (at[rest] + 1) & self.mask
