"""Words of many texts at once, as spans of one byte buffer.

A word is a run of bytes other than space and tab to carriage return. These are ASCII, so a
word never ends inside a character. Everything works on the buffer of an Arrow string array;
no Python object is made for a word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_TABLE = np.random.default_rng(20240607).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
#: Longer words are hashed one by one.
_LONG = 40


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = x ^ (x >> np.uint64(30))
    x *= _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    x ^= x >> np.uint64(31)
    return x


def by_bytes(batches: Iterator[pa.RecordBatch], column: int, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of so many bytes of text at most (or of one row): what is made of them is larger."""
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        a, done = 0, 0
        while a < batch.num_rows:
            b = max(a + 1, int(np.searchsorted(ends, done + most, "right")))
            yield batch.slice(a, b - a)
            a, done = b, int(ends[b - 1])


class Texts:
    """Texts as one buffer. data: bytes; at: where each text begins, and the end. Null counts as empty."""

    def __init__(self, column: pa.Array | pa.ChunkedArray) -> None:
        if isinstance(column, pa.ChunkedArray):
            column = column.combine_chunks()
            if isinstance(column, pa.ChunkedArray):
                column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
        column = pc.fill_null(column.cast(pa.large_string()), "")
        self.n = len(column)
        _, offsets, data = column.buffers()
        at = np.frombuffer(offsets, dtype=np.int64)[column.offset : column.offset + self.n + 1] if self.n else np.zeros(1, np.int64)
        raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
        self.data = raw[at[0] : at[-1]]
        self.at = at - at[0]

    def lowered(self) -> Texts:
        """A to Z in lower case, other characters as they are."""
        self.data = _LOWER[self.data]
        return self

    def runs(self, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Maximal runs of bytes that are inside, cut where a text ends: begin, end, and the first run of each text."""
        size = len(inside)
        if not size:
            empty = np.zeros(0, np.int64)
            return empty, empty, np.zeros(self.n + 1, np.int64)
        cut = self.at[self.at < size]
        before = np.empty_like(inside)
        before[0], before[1:] = False, inside[:-1]
        before[cut] = False
        begin = np.flatnonzero(inside & ~before)
        after = np.empty_like(inside)
        after[-1], after[:-1] = False, inside[1:]
        after[cut[cut > 0] - 1] = False
        end = np.flatnonzero(inside & ~after) + 1
        return begin, end, np.searchsorted(begin, self.at)

    def words(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Begin and end of every word, and the first word of each text."""
        return self.runs(~_SPACE[self.data])

    def lines(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Begin and end of every line (cut at newlines, empty ones too), and the first line of each text."""
        breaks = np.flatnonzero(self.data == 10)
        per = np.searchsorted(breaks, self.at)
        first = per + np.arange(self.n + 1)
        begin = np.empty(len(breaks) + self.n, np.int64)
        is_first = np.zeros(len(begin), bool)
        is_first[first[:-1]] = True
        begin[is_first], begin[~is_first] = self.at[:-1], breaks + 1
        end = np.empty_like(begin)
        is_last = np.zeros(len(begin), bool)
        is_last[first[1:] - 1] = True
        end[is_last], end[~is_last] = self.at[1:], breaks
        return begin, end, first

    def hashes(self, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """A 64-bit hash of each span's bytes."""
        size = end - begin
        out = np.full(len(begin), 0x1234567, dtype=np.uint64)
        todo, j = np.flatnonzero((size > 0) & (size <= _LONG)), 0
        while len(todo):
            out[todo] = out[todo] * _BASE + _TABLE[self.data[begin[todo] + j]]
            j += 1
            todo = todo[size[todo] > j]
        for i in np.flatnonzero(size > _LONG):
            out[i] = xxhash.xxh64_intdigest(self.data[begin[i] : end[i]].tobytes())
        return mix(out)


def windows(hashes: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The hash of every k consecutive items of a text, and the first window of each text.

    A text of fewer items, but not of none, has one window, of all of them."""
    counts = np.diff(first)
    n = len(hashes)
    if n >= k:
        rolled = hashes[: n - k + 1].copy()
        for i in range(1, k):
            rolled = mix(rolled * _BASE + hashes[i : n - k + 1 + i])
    else:
        rolled = np.zeros(0, np.uint64)
    here = np.where(counts >= k, counts - k + 1, 0)
    total = int(here.sum())
    starts = np.repeat(first[:-1] - np.concatenate(([0], np.cumsum(here)[:-1])), here) + np.arange(total) if total else np.zeros(0, np.int64)
    full = rolled[starts]
    short = np.flatnonzero((counts > 0) & (counts < k))
    per = here.copy()
    per[short] = 1
    at = np.concatenate(([0], np.cumsum(per)))
    if not len(short):
        return full, at
    out = np.empty(at[-1], np.uint64)
    alone = np.zeros(at[-1], bool)
    alone[at[short]] = True
    out[~alone] = full
    h, j, todo = hashes[first[:-1][short]].copy(), 1, np.arange(len(short))
    while len(todo := todo[counts[short[todo]] > j]):
        h[todo] = mix(h[todo] * _BASE + hashes[first[:-1][short[todo]] + j])
        j += 1
    out[at[:-1][short]] = h ^ counts[short].astype(np.uint64)
    return out, at
