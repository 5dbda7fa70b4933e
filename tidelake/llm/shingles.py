"""Words and hashes of word windows for whole Arrow columns at once: numpy over the UTF-8 bytes, no Python loop over words."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from tidelake.llm.common import mix64

_STEP = np.uint64(0xD6E8FEB86659FD93)
_BASE = 0x9E3779B97F4A7C15
#: Bytes hashed at a time: bounds the arrays beside a text, however long it is.
PIECE = 1 << 20

_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_FOLD = np.arange(256)
_FOLD[0x41:0x5B] += 0x20  # A-Z only
_VALUE = mix64(_FOLD.astype(np.uint64) + np.uint64(1))


class _Powers:
    """Powers of the base and of its inverse modulo 2^64, as many as the longest piece so far has bytes."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if n > len(self.up):
            n = max(n, 1 << 16)
            self.up, self.down = (np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(n - 1, b, np.uint64)])) for b in (_BASE, pow(_BASE, -1, 1 << 64)))
        return self.up, self.down


_POWERS = _Powers()


def words_of(text: str | None) -> list[bytes]:
    """Maximal runs of anything but ASCII white space, with A-Z (and only these) in lower case."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets (one more than rows) and bytes of a string column; nulls are empty."""
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    if not len(column) or data is None:
        return np.zeros(len(column) + 1, np.int64), np.empty(0, np.uint8)
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    return at - at[0], np.frombuffer(data, np.uint8)[at[0] : at[-1]]


def _hash_piece(data: np.ndarray, firsts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and 64-bit hash of each word; a word also ends where another text begins (``firsts``)."""
    space = _SPACE[data]
    before = np.concatenate([[True], space[:-1]])
    before[firsts[firsts < len(data)]] = True
    after = np.concatenate([before[1:], [True]])
    starts, ends = np.flatnonzero(~space & before), np.flatnonzero(~space & (after | np.concatenate([space[1:], [True]])))
    up, down = _POWERS.upto(len(data))
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_VALUE[data] * up[: len(data)])])
    return starts, mix64((sums[ends + 1] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def word_hashes(offsets: np.ndarray, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The hashes of all words in order, and for each text the place of its first word (and the total at the end)."""
    at, starts, hashes = 0, [], []
    while at < len(data):
        end = min(at + PIECE, len(data))
        while end < len(data) and not _SPACE[data[end]]:  # to the end of the word, in steps
            more = np.flatnonzero(_SPACE[data[end : end + PIECE]])
            end = end + int(more[0]) if len(more) else min(end + PIECE, len(data))
        lo, hi = np.searchsorted(offsets, [at, end])
        s, h = _hash_piece(data[at:end], offsets[lo:hi] - at)
        starts.append(s + at)
        hashes.append(h)
        at = end
    if not hashes:
        return np.empty(0, np.uint64), np.zeros(len(offsets), np.int64)
    return np.concatenate(hashes), np.searchsorted(np.concatenate(starts), offsets)


def windows(h: np.ndarray, width: int) -> np.ndarray:
    """A hash for each run of ``width`` words."""
    n = len(h) - width + 1
    out = np.full(max(n, 0), width, np.uint64)
    for j in range(width if n > 0 else 0):
        out = (out ^ h[j : n + j]) * _STEP
        out ^= out >> np.uint64(32)
    return mix64(out)


def sequences(column: pa.Array, width: int) -> list[np.ndarray]:
    """For each text a hash for each window of ``width`` words in order; all words as one if there are fewer; none without words."""
    offsets, data = utf8(column)
    h, first = word_hashes(offsets, data)
    every, out = windows(h, width), []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
        out.append(every[a : b - width + 1] if b - a >= width else windows(h[a:b], b - a) if b > a else h[:0])
    return out


def batches_of(batch: pa.RecordBatch, column: int, most: int = PIECE) -> Iterator[pa.RecordBatch]:
    """Slices of a batch with about ``most`` bytes of text each, or one row."""
    ends = np.cumsum(np.diff(utf8(batch.column(column))[0]))
    at = 0
    while at < batch.num_rows:
        upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most)))
        yield batch.slice(at, upto - at)
        at = upto


def shingle_sets(column: pa.Array, width: int) -> list[np.ndarray]:
    """For each text its distinct windows, sorted."""
    return [np.unique(s) for s in sequences(column, width)]
