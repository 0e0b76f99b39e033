"""Vectorised word hashing: 64-bit hashes of every word of many texts, without a Python object per word.

A word of up to `SHORT` bytes is read as lanes of eight bytes; its hash starts from the first lane and the length, and
each further lane is added to it and mixed by a bijection. Longer words are hashed one by one with XXH3. Which of the
two is used depends on the word alone, so equal words agree. Letters A-Z hash as a-z if `fold`. No structure of the
words is known that makes two share a hash more often than random 64-bit values do; neither hash withstands someone
who builds words to collide.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

U64 = np.uint64
#: Byte classes of the word patterns of the contracts.
BLANK = bytes([0x20, *range(0x09, 0x0E)])
NOT_ALNUM = bytes([*range(0x00, 0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80)])
SEGMENT = 1 << 20


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every input bit over the output."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def stream(seed: int, n: int) -> np.ndarray:
    """n fixed pseudo-random 64-bit values."""
    with np.errstate(over="ignore"):
        return mix(U64(seed) + np.arange(1, n + 1, dtype=U64) * U64(0x9E3779B97F4A7C15))


#: Multipliers of the words of a window, by position.
STEP = stream(13, 64) | U64(1)


#: Bytes of a word that lanes hash; longer ones go to XXH3.
SHORT = 64
_LANE = stream(19, SHORT // 8)
_LENGTH = stream(23, SHORT + 1)
_TAIL = np.array([(1 << 8 * k) - 1 for k in range(8)] + [(1 << 64) - 1], U64)


class WordHasher:
    """Hashes the words of texts; words are runs of bytes outside `separators`."""

    def __init__(self, separators: bytes = BLANK, fold: bool = True) -> None:
        self.separator = np.zeros(256, bool)
        self.separator[list(separators)] = True
        self.fold = np.arange(256, dtype=np.uint8)
        if fold:
            self.fold[65:91] += 32

    def _hash(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        folded = np.zeros(len(data) + 8, np.uint8)
        np.take(self.fold, data, out=folded[: len(data)])
        eights = np.ndarray(len(data) + 1, "<u8", folded, 0, (1,))
        sizes = ends - starts
        with np.errstate(over="ignore"):
            out = mix((_LENGTH[np.minimum(sizes, SHORT)] + _LANE[0]) ^ (eights[starts] & _TAIL[np.minimum(sizes, 8)]))
            live = np.flatnonzero((sizes > 8) & (sizes <= SHORT))
            for k in range(8, SHORT, 8):
                if not len(live):
                    break
                value = eights[starts[live] + k] & _TAIL[np.minimum(sizes[live] - k, 8)]
                out[live] = mix((out[live] + _LANE[k // 8]) ^ value)
                live = live[sizes[live] > k + 8]
        raw = memoryview(folded)
        for k in np.flatnonzero(sizes > SHORT).tolist():
            out[k] = xxhash.xxh3_64_intdigest(raw[starts[k] : ends[k]])
        return out

    def __call__(self, data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """data: bytes of texts end to end; bounds: their offsets, from 0 to len(data). Returns each word's hash, start and end byte, and the first word of each text (one more than texts)."""
        if not len(data):
            none = np.zeros(0, np.int64)
            return np.zeros(0, U64), none, none, np.zeros(len(bounds), np.int64)
        blank = self.separator[data]
        start, end = ~blank, ~blank
        start[1:] &= blank[:-1]
        end[:-1] &= blank[1:]
        full = bounds[:-1][np.diff(bounds) > 0]
        start[full] |= ~blank[full]
        last = bounds[1:][np.diff(bounds) > 0] - 1
        end[last] |= ~blank[last]
        starts, ends = np.flatnonzero(start), np.flatnonzero(end) + 1
        return self._hash(data, starts, ends), starts, ends, np.searchsorted(starts, bounds)


def windows(words: np.ndarray, n: int) -> np.ndarray:
    """Hash of the n words from each place on (of all texts end to end)."""
    m = len(words) - n + 1
    if m <= 0:
        return np.zeros(0, U64)
    with np.errstate(over="ignore"):
        total = words[:m] * STEP[0]
        for j in range(1, n):
            total += words[j : j + m] * STEP[j]
    return mix(total)


def whole(words: np.ndarray) -> np.ndarray:
    """Hash of all of fewer words than a window has, told apart from windows and by their number."""
    with np.errstate(over="ignore"):
        total = (words * STEP[: len(words)]).sum(dtype=U64) + STEP[40 + len(words)]
    return mix(np.array([total], U64))


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    bounds = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw, bounds


def chunks(column: pa.Array, size: int = SEGMENT) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, bytes, offsets) of runs of texts of about `size` bytes, or of one longer text."""
    raw, bounds = text_buffers(column)
    at, n = 0, len(bounds) - 1
    while at < n:
        upto = min(n, max(at + 1, int(np.searchsorted(bounds, bounds[at] + size, "right")) - 1))
        yield at, upto, raw[bounds[at] : bounds[upto]], bounds[at : upto + 1] - bounds[at]
        at = upto


def splits(sorted_values: np.ndarray) -> np.ndarray:
    """Where runs of equal values start, and the length at the end."""
    if not len(sorted_values):
        return np.zeros(1, np.int64)
    return np.concatenate([[0], np.flatnonzero(sorted_values[1:] != sorted_values[:-1]) + 1, [len(sorted_values)]])
