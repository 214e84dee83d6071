"""Words, shingles and lines of whole texts by array arithmetic on UTF-8 bytes.

A word is a run of bytes outside space and 0x09-0x0D. All those separators are
ASCII, so byte positions and code points agree on where words begin and end.
Texts of an Arrow batch are handled in slices of whole documents, so memory is
bounded by the slice or by the longest single text: some 40 bytes for each of its bytes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Fixed values of the hash family: an odd base and seeds of its tables.
_BASE, _SEED = 0x9E3779B97F4A7C15, 20_240_117
_U64 = np.uint64
SLICE_BYTES = 1 << 18
KEPT_POWERS = 1 << 22

SEPARATOR = np.zeros(256, bool)
SEPARATOR[[0x20, *range(0x09, 0x0E)]] = True
_rng = np.random.Generator(np.random.PCG64(_SEED))
_CASED = _rng.integers(1, 2**63, 256, dtype=np.uint64) * _U64(2) + _U64(1)
_FOLDED = _CASED.copy()
_FOLDED[65:91] = _CASED[97:123]
_STEP = _rng.integers(1, 2**63, 64, dtype=np.uint64) * _U64(2) + _U64(1)
_powers: list[np.ndarray] = [np.ones(1, _U64), np.ones(1, _U64)]


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over all 64 output bits."""
    x = x ^ (x >> _U64(33))
    x = x * _U64(0xFF51AFD7ED558CCD)
    x ^= x >> _U64(33)
    x *= _U64(0xC4CEB9FE1A85EC53)
    x ^= x >> _U64(33)
    return x


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64, at least ``n`` of each.

    Tables for very long texts aren't kept.
    """
    if len(_powers[0]) < n:
        size = 1 << (n - 1).bit_length()
        made = []
        for base in (_BASE, pow(_BASE, -1, 1 << 64)):
            grown = np.full(size, base, _U64)
            grown[0] = 1
            made.append(np.multiply.accumulate(grown, out=grown))
        if size > KEPT_POWERS:
            return made[0], made[1]
        _powers[:] = made
    return _powers[0], _powers[1]


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets (n + 1) and bytes of a string column; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return offs, raw


def slices(offs: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of documents whose bytes stay below ``most``; a longer text stands alone."""
    i, n = 0, len(offs) - 1
    while i < n:
        j = int(np.searchsorted(offs, offs[i] + most, "right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


class Words:
    """Word boundaries and 64-bit word hashes of the documents of one slice."""

    def __init__(self, raw: np.ndarray, offs: np.ndarray, fold_case: bool):
        self.raw, self.offs = raw, offs
        size = len(raw)
        blank = SEPARATOR[raw]
        before = np.empty(size, bool)
        after = np.empty(size, bool)
        if size:
            before[0], before[1:] = True, blank[:-1]
            after[-1], after[:-1] = True, blank[1:]
            begin = offs[:-1][np.diff(offs) > 0]
            end = offs[1:][np.diff(offs) > 0]
            before[begin] = True
            after[end - 1] = True
        self.blank = blank
        self.start = np.flatnonzero(before & ~blank)
        self.end = np.flatnonzero(after & ~blank) + 1
        self.doc = np.searchsorted(offs[:-1], self.start, "right") - 1
        self.count = np.bincount(self.doc, minlength=len(offs) - 1).astype(np.int64)
        self.first = np.concatenate(([0], np.cumsum(self.count)))
        up, down = powers(size + 1)
        self.running = np.zeros(size + 1, _U64)
        np.cumsum((_FOLDED if fold_case else _CASED)[raw] * up[:size], out=self.running[1:])
        self._down = down
        self.hash = self.span_hash(self.start, self.end)

    def span_hash(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hash of the byte spans [start, end): equal bytes give equal hashes wherever they stand."""
        return mix((self.running[end] - self.running[start]) * self._down[start])

    def windows(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """First word index and hash of every ``k``-word window that lies in one document."""
        if len(self.hash) < k:
            return np.zeros(0, np.int64), np.zeros(0, _U64)
        n = len(self.hash) - k + 1
        at = np.flatnonzero(self.doc[:n] == self.doc[k - 1 :])
        total = np.full(len(at), k, _U64)
        for j in range(k):
            total = total + self.hash[at + j] * _STEP[j]
        return at, mix(total)

    def sequence_hash(self, first: int, count: int) -> np.uint64:
        """Hash of ``count`` words as one shingle; with ``count`` = k it equals the window's hash."""
        total = np.full(1, count, _U64)
        for j in range(count):
            total = total + self.hash[first + j : first + j + 1] * _STEP[j % 64]
        return mix(total)[0]


def sliced_words(column: pa.Array, fold_case: bool) -> Iterator[tuple[int, Words]]:
    """Each slice of a text column as (index of its first document, its words)."""
    offs, raw = text_buffers(column)
    for i, j in slices(offs):
        yield i, Words(raw[offs[i] : offs[j]], offs[i : j + 1] - offs[i], fold_case)


def shingle_sets(words: Words, k: int) -> list[np.ndarray]:
    """Sorted distinct ``k``-word shingle hashes of each document; a shorter text is one shingle."""
    at, hashes = words.windows(k)
    where = np.searchsorted(words.doc[at], np.arange(len(words.count) + 1)) if len(at) else np.zeros(len(words.count) + 1, np.int64)
    out = []
    for d, n in enumerate(words.count):
        if n >= k:
            out.append(np.unique(hashes[where[d] : where[d + 1]]))
        elif n:
            out.append(np.array([words.sequence_hash(int(words.first[d]), int(n))], _U64))
        else:
            out.append(np.zeros(0, _U64))
    return out
