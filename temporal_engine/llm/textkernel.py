"""Vectorised text scanning: words and their 64-bit hashes for a whole Arrow batch at once, without a Python loop over words.

A batch of strings is one byte buffer with offsets.  A word is a run of bytes that a 256-entry class table keeps; bytes are
mapped (for instance to lower case) by a second table.  Word hashes are polynomial over random 64-bit byte values, taken as
differences of one running sum, so their cost does not depend on word lengths.  Being polynomials modulo 2 ** 64, they tell
words of a corpus apart, not very long periodic words that someone builds to collide; against such, a keyed hash of each
distinct word would be needed.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes scanned at once; a longer text is scanned alone.
CHUNK = 1 << 19
U = np.uint64
_BASE = U(0x9E3779B97F4A7C15 | 1)
_BYTE = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
_pow, _inv = np.ones(1, U), np.ones(1, U)

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[32, 9, 10, 11, 12, 13]] = True


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _pow, _inv
    if len(_pow) < n:
        size = max(n, 2 * len(_pow), CHUNK)
        inverse = U(pow(int(_BASE), -1, 1 << 64))
        with np.errstate(over="ignore"):
            _pow = np.cumprod(np.concatenate([[U(1)], np.full(size - 1, _BASE, U)]), dtype=U)
            _inv = np.cumprod(np.concatenate([[U(1)], np.full(size - 1, inverse, U)]), dtype=U)
    return _pow[:n], _inv[:n]


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every bit."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and offsets (from 0) of a string or binary array; null reads as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, off, data = column.buffers()
    if len(column) == 0 or off is None:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    offsets = np.frombuffer(off, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(offsets: np.ndarray, size: int = CHUNK) -> Iterator[tuple[int, int]]:
    """Ranges of documents of about ``size`` bytes."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + size, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def _after_wide_space(raw: np.ndarray) -> np.ndarray:
    """Places behind a character that may be white space outside ASCII: no unit begins there."""
    out = np.zeros(len(raw), bool)
    out[2:] = (raw[:-2] == 0xC2) & ((raw[1:-1] == 0x85) | (raw[1:-1] == 0xA0))
    out[3:] |= (raw[:-3] >= 0xE1) & (raw[:-3] <= 0xE3)
    return out


class Words:
    """Words of a chunk of documents: start and end in the chunk's bytes, hash, and the first word of each document."""

    __slots__ = ("end", "first", "hash", "start")

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, split: np.ndarray = IS_SPACE, fold: np.ndarray | None = LOWER, glue: bool = False, extra_cuts=None):
        """glue: white space belongs to the word that follows (units for sub-word encoders); extra_cuts(raw): where else to cut."""
        n = len(raw)
        if n == 0:
            self.start = self.end = np.zeros(0, np.int64)
            self.hash, self.first = np.zeros(0, U), np.zeros(len(offsets), np.int64)
            return
        space = split[raw]
        cut = np.zeros(n + 1, bool)
        cut[offsets[:-1]] = True
        cut[n] = True
        if glue:
            begins = space.copy()
            begins[1:] &= ~space[:-1]
            begins &= ~_after_wide_space(raw)
            if extra_cuts is not None:
                begins |= extra_cuts(raw)
            begins |= cut[:-1]
            self.start = np.flatnonzero(begins)
            self.end = np.append(self.start[1:], n)
        else:
            word = ~space
            begins, ends = word.copy(), word.copy()
            begins[1:] &= space[:-1] | cut[1:-1]
            ends[:-1] &= space[1:] | cut[1:-1]
            self.start, self.end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        power, inverse = _powers(n)
        with np.errstate(over="ignore"):
            run = np.zeros(n + 1, U)
            np.cumsum(_BYTE[raw if fold is None else fold[raw]] * power, out=run[1:])
            self.hash = mix64((run[self.end] - run[self.start]) * inverse[self.start])
        self.first = np.searchsorted(self.start, offsets)


def shingles(words: Words, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the runs of ``width`` words in each document, and the first one of each document (one past the end last).

    A document with fewer words, but at least one, has its whole sequence as one shingle.
    """
    count = np.diff(words.first)
    n = np.where(count >= width, count - width + 1, np.minimum(count, 1))
    first = np.concatenate([[0], np.cumsum(n)])
    if first[-1] == 0:
        return np.zeros(0, U), first
    doc = np.repeat(np.arange(len(n)), n)
    at = np.arange(first[-1]) - first[doc] + words.first[doc]
    length = np.minimum(count, width)[doc]
    h = words.hash
    with np.errstate(over="ignore"):
        out = length.astype(U)
        for k in range(width):
            part = h[np.minimum(at + k, len(h) - 1)] * U(2 * k + 1)
            out = mix64(out * U(0xD6E8FEB86659FD93) + np.where(k < length, part, U(0)))
    return out, first


def document_sets(raw: np.ndarray, offsets: np.ndarray, width: int) -> Iterator[np.ndarray]:
    """Each document's sorted set of shingle hashes."""
    for i, j in chunks(offsets):
        part = offsets[i : j + 1]
        h, first = shingles(Words(raw[part[0] : part[-1]], part - part[0]), width)
        for k in range(j - i):
            yield np.unique(h[first[k] : first[k + 1]])
