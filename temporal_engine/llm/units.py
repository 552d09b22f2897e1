"""A cache of sub-word units: texts are cut into units, each distinct unit is encoded once, and ids are put together by gathers."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from .textkernel import IS_SPACE, U, Words


class UnitCache:
    """Ids of chunks of documents.

    encode_units: bytes of distinct units -> their ids; the cut must be such that a text's ids are its units' ids in a row.
    The cache is bounded: beyond max_units it starts anew.  Units are told apart by a 64-bit hash.
    """

    def __init__(self, encode_units: Callable[[list[bytes]], list], split: np.ndarray = IS_SPACE, extra_cuts: Callable | None = None, glue: bool = True, max_units: int = 1 << 20):
        self.encode_units, self.split, self.extra_cuts, self.glue, self.max_units = encode_units, split, extra_cuts, glue, max_units
        self._clear()

    def _clear(self) -> None:
        self.hash, self.first, self.size = np.zeros(0, U), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.pool, self.used = np.zeros(1 << 16, np.uint32), 0

    def _learn(self, hashes: np.ndarray, units: list[bytes]) -> None:
        lists = self.encode_units(units)
        size = np.array([len(x) for x in lists], np.int64)
        flat = np.fromiter((i for x in lists for i in x), np.uint32, int(size.sum()))
        while self.used + len(flat) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(len(self.pool), np.uint32)])
        self.pool[self.used : self.used + len(flat)] = flat
        first = self.used + np.concatenate([[0], np.cumsum(size)[:-1]])
        self.used += len(flat)
        at = np.searchsorted(self.hash, hashes)
        self.hash, self.first, self.size = (np.insert(x, at, y) for x, y in ((self.hash, hashes), (self.first, first), (self.size, size)))

    def encode(self, raw: np.ndarray, off: np.ndarray, end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a chunk of documents in a row, and how many each has (with the end id, if there is one)."""
        docs = len(off) - 1
        w = Words(raw, off, split=self.split, fold=None, glue=self.glue, extra_cuts=self.extra_cuts)
        tail = 0 if end_id is None else 1
        if not len(w.start):
            return np.full(docs * tail, end_id or 0, np.uint32), np.full(docs, tail, np.int64)
        u, one, back = np.unique(w.hash, return_index=True, return_inverse=True)
        if len(self.hash) > self.max_units:
            self._clear()
        at = np.minimum(np.searchsorted(self.hash, u), max(len(self.hash) - 1, 0))
        miss = np.flatnonzero(self.hash[at] != u) if len(self.hash) else np.arange(len(u))
        if len(miss):
            data = raw.tobytes()
            self._learn(u[miss], [data[a:b] for a, b in zip(w.start[one[miss]].tolist(), w.end[one[miss]].tolist(), strict=True)])
            at = np.searchsorted(self.hash, u)
        size, first = self.size[at][back], self.first[at][back]
        run = np.concatenate([[0], np.cumsum(size)])
        count = run[w.first[1:]] - run[w.first[:-1]]
        ids = self.pool[np.repeat(first - run[:-1], size) + np.arange(run[-1])]
        if not tail:
            return ids, count
        out = np.full(len(ids) + docs, end_id, np.uint32)
        keep = np.ones(len(out), bool)
        keep[np.cumsum(count + 1) - 1] = False
        out[keep] = ids
        return out, count + 1
