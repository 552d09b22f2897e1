"""Operator 9: SentencePiece encoding and decoding by batched numpy Viterbi.

A model file is read here (pieces, scores, types, normaliser).  A text is cut into units, a run of spaces and what follows up
to the next one; no piece of the model crosses such a cut, so units are encoded by themselves, each distinct one once for a
task.  Units of equal length in characters advance together: at each end position, the hashes of the substrings that end
there, as differences of prefix hashes, probe the sorted hashes of all pieces, and a vectorised maximum over the piece lengths
stores the backpointer.

The maximum is over what the model's type calls for.  Unigram: the sum of scores, as Viterbi has it.  BPE: segmentation by
merges isn't the one of greatest score, but each prefix's merges end in one certain piece, the one that is stable beside the
last piece of the prefix before it: undoing the merges of both from the latest back, no merge across their border comes first.
So the maximum is over stable candidates, of which there is one, and the backpointers give exactly the merges' result.  Units
with a run of two or more spaces, whose pieces tie in score, those of more than 256 characters, which never come in batches, and
models with other features go through plain merging with a heap.

Defined cases: null text gives null ids and null text; empty text gives no ids; characters without a piece become byte pieces
where the model has them, else the unknown id; U+2581 decodes to a space, as in the format; repeated rows are encoded alike;
an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import load
from .textkernel import U, buffers, chunks
from .units import UnitCache

SPACE = "▁"
#: Fixed values of the model format: piece types and model types.
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6
UNIGRAM, BPE = 1, 2
_BASE, _MUL = U(0x9E3779B97F4A7C15), U(0xD1342543DE82EF95)
FAR = 1 << 40
#: Units of more characters go one by one: too few are of equal length to advance together.
LONG = 256
_SPLIT = np.zeros(256, bool)
_SPLIT[32] = True


def _varint(b: bytes, i: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        value |= (b[i] & 127) << shift
        shift += 7
        i += 1
        if b[i - 1] < 128:
            return value, i


def _fields(b: bytes) -> Iterator[tuple[int, object]]:
    i = 0
    while i < len(b):
        tag, i = _varint(b, i)
        kind = tag & 7
        if kind == 0:
            value, i = _varint(b, i)
        elif kind == 2:
            n, i = _varint(b, i)
            value, i = b[i : i + n], i + n
        elif kind == 5:
            value, i = struct.unpack_from("<f", b, i)[0], i + 4
        else:
            value, i = b[i : i + 8], i + 8
        yield tag >> 3, value


class PieceModel:
    """Pieces of a model file and what encoding needs of them; kept by a worker process from task to task."""

    _of: dict[tuple, PieceModel] = {}

    @classmethod
    def get(cls, path: str, kind: int | None = None) -> PieceModel:
        if (path, kind) not in cls._of:
            with open(path, "rb") as f:
                cls._of[path, kind] = cls(f.read(), kind)
        return cls._of[path, kind]

    def __init__(self, data: bytes, kind: int | None = None):
        """kind: reads the file as this model type instead of its own."""
        self.pieces, self.types, scores = [], [], []
        trainer: dict[int, object] = {}
        normal: dict[int, object] = {}
        for field, value in _fields(data):
            if field == 1:
                p = dict(_fields(value))
                self.pieces.append(p[1].decode())
                scores.append(p.get(2, 0.0))
                self.types.append(p.get(3, NORMAL))
            elif field == 2:
                trainer = dict(_fields(value))
            elif field == 3:
                normal = dict(_fields(value))
        self.kind = kind or int(trainer.get(3, UNIGRAM))
        if self.kind not in (UNIGRAM, BPE) or USER_DEFINED in self.types or normal.get(2) or normal.get(4, 1) or not normal.get(5, 1):
            raise ValueError("only unigram and BPE models with the identity normaliser and without symbols of the user's own are read")
        self.prefix = bool(normal.get(3, 1))
        self.unknown = self.types.index(UNKNOWN)
        self.unknown_text = trainer.get(44, " ⁇ ".encode())
        self.scores = np.array(scores, np.float32)
        self.bytes = {int(p[3:5], 16): i for i, (p, t) in enumerate(zip(self.pieces, self.types, strict=True)) if t == BYTE}
        self.id = {p: i for i, (p, t) in enumerate(zip(self.pieces, self.types, strict=True)) if t == NORMAL}
        own = np.array(list(self.id.values()), np.int64)
        self.unknown_score = float(self.scores[own].min() - 10) if len(own) else -10.0
        self.length = np.array([len(p) for p in self.pieces], np.int64)
        self.longest = int(self.length[own].max()) if len(own) else 1
        self.powers = np.cumprod(np.concatenate([[U(1)], np.full(max(self.longest, 1) + 1, _BASE, U)]), dtype=U)
        raw = np.zeros(len(self.pieces), U)
        for k in own.tolist():
            h = 0
            for c in self.pieces[k]:
                h = (h * int(_BASE) + (ord(c) + 1) * int(_MUL)) & 0xFFFFFFFFFFFFFFFF
            raw[k] = h
        self.raw = raw
        order = own[np.argsort(raw[own])]
        self.keys, self.key_id = raw[order], order
        self.sieve = np.zeros(1 << 20, bool)
        self.sieve[(self.keys * _MUL >> U(44)).astype(np.int64)] = True
        #: Units can be cut before spaces only if no piece has one behind another character.
        self.cuts = not any(SPACE in p.lstrip(SPACE) for p in self.id)
        if self.kind == BPE:
            self._merges()
        #: And between two ASCII characters that stand side by side in no piece.
        self.apart = np.zeros((256, 256), bool)
        self.apart[:128, :128] = True
        for p in self.id:
            c = np.frombuffer(p.replace(SPACE, " ").encode(), np.uint8)
            self.apart[c[:-1], c[1:]] = False
        self.apart[32] = False
        self.cache = UnitCache(self.encode_units, split=_SPLIT if self.cuts else np.zeros(256, bool), extra_cuts=self._more_cuts if self.cuts else None)
        self._decoding()

    def _more_cuts(self, raw: np.ndarray) -> np.ndarray:
        out = np.zeros(len(raw), bool)
        out[1:] = self.apart[raw[:-1], raw[1:]]
        return out

    # -- merges -------------------------------------------------------------------------------------------------------
    def merge(self, text: str, limit: float = np.inf) -> list[str]:
        """Plain merging: the pair of highest score first, the leftmost of equal ones; limit: only merges ranked before it.

        Pairs wait in a heap, and a part knows its neighbours, so a text of n characters takes n log n steps.
        """
        parts: list[str | None] = list(text)
        n = len(parts)
        after, ahead = list(range(1, n + 1)), list(range(-1, n - 1))
        heap: list[tuple[int, int, int]] = []

        def offer(k: int) -> None:
            if k >= 0 and after[k] < n:
                both = parts[k] + parts[after[k]]
                if len(both) <= self.longest and (i := self.id.get(both)) is not None and (r := self._rank[i]) < limit:
                    heap.append((r, k, len(both))) if not started else heapq.heappush(heap, (r, k, len(both)))

        started = False
        for k in range(n):
            offer(k)
        heapq.heapify(heap)
        started = True
        while heap:
            _, k, size = heapq.heappop(heap)
            if parts[k] is None or (b := after[k]) >= n or len(parts[k]) + len(parts[b]) != size:
                continue  # one of the two has been merged since
            parts[k] += parts[b]
            parts[b] = None
            after[k] = after[b]
            if after[k] < n:
                ahead[after[k]] = k
            offer(ahead[k])
            offer(k)
        return [p for p in parts if p is not None]

    def _merges(self) -> None:
        order = np.argsort(-self.scores, kind="stable")
        self._rank = {}
        rank = np.full(len(self.pieces), -1, np.int64)
        ranks = np.unique(-self.scores, return_inverse=True)[1]  # equal scores have equal rank
        for i in order.tolist():
            if self.types[i] == NORMAL:
                self._rank[i] = int(ranks[i])
        self.left, self.right = np.full(len(self.pieces), -1, np.int64), np.full(len(self.pieces), -1, np.int64)
        self.whole = np.zeros(len(self.pieces), bool)
        ties = np.bincount(ranks, minlength=len(ranks))
        for p, i in self.id.items():
            if len(p) == 1:
                self.whole[i] = True
                continue
            rank[i] = self._rank[i]
            if p.startswith(SPACE * 2) or ties[ranks[i]] > 1:
                continue
            halves = self.merge(p, self._rank[i])
            if len(halves) == 2 and halves[0] in self.id and halves[1] in self.id:
                self.left[i], self.right[i] = self.id[halves[0]], self.id[halves[1]]
                self.whole[i] = True
        self.rank = np.where(self.whole, rank, -1)
        self.all_rank = np.full(len(self.pieces), FAR, np.int64)
        for i, r in self._rank.items():
            self.all_rank[i] = r
        self.closed = all(c in self.id for p in self.id for c in p)

    def lookup(self, h: np.ndarray) -> np.ndarray:
        """Ids of hashes, -1 where there is no piece."""
        out = np.full(h.shape, -1, np.int64)
        some = np.nonzero(self.sieve[(h * _MUL >> U(44)).astype(np.int64)])
        x = h[some]
        at = np.minimum(np.searchsorted(self.keys, x), len(self.keys) - 1)
        out[some] = np.where(self.keys[at] == x, self.key_id[at], -1)
        return out

    def stable(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether merging leaves the pieces a and b side by side; a may be -1 (a character without a piece, or the start)."""
        good = np.ones(len(a), bool)
        live = np.flatnonzero(a >= 0)
        a, b = a[live], b[live]
        limit = np.full(len(live), FAR, np.int64)
        while len(live):
            n = np.minimum(self.length[b], len(self.powers) - 1)
            fits = self.length[a] + self.length[b] <= self.longest
            m = self.lookup(np.where(fits, self.raw[a] * self.powers[n] + self.raw[b], U(0)))
            first = (m >= 0) & (self.all_rank[m] < limit)
            good[live[first]] = False
            ra, rb = self.rank[a], self.rank[b]
            on = ~first & ((ra >= 0) | (rb >= 0))
            live, a, b, ra, rb = live[on], a[on], b[on], ra[on], rb[on]
            later = ra > rb  # of two equal pieces the left one was made first
            limit = np.where(later, ra, rb + 1)
            a, b = np.where(later, self.right[a], a), np.where(later, b, self.left[b])
        return good

    # -- Viterbi ------------------------------------------------------------------------------------------------------
    def viterbi(self, chars: np.ndarray) -> list[list[int]]:
        """chars(units, length): code points of units of one length -> ids, -1 for a character without a piece."""
        n, size = chars.shape
        prefix = np.zeros((n, size + 1), U)
        with np.errstate(over="ignore"):
            for i in range(size):
                prefix[:, i + 1] = prefix[:, i] * _BASE + (chars[:, i].astype(U) + U(1)) * _MUL
        back, piece = np.zeros((n, size + 1), np.int64), np.full((n, size + 1), -1, np.int64)
        best = np.full((n, size + 1), -np.inf)
        best[:, 0] = 0
        for end in range(1, size + 1):
            top = np.full(n, -np.inf)
            for k in range(min(end, self.longest), 0, -1):
                with np.errstate(over="ignore"):
                    found = self.lookup(prefix[:, end] - prefix[:, end - k] * self.powers[k])
                at = np.flatnonzero(found >= 0)
                if self.kind == UNIGRAM:
                    value = np.full(n, -np.inf)
                    value[at] = best[at, end - k] + self.scores[found[at]]
                    if k == 1:  # a character without a piece
                        value = np.where(found < 0, best[:, end - 1] + self.unknown_score, value)
                else:
                    at = at[self.whole[found[at]] & (best[at, end - k] > -np.inf) & (top[at] < 0)]
                    at = at[self.stable(piece[at, end - k], found[at])]
                    value = np.full(n, -np.inf)
                    value[at] = 1.0
                    if k == 1:
                        value = np.where((found < 0) & (best[:, end - 1] > -np.inf) & (top < 0), 1.0, value)
                better = value > top
                top = np.where(better, value, top)
                back[better, end], piece[better, end] = end - k, found[better]
            best[:, end] = top
        out: list[list[int]] = [[] for _ in range(n)]
        at, rows = np.full(n, size), np.arange(n)
        steps = []
        while (at > 0).any():
            steps.append(np.where(at > 0, piece[rows, at], -2))
            at = np.where(at > 0, back[rows, at], 0)
        table = np.stack(steps[::-1], axis=1) if steps else np.zeros((n, 0), np.int64)
        for r, row in enumerate(table.tolist()):
            out[r] = [x for x in row if x != -2]
        return out

    def _character(self, c: str) -> list[int]:
        return [self.bytes[b] for b in c.encode()] if self.bytes else [self.unknown]

    def _plain(self, text: str) -> list[int]:
        out: list[int] = []
        for p in self.merge(text):
            out += [self.id[p]] if p in self.id else [i for c in p for i in self._character(c)]
        return out

    def encode_units(self, units: list[bytes]) -> list[list[int]]:
        """Ids of units of text (spaces as they are in the text)."""
        texts = [u.decode("utf-8", "replace").replace(" ", SPACE) for u in units]
        out: list[list[int]] = [[]] * len(texts)
        groups: dict[int, list[int]] = {}
        for k, t in enumerate(texts):
            if self.kind == BPE and (not self.closed or SPACE * 2 in t or len(t) > LONG):
                out[k] = self._plain(t)
            else:
                groups.setdefault(len(t), []).append(k)
        for size, at in groups.items():
            step = max(1, (1 << 18) // max(size, 1))
            for i in range(0, len(at), step):
                part = at[i : i + step]
                chars = np.frombuffer("".join(texts[k] for k in part).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(len(part), size)
                for k, ids in zip(part, self.viterbi(chars), strict=True):
                    out[k] = self._filled(texts[k], ids) if -1 in ids else ids
        return out

    def _filled(self, text: str, ids: list[int]) -> list[int]:
        out, at, unknown = [], 0, False
        for i in ids:
            if i < 0:
                if self.bytes or not unknown:  # without byte pieces, a run of unknown characters is one unknown id
                    out += self._character(text[at])
                at, unknown = at + 1, True
            else:
                out.append(i)
                at, unknown = at + int(self.length[i]), False
        return out

    def encode(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a chunk of texts in a row and their counts."""
        if self.prefix:
            full = np.diff(off) > 0
            raw = np.insert(raw, off[:-1][full], 32)
            off = off + np.concatenate([[0], np.cumsum(full)])
        return self.cache.encode(raw, off)

    # -- decoding -----------------------------------------------------------------------------------------------------
    def _decoding(self) -> None:
        text = []
        for i, (p, t) in enumerate(zip(self.pieces, self.types, strict=True)):
            if t == BYTE:
                text.append(bytes([int(p[3:5], 16)]))
            elif t == CONTROL:
                text.append(b"")
            elif i == self.unknown:
                text.append(bytes(self.unknown_text))
            else:
                text.append(p.replace(SPACE, " ").encode())
        self.piece_size = np.array([len(t) for t in text], np.int64)
        self.piece_first = np.concatenate([[0], np.cumsum(self.piece_size)])[:-1]
        self.piece_bytes = np.frombuffer(b"".join(text), np.uint8)

    def decode(self, ids: np.ndarray, counts: np.ndarray) -> list[str]:
        """Texts of documents whose ids follow one another."""
        size = self.piece_size[ids]
        run = np.concatenate([[0], np.cumsum(size)])
        data = self.piece_bytes[np.repeat(self.piece_first[ids] - run[:-1], size) + np.arange(run[-1])].tobytes()
        ends = run[np.concatenate([[0], np.cumsum(counts)])].tolist()
        skip = 1 if self.prefix else 0
        return [data[a + (skip if data[a : a + 1] == b" " and a < b else 0) : b].decode("utf-8", "replace") for a, b in zip(ends[:-1], ends[1:], strict=True)]


def _lists(values: np.ndarray, counts: np.ndarray, null: np.ndarray) -> pa.Array:
    at = pa.array(np.concatenate([[0], np.cumsum(counts)]).astype(np.int32), mask=np.append(null, False))
    return pa.ListArray.from_arrays(at, pa.array(values.astype(np.int32)))


def _encode(path: str, kind: int | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = PieceModel.get(path, kind)
        for batch in batches:
            at = batch.num_columns - 1
            raw, off = buffers(batch.column(at))
            null = np.asarray(batch.column(at).is_null())
            for i, j in chunks(off, 1 << 20):
                p = off[i : j + 1]
                ids, n = model.encode(raw[p[0] : p[-1]], p - p[0])
                yield pa.RecordBatch.from_arrays([*[c.slice(i, j - i) for c in batch.columns[:at]], _lists(ids, n, null[i:j])], [*batch.schema.names[:at], "ids"])

    return run


def _decode(path: str, kind: int | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = PieceModel.get(path, kind)
        for batch in batches:
            at = batch.num_columns - 1
            whole = batch.column(at)
            ends = np.concatenate([[0], np.cumsum(np.asarray(whole.value_lengths().fill_null(0)).astype(np.int64))])
            for i, j in chunks(ends, 1 << 18):  # by ids: gathering the bytes takes many times their size
                column = whole.slice(i, j - i)
                texts = model.decode(np.asarray(column.flatten()).astype(np.int64), np.diff(ends[i : j + 1]))
                yield pa.RecordBatch.from_arrays([*[c.slice(i, j - i) for c in batch.columns[:at]], column, pa.array(texts, pa.string(), mask=np.asarray(column.is_null()))], [*batch.schema.names[:at], "ids", "decoded"])

    return run


def _ddl(df: DataFrame, columns: list[str]) -> str:
    return ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in columns)


def encode_pieces(docs: DataFrame, model: str, text: str = "text", keep: list[str] | None = None, kind: int | None = None) -> DataFrame:
    """docs -> the kept columns (all but the text by default; none may be called ids) and ids array<int>.

    model: path of a model file that every executor sees.
    """
    keep = [c for c in docs.columns if c != text] if keep is None else keep
    return docs.select(*[F.col(f"`{c}`") for c in keep], F.col(text).alias("__text")).mapInArrow(_encode(model, kind), ", ".join(x for x in (_ddl(docs, keep), "ids array<int>") if x))


def decode_pieces(encoded: DataFrame, model: str, keep: list[str] | None = None, kind: int | None = None) -> DataFrame:
    """encoded(..., ids) -> the kept columns, ids and decoded."""
    keep = [c for c in encoded.columns if c != "ids"] if keep is None else keep
    return encoded.select(*[F.col(f"`{c}`") for c in keep], "ids").mapInArrow(_decode(model, kind), ", ".join(x for x in (_ddl(encoded, keep), "ids array<int>, decoded string") if x))


def round_trip(docs: DataFrame, model: str, text: str = "text", keep: list[str] | None = None, kind: int | None = None) -> DataFrame:
    """decode_pieces of encode_pieces in one worker for each task, so a core holds one model and one cache, not two."""
    keep = [c for c in docs.columns if c != text] if keep is None else keep
    both = lambda batches: _decode(model, kind)(_encode(model, kind)(batches))
    return docs.select(*[F.col(f"`{c}`") for c in keep], F.col(text).alias("__text")).mapInArrow(both, ", ".join(x for x in (_ddl(docs, keep), "ids array<int>, decoded string") if x))


def _digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ids = batch.column(2)
        ends = np.concatenate([[0], np.cumsum(np.asarray(ids.value_lengths().fill_null(0)).astype(np.int64))])
        values, off = np.ascontiguousarray(np.asarray(ids.flatten())).astype("<u4"), ends
        crc = [zlib.crc32(values[a:b]) for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
        text = [None if t is None else zlib.crc32(t.encode()) for t in batch.column(3).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), ids.value_lengths().cast(pa.int64()), pa.array(crc, pa.int64(), mask=np.asarray(ids.is_null())), pa.array(text, pa.int64()), batch.column(1)], ["doc_id", "n_tokens", "ids_crc32", "decoded_crc32", "text_crc32"])


def op9_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from temporal_engine import _tokenizer_assets

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    docs = load(spark, sf_dir, "documents").select("doc_id", F.crc32(F.col("text").cast("binary")).cast("long").alias("text_crc32"), "text")
    # decoding and digests in one worker: ids and texts need not go through the JVM between them
    out = encode_pieces(docs, path).mapInArrow(lambda batches: _digests(_decode(path, None)(batches)), "doc_id long, n_tokens long, ids_crc32 long, decoded_crc32 long, text_crc32 long")
    return out.select("doc_id", "n_tokens", "ids_crc32", "decoded_crc32", F.expr("decoded_crc32 <=> text_crc32").alias("round_trip"))
