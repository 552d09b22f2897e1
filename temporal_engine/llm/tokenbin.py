"""Operator 8: token ids in a binary format of patched frame-of-reference blocks.

A segment holds the ids of consecutive documents, in ascending doc_id order, in blocks of 256: a block stores its minimum,
the differences from it packed at the width that the given percentile of them needs, and the few that need more as a list
of exceptions (place and high bits).  An index gives the byte at which each block starts, so a block, and with it any
document, is read alone.  Document ids and lengths lie in the header.  Segments are rows of a Parquet table in the shared
folder: writing goes through Spark's commit protocol, so lost or repeated tasks leave no half file.

Encoding goes through the tokenizers library for each distinct unit of a task's texts, not for each occurrence: units are cut
where the tokenizer's own pre-splitting always cuts (before white space behind a character that is none, and behind an ASCII
letter where no letter or digit follows), so a text's ids are its units' ids in a row.  Units are told apart by a 64-bit hash.
Unless ``literal``, a text that holds one of the file's added tokens goes through the library whole, which takes them out first.

Layout of a segment, all little-endian, in this order:
  4 bytes  "PFR1"
  uint32   block size, number of documents
  uint64   number of ids
  int64    doc_id of each document (a null one as the smallest int64)
  uint32   ids of each document
  uint32   first byte of each block behind this index, and the end of the last
  blocks:  uint32 minimum, uint8 width, uint8 spare, uint16 exceptions; packed words (uint64); uint16 places; uint32 high bits

Defined cases: null text counts as empty and gives the end id alone; null doc_id sorts first; repeated rows are documents of
their own (rows that agree in doc_id follow one another by a checksum of their ids); an empty table gives an empty result.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import Scratch, load
from .textkernel import U, buffers, chunks
from .units import UnitCache

MAGIC, BLOCK, NO_ID = b"PFR1", 256, -(1 << 63)
SEGMENT_IDS = 1 << 20
END_ID = 2
#: Parts for each task that writes; segments (a row of four numbers each) up to which their list is broadcast.
PARTS, MOST_BROADCAST = 4, 1 << 20


def _pack(v: np.ndarray, width: int) -> np.ndarray:
    """v(rows, BLOCK) of uint64 below 2 ** width -> (rows, BLOCK * width / 64) words."""
    out = np.zeros((len(v), BLOCK * width // 64), U)
    for i in range(BLOCK):
        word, shift = divmod(i * width, 64)
        out[:, word] |= v[:, i] << U(shift)
        if shift + width > 64:
            out[:, word + 1] |= v[:, i] >> U(64 - shift)
    return out


def _unpack(words: np.ndarray, width: int) -> np.ndarray:
    out = np.zeros((len(words), BLOCK), U)
    for i in range(BLOCK):
        word, shift = divmod(i * width, 64)
        x = words[:, word] >> U(shift)
        if shift + width > 64:
            x = x | (words[:, word + 1] << U(64 - shift))
        out[:, i] = x & U((1 << width) - 1)
    return out


def _widths(x: np.ndarray) -> np.ndarray:
    return np.ceil(np.log2(x.astype(np.float64) + 1)).astype(np.int64)


def encode_blocks(ids: np.ndarray, percentile: float = 90.0) -> tuple[np.ndarray, bytes]:
    """ids (uint32) -> starts of the blocks (one past the end last) and their bytes.  The last block is filled up with its last id."""
    n = -(-len(ids) // BLOCK)
    if n == 0:
        return np.zeros(1, np.uint32), b""
    v = np.concatenate([ids, np.full(n * BLOCK - len(ids), ids[-1], ids.dtype)]).astype(U).reshape(n, BLOCK)
    low = v.min(axis=1)
    v = v - low[:, None]
    need = np.sort(_widths(v), axis=1)
    width = need[:, min(BLOCK - 1, int(np.ceil(BLOCK * percentile / 100)) - 1)]
    high = v >> width[:, None].astype(U)
    row, place = np.nonzero(high)
    many = np.bincount(row, minlength=n)
    packed: dict[int, bytes] = {}
    for w in np.unique(width):
        rows = np.flatnonzero(width == w)
        words = _pack(v[rows] & U((1 << int(w)) - 1), int(w)) if w else np.zeros((len(rows), 0), U)
        packed.update(zip(rows.tolist(), (x.tobytes() for x in words), strict=True))
    at = np.concatenate([[0], np.cumsum(many)])
    heads = np.zeros(n, np.dtype([("low", "<u4"), ("width", "u1"), ("spare", "u1"), ("many", "<u2")]))
    heads["low"], heads["width"], heads["many"] = low, width, many
    places, rest = place.astype("<u2"), high[row, place].astype("<u4")
    parts = [heads[k].tobytes() + packed[k] + places[at[k] : at[k + 1]].tobytes() + rest[at[k] : at[k + 1]].tobytes() for k in range(n)]
    starts = np.concatenate([[0], np.cumsum([len(p) for p in parts])]).astype("<u4")
    return starts, b"".join(parts)


def decode_blocks(starts: np.ndarray, data: np.ndarray, first: int = 0, last: int | None = None) -> np.ndarray:
    """Ids of the blocks first to last (all by default); data: the bytes behind the index."""
    last = len(starts) - 1 if last is None else last
    n = last - first
    if n <= 0:
        return np.zeros(0, np.uint32)
    s = starts[first:last].astype(np.int64)
    head = data[s[:, None] + np.arange(8)].copy().view(np.dtype([("low", "<u4"), ("width", "u1"), ("spare", "u1"), ("many", "<u2")]))[:, 0]
    out = np.zeros((n, BLOCK), U)
    for w in np.unique(head["width"]):
        rows = np.flatnonzero(head["width"] == w)
        if w:
            size = BLOCK * int(w) // 8
            out[rows] = _unpack(data[s[rows][:, None] + 8 + np.arange(size)].copy().view(U), int(w))
    for k in np.flatnonzero(head["many"]):
        a, m = int(s[k]) + 8 + BLOCK * int(head["width"][k]) // 8, int(head["many"][k])
        place = data[a : a + 2 * m].copy().view("<u2")
        out[k, place] |= data[a + 2 * m : a + 6 * m].copy().view("<u4").astype(U) << U(head["width"][k])
    return (out + head["low"][:, None].astype(U)).astype(np.uint32).ravel()


def write_segment(doc_ids: np.ndarray, lengths: np.ndarray, ids: np.ndarray, percentile: float = 90.0) -> bytes:
    starts, body = encode_blocks(ids, percentile)
    head = MAGIC + np.array([BLOCK, len(doc_ids)], "<u4").tobytes() + np.array([len(ids)], "<u8").tobytes()
    return b"".join([head, doc_ids.astype("<i8").tobytes(), lengths.astype("<u4").tobytes(), starts.tobytes(), body])


class Segment:
    """Reader of a segment: whole, or one document by its place."""

    def __init__(self, data: bytes):
        raw = np.frombuffer(data, np.uint8)
        if data[:4] != MAGIC:
            raise ValueError("not a segment of token ids")
        block, docs = np.frombuffer(data, "<u4", 2, 4)
        if block != BLOCK:
            raise ValueError(f"block size {block}")
        self.n_ids = int(np.frombuffer(data, "<u8", 1, 12)[0])
        self.doc_ids = np.frombuffer(data, "<i8", docs, 20)
        self.lengths = np.frombuffer(data, "<u4", docs, 20 + 8 * int(docs))
        self.starts = np.frombuffer(data, "<u4", -(-self.n_ids // BLOCK) + 1, 20 + 12 * int(docs))
        self.body = raw[20 + 12 * int(docs) + self.starts.nbytes :]

    def ids(self) -> np.ndarray:
        return decode_blocks(self.starts, self.body)[: self.n_ids]

    def document(self, place: int) -> np.ndarray:
        a = int(self.lengths[:place].sum())
        b = a + int(self.lengths[place])
        first = a // BLOCK
        return decode_blocks(self.starts, self.body, first, -(-b // BLOCK))[a - first * BLOCK : b - first * BLOCK]


_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True
_OTHER = np.zeros(256, bool)
_OTHER[33:127] = True
_OTHER &= ~_LETTER
_OTHER[48:58] = False


def _behind_letters(raw: np.ndarray) -> np.ndarray:
    out = np.zeros(len(raw), bool)
    out[1:] = _LETTER[raw[:-1]] & _OTHER[raw[1:]]
    return out


class UnitEncoder(UnitCache):
    """The tokenizers library behind a cache of units; kept by a worker process from task to task."""

    _of: dict[tuple[str, bool], UnitEncoder] = {}

    def __init__(self, path: str, max_units: int = 1 << 20, literal: bool = True):
        """literal: special tokens in a text are text; else they get their own ids, as in the library's call without settings."""
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = literal
        added = self.tokenizer.get_added_tokens_decoder().values()
        self.whole = [t.content.encode() for t in added if not (literal and t.special)]
        self.model = self.tokenizer.model
        super().__init__(self._units, extra_cuts=_behind_letters, max_units=max_units)

    @classmethod
    def get(cls, path: str, literal: bool = True) -> UnitEncoder:
        if (path, literal) not in cls._of:
            cls._of[path, literal] = cls(path, literal=literal)
        return cls._of[path, literal]

    def _holders(self, data: bytes, off: np.ndarray) -> list[int]:
        """Documents that hold an added token whole; one that a document's end cuts is none."""
        found: set[int] = set()
        for token in self.whole:
            at = data.find(token)
            while at >= 0:
                k = int(np.searchsorted(off, at, "right")) - 1
                if at + len(token) <= off[k + 1]:
                    found.add(k)
                    at = data.find(token, int(off[k + 1]))
                else:
                    at = data.find(token, at + 1)
        return sorted(found)

    def encode(self, raw: np.ndarray, off: np.ndarray, end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        ids, n = super().encode(raw, off, end_id)
        data = raw.tobytes() if self.whole else b""
        held = self._holders(data, off)
        if not held:
            return ids, n
        tail, ends, parts, at = [] if end_id is None else [end_id], np.cumsum(n), [], 0
        for k, e in zip(held, self.tokenizer.encode_batch_fast([data[off[k] : off[k + 1]].decode("utf-8", "replace") for k in held], add_special_tokens=False), strict=True):
            parts += [ids[at : ends[k] - n[k]], np.array([*e.ids, *tail], np.uint32)]
            at, n[k] = ends[k], len(e.ids) + len(tail)
        return np.concatenate([*parts, ids[at:]]), n

    def _units(self, units: list[bytes]) -> list:
        lists: list = [None] * len(units)
        other = []
        for k, u in enumerate(units):
            w = u[1:] if u[:1] == b" " else u
            if w.isalpha() and w.isascii():  # one piece for certain: straight to the library's merges
                lists[k] = [t.id for t in self.model.tokenize(("Ġ" if len(w) < len(u) else "") + w.decode())]
            else:
                other.append(k)
        for k, e in zip(other, self.tokenizer.encode_batch_fast([units[k].decode("utf-8", "replace") for k in other], add_special_tokens=False) if other else (), strict=True):
            lists[k] = e.ids
        return lists


def _encoded(path: str, end_id: int, bounds: np.ndarray, literal: bool = True):
    """Each document's part (by the bounds of doc_id), a tie breaker, and its ids in the smallest width that holds the vocabulary."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = UnitEncoder.get(path, literal)
        width = "<u2" if max(encoder.tokenizer.get_vocab_size(), end_id + 1) <= 1 << 16 else "<u4"
        for batch in batches:
            raw, off = buffers(batch.column(1))
            doc_ids = np.asarray(batch.column(0).cast(pa.int64()).fill_null(NO_ID))
            parts = np.searchsorted(bounds, doc_ids, "right")
            for i, j in chunks(off, 1 << 20):
                p = off[i : j + 1]
                ids, n = encoder.encode(raw[p[0] : p[-1]], p - p[0], end_id)
                data = ids.astype(width).tobytes()
                ends = np.concatenate([[0], np.cumsum(n)]) * np.dtype(width).itemsize
                each = pa.Array.from_buffers(pa.binary(), j - i, [None, pa.py_buffer(ends.astype(np.int32).tobytes()), pa.py_buffer(data)])
                tie = [zlib.crc32(x) for x in (memoryview(data)[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True))]
                yield pa.RecordBatch.from_arrays([pa.array(parts[i:j], pa.int32()), pa.array(doc_ids[i:j]), pa.array(tie, pa.int64()), pa.array(n), each], ["part", "doc_id", "tie", "n", "ids"])

    return run


def _segments(segment_ids: int, percentile: float):
    """Rows sorted by part and doc_id -> segments of about segment_ids ids; none holds two parts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, no = None, 0
        ids, lengths, keys, held = [], [], [], 0

        def close() -> pa.RecordBatch:
            data = write_segment(np.concatenate(keys), np.concatenate(lengths), np.concatenate(ids), percentile)
            return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([no], pa.int32()), pa.array([held], pa.int64()), pa.array([sum(map(len, keys))], pa.int64()), pa.array([data], pa.binary())], ["part", "no", "n_ids", "n_docs", "data"])

        for batch in batches:
            parts, doc_ids, n = (np.asarray(batch.column(c)) for c in ("part", "doc_id", "n"))
            raw, off = buffers(batch.column("ids"))
            edges = np.flatnonzero(np.diff(parts)) + 1
            steps = np.unique(np.concatenate([[0, len(parts)], edges, *[np.searchsorted(off, np.arange(0, off[-1], 1 << 20))]]))
            for i, j in zip(steps[:-1].tolist(), steps[1:].tolist(), strict=True):
                if part is not None and parts[i] != part:
                    if held:
                        yield close()
                    ids, lengths, keys, held, no = [], [], [], 0, 0
                part = int(parts[i])
                size = int((off[j] - off[i]) // max(n[i:j].sum(), 1)) or 4
                x = raw[off[i] : off[j]].copy().view("<u2" if size == 2 else "<u4").astype(np.uint32)
                ids.append(x)
                lengths.append(n[i:j])
                keys.append(doc_ids[i:j])
                held += len(x)
                if held >= segment_ids:
                    yield close()
                    ids, lengths, keys, held, no = [], [], [], 0, no + 1
        if held:
            yield close()

    return run


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for first, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            s = Segment(data.as_py())
            ids, ends = np.ascontiguousarray(s.ids()), np.cumsum(s.lengths.astype(np.int64))
            starts = ends - s.lengths
            crc = [zlib.crc32(ids[a:b]) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
            key = pa.array(s.doc_ids, mask=s.doc_ids == NO_ID)
            yield pa.RecordBatch.from_arrays([key, pa.array(first + starts), pa.array(s.lengths.astype(np.int64)), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])


def write_token_table(docs: DataFrame, path: str, tokenizer: str, end_id: int = END_ID, segment_ids: int = SEGMENT_IDS, percentile: float = 90.0, partitions: int | None = None, key: str = "doc_id", text: str = "text", literal: bool = True) -> None:
    """docs -> a Parquet table of segments at path: (part, no) in order hold the documents in ascending order of the key.

    tokenizer: path of a tokenizers file that every executor sees; literal: special tokens in a text are text.
    """
    rows = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    n = partitions or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    # bounds of the parts from doc_id alone; texts are read once, and their ids, not the texts, are shuffled; several parts a
    # task, as part numbers are dealt by their hash
    parts = PARTS * n
    cuts = rows.agg(F.percentile_approx("doc_id", [k / parts for k in range(1, parts)], 10000)).first()[0] if parts > 1 else None
    encoded = rows.mapInArrow(_encoded(tokenizer, end_id, np.unique(np.array(cuts or [], np.int64)), literal), "part int, doc_id long, tie long, n long, ids binary")
    table = encoded.repartition(n, "part").sortWithinPartitions("part", "doc_id", "tie").mapInArrow(_segments(segment_ids, percentile), "part int, no int, n_ids long, n_docs long, data binary")
    table.write.mode("overwrite").option("compression", "none").option("parquet.enable.dictionary", "false").parquet(path)


def read_token_table(spark: SparkSession, path: str) -> DataFrame:
    """The table's documents: (doc_id, start, n_tokens, ids_crc32), start: ids of all documents before it."""
    t = spark.read.schema("part int, no int, n_ids long, n_docs long, data binary").parquet(path)
    # one row a segment of a million ids: first within a part, then over the parts
    inside = Window.partitionBy("part").orderBy("no").rowsBetween(Window.unboundedPreceding, -1)
    small = t.select("part", "no", "n_ids")
    parts = small.groupBy(F.col("part").alias("p")).agg(F.sum("n_ids").alias("ids"))
    before = parts.select("p", F.coalesce(F.sum("ids").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("part_first"))
    firsts = small.select("part", "no", F.coalesce(F.sum("n_ids").over(inside), F.lit(0)).alias("s")).join(before, F.col("part") == F.col("p")).select(F.col("part").alias("p"), F.col("no").alias("q"), (F.col("s") + F.col("part_first")).alias("first"))
    # the list of segments is small beside them: it travels to the tasks while its rows, which are counted, are few
    if small.count() <= MOST_BROADCAST:
        firsts = F.broadcast(firsts)
    joined = t.join(firsts, (F.col("part") == F.col("p")) & (F.col("no") == F.col("q"))).select("first", "data")
    return joined.mapInArrow(_read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op8_token_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    from temporal_engine import _tokenizer_assets

    path = f"{Scratch(spark, 'tokens').root}/segments"
    write_token_table(load(spark, sf_dir, "documents"), path, _tokenizer_assets.path("byte_bpe_50k.json"), literal=False)
    return read_token_table(spark, path)
