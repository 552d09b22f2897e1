"""Operator 5: media columns of telephony audio.

A media column holds WAV files as binary values: mu-law (format 7), A-law (format 6), IMA ADPCM (format 17) or 16-bit PCM.
Mu-law and A-law are expanded by lookup tables of 256 entries made from their rules.  ADPCM blocks are independent, so all
blocks of a file are decoded together: one numpy step a sample, over all blocks.  Decoded audio is resampled by a polyphase
windowed sinc and stored as 16-bit PCM.

The query stores each text's bytes as mu-law samples (8 bits each, so nothing is lost), writes the media table to the shared
folder, reads it back and computes its columns from the bytes read, which it also reads as A-law samples and ADPCM blocks.  It also stores the resampled audio as a column of PCM files
there, and takes the numbers of the resampled audio from the files read back.

Defined cases: null text counts as empty; a payload is never empty (empty texts become 64 zero bytes); null or damaged media
decodes to null; repeated rows are separate; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, load
from .textkernel import buffers

PCM, ALAW, MULAW, ADPCM = 1, 6, 7, 17
UNIT = 64


def _mulaw_table() -> np.ndarray:
    code = ~np.arange(256, dtype=np.uint8)
    size = (((code & 0x0F).astype(np.int32) << 3) + 0x84 << ((code >> 4) & 7)) - 0x84
    return np.where(code & 0x80, -size, size).astype(np.int16)


def _alaw_table() -> np.ndarray:
    code = np.arange(256, dtype=np.uint8) ^ 0x55
    power, low = (code >> 4).astype(np.int32) & 7, (code & 0x0F).astype(np.int32)
    size = np.where(power == 0, (low << 4) + 8, (low << 4) + 0x108 << np.maximum(power - 1, 0))
    return np.where(code & 0x80, size, -size).astype(np.int16)


MULAW_PCM, ALAW_PCM = _mulaw_table(), _alaw_table()
#: Fixed values of the IMA ADPCM format: step sizes and changes of the step index.
ADPCM_STEP = np.array([7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118, 130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060, 1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484, 7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767], np.int64)
ADPCM_MOVE = np.array([-1, -1, -1, -1, 2, 4, 6, 8], np.int64)


def compand(pcm: np.ndarray, table: np.ndarray) -> np.ndarray:
    """Nearest code of a table for each sample: the way back from PCM."""
    order = np.argsort(table, kind="stable")
    levels = table[order].astype(np.int32)
    x = pcm.astype(np.int32)
    hi = np.clip(np.searchsorted(levels, x), 1, len(levels) - 1)
    return order[np.where(x - levels[hi - 1] <= levels[hi] - x, hi - 1, hi)].astype(np.uint8)


def _adpcm_step(nibble: np.ndarray, value: np.ndarray, index: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    step = ADPCM_STEP[index]
    change = (step >> 3) + np.where(nibble & 4, step, 0) + np.where(nibble & 2, step >> 1, 0) + np.where(nibble & 1, step >> 2, 0)
    value = np.clip(value + np.where(nibble & 8, -change, change), -32768, 32767)
    return value, np.clip(index + ADPCM_MOVE[nibble & 7], 0, 88)


def adpcm_decode(data: np.ndarray, block: int) -> np.ndarray:
    """Mono IMA ADPCM: each block is int16 first sample, uint8 step index, one spare byte, then two samples a byte, low half first.

    A short last block is decoded as far as it goes.
    """
    n = -(-len(data) // block)
    full = np.zeros((n, block), np.uint8)
    full.ravel()[: len(data)] = data
    value = full[:, :2].copy().view("<i2")[:, 0].astype(np.int64)
    index = np.minimum(full[:, 2], 88).astype(np.int64)
    out = np.zeros((n, 1 + 2 * (block - 4)), np.int16)
    out[:, 0] = value
    for k in range(2 * (block - 4)):
        nibble = (full[:, 4 + k // 2] >> (4 * (k % 2))) & 15
        value, index = _adpcm_step(nibble.astype(np.int64), value, index)
        out[:, 1 + k] = value
    short = n * block - len(data)
    flat = out.ravel()
    return flat[: len(flat) - 2 * short] if short else flat


def adpcm_encode(pcm: np.ndarray, block: int = 256) -> bytes:
    """All blocks together, like decoding; the last is filled up with its last sample."""
    per = 1 + 2 * (block - 4)
    n = max(1, -(-len(pcm) // per))
    x = np.concatenate([pcm, np.full(n * per - len(pcm), pcm[-1] if len(pcm) else 0, np.int16)]).reshape(n, per).astype(np.int64)
    out = np.zeros((n, block), np.uint8)
    jump = np.abs(np.diff(x[:, :9], axis=1)).max(axis=1)
    index = np.minimum(np.searchsorted(ADPCM_STEP, jump), 88)
    out[:, :2] = x[:, 0].astype("<i2")[:, None].view(np.uint8)
    out[:, 2] = index
    value = x[:, 0]
    for k in range(per - 1):
        step, gap = ADPCM_STEP[index], x[:, 1 + k] - value
        nibble = np.where(gap < 0, 8, 0) | np.minimum(np.abs(gap) * 4 // step, 7)
        value, index = _adpcm_step(nibble, value, index)
        out[:, 4 + k // 2] |= (nibble << (4 * (k % 2))).astype(np.uint8)
    return out.tobytes()


def wav(kind: int, data: bytes, rate: int = 8000, block: int = 1, samples: int | None = None) -> bytes:
    """A mono WAV file; block: bytes of an ADPCM block or of a sample."""
    bits = {PCM: 16, ADPCM: 4}.get(kind, 8)
    fmt = struct.pack("<HHIIHH", kind, 1, rate, rate * bits // 8, block, bits)
    if kind == ADPCM:
        fmt += struct.pack("<HH", 2, 1 + 2 * (block - 4))
    elif kind != PCM:
        fmt += struct.pack("<H", 0)
    fact = b"" if kind == PCM else b"fact" + struct.pack("<II", 4, len(data) if samples is None else samples)
    body = b"WAVEfmt " + struct.pack("<I", len(fmt)) + fmt + fact + b"data" + struct.pack("<I", len(data)) + data + b"\0" * (len(data) % 2)
    return b"RIFF" + struct.pack("<I", len(body)) + body


def parse_wav(media: bytes | None) -> tuple[int, int, int, bytes, int | None] | None:
    """Format, rate, block, stored samples and the sample count of a file; None if it is not one that is known here."""
    if not media or len(media) < 12 or media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        return None
    at, fmt, count = 12, None, None
    while at + 8 <= len(media):
        name, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if name == b"fmt " and size >= 16:
            fmt = struct.unpack_from("<HHIIHH", media, at + 8)
        elif name == b"fact" and size >= 4:
            count = struct.unpack_from("<I", media, at + 8)[0]
        elif name == b"data":
            if fmt is None or fmt[1] != 1 or fmt[0] not in (PCM, ALAW, MULAW, ADPCM):
                return None
            return fmt[0], fmt[2], fmt[4], media[at + 8 : at + 8 + size], count
        at += 8 + size + size % 2
    return None


def expand(kind: int, block: int, data: bytes, count: int | None = None) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    if kind == MULAW:
        return MULAW_PCM[raw]
    if kind == ALAW:
        return ALAW_PCM[raw]
    if kind == PCM:
        return raw[: len(raw) // 2 * 2].view("<i2")
    return adpcm_decode(raw, block)[:count]


def resample(pcm: np.ndarray, rate: int, to: int, taps: int = 16) -> np.ndarray:
    """Polyphase windowed sinc: one short filter for each phase of the output against the input."""
    if rate == to or not len(pcm):
        return pcm
    g = int(np.gcd(rate, to))
    up, down = to // g, rate // g
    n = -(-len(pcm) * up // down)
    cut = min(1.0, up / down)
    half = int(np.ceil(taps / 2 / cut))
    offset = np.arange(-half + 1, half + 1)
    x = np.concatenate([np.zeros(half - 1), pcm.astype(np.float32), np.zeros(half)])
    out = np.zeros(n, np.float32)
    for phase in range(min(up, n)):
        at = np.arange(phase, n, up) * down  # output places of this phase, in steps of 1 / up of an input sample
        first, part = at // up, (phase * down % up) / up
        t = offset - part
        f = cut * np.sinc(cut * t) * (0.5 + 0.5 * np.cos(np.pi * np.clip(t / half, -1, 1)))
        f = (f / f.sum()).astype(np.float32)
        y = np.zeros(len(at), np.float32)
        for k in range(2 * half):
            y += f[k] * x[first + k]
        out[phase::up] = y
    return np.clip(np.rint(out), -32768, 32767).astype(np.int16)


def _to_media(kind: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, off = buffers(batch.column(1))
            sizes = np.diff(off)
            media = []
            for a, n in zip(off.tolist(), sizes.tolist(), strict=False):
                pad = UNIT if n == 0 else -n % UNIT
                media.append(wav(kind, raw[a : a + n].tobytes() + b"\0" * pad))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes), pa.array(media, pa.binary())], ["row", "n_bytes", "media"])

    return run


def text_media(docs: DataFrame, row: str = "doc_id", text: str = "text", kind: int = MULAW) -> DataFrame:
    """docs -> (row, n_bytes, media): each text's bytes, filled up with zeros, as 8-bit samples of a mu-law or A-law file."""
    if kind not in (MULAW, ALAW):
        raise ValueError("only formats of 8 bits a sample hold bytes without loss")
    t = docs.schema[row].dataType.simpleString()
    return docs.select(F.col(row).alias("row"), F.col(text).alias("text")).mapInArrow(_to_media(kind), f"row {t}, n_bytes long, media binary").withColumnRenamed("row", row)


def _to_pcm(rate: int, limit: int = 1 << 25):
    """row, media and columns passed on -> row, columns passed on, pcm; in batches of about limit bytes of PCM."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept = [0, *range(2, batch.num_columns)]
            names = [batch.schema.names[c] for c in kept]
            out, size, first = [], 0, 0
            for k, x in enumerate(batch.column(1), 1):
                f = parse_wav(x.as_py())
                out.append(None if f is None else wav(PCM, resample(expand(f[0], f[2], f[3], f[4]), f[1], rate).astype("<i2").tobytes(), rate, 2))
                size += len(out[-1] or b"")
                if size >= limit or k == batch.num_rows:
                    part = batch.slice(first, k - first)
                    yield pa.RecordBatch.from_arrays([*[part.column(c) for c in kept], pa.array(out, pa.binary())], [*names, "pcm"])
                    out, size, first = [], 0, k

    return run


def store_pcm(media: DataFrame, rate: int = 16000, row: str = "doc_id", column: str = "media", keep: tuple[str, ...] = ()) -> DataFrame:
    """media -> (row, pcm), with the columns to keep between them: every file expanded, resampled and stored as a 16-bit PCM file."""
    kinds = ", ".join(f"`{c}` {media.schema[k].dataType.simpleString()}" for c, k in (("row", row), *zip(keep, keep, strict=True)))
    return media.select(F.col(row).alias("row"), F.col(column).alias("media"), *keep).mapInArrow(_to_pcm(rate), f"{kinds}, pcm binary").withColumnRenamed("row", row)


def _level(x: np.ndarray) -> int:
    return int(np.sqrt((x.astype(np.float64) ** 2).mean())) if len(x) else 0


def features(pcm: np.ndarray) -> str:
    """Samples, level, peak and zero crossings, in whole numbers."""
    peak = int(np.abs(pcm.astype(np.int32)).max()) if len(pcm) else 0
    return f"samples={len(pcm)};level={_level(pcm)};peak={peak};crossings={int(np.count_nonzero(np.diff(np.signbit(pcm))))}"


def wide_features(wide: np.ndarray) -> str:
    """Samples and level after resampling."""
    return f";wide_samples={len(wide)};wide_level={_level(wide)}"


def other_readings(payloads: list[bytes], block: int = UNIT, size: int = 1 << 22) -> Iterator[str]:
    """Levels of payloads read as A-law samples and as ADPCM blocks; the blocks of many payloads are decoded together."""
    at = 0
    while at < len(payloads):
        end, total = at, 0
        while end < len(payloads) and (end == at or total + len(payloads[end]) <= size):
            total, end = total + len(payloads[end]), end + 1
        data = np.frombuffer(b"".join(payloads[at:end]), np.uint8)
        blocks = np.concatenate([[0], np.cumsum([len(p) // block for p in payloads[at:end]])])
        wide, step = adpcm_decode(data, block), 2 * (block - 4) + 1
        flat = ALAW_PCM[data]
        for a, b in zip(blocks[:-1].tolist(), blocks[1:].tolist(), strict=True):
            yield f";alaw_level={_level(flat[a * block : b * block])};adpcm_samples={(b - a) * step};adpcm_level={_level(wide[a * step : b * step])}"
        at = end


DIGEST = ("payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature")


def _digest(rate: int | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[] for _ in range(6)]
            files = [(x.as_py(), parse_wav(x.as_py())) for x in batch.column(2)]
            # bytes stored as 8-bit samples are also read in the other formats
            whole = lambda f: f is not None and f[0] in (MULAW, ALAW) and len(f[3]) > 0 and len(f[3]) % UNIT == 0
            readings = other_readings([f[3] for _, f in files if whole(f)])
            for media, f in files:
                if f is None:
                    values = (None,) * 6
                else:
                    pcm = expand(f[0], f[2], f[3], f[4])
                    values = (len(f[3]), hashlib.sha256(f[3]).hexdigest(), zlib.crc32(f[3][-UNIT:]), len(media), hashlib.sha256(media).hexdigest(), features(pcm) + (next(readings) if whole(f) else "") + (wide_features(resample(pcm, f[1], rate)) if rate else ""))
                for c, v in zip(cols, values, strict=True):
                    c.append(v)
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
            # without a rate the files go on to where they are resampled
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *[pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], *([] if rate else [batch.column(2)])], ["row", "n_bytes", *DIGEST, *([] if rate else ["media"])])

    return run


def media_digest(media: DataFrame, rate: int | None = 16000, row: str = "doc_id") -> DataFrame:
    """media -> columns computed from the files; no rate: without features of resampled audio, and with the files."""
    t = media.schema[row].dataType.simpleString()
    kinds = f"row {t}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string{'' if rate else ', media binary'}"
    return media.select(F.col(row).alias("row"), "n_bytes", "media").mapInArrow(_digest(rate), kinds).withColumnRenamed("row", row)


def _add_wide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        at, out = batch.schema.names.index("feature"), []
        for x, y in zip(batch.column(at), batch.column("pcm"), strict=True):
            f = parse_wav(y.as_py())
            out.append(None if f is None else x.as_py() + wide_features(expand(f[0], f[2], f[3])))
        kept = [c for c in batch.schema.names if c != "pcm"]
        yield pa.RecordBatch.from_arrays([pa.array(out, pa.string()) if c == "feature" else batch.column(c) for c in kept], kept)


def stored_digest(media: DataFrame, scratch: Scratch, rate: int = 16000, row: str = "doc_id") -> DataFrame:
    """The columns of media_digest; the resampled audio is stored as a table of PCM files, and its features are of the files read back."""
    pcm = scratch.table(store_pcm(media_digest(media, None, row), rate, row, keep=("n_bytes", *DIGEST)), "pcm")
    return pcm.mapInArrow(_add_wide, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pcm.schema if f.name != "pcm"))


def op5_telephony(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "media")
    return stored_digest(scratch.table(text_media(load(spark, sf_dir, "documents")), "wav"), scratch)
