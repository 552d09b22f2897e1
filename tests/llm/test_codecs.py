"""Token files, SentencePiece and media: exact round trips and the libraries as referees."""

import hashlib
import zlib

import numpy as np
import pyarrow as pa
import pytest
from conftest import DATA

from temporal_engine.llm import sentencepiece, telephony, tokenbin
from temporal_engine.llm.queries import QUERIES
from temporal_engine.llm.shared import load
from temporal_engine.llm.textkernel import buffers

P = pytest.importorskip("temporal_engine._tokenizer_assets")
TRICKY = ["", " ", "  ", "a", "  a  b   ", "日本語 text é\n\n\tx", "😀 ok 😀😀", "aaaaaaaa bbbbbbbb", "don't it''s I'll", "x 　y,  z's <|endoftext|>k", "a\x1c b12,34 _c-d", "the \x00 end", "…" * 5 + " x", " " * 40 + "z", "l'été, n'a\tb", "u  v"]


def texts(spark):
    return [r.text or "" for r in load(spark, f"{DATA}/sf0.001", "documents").collect()][:60] + TRICKY


@pytest.mark.parametrize("n", [0, 1, 255, 256, 257, 3000])
def test_segment_round_trip(n):
    rng = np.random.default_rng(n)
    ids = rng.integers(0, 50257, n).astype(np.uint32)
    ids[rng.random(n) < 0.05] = 4_000_000_000
    cut = n // 3
    s = tokenbin.Segment(tokenbin.write_segment(np.array([7, 9]), np.array([cut, n - cut]), ids))
    assert (s.ids() == ids).all() and (s.document(1) == ids[cut:]).all() and s.doc_ids.tolist() == [7, 9]


def test_units_equal_the_library(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    all_ = texts(spark)
    ids, n = tokenbin.UnitEncoder.get(P.path("byte_bpe_50k.json")).encode(*buffers(pa.array(all_)), None)
    ends = np.cumsum(n)
    for x, a, b in zip(all_, ends - n, ends, strict=True):
        assert ids[a:b].tolist() == t.encode(x, add_special_tokens=False).ids, x


def test_token_table(spark, frame, tmp_path):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    t.encode_special_tokens = True
    rows = [(k, x, None, None) for k, x in enumerate(TRICKY * 4)] + [(None, "null id", None, None), (500, None, None, None), (500, None, None, None)]
    tokenbin.write_token_table(frame(rows), str(tmp_path / "t"), P.path("byte_bpe_50k.json"), segment_ids=40, partitions=3)
    got = sorted(tokenbin.read_token_table(spark, str(tmp_path / "t")).collect(), key=lambda r: r.start)
    at = 0
    for r, (k, x, _, _) in zip(got, sorted(rows, key=lambda r: -1 if r[0] is None else r[0]), strict=True):
        ids = [*t.encode(x or "", add_special_tokens=False).ids, 2]
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (k, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
    tokenbin.write_token_table(frame([]), str(tmp_path / "e"), P.path("byte_bpe_50k.json"))
    assert tokenbin.read_token_table(spark, str(tmp_path / "e")).count() == 0


def test_pieces_equal_the_library(spark):
    sp = pytest.importorskip("sentencepiece")
    path = P.path("piece_bpe_32k.model")
    lib, own = sp.SentencePieceProcessor(model_file=path), sentencepiece.PieceModel.get(path)
    all_ = texts(spark)
    ids, n = own.encode(*buffers(pa.array(all_)))
    back = own.decode(ids.astype(np.int64), n)
    ends = np.cumsum(n)
    for x, a, b, y in zip(all_, ends - n, ends, back, strict=True):
        want = lib.encode(x)
        assert ids[a:b].tolist() == want, x
        assert y == lib.decode(want) == x


def test_unigram_viterbi_is_the_best_sum():
    own = sentencepiece.PieceModel.get(P.path("piece_bpe_32k.model"), sentencepiece.UNIGRAM)
    for word in ("▁the", "▁hestering", "▁xyzzy", "▁é日b"):
        best = [(0.0, [])]
        for end in range(1, len(word) + 1):
            cand = []
            for start in range(max(0, end - own.longest), end):
                p = word[start:end]
                s = float(own.scores[own.id[p]]) if p in own.id else own.unknown_score if len(p) == 1 else None
                if s is not None:
                    cand.append((best[start][0] + s, [*best[start][1], own.id.get(p, -1)]))
            best.append(max(cand, key=lambda c: c[0]))
        got = own.viterbi(np.array([[ord(c) for c in word]], np.uint32))[0]
        total = sum(float(own.scores[i]) if i >= 0 else own.unknown_score for i in got)
        assert total == pytest.approx(best[-1][0])


def test_piece_columns(spark, frame):
    path = P.path("piece_bpe_32k.model")
    rows = [(1, "ab cd", "s", "en"), (2, None, None, None), (3, "", "s", None)]
    out = sentencepiece.decode_pieces(sentencepiece.encode_pieces(frame(rows), path), path)
    assert out.columns == ["doc_id", "source", "lang", "ids", "decoded"]
    got = {r.doc_id: (r.ids, r.decoded) for r in out.collect()}
    assert got[2] == (None, None) and got[3] == ([], "") and got[1][1] == "ab cd"
    q = QUERIES["op9_sentencepiece"](spark, f"{DATA}/sf0.001").toPandas()
    assert q.round_trip.all() and len(q) == 200


def test_companding_tables():
    # a few fixed points of either code, and that the tables are their own inverse
    assert telephony.MULAW_PCM[[0x00, 0x7F, 0x80, 0xFF]].tolist() == [-32124, 0, 32124, 0]
    assert telephony.ALAW_PCM[[0x55, 0xD5, 0x2A, 0xAA]].tolist() == [-8, 8, -32256, 32256]
    for table in (telephony.MULAW_PCM, telephony.ALAW_PCM):
        assert (table[telephony.compand(table, table)] == table).all()


def adpcm_scalar(data, block):
    out = []
    for k in range(0, len(data), block):
        b = data[k : k + block]
        value, index = int.from_bytes(b[:2], "little", signed=True), min(b[2], 88)
        out.append(value)
        for byte in b[4:]:
            for nib in (byte & 15, byte >> 4):
                step = int(telephony.ADPCM_STEP[index])
                d = (step >> 3) + (step if nib & 4 else 0) + (step >> 1 if nib & 2 else 0) + (step >> 2 if nib & 1 else 0)
                value = max(-32768, min(32767, value - d if nib & 8 else value + d))
                index = max(0, min(88, index + int(telephony.ADPCM_MOVE[nib & 7])))
                out.append(value)
    return out


def test_adpcm_blocks():
    rng = np.random.default_rng(4)
    data = rng.integers(0, 256, 64 * 5 + 20, dtype=np.uint8)
    assert telephony.adpcm_decode(data, 64).tolist() == adpcm_scalar(data.tobytes(), 64)
    tone = (8000 * np.sin(np.arange(3000) * 0.05)).astype(np.int16)
    back = telephony.adpcm_decode(np.frombuffer(telephony.adpcm_encode(tone), np.uint8), 256)[:3000]
    assert np.abs(back.astype(int) - tone).max() < 200


def test_resampling():
    t = np.arange(4000)
    tone = (8000 * np.sin(t * 0.05)).astype(np.int16)
    up = telephony.resample(tone, 8000, 16000)
    assert len(up) == 8000 and np.abs(up[200:-200] - 8000 * np.sin(np.arange(8000) * 0.025)[200:-200]).max() < 20
    assert len(telephony.resample(tone, 16000, 8000)) == 2000 and len(telephony.resample(tone, 8000, 11025)) == 5513
    assert len(telephony.resample(tone[:0], 8000, 16000)) == 0


def test_media_columns(spark, frame):
    rows = [(1, "abc", None, None), (2, None, None, None), (3, "", None, None), (4, "é" * 32, None, None), (5, "abc", None, None)]
    media = telephony.text_media(frame(rows))
    got = {r.doc_id: r for r in telephony.media_digest(media).collect()}
    for k, x, _, _ in rows:
        raw = (x or "").encode()
        pay = raw + b"\0" * (64 if not raw else -len(raw) % 64)
        assert (got[k].n_bytes, got[k].payload_bytes, got[k].payload_sha256, got[k].tail_crc32) == (len(raw), len(pay), hashlib.sha256(pay).hexdigest(), zlib.crc32(pay[-64:]))
    assert got[1].media_sha256 == got[5].media_sha256 and got[1].feature == got[5].feature
    pcm = {r.doc_id: telephony.parse_wav(r.pcm) for r in telephony.store_pcm(media).collect()}
    assert pcm[1][:2] == (telephony.PCM, 16000) and len(pcm[1][3]) == 64 * 2 * 2
    bad = spark.createDataFrame([(1, bytearray(b"RIFFxxxx")), (2, None)], "doc_id long, media binary")
    assert {r.pcm for r in telephony.store_pcm(bad).collect()} == {None}
    tone = telephony.wav(telephony.ADPCM, telephony.adpcm_encode(np.zeros(900, np.int16)), 8000, 256, 900)
    one = spark.createDataFrame([(1, bytearray(tone))], "doc_id long, media binary")
    assert len(telephony.parse_wav(telephony.store_pcm(one).first().pcm)[3]) == 900 * 2 * 2
    assert telephony.text_media(frame([])).count() == 0
