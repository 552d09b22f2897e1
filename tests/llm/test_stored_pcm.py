"""op5 stores the resampled audio, and its columns stay those computed in memory."""

from pathlib import Path

import numpy as np

from temporal_engine.llm import telephony
from temporal_engine.llm.queries import QUERIES
from temporal_engine.llm.shared import Scratch, shared_folder


def tables(spark):
    return {str(p) for p in Path(shared_folder(spark)).glob("media-*/pcm")}


def test_query_stores_the_resampled_audio(spark, frame, tmp_path):
    rows = [(1, "abc" * 50, None, None), (2, None, None, None), (3, "", None, None), (4, "é" * 32, None, None), (1, "abc", None, None)]
    docs = frame(rows)
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    before = tables(spark)
    got = QUERIES["op5_telephony"](spark, str(tmp_path))
    want = telephony.media_digest(telephony.text_media(docs))
    assert got.columns == want.columns and sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))
    (new,) = tables(spark) - before
    files = [telephony.parse_wav(bytes(r.pcm)) for r in spark.read.parquet(new).collect()]
    assert sorted(len(f[3]) for f in files) == sorted(4 * r.payload_bytes for r in want.collect()) and {f[:2] for f in files} == {(telephony.PCM, 16000)}


def test_other_formats_and_damaged_files(spark):
    pcm = (8000 * np.sin(np.arange(900) * 0.05)).astype(np.int16)
    files = [telephony.wav(telephony.ADPCM, telephony.adpcm_encode(pcm), 8000, 256, 900), telephony.wav(telephony.ALAW, telephony.compand(pcm, telephony.ALAW_PCM).tobytes()), b"RIFFxxxx", None]
    media = spark.createDataFrame([(k, 900, None if f is None else bytearray(f)) for k, f in enumerate(files)], "doc_id long, n_bytes long, media binary")
    got, want = telephony.stored_digest(media, Scratch(spark, "media")), telephony.media_digest(media)
    assert sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))
    assert [r.feature is None for r in want.orderBy("doc_id").collect()] == [False, False, True, True]
