"""Special tokens in the texts of op8, against the library as it is called without settings."""

import zlib

import numpy as np
import pyarrow as pa
import pytest

from temporal_engine.llm import tokenbin
from temporal_engine.llm.queries import QUERIES
from temporal_engine.llm.textkernel import buffers

P = pytest.importorskip("temporal_engine._tokenizer_assets")
END = "<|endoftext|>"
TEXTS = [f"the end {END} of it", END, f"  {END}  ", f"a{END}b c", f"{END}{END}x\n{END}", "<|endo", "ftext|> y", f"é {END}日本 ", "plain  text", "", f"<|endoftext{END}|>", f"{END.upper()} no"]


def library(text):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(P.path("byte_bpe_50k.json")).encode(text, add_special_tokens=False).ids


def test_units_keep_special_tokens_whole():
    encoder = tokenbin.UnitEncoder.get(P.path("byte_bpe_50k.json"), literal=False)
    for end in (None, 2):
        ids, n = encoder.encode(*buffers(pa.array(TEXTS)), end)
        assert [x.tolist() for x in np.split(ids, np.cumsum(n)[:-1])] == [library(x) + [2] * (end is not None) for x in TEXTS]
    assert 50256 in library(TEXTS[0])


def test_query_gives_the_librarys_ids(spark, frame, tmp_path):
    frame(list(zip(range(len(TEXTS)), TEXTS, ["s"] * len(TEXTS), ["en"] * len(TEXTS), strict=True))).write.parquet(str(tmp_path / "documents.parquet"))
    at = 0
    for r, x in zip(sorted(QUERIES["op8_token_binary"](spark, str(tmp_path)).collect(), key=lambda r: r.doc_id), TEXTS, strict=True):
        ids = [*library(x), 2]
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)
