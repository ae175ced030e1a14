import zlib

import numpy as np
import pytest
from tokenizers import Tokenizer

from minimax_match.llm import packing as pk

UNMODIFIED = Tokenizer.from_file(pk.default_vocabulary())


def windows(text):
    ids = UNMODIFIED.encode(text, add_special_tokens=False).ids + [1]
    return [(len(ids), s, zlib.crc32(np.array(ids[s : s + 2048], "<u4").tobytes())) for s in range(0, len(ids), 2048)]


@pytest.mark.parametrize("special_is_text", [True, False])
def test_long_runs(special_is_text):
    tokens = pk.TokenBytes(pk.default_vocabulary(), special_is_text)
    for text in ("x" + " " * 1_000_100 + "y", "\n" * 1_500_000):
        assert np.frombuffer(tokens.ids(text), "<u4").tolist() == UNMODIFIED.encode(text, add_special_tokens=False).ids


def test_query_equals_the_unmodified_library(spark):
    rows = [(1, "a <|endoftext|> b"), (2, "<|endoftext|>"), (3, "<|endoftext|><|endoftext|> x<|endoftext"), (4, " " * 1_000_100 + "end"), (5, "plain")]
    got = pk.pack(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    for d, text in rows:
        assert sorted((r.doc_tokens, r.start, r.ids_crc32) for r in got if r.doc_id == d) == windows(text)
    assert windows("<|endoftext|>")[0][0] == 2
