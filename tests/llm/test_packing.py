import zlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from minimax_match.llm import packing as pk

sizes = st.lists(st.integers(1, 40), max_size=30)


@settings(max_examples=200, deadline=None)
@given(sizes, st.integers(0, 60))
def test_fill_is_closest(lengths, room):
    values, counts = np.unique(np.array(lengths, np.int64), return_counts=True)
    taken = pk.fill(values[::-1], counts[::-1], room)
    reach = {0}
    for x in lengths:
        reach |= {r + x for r in reach if r + x <= room}
    assert all(n <= counts[::-1][i] for i, n in taken)
    assert sum(int(values[::-1][i]) * n for i, n in taken) == max(reach)


@settings(max_examples=100, deadline=None)
@given(sizes)
def test_every_piece_is_in_one_window(lengths):
    windows = pk.minimum_slack(np.array(lengths, np.int64), 40)
    assert sorted(i for w in windows for i in w) == list(range(len(lengths)))
    assert all(sum(lengths[i] for i in w) <= 40 for w in windows)


@settings(max_examples=200, deadline=None)
@given(st.text(st.characters(codec="utf-8"), max_size=80))
def test_ids_equal_the_tokenizers(text):
    assert np.frombuffer(TOKENS.ids(text), "<u4").tolist() == REFERENCE.encode(text, add_special_tokens=False).ids


TOKENS = pk.TokenBytes(pk.default_vocabulary())
REFERENCE = Tokenizer.from_file(pk.default_vocabulary())
REFERENCE.encode_special_tokens = True


def test_special_strings_are_text():
    assert np.frombuffer(TOKENS.ids("<|endoftext|>"), "<u4").tolist() == REFERENCE.encode("<|endoftext|>", add_special_tokens=False).ids


def check(rows, got):
    want = {}
    for d, t in rows:
        ids = REFERENCE.encode(t or "", add_special_tokens=False).ids + [1]
        want.setdefault(d, []).append(ids)
    by_window, covered = {}, {}
    for r in got:
        assert any(
            r.doc_tokens == len(ids) and zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes()) == r.ids_crc32 for ids in want[r.doc_id]
        )
        by_window.setdefault(r.sequence_id, []).append((r.offset, r.length))
        covered[r.doc_id] = covered.get(r.doc_id, 0) + r.length
    assert covered == {d: sum(map(len, x)) for d, x in want.items()}
    for pieces in by_window.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at and length > 0
            at += length
        assert at <= 2048
    return len(by_window), sum(covered.values())


def test_table(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    rows += [(1000, None), (1001, ""), (None, "x"), (1002, "long text " * 5000), (1003, "again"), (1003, "again")]
    docs = spark.createDataFrame([(d, t, 1, 2) for d, t in rows], "doc_id long, text string, g int, start int")
    got = pk.pack(docs).collect()
    windows, tokens = check(rows, got)
    assert windows <= -(-tokens // 2048) + 1
    assert sorted(map(repr, got)) == sorted(map(repr, pk.pack(docs.repartition(5)).collect()))
    assert pk.pack(docs.where("false")).count() == 0
