import hashlib
import zlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from minimax_match.llm import media_avi as avi


@settings(max_examples=60, deadline=None)
@given(st.lists(st.binary(max_size=3000), min_size=1, max_size=5))
def test_exact_round_trip(data):
    payloads = [avi.padded(d) for d in data]
    files = avi.encode_payloads(payloads)
    assert [p for p, _ in avi.decode_files(files)] == payloads
    assert avi.encode_payloads(payloads[:1]) == files[:1]


def test_bounded_batches_change_nothing(monkeypatch):
    payloads = [bytes(np.random.default_rng(i).integers(0, 256, 64 * 70, dtype=np.uint8)) for i in range(3)]
    whole = avi.encode_payloads(payloads)
    monkeypatch.setattr(avi, "BATCH_BYTES", 64 * 20)
    assert avi.encode_payloads(payloads) == whole
    assert [p for p, _ in avi.decode_files(whole)] == payloads


def test_index_and_images_are_read():
    (file,) = avi.encode_payloads([bytes(range(256)) * 8])
    images, size = avi.read_avi(file)
    assert (len(images), size, images[0].width, images[0].height) == (2, 2048, 64, 16)
    assert file[:4] == b"RIFF" and int.from_bytes(file[4:8], "little") == len(file) - 8


def test_shots():
    frames = np.repeat(np.array([10, 10, 10, 200, 200, 90], np.uint8), 64 * 16).reshape(6, 16, 64)
    assert avi.find_shots(avi.frame_changes(frames)) == [(0, 2), (3, 4), (5, 5)]
    # a steady flicker raises the threshold: only the larger change is a cut
    assert avi.find_shots(np.array([0.2, 0.24, 0.2, 0.24, 0.9, 0.2])) == [(0, 4), (5, 6)]
    assert avi.find_shots(np.zeros(0)) == [(0, 0)]


def brute(text):
    data = (text or "").encode()
    pad = data + b"\0" * (max(64, -(-len(data) // 64) * 64) - len(data))
    return len(data), len(pad), hashlib.sha256(pad).hexdigest(), zlib.crc32(pad[-64:])


def test_table(spark):
    rows = [(1, None, "a"), (2, "", "b"), (3, "x" * 64, "c"), (None, "é" * 33, None), (5, "long " * 40000, "d"), (5, "long " * 40000, "d"), (6, "\0", "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, media string")
    made = avi.to_media(docs)
    got = {(r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in avi.payload_digests(made).collect()}
    assert got == {(d, *brute(t)) for d, t, _ in rows}
    same = [r for r in avi.payload_digests(made).collect() if r.doc_id == 5]
    assert len(same) == 2 and same[0] == same[1]
    cut = avi.clips(made).where("doc_id = 5").orderBy("first_frame").collect()
    assert cut[0].start_s == 0 and all(a.end_s == b.start_s for a, b in zip(cut, cut[1:]) if b.clip == a.clip + 1)
    empty = docs.where("false")
    assert avi.payload_digests(avi.to_media(empty)).count() == 0 and avi.clips(avi.to_media(empty)).count() == 0
