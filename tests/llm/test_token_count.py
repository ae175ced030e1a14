from hypothesis import given, settings
from hypothesis import strategies as st

from minimax_match.llm.packing import default_vocabulary
from minimax_match.llm.token_count import LongestMatch, byte_level_pieces, count_tokens


def greedy(word, vocabulary, mark=b""):
    at = n = 0
    while at < len(word):
        lead = mark if at else b""
        size = max((k for k in range(1, len(word) - at + 1) if lead + word[at : at + k] in vocabulary), default=0)
        if not size:
            return 1
        at, n = at + size, n + 1
    return n


pieces = st.sets(st.binary(min_size=1, max_size=5).map(lambda b: bytes(97 + x % 3 for x in b)), max_size=25)
word = st.binary(max_size=20).map(lambda b: bytes(97 + x % 3 for x in b))


@settings(max_examples=400, deadline=None)
@given(pieces, word)
def test_plain_vocabulary(vocabulary, w):
    assert LongestMatch(vocabulary).count(w) == greedy(w, vocabulary)


@settings(max_examples=400, deadline=None)
@given(pieces, pieces, word)
def test_marked_vocabulary(first, rest, w):
    vocabulary = first | {b"##" + x for x in rest}
    assert LongestMatch(vocabulary, b"##").count(w) == greedy(w, vocabulary, b"##")


def test_documents(spark, sf):
    vocabulary = set(byte_level_pieces(default_vocabulary()))
    longest = max(map(len, vocabulary))
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").limit(25).collect()]
    rows += [(1000, None), (1001, ""), (None, " \t x"), (1002, "a" * 5000), (1002, "a" * 5000), (1003, "😀é\x85 b")]
    docs = spark.createDataFrame([(d, t, 7) for d, t in rows], "doc_id long, text string, n_tokens int")

    def brute(text):
        words = (text or "").encode().split()
        total = 0
        for w in words:
            w = b" " + w
            at = 0
            while at < len(w):
                at += max(k for k in range(1, min(longest, len(w) - at) + 1) if w[at : at + k] in vocabulary)
                total += 1
        return len(words), total

    got = sorted((tuple(r) for r in count_tokens(docs).collect()), key=repr)
    assert got == sorted(((d, *brute(t)) for d, t in rows), key=repr)
    assert count_tokens(docs.where("false")).count() == 0
