"""Word-piece counts by a linear longest-match automaton.

Greedy longest-match tokenisation takes the longest vocabulary entry at each place of a word. The automaton is a
trie of the vocabulary in which every node has a failure link and the number of pieces that are settled when
it is followed, both computed once. A word is then counted in one pass over its bytes: no piece is built and no
byte is read twice. Entries for the inside of a word may carry a continuation mark (as ``##``); they hang
under a root of their own. A word that cannot be covered counts as one unknown piece.

Scale: one pass without a shuffle; the automaton is built on each worker from the vocabulary file, whose size
doesn't depend on the data. Counts of words are remembered in a bounded table.
"""

from __future__ import annotations

import json
from collections.abc import Iterable

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minimax_match.llm.packing import byte_letters, default_vocabulary

CACHE = 400_000
CHUNK = 1 << 22


class LongestMatch:
    """Automaton over byte strings; count(word) is the number of greedy pieces."""

    def __init__(self, vocabulary: Iterable[bytes], continuation: bytes = b""):
        #: Target by node * 256 + byte; node 0 starts words, node `inside` the rest of a word.
        self.step: dict[int, int] = {}
        self.inside = 1 if continuation else 0
        parent, letter, entry = [0] * (self.inside + 1), [0] * (self.inside + 1), [False] * (self.inside + 1)
        for piece in vocabulary:
            node = 0
            if continuation and piece.startswith(continuation):
                node, piece = 1, piece[len(continuation) :]
            if not piece:
                continue
            for c in piece:
                following = self.step.get(node << 8 | c)
                if following is None:
                    following = self.step[node << 8 | c] = len(parent)
                    parent.append(node)
                    letter.append(c)
                    entry.append(False)
                node = following
            entry[node] = True
        children: list[list[int]] = [[] for _ in parent]
        for node in range(self.inside + 1, len(parent)):
            children[parent[node]].append(node)
        self.link: list[int] = [-1] * len(parent)
        self.popped: list[int] = [0] * len(parent)
        level = [c for root in range(self.inside + 1) for c in children[root]]
        while level:
            for node in level:
                if entry[node]:
                    self.link[node], self.popped[node] = self.inside, 1
                    continue
                above, c = parent[node], letter[node]
                popped, at = self.popped[above], self.link[above]
                while at >= 0 and (at << 8 | c) not in self.step:
                    popped += self.popped[at]
                    at = self.link[at]
                if at >= 0:
                    self.link[node], self.popped[node] = self.step[at << 8 | c], popped
            level = [c for node in level for c in children[node]]

    def count(self, word: bytes) -> int:
        step, link, popped = self.step, self.link, self.popped
        node = total = 0
        for c in word:
            following = step.get(node << 8 | c)
            while following is None:
                total += popped[node]
                node = link[node]
                if node < 0:
                    return 1
                following = step.get(node << 8 | c)
            node = following
        while node > self.inside:
            total += popped[node]
            node = link[node]
        return 1 if node < 0 else total


def byte_level_pieces(vocabulary: str) -> list[bytes]:
    """Pieces of a byte-level vocabulary file as bytes; a leading space marks the start of a word."""
    with open(vocabulary, encoding="utf-8") as file:
        vocab = json.load(file)["model"]["vocab"]
    plain = byte_letters()
    return [bytes(plain[c] for c in p) for p in vocab if all(c in plain for c in p) and p != "<|endoftext|>"]


def count_tokens(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", vocabulary: str | None = None) -> DataFrame:
    """(doc_id, n_words, n_tokens) of each row: greedy pieces of each word with a space before it.

    Words are runs of anything but ASCII white space. A null or empty text has 0 of both. Repeated rows and
    null ids are kept; an empty table gives an empty result; other columns are ignored.
    """
    path = vocabulary or default_vocabulary()
    kind = docs.schema[doc_id].dataType.simpleString()
    docs = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).cast("binary").alias("t"))

    def run(batches):
        automaton, known = LongestMatch(byte_level_pieces(path)), {}

        def of(data: bytes) -> tuple[int, int]:
            words = total = 0
            tail = b""
            for at in range(0, len(data), CHUNK):
                part = tail + data[at : at + CHUNK]
                tail = b""
                if at + CHUNK < len(data) and not part[-1:].isspace():  # the last word may go on
                    tail = part.split()[-1]
                    part = part[: len(part) - len(tail)]
                found = part.split()
                words += len(found)
                try:
                    total += sum(map(known.__getitem__, found))
                except KeyError:
                    if len(known) > CACHE:
                        known.clear()
                    for w in found:
                        if w not in known:
                            known[w] = automaton.count(b" " + w)
                    total += sum(map(known.__getitem__, found))
            return words, total

        for b in batches:
            counts = [of(t.as_py()) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([c[0] for c in counts], pa.int64()), pa.array([c[1] for c in counts], pa.int64())],
                names=["doc_id", "n_words", "n_tokens"],
            )

    return docs.mapInArrow(run, f"doc_id {kind}, n_words long, n_tokens long")


def op3_token_count(spark, sf_dir: str) -> DataFrame:
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"))
