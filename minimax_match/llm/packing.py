"""Pack tokenised documents into windows by minimum bin slack.

Every document is cut into whole windows and one remainder. Whole windows stand alone; the remainders of a
group of documents form a multiset of lengths. A window is opened with the longest remainder left; a
subset-sum dynamic program over the multiset, held as one integer of capacity+1 bits a distinct length and
count, finds the fill closest to capacity, and backtracking through its stages yields how many of each length
to take. It stops as soon as the window can be full.

Scale: one pass over the texts emits only (doc, start, length, crc) rows; token ids never leave the worker.
Documents are dealt to groups by a hash of their id, about GROUP_DOCS a group, so a group holds a bounded number
of remainders at any size of input and wastes less than one window.
"""

from __future__ import annotations

import json
import zlib
from collections import defaultdict
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CAPACITY = 2048
END_ID = 1
GROUP_DOCS = 4096
#: The public pattern of byte-level pre-tokenizers.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


def default_vocabulary() -> str:
    from minimax_match import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class TokenBytes:
    """Token ids of texts as little-endian unsigned 32-bit bytes.

    The vocabulary file of the byte-level tokenizer is read, and its pieces are handed to an encoder of the
    same merges as ranks, several times faster; tests hold both encoders' ids against each other. The tokenizers
    library itself encodes what the fast one can't: texts on which its backtracking pattern gives up (a million
    white-space characters in a row) and, unless special_is_text, texts that hold the string of a special token.
    """

    def __init__(self, vocabulary: str, special_is_text: bool = True):
        import tiktoken

        with open(vocabulary, encoding="utf-8") as file:
            described = json.load(file)
        plain = byte_letters()
        vocab = described["model"]["vocab"]
        ranks = {bytes(plain[c] for c in piece): rank for piece, rank in vocab.items() if all(c in plain for c in piece)}
        ranks = {piece: rank for piece, rank in ranks.items() if piece != b"<|endoftext|>"}
        self.encoding = tiktoken.Encoding("byte-level", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.vocabulary, self.special_is_text = vocabulary, special_is_text
        self.special = [] if special_is_text else [t["content"] for t in described["added_tokens"]]

    @cached_property
    def library(self):
        from tokenizers import Tokenizer

        found = Tokenizer.from_file(self.vocabulary)
        found.encode_special_tokens = self.special_is_text
        return found

    def ids(self, text: str) -> bytes:
        if not any(s in text for s in self.special):
            try:
                return self.encoding.encode_to_numpy(text, disallowed_special=()).astype("<u4", copy=False).tobytes()
            except ValueError:  # the pattern needs more stack than the encoder allows
                pass
        return np.array(self.library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


def byte_letters() -> dict[str, int]:
    """The printable letter that byte-level vocabularies write for each byte, by letter."""
    shown = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


def fill(lengths: np.ndarray, counts: np.ndarray, room: int) -> list[tuple[int, int]]:
    """(index, count) pairs of a sub-multiset whose sum is the largest not above room.

    lengths are distinct and descending. Bit s of a stage's integer says that sum s can be reached; counts are
    split into powers of two.
    """
    limit = (1 << (room + 1)) - 1
    reach, stages = 1, []
    for i, (length, count) in enumerate(zip(lengths, counts)):
        length, count = int(length), int(count)
        if length > room:
            continue
        count, step = min(count, room // length), 1
        while count > 0:
            take = min(step, count)
            stages.append((reach, i, take, take * length))
            reach |= (reach << take * length) & limit
            count -= take
            step *= 2
        if reach >> room & 1:
            break
    total = reach.bit_length() - 1
    taken: dict[int, int] = defaultdict(int)
    for before, i, take, size in reversed(stages):
        if total and not before >> total & 1:
            taken[i] += take
            total -= size
    return list(taken.items())


def minimum_slack(sizes: np.ndarray, capacity: int = CAPACITY) -> list[list[int]]:
    """Indices of sizes (1..capacity) by window: each opened with the longest left and filled as closely as can be."""
    pool: dict[int, list[int]] = defaultdict(list)
    for i in range(len(sizes) - 1, -1, -1):
        pool[int(sizes[i])].append(i)
    lengths = np.array(sorted(pool, reverse=True), np.int64)
    counts = np.array([len(pool[int(x)]) for x in lengths], np.int64)
    windows = []
    first = 0
    while True:
        while first < len(counts) and not counts[first]:
            first += 1
        if first == len(counts):
            return windows
        counts[first] -= 1
        window = [pool[int(lengths[first])].pop()]
        live = np.flatnonzero(counts[first:]) + first
        for i, n in fill(lengths[live], counts[live], capacity - int(lengths[first])):
            counts[live[i]] -= n
            window += [pool[int(lengths[live[i]])].pop() for _ in range(n)]
        windows.append(window)


def pieces(docs: DataFrame, groups: int, text: str, doc_id: str, vocabulary: str, capacity: int, end_id: int) -> DataFrame:
    kind = docs.schema[doc_id].dataType.simpleString()
    docs = docs.select(
        F.pmod(F.xxhash64(doc_id), F.lit(groups)).alias("g"),
        F.col(doc_id).alias("doc_id"),
        F.coalesce(F.col(text).cast("string"), F.lit("")).alias("t"),
    )

    def run(batches):
        tokens = TokenBytes(vocabulary, special_is_text=False)
        end = np.array([end_id], "<u4").tobytes()
        for b in batches:
            row, start, length, crc, total = [], [], [], [], []
            for i, t in enumerate(b.column(2)):
                ids = tokens.ids(t.as_py()) + end
                n = len(ids) // 4
                for s in range(0, n, capacity):
                    part = ids[4 * s : 4 * (s + capacity)]
                    row.append(i)
                    start.append(s)
                    length.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
                    total.append(n)
            at = pa.array(row, pa.int64())
            yield pa.RecordBatch.from_arrays(
                [b.column(0).take(at), b.column(1).take(at)] + [pa.array(x, pa.int64()) for x in (start, length, crc, total)],
                names=["g", "doc_id", "start", "length", "ids_crc32", "doc_tokens"],
            )

    return docs.mapInArrow(run, f"g long, doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long")


def pack(
    docs: DataFrame, text: str = "text", doc_id: str = "doc_id", vocabulary: str | None = None,
    capacity: int = CAPACITY, end_id: int = END_ID, group_docs: int = GROUP_DOCS,
) -> DataFrame:
    """Place every token of docs in a window of at most capacity tokens, one row per piece.

    Returns doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset. Every row of docs ends with
    end_id, so a null or empty text is one token. Repeated rows are packed separately; a null doc_id is kept.
    Pieces of a window are gapless from offset 0. Sequence ids are unique, not consecutive. An empty table
    gives an empty result; other columns of docs are ignored.
    """
    groups = max(1, -(-docs.count() // group_docs))
    cut = pieces(docs, groups, text, doc_id, vocabulary or default_vocabulary(), capacity, end_id)
    kind = docs.schema[doc_id].dataType.simpleString()

    def place(table: pa.Table) -> pa.Table:
        length = table.column("length").to_numpy()
        # the order of rows after a shuffle isn't fixed: sort, so that reruns agree
        frame = pd.DataFrame({c: table.column(c).to_numpy(zero_copy_only=False) for c in ("doc_id", "start", "length", "ids_crc32")})
        order = frame.sort_values(["length", "doc_id", "start", "ids_crc32"], ascending=[False, True, True, True], kind="stable").index.to_numpy()
        sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
        group = int(table.column("g")[0].as_py())
        whole = order[length[order] == capacity]
        rest = order[length[order] < capacity]
        sequence[whole] = np.arange(len(whole))
        for k, window in enumerate(minimum_slack(length[rest], capacity)):
            members = rest[window]
            sequence[members] = len(whole) + k
            offset[members] = np.cumsum(length[members]) - length[members]
        out = table.drop_columns(["g"])
        out = out.append_column("sequence_id", pa.array(sequence + (group << 40)))
        return out.append_column("offset", pa.array(offset))

    schema = f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
    return cut.groupBy("g").applyInArrow(place, schema)


def op5_packing(spark, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"))
