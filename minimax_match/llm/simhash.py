"""SimHash near-dedup with deletion-variant signatures.

A document's fingerprint has a bit set where more than half of the hashes of its word shingles have it set.
Two fingerprints link at three or fewer differing bits. Cut into two segments of 32 bits, at least one segment
of a linked pair differs by at most one bit, so the pair shares one of the 64 variants of its fingerprints in
which a segment has one bit left out. An equality join on the variants finds all candidates; each is verified
by counting the bits that differ.

Scale: only distinct fingerprints enter the join, 64 rows of two longs each; equal fingerprints are joined to
their class afterwards. Rows of a bucket arrive sorted and stream through a kernel that emits a spanning forest
of the links of the bucket rather than its pairs. A bucket of more than BUCKET_CAP fingerprints isn't held: its
rows are passed on and keyed again by variants of the bits that were still free, halves of halves, which is
exact for the same reason; a bucket with f free bits can hold no more than 2**f fingerprints, so this ends.
Components are labelled by tables in the shared folder, never on the driver.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from minimax_match.llm.rows import keep_rows, unique_rows
from minimax_match.plans.components import connected_components
from minimax_match.plans.tables import materialise

SHINGLE = 3
SEED = 42
MAX_BITS = 3
BUCKET_CAP = 2048
LEAST_CAP = 8  # with four or more free bits, finer variants fix at least one more
DENSE = 16
CHUNK = 1 << 22
ALL = (1 << 64) - 1


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _word_chunks(data: bytes):
    """Lists of the words of data, a bounded number of bytes at a time."""
    at = 0
    tail = b""
    while at < len(data):
        part = tail + data[at : at + CHUNK]
        at += CHUNK
        tail = b""
        if at < len(data):
            cut = max(part.rfind(c) for c in (b" ", b"\t", b"\n", b"\x0b", b"\x0c", b"\r"))
            part, tail = part[: cut + 1], part[cut + 1 :]
        yield part.split()


def fingerprint(data: bytes, shingle: int = SHINGLE, seed: int = SEED) -> int:
    """Signed 64-bit fingerprint of a UTF-8 text; A-Z count as a-z. Without words it is zero."""
    from xxhash import xxh64_digest

    counts, total, before = np.zeros(64, np.int64), 0, []
    for words in _word_chunks(data.lower()):
        words = before + words
        if len(words) >= shingle:
            digests = b"".join([xxh64_digest(b" ".join(s), seed) for s in zip(*(words[i:] for i in range(shingle)))])
            bits = np.unpackbits(np.frombuffer(digests, np.uint8).reshape(-1, 8), axis=1)
            counts += bits.sum(axis=0, dtype=np.int64)
            total += len(bits)
        before = words[max(0, len(words) - shingle + 1) :]
    if not total and before:  # fewer words than a shingle: the whole sequence
        counts += np.unpackbits(np.frombuffer(xxh64_digest(b" ".join(before), seed), np.uint8))
        total = 1
    return int.from_bytes(np.packbits(2 * counts > total).tobytes(), "big", signed=True)


def fingerprints(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """(doc_id, fp) for each row of docs; a null text counts as empty."""
    docs = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).cast("binary").alias("t"))

    def run(batches):
        for b in batches:
            found = [fingerprint(t.as_py(), shingle, seed) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, pa.int64())], names=["doc_id", "fp"])

    return docs.mapInArrow(run, StructType([StructField("doc_id", docs.schema["doc_id"].dataType), StructField("fp", LongType())]))


def variant_masks(free: int = ALL) -> list[int]:
    """Masks that keep one half of the free bits but for one bit, and all bits that aren't free."""
    places = [i for i in range(64) if free >> i & 1]
    masks = []
    for half in (places[: len(places) // 2], places[len(places) // 2 :]):
        kept = sum(1 << i for i in half) | (ALL & ~free)
        masks += [kept & ~(1 << i) for i in half] or [kept]
    return masks


def _forest(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a spanning forest of the links among distinct fingerprints."""
    left, right = [], []
    rest = fp
    while len(rest) > 1:
        front, rest = rest[:1], rest[1:]
        while len(front) and len(rest):
            grown = []
            for lo in range(0, len(front), 256):
                if not len(rest):
                    break
                near = np.bitwise_count(rest[:, None] ^ front[None, lo : lo + 256]) <= MAX_BITS
                hit = near.any(axis=1)
                if hit.any():
                    left.append(rest[hit])
                    right.append(front[lo + near[hit].argmax(axis=1)])
                    grown.append(rest[hit])
                    rest = rest[~hit]
            front = np.concatenate(grown) if grown else rest[:0]
    none = fp[:0]
    return (np.concatenate(left), np.concatenate(right)) if left else (none, none)


def bucket_links(mask: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links within the buckets of rows sorted by (mask, fp & mask); no bucket is larger than BUCKET_CAP."""
    none = fp[:0]
    if len(fp) < 2:
        return none, none
    value = fp & mask
    start = np.flatnonzero(np.r_[True, (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])])
    size = np.diff(np.r_[start, len(fp)])
    left, right = [none], [none]
    for n in np.unique(size):
        if n < 2:
            continue
        rows = fp[start[size == n][:, None] + np.arange(n)]
        if n <= DENSE:
            i, j = np.triu_indices(n, 1)
            near = np.bitwise_count(rows[:, i] ^ rows[:, j]) <= MAX_BITS
            left.append(rows[:, i][near])
            right.append(rows[:, j][near])
        else:
            for row in rows:
                a, b = _forest(row)
                left.append(a)
                right.append(b)
    return np.concatenate(left), np.concatenate(right)


def _link_kernel(cap: int):
    def run(batches):
        kept_mask, kept_fp, overflow = np.zeros(0, np.uint64), np.zeros(0, np.uint64), None

        def out(kind, a, b):
            return pa.RecordBatch.from_arrays(
                [pa.array(np.full(len(a), kind, np.int32)), pa.array(a.view(np.int64)), pa.array(b.view(np.int64))],
                names=["kind", "a", "b"],
            )

        for batch in batches:
            mask = np.concatenate([kept_mask, batch.column(0).to_numpy().view(np.uint64)])
            fp = np.concatenate([kept_fp, batch.column(1).to_numpy().view(np.uint64)])
            if not len(fp):
                continue
            value = fp & mask
            start = np.flatnonzero(np.r_[True, (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])])
            size = np.diff(np.r_[start, len(fp)])
            large = size > cap
            if overflow is not None and (mask[0], value[0]) == overflow:
                large[0] = True
            late = np.repeat(large, size)
            if late.any():
                yield out(1, mask[late], fp[late])
            overflow = (mask[-1], value[-1]) if large[-1] else None
            last = start[-1]
            done = ~late
            done[last:] = False
            a, b = bucket_links(mask[done], fp[done])
            if len(a):
                yield out(0, a, b)
            kept_mask, kept_fp = (mask[last:], fp[last:]) if overflow is None else (mask[:0], fp[:0])
        a, b = bucket_links(kept_mask, kept_fp)
        if len(a):
            yield out(0, a, b)

    return run


def fingerprint_links(distinct: DataFrame, cap: int = BUCKET_CAP) -> DataFrame:
    """(a, b): links among distinct fingerprints (column fp) that connect all that are linked."""
    spark = distinct.sparkSession
    cap = max(cap, LEAST_CAP)
    masks = F.explode(F.array(*[F.lit(_signed(m)) for m in variant_masks()]))
    rows = distinct.select(masks.alias("mask"), "fp")
    links = None
    while True:
        key = F.col("fp").bitwiseAND(F.col("mask"))
        sorted_rows = rows.repartition("mask", key).sortWithinPartitions("mask", key)
        found = materialise(sorted_rows.mapInArrow(_link_kernel(cap), "kind int, a long, b long"), "simhash-links")
        level = found.where("kind = 0").select("a", "b")
        links = level if links is None else links.union(level)
        crowded = found.where("kind = 1").select(F.col("a").alias("mask"), F.col("b").alias("fp"))
        if crowded.isEmpty():
            return links.distinct()
        # masks are variants of variants of one constant: their number doesn't depend on the data
        used = [r.mask for r in crowded.select("mask").distinct().collect()]
        finer = spark.createDataFrame([(m, [_signed(x) for x in variant_masks(ALL & ~(m & ALL))]) for m in used], "mask long, finer array<long>")
        rows = crowded.join(F.broadcast(finer), "mask").select(F.explode("finer").alias("mask"), "fp").distinct()


def near_duplicates(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", shingle: int = SHINGLE, seed: int = SEED) -> DataFrame:
    """Components of documents whose fingerprints link, one row per input row: doc_id, fp, component_id.

    component_id is the least doc_id of the component (nulls are ignored; null if it has no other). Texts
    without words have fingerprint zero and link like any other; a null text counts as empty. Equal doc_ids
    are separate rows. An empty table gives an empty result; other columns of docs are ignored.
    """
    marked = materialise(fingerprints(docs, text, doc_id, shingle, seed), "simhash-fingerprints")
    least = materialise(marked.groupBy("fp").agg(F.min("doc_id").alias("least")), "simhash-distinct")
    linked = connected_components(fingerprint_links(least.select("fp")))
    whole = least.join(linked, least["fp"] == linked["node"], "left").select(
        F.col("fp").alias("of"), F.coalesce("component", "fp").alias("component"), "least"
    )
    smallest = whole.groupBy(F.col("component").alias("c")).agg(F.min("least").alias("component_id"))
    classes = whole.join(smallest, F.col("component") == F.col("c")).select("of", "component_id")
    return marked.join(classes, F.col("fp") == F.col("of")).select("doc_id", "fp", "component_id")


def drop_near_duplicates(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", **options) -> DataFrame:
    """docs with the row of the least doc_id of each component (nulls last); all columns stay."""
    rows, key = unique_rows(docs, doc_id)
    kept = near_duplicates(rows, text, key, **options).where("doc_id = component_id").select("doc_id")
    return keep_rows(rows, key, kept).select(*docs.columns)


def op2_simhash(spark, sf_dir: str) -> DataFrame:
    found = near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
