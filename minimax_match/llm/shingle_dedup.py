"""Near-dedup by deletion-variant signatures of min-hashes, verified by exact shingle similarity.

Two documents link if the Jaccard similarity of their sets of word shingles (64-bit hashes) is at least a
threshold. Bits of a SimHash fingerprint are too few to tell 0.8 from chance, so the components of the signature are
the least values of the set under SEGMENTS * PARTS random orders: each agrees with a probability equal to the
similarity. The signature is cut into segments; each is indexed once for each of its components as a wildcard, so
two segments that differ in one component at most share a key. At similarity s a segment shares one with
probability s^5 + 5 s^4 (1 - s); at 0.8 all ten fail once in 600,000 pairs. Pairs of a bucket go on if their
SimHash fingerprints of 64 * WORDS and of 64 * WIDE_WORDS bits differ in no more bits than similar sets do (one in 300,000 does);
sets of less than SMALL shingles, whose bits don't quite follow the angle, may differ in a quarter more (at 0.8
the worst case is 4 shingles of 5, at 3/16 of the bits). Every pair is then verified.

Scale: fifty keys a document are sorted, whatever its length; fingerprints are made for documents in open buckets
only. Neighbours in a bucket are compared first, which joins large groups of copies at a cost linear in their size;
then the pairs of a bucket that aren't in one component yet, those with close fingerprints before the others. Each
pair comes from one of the buckets it shares. Texts that share a passage only share a key with a probability of the fourth power of
their similarity, so buckets don't grow with common passages.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType

from minimax_match.llm.rows import fresh, unique_rows
from minimax_match.llm.simhash import SEED, _word_chunks
from minimax_match.plans.components import connected_components
from minimax_match.plans.tables import materialise

SHINGLE = 5
SIMILARITY = 0.8
SEGMENTS, PARTS = 10, 5
SKETCH_STEP = 1 << 12
WORDS, WIDE_WORDS, SMALL, DEVIATIONS = 16, 64, 16, 4.5
BATCH_VALUES = 1 << 20
BROADCAST_NODES = 1 << 18
SLACK = 1e-9  # products of the threshold are rounded


def shingles(data: bytes, shingle: int = SHINGLE, seed: int = SEED) -> np.ndarray:
    """Distinct hashes of the word shingles of a UTF-8 text, ascending; A-Z count as a-z.

    A text of fewer words has one shingle of them all, also if there are none.
    """
    from xxhash import xxh64_digest

    found, before = [], []
    for words in _word_chunks(data.lower()):
        words = before + words
        if len(words) >= shingle:
            digests = b"".join([xxh64_digest(b" ".join(s), seed) for s in zip(*(words[i:] for i in range(shingle)))])
            found.append(np.unique(np.frombuffer(digests, ">i8").astype(np.int64)))
        before = words[max(0, len(words) - shingle + 1) :]
    if not found:
        return np.frombuffer(xxh64_digest(b" ".join(before), seed), ">i8").astype(np.int64)
    return found[0] if len(found) == 1 else np.unique(np.concatenate(found))


def _odd(n: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = x ^ x >> np.uint64(32)
    return x * np.uint64(0xD6E8FEB86659FD93)


def signature_keys(found: np.ndarray, seed: int = SEED) -> np.ndarray:
    """Keys of a set: for each segment of its min-hashes one for each component left out."""
    orders = _odd(SEGMENTS * PARTS, seed)
    least = np.full(len(orders), np.iinfo(np.uint64).max, np.uint64)
    values = found.view(np.uint64)
    for at in range(0, len(values), SKETCH_STEP):
        least = np.minimum(least, _mixed(values[at : at + SKETCH_STEP, None] * orders).min(axis=0))
    parts = (least ^ least >> np.uint64(29)).reshape(SEGMENTS, PARTS) * _odd(PARTS, seed + 1)
    place = _odd(SEGMENTS * PARTS, seed + 2).reshape(SEGMENTS, PARTS)
    return _mixed(parts.sum(axis=1, dtype=np.uint64)[:, None] - parts + place).ravel().view(np.int64)


def fingerprint(found: np.ndarray, seed: int = SEED, words: int = WORDS) -> np.ndarray:
    """SimHash of a set in 64 * words bits, as longs: a bit is 1 if set in over half of the hashes."""
    orders, total = _odd(words, seed + 3), np.zeros(64 * words, np.int64)
    values = found.view(np.uint64)
    for at in range(0, len(values), SKETCH_STEP):
        h = _mixed(_mixed(values[at : at + SKETCH_STEP, None] * orders))
        total += np.unpackbits(h.view(np.uint8).reshape(len(h), -1), axis=1).sum(axis=0, dtype=np.int64)
    return np.packbits(2 * total > len(values)).view(np.int64)


def most_bits(similarity: float, wider: float = 1.0, deviations: float = DEVIATIONS, words: int = WORDS) -> int:
    """Bits in which the fingerprints of two sets of that similarity differ, and some standard deviations more."""
    bits, share = 64 * words, wider * math.acos(min(1.0, 2 * similarity / (1 + similarity))) / math.pi
    return math.ceil(bits * share + deviations * math.sqrt(bits * share * (1 - share)))


def _sets(docs: DataFrame, shingle: int, seed: int, keep=None) -> DataFrame:
    """docs (node, t) as (node, n, found): the number of shingles and those of them that keep returns."""

    def run(batches):
        def out():
            offsets = np.cumsum([0, *map(len, found)])
            values = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(found), pa.int64()))
            return pa.RecordBatch.from_arrays([pa.array(node, pa.int64()), pa.array(n, pa.int32()), values], names=["node", "n", "found"])

        node, n, found, held = [], [], [], 0
        for b in batches:
            for key, t in zip(b.column(0), b.column(1)):
                one = shingles(t.as_py(), shingle, seed)
                node.append(key.as_py())
                n.append(len(one))
                found.append(one if keep is None else keep(one))
                held += len(found[-1])
                if held >= BATCH_VALUES:
                    yield out()
                    node, n, found, held = [], [], [], 0
        if node:
            yield out()

    return docs.mapInArrow(run, "node long, n int, found array<long>")


def similar_pairs(pairs: DataFrame, docs: DataFrame, shingle: int, seed: int, similarity: float) -> DataFrame:
    """Those of pairs (a, b) whose sets are similar enough."""
    nodes = materialise(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "near-nodes")
    few = nodes.count() <= BROADCAST_NODES
    sets = materialise(_sets(docs.join(F.broadcast(nodes) if few else nodes, "node", "left_semi").select("node", "t"), shingle, seed), "near-sets")
    left = sets.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("found").alias("fa"))
    right = sets.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("found").alias("fb"))
    shared = F.size(F.array_intersect("fa", "fb"))
    enough = shared * F.lit(1 + similarity) >= (F.col("na") + F.col("nb")) * F.lit(similarity) - F.lit(SLACK)
    return materialise(pairs.join(left, "a").join(right, "b").where(enough).select("a", "b"), "near-links")


def _open(buckets: DataFrame, links: DataFrame) -> DataFrame:
    """Rows of the buckets (s, node and more) whose nodes aren't all in one component of links, with the component as c."""
    labels = connected_components(links).select("node", F.col("component").alias("c"))
    named = buckets.join(labels, "node", "left").withColumn("c", F.coalesce("c", "node"))
    mixed = named.groupBy("s").agg(F.min("c").alias("low"), F.max("c").alias("high")).where("low <> high").select("s")
    return materialise(named.join(mixed, "s", "left_semi"), "near-open")


def _crossing(opened: DataFrame, similarity: float, deviations: float) -> DataFrame:
    """Pairs (a, b) of one bucket, but of two components, with fingerprints no more deviations apart; each once.

    A pair that shares several buckets comes from the one of the least key.
    """
    words = [f"f{i}" for i in range(WORDS)]
    left = opened.select("s", F.col("n").alias("na"), F.col("node").alias("a"), F.col("c").alias("ca"), F.col("keys").alias("ka"), F.col("wide").alias("wa"), *words)
    right = opened.select("s", F.col("n").alias("nb"), F.col("node").alias("b"), F.col("c").alias("cb"), F.col("keys").alias("kb"), F.col("wide").alias("wb"), *[F.col(w).alias(f"g{w}") for w in words])
    differ = lambda x, y: F.bit_count(x.bitwiseXOR(y))
    limit = lambda far, words: F.when(F.least("na", "nb") < SMALL, most_bits(similarity, 1.25, far, words)).otherwise(most_bits(similarity, 1.0, far, words))
    narrow = sum((differ(F.col(w), F.col(f"g{w}")) for w in words[1:]), differ(F.col("f0"), F.col("gf0")))
    wide = F.aggregate(F.zip_with("wa", "wb", differ), F.lit(0), lambda total, x: total + x)
    # cheap tests first: the words in columns are compiled, those in arrays are not and see few pairs
    fits = (F.struct("na", "a") < F.struct("nb", "b")) & (F.col("ca") != F.col("cb")) & (F.col("na") >= F.col("nb") * F.lit(similarity) - F.lit(SLACK))
    fits = fits & (narrow <= limit(DEVIATIONS, WORDS)) & (F.array_min(F.array_intersect("ka", "kb")) == F.col("s")) & (wide <= limit(deviations, WIDE_WORDS))
    return left.join(right, "s").where(fits).select("a", "b")


def similar_links(docs: DataFrame, shingle: int = SHINGLE, similarity: float = SIMILARITY, seed: int = SEED) -> DataFrame:
    """(a, b): verified links between similar documents of docs (node long and unique, t binary) that connect them."""
    # read twice, by the buckets and by the open ones' keys: written once
    first = materialise(_sets(docs, shingle, seed, lambda found: signature_keys(found, seed)), "near-signatures")
    rows = first.select(F.explode("found").alias("s"), "n", "node")
    order = Window.partitionBy("s").orderBy("n", "node")
    near = rows.select("s", "n", "node", F.lag("node").over(order).alias("prior"), F.lag("n").over(order).alias("prior_n"), F.lead("node").over(order).alias("next"))
    buckets = materialise(near.where("prior IS NOT NULL OR next IS NOT NULL").drop("next"), "near-buckets")

    # neighbours of a bucket come in one order, that of n and node, so a pair has one form
    fits = F.col("prior_n") >= F.col("n") * F.lit(similarity) - F.lit(SLACK)
    chained = materialise(buckets.where(fits).select(F.col("prior").alias("a"), F.col("node").alias("b")).distinct(), "near-pairs")
    links = similar_pairs(chained, docs, shingle, seed, similarity)

    opened = _open(buckets.select("s", "n", "node"), links)
    nodes = materialise(opened.select("node").distinct(), "near-nodes")
    few = nodes.count() <= BROADCAST_NODES
    prints = _sets(docs.join(F.broadcast(nodes) if few else nodes, "node", "left_semi").select("node", "t"), shingle, seed, lambda found: fingerprint(found, seed, WIDE_WORDS))
    prints = prints.select("node", F.col("found").alias("wide"), *[F.col("found")[i].alias(f"f{i}") for i in range(WORDS)])
    opened = materialise(opened.join(prints, "node").join(first.select("node", F.col("found").alias("keys")), "node"), "near-open")
    # close pairs first: they leave few components, so few pairs of two components remain
    tried = chained
    for deviations in (0.0, DEVIATIONS):
        if deviations:
            opened = _open(opened.drop("c"), links)
        pairs = materialise(_crossing(opened, similarity, deviations).join(tried, ["a", "b"], "left_anti"), "near-pairs")
        tried, links = tried.union(pairs), links.union(similar_pairs(pairs, docs, shingle, seed, similarity))
    return links


def drop_similar(
    docs: DataFrame, text: str = "text", doc_id: str = "doc_id", shingle: int = SHINGLE, similarity: float = SIMILARITY, seed: int = SEED,
) -> DataFrame:
    """docs with the row of the least doc_id of each component of similar rows (nulls last); all columns stay.

    Null texts count as empty; texts without words are similar to each other.
    """
    rows, key = unique_rows(docs, doc_id)
    node = fresh(rows, "__node")
    if key != doc_id:
        rows = rows.withColumn(node, rows[key]["row"])
    elif isinstance(docs.schema[doc_id].dataType, (IntegerType, LongType)):
        rows = rows.withColumn(node, F.col(doc_id).cast("long"))
    else:
        rows = materialise(rows.withColumn(node, F.monotonically_increasing_id()), "numbered-documents")
    texts = rows.select(F.col(node).alias("node"), F.coalesce(F.col(text).cast("string"), F.lit("")).cast("binary").alias("t"))
    labels = connected_components(similar_links(texts, shingle, similarity, seed))
    keys = rows.select(F.col(node).alias("node"), F.col(key).alias("k")).join(labels, "node")
    least = keys.groupBy("component").agg(F.min_by("node", "k").alias("kept"))
    gone = labels.join(least, "component").where("node <> kept").select(F.col("node").alias("gone"))
    return rows.join(gone, F.col(node) == F.col("gone"), "left_anti").select(*docs.columns)
