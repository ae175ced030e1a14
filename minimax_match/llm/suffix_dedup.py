"""Remove repeated substrings with threshold-bounded interval expansion on a Burrows-Wheeler transform.

A byte goes if it lies in a string of MIN_BYTES bytes that also starts in a document with a smaller id.

Kernel. All texts of a shard are sorted by suffix as deep as the threshold; from the transform, patterns are
extended to the left breadth first, all of one length at a time, so common-prefix values appear in increasing
order: the right end of an interval of length l + 1 that no shorter pattern reached has value l. The expansion
stops at the threshold; the rows between the ends found so far share at least that many bytes. The least id of
each such class decides.

Distribution. Equal strings have equal least hashes of their GRAM-byte grams, so consecutive windows with one
least hash (a context) are sent to the shard of that hash; every pair of equal windows meets in one shard. First
only the hashes travel: those in one document only are dropped, as are their texts. Contexts are made distinct
within each batch and again within each shard before they are sorted, so a passage that a third of the corpus
repeats arrives once a batch, not once a document. Batches of documents and shards of hashes hold a bounded
number of bytes at any size of input. Texts are shuffled once by batch and reread from that exchange.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from zstandard import ZstdCompressor, ZstdDecompressor

MIN_BYTES = 50
GRAM = 24
BATCH_BYTES = 3 << 20
SHARD_BYTES = 6 << 20
#: Hashes are short, so a shard of them may stand for more text.
HASH_SHARD = 16
KERNEL_BYTES = 256 << 10
BLOCK = 1 << 15
LATE = np.iinfo(np.int64).max
HASH_BITS = 47
LOW = np.uint64((1 << HASH_BITS) - 1)
#: Odd constants of a public 64-bit mixing function.
MIX = tuple(np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9))


# ---- suffix order, transform and expansion -------------------------------------------------------------------


def suffix_order(symbols: np.ndarray, depth: int) -> np.ndarray:
    """Positions of symbols (0..256) sorted by the next depth of them, beyond the end as 0."""
    n = len(symbols)
    padded = np.zeros(n + 7, np.uint64)
    padded[:n] = symbols
    key = padded[:n].copy()
    for k in range(1, 7):
        key = key << np.uint64(9) | padded[k : n + k]
    known = 7
    while True:
        order = np.argsort(key)
        if known >= depth:
            return order
        ordered = key[order]
        rank = np.empty(n, np.uint64)
        rank[order] = np.cumsum(np.r_[True, ordered[1:] != ordered[:-1]])
        if rank[order[-1]] == n:
            return order
        key = rank * np.uint64(n + 2)
        key[: max(0, n - known)] += rank[known:]
        known *= 2


def interval_classes(symbols: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(order, ends): suffixes in order; ends[i] is true if those before and at i differ within length symbols.

    Symbol 0 separates texts; only suffixes with length symbols before the next 0 are told apart.
    """
    n = len(symbols)
    order = suffix_order(symbols, length + 1)
    before = symbols[order - 1]
    back = np.argsort(before, kind="stable").astype(np.int32)
    forward = np.empty(n, np.int32)
    forward[back] = np.arange(n, dtype=np.int32)
    sizes = np.bincount(before, minlength=257)
    last_of = np.cumsum(sizes).astype(np.int32)
    first_of = (last_of - sizes).astype(np.int32)
    end_of_row, start_of_row = last_of[before], first_of[before]
    following = np.r_[back[1:], np.int32(n)]
    preceding = np.r_[np.int32(-1), back[:-1]]
    next_row = np.where(forward + 1 == end_of_row, n, following[forward])
    last_row = np.where(forward == start_of_row, -1, preceding[forward])
    ends = np.zeros(n + 1, bool)
    ends[0] = ends[n] = True
    lo, hi = np.array([0], np.int64), np.array([n], np.int64)
    for depth in range(length):
        size = hi - lo
        rows = np.repeat(lo - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(size.sum())
        if depth:
            inner = before[rows] != 0
            starts, stops = np.repeat(lo, size)[inner], np.repeat(hi, size)[inner]
            rows = rows[inner]
        else:
            starts, stops = np.zeros(len(rows), np.int64), np.full(len(rows), n)
        target = forward[rows]
        right = np.sort(target[next_row[rows] >= stops]) + 1
        left = np.sort(target[last_row[rows] < starts])
        fresh = ~ends[right]
        lo, hi = left[fresh].astype(np.int64), right[fresh].astype(np.int64)
        ends[hi] = True
        if not len(lo):
            break
    return order, ends[:n]


def least_owner(texts: list[np.ndarray] | np.ndarray, sizes: np.ndarray, owners: np.ndarray, length: int = MIN_BYTES) -> np.ndarray:
    """For each window start of each text, in turn, the least owner of a text that holds the same length bytes.

    texts are given as one array of bytes, sizes their lengths; a text has max(0, size - length + 1) windows.
    """
    flat = np.concatenate(texts) if isinstance(texts, list) else texts
    ends = np.cumsum(sizes) + np.arange(1, len(sizes) + 1)
    symbols = np.zeros(len(flat) + len(sizes), np.int16)
    inside = np.ones(len(symbols), bool)
    inside[ends - 1] = False
    symbols[inside] = flat.astype(np.int16) + 1
    text_of = np.repeat(np.arange(len(sizes)), sizes + 1)
    window = np.arange(len(symbols)) + length <= (ends - 1)[text_of]
    order, breaks = interval_classes(symbols, length)
    owner = np.where(window, owners[text_of], LATE)[order]
    starts = np.flatnonzero(breaks)
    best = np.empty(len(symbols), np.int64)
    best[order] = np.repeat(np.minimum.reduceat(owner, starts), np.diff(np.r_[starts, len(owner)]))
    return best[window]


# ---- contexts ------------------------------------------------------------------------------------------------


def _sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    step = 1
    while 2 * step <= width:
        x = np.minimum(x[:-step], x[step:])
        step *= 2
    rest = width - step
    return np.minimum(x[: len(x) - rest], x[rest:]) if rest else x


def _gram_hashes(data: np.ndarray, n: int) -> np.ndarray:
    word = np.lib.stride_tricks.sliding_window_view(data, 8)
    words = np.ascontiguousarray(word[: n + 16]).view("<u8").ravel()
    h = words[:n] * MIX[0]
    h ^= h >> np.uint64(29)
    h += words[8 : 8 + n]
    h *= MIX[1]
    h ^= h >> np.uint64(32)
    h += words[16 : 16 + n]
    h *= MIX[2]
    h ^= h >> np.uint64(29)
    return h


def window_contexts(data: np.ndarray, ends: np.ndarray, length: int = MIN_BYTES) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(start, windows, hash, document) of the contexts of documents that end at ends in data.

    A context is a run of windows with one least gram hash, of at most as many windows as a gram can be least in.
    """
    width = length - GRAM + 1
    count = len(data) - length + 1
    none = np.zeros(0, np.int64)
    if count <= 0:
        return none, none, none.astype(np.uint64), none
    firsts = np.r_[0, ends[:-1]]
    at, values, last = [], [], None
    for s in range(0, count, BLOCK):
        n = min(BLOCK, count - s)
        least = _sliding_least(_gram_hashes(data[s : s + n + length - 1], n + width - 1), width)
        change = np.empty(n, bool)
        change[0] = last is None or least[0] != last
        np.not_equal(least[1:], least[:-1], out=change[1:])
        inner = firsts[np.searchsorted(firsts, s) : np.searchsorted(firsts, s + n)]
        change[inner - s] = True
        places = np.flatnonzero(change)
        at.append(places + s)
        values.append(least[places])
        last = least[-1]
    start, value = np.concatenate(at), np.concatenate(values)
    stop = np.r_[start[1:], count]
    document = np.searchsorted(ends, start, "right")
    stop = np.minimum(stop, ends[document] - length + 1)
    kept = stop > start
    start, stop, value, document = start[kept], stop[kept], value[kept], document[kept]
    pieces = -(-(stop - start) // width)
    if len(pieces) and pieces.max() > 1:
        nth = np.arange(pieces.sum()) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        start, stop, value, document = (np.repeat(x, pieces) for x in (start, stop, value, document))
        start = start + nth * width
        stop = np.minimum(stop, start + width)
    return start, stop - start, value, document


def _padded(data: np.ndarray, start: np.ndarray, size: np.ndarray, width: int) -> np.ndarray:
    """Rows of width bytes from start, zero beyond size."""
    room = np.r_[data, np.zeros(width, np.uint8)]
    rows = np.lib.stride_tricks.sliding_window_view(room, width)[start]
    rows[np.arange(width) >= size[:, None]] = 0
    return rows


def distinct_rows(value: np.ndarray, size: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first, member): indices of distinct (value, size, bytes), and for each row the place of its own in first.

    Rows are grouped by a hash and compared with the first of their group; one that differs stays on its own.
    """
    words = rows.view("<u8")
    h = value ^ size.astype(np.uint64) * MIX[2]
    for k in range(words.shape[1]):
        h = (h + words[:, k]) * MIX[k % 3]
        h ^= h >> np.uint64(31)
    order = np.argsort(h, kind="stable")
    sorted_h = h[order]
    head = np.r_[True, sorted_h[1:] != sorted_h[:-1]] if len(h) else np.zeros(0, bool)
    lead = order[np.flatnonzero(head)[np.cumsum(head) - 1]] if len(h) else order
    same = (value[order] == value[lead]) & (size[order] == size[lead]) & (words[order] == words[lead]).all(axis=1)
    lead = np.where(same, lead, order)
    own = np.empty(len(h), np.int64)
    own[order] = lead
    first = np.unique(own)
    return first, np.searchsorted(first, own)


def _row_bytes(length: int) -> int:
    return -(-(length + length - GRAM) // 8) * 8


def _pack(values: np.ndarray) -> bytes:
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]).tobytes()


def _unpack(data: bytes) -> np.ndarray:
    out = np.zeros((len(data) // 6, 8), np.uint8)
    out[:, :6] = np.frombuffer(data, np.uint8).reshape(-1, 6)
    return out.view("<u8").ravel()


class _Batch:
    """Documents of one batch side by side, in the order of (id, bytes), which a retry repeats."""

    def __init__(self, table: pa.Table, length: int):
        ids = table.column("doc_id").cast(pa.int64()).fill_null(LATE).to_numpy()
        texts = [t.as_py() for t in table.column("t")]
        self.order = sorted(range(len(texts)), key=lambda i: (ids[i], texts[i]))
        self.ids = ids[self.order]
        self.texts = [texts[i] for i in self.order]
        self.doc_id = table.column("doc_id").take(pa.array(self.order, pa.int64()))
        self.sizes = np.array([len(t) for t in self.texts], np.int64)
        self.ends = np.cumsum(self.sizes)
        self.data = np.frombuffer(b"".join(self.texts), np.uint8)
        self.start, self.windows, self.value, self.document = window_contexts(self.data, self.ends, length)

    def distinct(self, chosen: np.ndarray, length: int):
        size = self.windows[chosen] + length - 1
        rows = _padded(self.data, self.start[chosen], size, _row_bytes(length))
        return size, rows, *distinct_rows(self.value[chosen], size, rows)


def _give_back(run):
    """run, after which freed memory goes back to the system: workers live on through all stages of a query."""

    def wrapped(*tables: pa.Table) -> pa.Table:
        out = run(*tables)
        pa.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):  # only glibc keeps freed pages
            ctypes.CDLL(None).malloc_trim(0)
        return out

    # the number of tables tells a group from a co-group
    return (lambda left, right: wrapped(left, right)) if run.__code__.co_argcount == 2 else (lambda table: wrapped(table))


def _hash_rows(length: int, shards: int):
    def run(table: pa.Table) -> pa.Table:
        batch = _Batch(table, length)
        least = np.minimum.reduceat
        order = np.argsort(batch.value, kind="stable")
        value, owner = batch.value[order], batch.ids[batch.document[order]]
        heads = np.flatnonzero(np.r_[True, value[1:] != value[:-1]]) if len(value) else np.zeros(0, np.int64)
        if len(heads):
            several = least(owner, heads) != np.maximum.reduceat(owner, heads)
            value = value[heads]
        shard = ((value >> np.uint64(40)) % np.uint64(shards)).astype(np.int64)
        packed = (value & LOW) << np.uint64(1) | (several if len(heads) else value).astype(np.uint64)
        at = np.argsort(shard, kind="stable")
        cuts = np.flatnonzero(np.r_[True, shard[at][1:] != shard[at][:-1]]) if len(at) else np.zeros(0, np.int64)
        parts = np.split(at, cuts[1:]) if len(cuts) else []
        key = table.column("b")[0].as_py()
        return pa.table({
            "shard": pa.array([int(shard[p[0]]) for p in parts], pa.int64()),
            "b": pa.array([key] * len(parts), pa.int64()),
            "hashes": pa.array([_pack(packed[p]) for p in parts], pa.binary()),
        })

    return run


def _shared_hashes(table: pa.Table) -> pa.Table:
    """For each batch the hashes of a shard that occur in several documents."""
    parts = [_unpack(x.as_py()) for x in table.column("hashes")]
    packed = np.concatenate(parts)
    value, flag = packed >> np.uint64(1), packed & np.uint64(1)
    order = np.argsort(value)
    value, flag = value[order], flag[order]
    heads = np.flatnonzero(np.r_[True, value[1:] != value[:-1]])
    shared = value[heads][(np.diff(np.r_[heads, len(value)]) > 1) | (np.maximum.reduceat(flag, heads) > 0)]
    kept = []
    for p in parts:
        p = p >> np.uint64(1)
        kept.append(_pack(p[np.isin(p, shared, assume_unique=True)]))
    return pa.table({"b": table.column("b"), "shared": pa.array(kept, pa.binary())})


def _context_rows(length: int, shards: int):
    def run(docs: pa.Table, found: pa.Table) -> pa.Table:
        shrink = ZstdCompressor(level=3).compress
        out = {c: [] for c in ("shard", "b", "start", "value", "size", "owner", "bytes")}
        if docs.num_rows and found.num_rows:
            batch = _Batch(docs, length)
            shared = np.concatenate([_unpack(x.as_py()) for x in found.column("shared")])
            chosen = np.flatnonzero(np.isin(batch.value & LOW, shared))
            size, rows, first, member = batch.distinct(chosen, length)
            owner = np.full(len(first), LATE)
            np.minimum.at(owner, member, batch.ids[batch.document[chosen]])
            value, size, start = batch.value[chosen][first], size[first], batch.start[chosen][first]
            rows = rows[first]
            shard = ((value >> np.uint64(40)) % np.uint64(shards)).astype(np.int64)
            at = np.argsort(shard, kind="stable")
            cuts = np.flatnonzero(np.r_[True, shard[at][1:] != shard[at][:-1]]) if len(at) else np.zeros(0, np.int64)
            for p in np.split(at, cuts[1:]) if len(cuts) else []:
                inside = np.arange(rows.shape[1]) < size[p][:, None]
                for c, x in (
                    ("shard", int(shard[p[0]])), ("b", docs.column("b")[0].as_py()), ("start", start[p].tobytes()),
                    ("value", value[p].tobytes()), ("size", size[p].astype(np.uint8).tobytes()),
                    ("owner", owner[p].tobytes()), ("bytes", shrink(rows[p][inside].tobytes())),
                ):
                    out[c].append(x)
        kinds = [pa.int64(), pa.int64()] + [pa.binary()] * 5
        return pa.table({c: pa.array(x, k) for (c, x), k in zip(out.items(), kinds)})

    return run


def _parts(value: np.ndarray, size: np.ndarray) -> Iterator[slice]:
    """Slices of about KERNEL_BYTES of texts that don't cut a run of equal hashes; one run may be larger."""
    heads = np.flatnonzero(np.r_[True, value[1:] != value[:-1]]) if len(value) else np.zeros(0, np.int64)
    stops = np.r_[heads[1:], len(value)]
    ends = np.cumsum(size)[stops - 1] if len(heads) else heads
    at = done = 0
    while at < len(heads):
        upto = max(at + 1, int(np.searchsorted(ends, done + KERNEL_BYTES, "right")))
        yield slice(int(heads[at]), int(stops[upto - 1]))
        at, done = upto, int(ends[upto - 1])


def _resolve(length: int):
    def run(table: pa.Table) -> pa.Table:
        """Least owners of the windows of all contexts of a shard, in runs, for each batch."""
        read = {c: [x.as_py() for x in table.column(c)] for c in ("start", "value", "size", "owner", "bytes")}
        value, owner = (np.frombuffer(b"".join(read[c]), t) for c, t in (("value", np.uint64), ("owner", np.int64)))
        size = np.frombuffer(b"".join(read["size"]), np.uint8).astype(np.int64)
        grow = ZstdDecompressor().decompress
        flat = np.frombuffer(b"".join(map(grow, read["bytes"])), np.uint8)
        rows = _padded(flat, np.cumsum(size) - size, size, _row_bytes(length))
        first, member = distinct_rows(value, size, rows)
        best = np.full(len(first), LATE)
        np.minimum.at(best, member, owner)
        value, size, rows = value[first], size[first], rows[first]
        windows = size - length + 1
        offset = np.cumsum(windows) - windows
        least = np.empty(int(windows.sum()), np.int64)
        order = np.argsort(value, kind="stable")  # equal windows have equal hashes, so parts don't cut a hash
        for part in _parts(value[order], size[order]):
            some = order[part]
            text = rows[some][np.arange(rows.shape[1]) < size[some][:, None]]
            place = np.repeat(offset[some] - (np.cumsum(windows[some]) - windows[some]), windows[some]) + np.arange(windows[some].sum())
            least[place] = least_owner(text, size[some], best[some], length)
        # runs of equal owners within each context
        change = np.r_[True, least[1:] != least[:-1]]
        change[offset] = True
        run_at = np.flatnonzero(change)
        run_size, run_owner = np.diff(np.r_[run_at, len(least)]).astype(np.uint8), least[run_at]
        run_from = np.searchsorted(run_at, offset)
        run_count = np.diff(np.r_[run_from, len(run_at)])
        out = {"runs": [], "sizes": [], "owners": []}
        done = 0
        for s in read["start"]:
            n = len(s) // 8
            m = member[done : done + n]
            done += n
            count = run_count[m]
            pick = np.repeat(run_from[m] - (np.cumsum(count) - count), count) + np.arange(count.sum())
            out["runs"].append(count.astype(np.uint8).tobytes())
            out["sizes"].append(run_size[pick].tobytes())
            out["owners"].append(run_owner[pick].tobytes())
        return pa.table({"b": table.column("b"), "start": table.column("start")} | {c: pa.array(x, pa.binary()) for c, x in out.items()})

    return run


def _removed(length: int):
    def run(docs: pa.Table, found: pa.Table) -> pa.Table:
        if not docs.num_rows:
            empty = {"doc_id": docs.column("doc_id"), "n_bytes": pa.array([], pa.int64())}
            return pa.table(empty | {"spans": pa.array([], _SPANS), "kept": pa.array([], pa.binary())})
        batch = _Batch(docs, length)
        cover = np.zeros(len(batch.data) + 1, np.int32)
        if found.num_rows:
            read = {c: b"".join(x.as_py() for x in found.column(c)) for c in ("start", "runs", "sizes", "owners")}
            start, runs = np.frombuffer(read["start"], np.int64), np.frombuffer(read["runs"], np.uint8).astype(np.int64)
            sizes, owners = np.frombuffer(read["sizes"], np.uint8).astype(np.int64), np.frombuffer(read["owners"], np.int64)
            run_from = np.cumsum(runs) - runs
            sample = np.searchsorted(batch.start, start)
            chosen = np.flatnonzero(np.isin(batch.value, batch.value[sample]))
            _, _, first, member = batch.distinct(chosen, length)
            where = np.full(len(batch.start), -1)
            where[sample] = np.arange(len(start))
            source = where[chosen[first]][member]  # the context's answer, by the first of its kind in the batch
            count = runs[source]
            pick = np.repeat(run_from[source] - (np.cumsum(count) - count), count) + np.arange(count.sum())
            steps = sizes[pick]
            heads = np.cumsum(count) - count
            before = np.cumsum(steps) - steps
            begin = before - np.repeat(before[heads], count) + np.repeat(batch.start[chosen], count)
            gone = owners[pick] < np.repeat(batch.ids[batch.document[chosen]], count)
            np.add.at(cover, begin[gone], 1)
            np.add.at(cover, begin[gone] + steps[gone] + length - 1, -1)
        covered = np.cumsum(cover[:-1]) > 0
        spans, kept = [], []
        at = 0
        for end in batch.ends.tolist():
            own = covered[at:end]
            if own.any():
                edges = np.flatnonzero(np.diff(np.r_[False, own, False].astype(np.int8)))
                spans.append([{"start": a, "stop": z} for a, z in edges.reshape(-1, 2).tolist()])
                kept.append(batch.data[at:end][~own].tobytes())
            else:
                spans.append([])
                kept.append(batch.data[at:end].tobytes())
            at = end
        return pa.table({"doc_id": batch.doc_id, "n_bytes": pa.array(batch.sizes), "spans": pa.array(spans, _SPANS), "kept": pa.array(kept, pa.binary())})

    return run


_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))


def remove_repeats(
    docs: DataFrame, text: str = "text", doc_id: str = "doc_id", length: int = MIN_BYTES,
    batch_bytes: int = BATCH_BYTES, shard_bytes: int = SHARD_BYTES,
) -> DataFrame:
    """(doc_id, n_bytes, spans, kept), one row per input row.

    spans are the maximal runs of bytes of the UTF-8 text that lie in a string of length bytes which also starts
    in a document with a smaller doc_id; kept is what remains, as bytes. Strings are judged on the input, and
    none crosses documents. A null text is empty. ids are integers; null ones count as larger than any other,
    and rows of one id don't remove each other's bytes. An empty table gives an empty result; other columns are
    ignored.
    """
    if not GRAM < length <= 128:
        raise ValueError(f"length must lie above {GRAM} and be at most 128")
    chosen = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).cast("binary").alias("t"))
    total = chosen.agg(F.sum(F.length("t"))).first()[0] or 0
    batches, shards = 1 + total // batch_bytes, 1 + total // shard_bytes
    batched = chosen.withColumn("b", F.pmod(F.xxhash64("doc_id"), F.lit(batches))).groupBy("b")
    hashes = batched.applyInArrow(_give_back(_hash_rows(length, 1 + shards // HASH_SHARD)), "shard long, b long, hashes binary")
    shared = hashes.groupBy("shard").applyInArrow(_shared_hashes, "b long, shared binary")
    texts = batched.cogroup(shared.groupBy("b")).applyInArrow(
        _give_back(_context_rows(length, shards)), "shard long, b long, start binary, value binary, size binary, owner binary, bytes binary"
    )
    owners = texts.groupBy("shard").applyInArrow(_give_back(_resolve(length)), "b long, start binary, runs binary, sizes binary, owners binary")
    return batched.cogroup(owners.groupBy("b")).applyInArrow(
        _give_back(_removed(length)), "doc_id long, n_bytes long, spans array<struct<start:long,stop:long>>, kept binary"
    )


def op9_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    found = remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select(
        "doc_id",
        "n_bytes",
        F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["stop"] - s["start"]).alias("n_removed"),
        F.size("spans").cast("long").alias("n_spans"),
        F.sha2("kept", 256).alias("kept_sha256"),
    )
