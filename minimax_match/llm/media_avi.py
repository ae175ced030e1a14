"""Media columns: AVI files of motion-JPEG, their frames, and the shots found in them.

A payload of bytes becomes grey 8-bit frames of WIDTH samples by up to ROWS lines. Frames are lossless JPEG
images (the sequential lossless process with the left-hand predictor) with a restart marker after each line,
stored in a RIFF file with an index. The reader follows the index, reads tables and sizes from each image and
returns the very samples. Shots are found by comparing grey histograms of neighbouring frames with a threshold
that follows the recent differences, and come out as timed clips.

Speed: lines are independent between restart markers, so all lines of many documents are encoded and decoded
side by side in numpy, one column of samples at a time; a batch holds a bounded number of bytes. Nothing is
shuffled.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WIDTH = 64
ROWS = 16
FRAMES_PER_SECOND = 25
BATCH_BYTES = 512 << 10
BINS = 64
WINDOW = 8
FACTOR = 3.0
LEAST_CHANGE = 0.25

#: Code lengths of the difference categories 0 to 8 in our files.
CATEGORY_BITS = (4, 6, 5, 4, 3, 3, 2, 3, 7)
#: Markers of the image format.
SOI, SOF3, DHT, DRI, SOS, EOI, RST0 = 0xD8, 0xC3, 0xC4, 0xDD, 0xDA, 0xD9, 0xD0


def _canonical(lengths: dict[int, int]) -> dict[int, tuple[int, int]]:
    """(code, bits) by category: codes count up within a length, shorter ones first."""
    code, last, found = 0, 0, {}
    for bits, category in sorted((b, c) for c, b in lengths.items()):
        code <<= bits - last
        found[category] = (code, bits)
        code, last = code + 1, bits
    return found


def _encode_tables() -> tuple[np.ndarray, np.ndarray]:
    """Code and length of each difference -255..255, by difference + 255."""
    codes = _canonical(dict(enumerate(CATEGORY_BITS)))
    code, bits = np.zeros(511, np.uint32), np.zeros(511, np.uint8)
    for d in range(-255, 256):
        category = abs(d).bit_length()
        prefix, n = codes[category]
        extra = d if d > 0 else d + (1 << category) - 1
        code[d + 255], bits[d + 255] = prefix << category | extra, n + category
    return code, bits


CODE, BITS = _encode_tables()


def _decode_table(lengths: dict[int, int]) -> tuple[np.ndarray, np.ndarray]:
    """Difference and number of bits used, by the next 15 bits; 0 bits where no code fits."""
    diff, used = np.zeros(1 << 15, np.int16), np.zeros(1 << 15, np.uint8)
    for category, (code, n) in _canonical(lengths).items():
        whole = n + category
        if whole > 15:
            raise ValueError("code too long for 8-bit samples")
        extra = np.arange(1 << category)
        value = np.where(extra >= 1 << max(category - 1, 0), extra, extra - (1 << category) + 1) if category else extra
        first = code << (15 - n)
        diff[first : first + (1 << (15 - n))] = np.repeat(value, 1 << (15 - whole))
        used[first : first + (1 << (15 - n))] = whole
    return diff, used


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def _image_head(width: int, height: int) -> bytes:
    by_length = [sorted(c for c, b in enumerate(CATEGORY_BITS) if b == n) for n in range(1, 17)]
    return (
        bytes([0xFF, SOI])
        + _segment(SOF3, struct.pack(">BHHB3B", 8, height, width, 1, 1, 0x11, 0))
        + _segment(DHT, bytes([0]) + bytes(map(len, by_length)) + bytes(sum(by_length, [])))
        + _segment(DRI, struct.pack(">H", width))
        + _segment(SOS, bytes([1, 1, 0, 1, 0, 0]))
    )


def encode_lines(lines: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entropy-coded bytes of lines (n x width) and the end of each line in them.

    first counts each line within its image; all but an image's first are preceded by a restart marker.
    """
    n, width = lines.shape
    diff = np.empty((n, width), np.int16)
    diff[:, 0] = lines[:, 0].astype(np.int16) - 128
    np.subtract(lines[:, 1:], lines[:, :-1], out=diff[:, 1:], dtype=np.int16)
    diff += 255
    bits = np.zeros((n, width + 1), np.uint8)
    code = np.zeros((n, width + 1), np.uint32)
    bits[:, :-1], code[:, :-1] = BITS[diff], CODE[diff]
    total = bits.sum(axis=1, dtype=np.int64)
    bits[:, -1] = -total % 8  # ones up to a whole byte
    code[:, -1] = (1 << bits[:, -1].astype(np.uint32)) - 1
    flat_bits, flat_code = bits.ravel(), code.ravel()
    ends = np.cumsum(flat_bits, dtype=np.int64)
    shift = (np.repeat(ends, flat_bits) - 1 - np.arange(ends[-1])).astype(np.uint32)
    packed = np.packbits((np.repeat(flat_code, flat_bits) >> shift).astype(np.uint8) & 1)
    line_end = ends[width :: width + 1] // 8
    # a zero after each byte FF, and two bytes of a marker before each line but an image's first
    stuffed = packed == 0xFF
    marked = first > 0
    line_of = np.repeat(np.arange(n), np.diff(np.r_[0, line_end]))
    place = np.arange(len(packed)) + np.cumsum(stuffed) - stuffed + 2 * np.cumsum(marked)[line_of]
    out = np.zeros(len(packed) + int(stuffed.sum()) + 2 * int(marked.sum()), np.uint8)
    out[place] = packed
    start = place[np.r_[0, line_end[:-1]]]
    out[start[marked] - 2] = 0xFF
    out[start[marked] - 1] = RST0 + (first[marked] - 1) % 8
    after = place[line_end - 1] + stuffed[line_end - 1] + 1
    return out, after


def _chunk(name: bytes, body: bytes) -> bytes:
    return name + struct.pack("<I", len(body)) + body + b"\0" * (len(body) % 2)


def _list(name: bytes, body: bytes) -> bytes:
    return _chunk(b"LIST", name + body)


def avi_file(images: list[bytes], width: int, height: int, payload_bytes: int) -> bytes:
    """An AVI file of images with an index; the payload's length stands in the stream's own data."""
    largest = max(map(len, images))
    head = struct.pack("<14I", 1_000_000 // FRAMES_PER_SECOND, 0, 0, 0x10, len(images), 0, 1, largest, width, height, 0, 0, 0, 0)
    stream = b"vidsMJPG" + struct.pack("<IHHIIIIIIII4H", 0, 0, 0, 0, 1, FRAMES_PER_SECOND, 0, len(images), largest, 0xFFFFFFFF, 0, 0, 0, width, height)
    form = struct.pack("<IiiHH4sIiiII", 40, width, height, 1, 8, b"MJPG", width * height, 0, 0, 256, 256)
    about = _list(b"hdrl", _chunk(b"avih", head) + _list(b"strl", _chunk(b"strh", stream) + _chunk(b"strf", form) + _chunk(b"strd", struct.pack("<Q", payload_bytes))))
    body, index, at = [], [], 4
    for image in images:
        body.append(_chunk(b"00dc", image))
        index.append(b"00dc" + struct.pack("<III", 0x10, at, len(image)))
        at += len(body[-1])
    rest = b"AVI " + about + _list(b"movi", b"".join(body)) + _chunk(b"idx1", b"".join(index))
    return b"RIFF" + struct.pack("<I", len(rest)) + rest


def encode_payloads(payloads: list[bytes]) -> list[bytes]:
    """AVI files of payloads, each of a positive multiple of WIDTH bytes."""
    if not payloads:
        return []
    heights = [min(ROWS, len(p) // WIDTH) for p in payloads]
    counts = [-(-len(p) // (WIDTH * h)) for p, h in zip(payloads, heights)]
    lines = np.zeros((sum(h * n for h, n in zip(heights, counts)), WIDTH), np.uint8)
    flat, at = lines.reshape(-1), 0
    for p, h, n in zip(payloads, heights, counts):
        flat[at : at + len(p)] = np.frombuffer(p, np.uint8)
        at += h * n * WIDTH
    image_height = np.repeat(heights, counts)
    image_end = np.cumsum(image_height)
    first = np.arange(len(lines)) - np.repeat(image_end - image_height, image_height)
    scans: list[bytes] = []
    while len(scans) < len(image_end):  # whole images, a bounded number of lines at a time
        lo = int(image_end[len(scans) - 1]) if scans else 0
        last = max(len(scans) + 1, int(np.searchsorted(image_end, lo + BATCH_BYTES // WIDTH, "right")))
        coded, line_after = encode_lines(lines[lo : image_end[last - 1]], first[lo : image_end[last - 1]])
        coded, ends = coded.tobytes(), line_after[image_end[len(scans) : last] - 1 - lo].tolist()
        scans += [coded[a:b] for a, b in zip([0, *ends], ends)]
    heads = {h: _image_head(WIDTH, h) for h in set(heights)}
    files, image = [], 0
    for p, h, n in zip(payloads, heights, counts):
        images = [heads[h] + scan + bytes([0xFF, EOI]) for scan in scans[image : image + n]]
        image += n
        files.append(avi_file(images, WIDTH, h, len(p)))
    return files


@dataclass
class Image:
    width: int
    height: int
    table: bytes
    scan: bytes


def parse_image(data: bytes) -> Image:
    """Sizes, Huffman table and entropy-coded bytes of a lossless grey JPEG with a restart after each line."""
    at, width, height, table, restart = 2, 0, 0, b"", 0
    while True:
        marker, size = data[at + 1], data[at + 2] << 8 | data[at + 3]
        body = data[at + 4 : at + 2 + size]
        at += 2 + size
        if marker == SOF3:
            precision, height, width, components = struct.unpack_from(">BHHB", body)
            if precision != 8 or components != 1:
                raise ValueError("only grey images of 8-bit samples")
        elif marker == DHT:
            table = body[1:]
        elif marker == DRI:
            restart = body[0] << 8 | body[1]
        elif marker == SOS:
            if restart != width or body[3] != 1:
                raise ValueError("only the left-hand predictor with a restart after each line")
            return Image(width, height, table, data[at:-2])


def avi_chunks(data: bytes, at: int, end: int):
    while at + 8 <= end:
        size = int.from_bytes(data[at + 4 : at + 8], "little")
        yield data[at : at + 4], at + 8, size
        at += 8 + size + size % 2


def read_avi(data: bytes) -> tuple[list[Image], int]:
    """Images in the order of the index, and the payload's length."""
    if data[:4] != b"RIFF" or data[8:12] != b"AVI ":
        raise ValueError("not an AVI file")
    movi, index, payload = 0, [], 0
    stack = [(12, len(data))]
    while stack:
        at, end = stack.pop(0)
        for name, start, size in avi_chunks(data, at, end):
            if name == b"LIST" and data[start : start + 4] == b"movi":
                movi = start
            elif name == b"LIST":
                stack.append((start + 4, start + size))
            elif name == b"strd":
                payload = int.from_bytes(data[start : start + 8], "little")
            elif name == b"idx1":
                index = [x[2:] for x in struct.iter_unpack("<4sIII", data[start : start + size]) if x[0] == b"00dc"]
    return [parse_image(data[movi + o + 8 : movi + o + 8 + n]) for o, n in index], payload


def decode_images(images: list[Image]) -> list[np.ndarray]:
    """Samples (height x width) of each image; images of equal width and table are decoded side by side."""
    out: list[np.ndarray | None] = [None] * len(images)
    alike: dict[tuple[int, bytes], list[int]] = {}
    for i, image in enumerate(images):
        alike.setdefault((image.width, image.table), []).append(i)
    for (width, table), members in alike.items():
        counts = table[:16]
        lengths, at = {}, 16
        for n, count in enumerate(counts, 1):
            lengths |= {c: n for c in table[at : at + count]}
            at += count
        diff, used = _decode_table(lengths)
        scans = [images[i].scan for i in members]
        raw = np.frombuffer(b"".join(scans) + b"\0\0\0\0", np.uint8)
        body = len(raw) - 4
        ff = raw[:body] == 0xFF
        after = raw[1 : body + 1]
        marker = ff & (after >= RST0) & (after <= RST0 + 7)
        dropped = marker.copy()
        dropped[1:] |= marker[:-1] | (ff[:-1] & (raw[1:body] == 0))
        kept_before = np.cumsum(~dropped)
        sizes = np.array([len(s) for s in scans])
        firsts = np.cumsum(sizes) - sizes
        starts = np.sort(np.r_[firsts, np.flatnonzero(marker) + 2])
        begin = np.where(starts > 0, kept_before[starts - 1], 0)
        heights = [images[i].height for i in members]
        if len(begin) != sum(heights):
            raise ValueError("restart markers and lines differ in number")
        clean = np.r_[raw[:body][~dropped], np.zeros(4, np.uint8)].astype(np.uint32)
        ahead = clean[:-2] << 16 | clean[1:-1] << 8 | clean[2:]
        lines = np.empty((width, len(begin)), np.int16)
        at = begin * 8
        for column in range(width):
            peek = (ahead[at >> 3] >> (9 - (at & 7)).astype(np.uint32)) & 0x7FFF
            lines[column] = diff[peek]
            at += used[peek]
        lines[0] += 128
        samples = np.cumsum(lines, axis=0, dtype=np.int16).T.astype(np.uint8)
        row = 0
        for i, h in zip(members, heights):
            out[i] = samples[row : row + h]
            row += h
    return out


def decode_files(files: list[bytes]) -> list[tuple[bytes, np.ndarray]]:
    """(payload, frames) of AVI files; frames is n x height x width."""
    read = [read_avi(f) for f in files]
    images = [image for images, _ in read for image in images]
    frames = []
    for lo, hi in _groups([i.width * i.height for i in images]):
        frames += decode_images(images[lo:hi])
    out, at = [], 0
    for images, size in read:
        own = np.stack(frames[at : at + len(images)])
        at += len(images)
        out.append((own.tobytes()[:size], own))
    return out


def frame_changes(frames: np.ndarray) -> np.ndarray:
    """Share of samples, 0 to 1, that moved to another histogram bin between neighbouring frames."""
    n = len(frames)
    bins = frames.reshape(n, -1).astype(np.int64) * BINS // 256
    counts = np.bincount((bins + np.arange(n)[:, None] * BINS).ravel(), minlength=n * BINS).reshape(n, BINS)
    return np.abs(np.diff(counts, axis=0)).sum(axis=1) / (2 * bins.shape[1])


def find_shots(change: np.ndarray, window: int = WINDOW, factor: float = FACTOR, least: float = LEAST_CHANGE) -> list[tuple[int, int]]:
    """(first, last) frame of each shot: a cut where the change exceeds mean + factor * spread of the last ones."""
    cuts, since = [], 0
    for i, c in enumerate(change.tolist()):
        recent = change[max(since, i - window) : i]
        bound = max(least, float(recent.mean() + factor * recent.std())) if len(recent) else least
        if c > bound:
            cuts.append(i + 1)
            since = i + 1
    edges = [0, *cuts, len(change) + 1]
    return [(a, b - 1) for a, b in zip(edges, edges[1:])]


def padded(data: bytes) -> bytes:
    return data + b"\0" * (-len(data) % WIDTH if data else WIDTH)


def _groups(sizes: list[int]):
    """Ranges of rows of about BATCH_BYTES each."""
    start, total = 0, 0
    for i, n in enumerate(sizes):
        if total and total + n > BATCH_BYTES:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield start, len(sizes)


def to_media(docs: DataFrame, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """(doc_id, n_bytes, media): each text, zero-padded to a positive multiple of WIDTH, as an AVI file.

    A null text counts as empty and gives one line of zeros. Rows are kept one by one, repeated and null ids
    too; an empty table gives an empty result; other columns are ignored. A file holds up to 4 GB.
    """
    kind = docs.schema[doc_id].dataType.simpleString()
    docs = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text).cast("string"), F.lit("")).cast("binary").alias("t"))

    def run(batches):
        for b in batches:
            sizes = b.column(1).to_pandas().map(len).tolist() if b.num_rows else []
            for lo, hi in _groups(sizes):
                part = b.slice(lo, hi - lo)
                files = encode_payloads([padded(x.as_py()) for x in part.column(1)])
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(sizes[lo:hi], pa.int64()), pa.array(files, pa.binary())], names=["doc_id", "n_bytes", "media"]
                )

    return docs.mapInArrow(run, f"doc_id {kind}, n_bytes long, media binary")


def _decoded(b: pa.RecordBatch, column: str):
    media = b.column(b.schema.get_field_index(column))
    for lo, hi in _groups([len(x.as_buffer()) if x.is_valid else 0 for x in media]):
        files = [x.as_py() for x in media.slice(lo, hi - lo)]
        yield lo, files, decode_files(files)


def clips(media: DataFrame, column: str = "media", doc_id: str = "doc_id") -> DataFrame:
    """Timed clips of AVI files: doc_id, clip, first_frame, last_frame, start_s, end_s; null files give none."""
    kind = media.schema[doc_id].dataType.simpleString()

    def run(batches):
        for b in batches:
            for lo, _, found in _decoded(b, "media"):
                rows = [(lo + i, k, a, z, a / FRAMES_PER_SECOND, (z + 1) / FRAMES_PER_SECOND) for i, (_, frames) in enumerate(found) for k, (a, z) in enumerate(find_shots(frame_changes(frames)))]
                at, *rest = zip(*rows)
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(at)), *map(pa.array, rest)], names=["doc_id", "clip", "first_frame", "last_frame", "start_s", "end_s"])

    chosen = media.select(F.col(doc_id).alias("doc_id"), F.col(column).alias("media")).where("media IS NOT NULL")
    return chosen.mapInArrow(run, f"doc_id {kind}, clip long, first_frame long, last_frame long, start_s double, end_s double")


def payload_digests(media: DataFrame) -> DataFrame:
    """What reading to_media()'s files back gives, as digests and one feature string of the shots found."""
    kind = media.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for b in batches:
            for lo, files, found in _decoded(b, "media"):
                part = b.slice(lo, len(files))
                rows = []
                for file, (payload, frames) in zip(files, found):
                    change = frame_changes(frames)
                    shots = find_shots(change)
                    times = zlib.crc32(repr(shots).encode())
                    feature = f"frames={len(frames)};shots={len(shots)};clips={times:08x};change={change.mean() if len(change) else 0:.6f};mean={frames.mean():.6f}"
                    rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(file), hashlib.sha256(file).hexdigest(), feature))
                columns = [pa.array(x) for x in zip(*rows)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *columns], names=["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"])

    schema = f"doc_id {kind}, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    return media.select("doc_id", "n_bytes", "media").mapInArrow(run, schema)


def op10_media_avi(spark, sf_dir: str) -> DataFrame:
    return payload_digests(to_media(spark.read.parquet(f"{sf_dir}/documents.parquet")))
