"""Main text of web pages by a recurrent block labeller.

A page is cut into blocks of text. Each block becomes a vector: hashed names of its tag path, hashed words and
a few numbers. A bidirectional LSTM reads the vectors of the whole page, one direction before and one after a
block, and decides for each block whether it is main text, so an unnamed box is judged by where it stands. The
network is plain numpy; it is trained on invented pages from a fixed seed, which takes seconds, and its size
doesn't depend on the data.

Scale: one pass without a shuffle. Pages of a batch are labelled side by side, longest first; a batch holds the
vectors of a bounded number of blocks, of one page too.
"""

from __future__ import annotations

from functools import lru_cache
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from minimax_match.llm.html_blocks import Block, Element, blocks
from minimax_match.llm.html_training import labelled_page

PATH_SLOTS, NEAR_SLOTS, WORD_SLOTS, NUMBERS = 256, 128, 64, 10
WIDTH = PATH_SLOTS + NEAR_SLOTS + WORD_SLOTS + NUMBERS
HIDDEN = 24
TRAINING_PAGES = 3000
PASSES = 5
BATCH_BLOCKS = 20_000
TEXT_STEP = 1 << 16


@lru_cache(100_000)
def _places(marks: str) -> tuple[int, int]:
    """Slots of the names of one element as bits, and those of names near a block."""
    far = near = 0
    for part in marks.split("."):
        h = crc32(part.encode())
        far |= 1 << h % PATH_SLOTS
        near |= 1 << (PATH_SLOTS + (h >> 8) % NEAR_SLOTS)
    return far, near


@lru_cache(100_000)
def _bits(places: int) -> tuple[int, ...]:
    return tuple(i for i in range(places.bit_length()) if places >> i & 1)


def _around(inside: Element | None, known: dict[int, int]) -> int:
    """Slots of the names of an element and all around it; known holds those of a page's elements by identity."""
    chain = []
    while inside is not None and id(inside) not in known:
        chain.append(inside)
        inside = inside.around
    far = known[id(inside)] if inside is not None else 0
    for e in reversed(chain):
        far |= _places(e.marks)[0]
        known[id(e)] = far
    return far


@lru_cache(200_000)
def _word_place(word: str) -> int:
    return crc32(word.encode()) % WORD_SLOTS


def _word_shares(text: str) -> tuple[np.ndarray, int]:
    """Share of each slot among all words of a text whose white space is single spaces, and their number."""
    counts, at = np.zeros(WORD_SLOTS, np.int64), 0
    while at < len(text):
        end = text.find(" ", at + TEXT_STEP)
        end = len(text) if end < 0 else end
        np.add.at(counts, [_word_place(w) for w in text[at:end].lower().split()], 1)
        at = end
    n = int(counts.sum())
    return counts / max(1, n), n


def vectors(page: list[Block], first: int = 0, last: int | None = None) -> np.ndarray:
    """Vectors of the blocks first to last of a page; every word of a block and every name of its path weighs in."""
    some = page[first:last]
    x = np.zeros((len(some), WIDTH), np.float32)
    base = PATH_SLOTS + NEAR_SLOTS
    known: dict[int, int] = {}
    for i, b in enumerate(some, first):
        row, e = x[i - first], b.inside
        places, depth = _around(e, known), e.depth if e else 0
        for _ in range(2):  # the two innermost elements once more
            if e:
                places |= _places(e.marks)[1]
                e = e.around
        row[list(_bits(places))] = 1
        row[base : base + WORD_SLOTS], n = _word_shares(b.text)
        size = len(b.text)
        row[base + WORD_SLOTS :] = (
            min(size, 2000) / 500, np.log1p(size) / 5, b.linked / size, min(n, 200) / 50, b.text[-1] in ".!?…:", i / len(page),
            (len(page) - i) / len(page), "©" in b.text, min(depth, 40) / 10, min(i, 20) / 20,
        )
    return x


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class Labeller:
    """Two LSTMs of HIDDEN cells, one in each direction, and a logistic output over both."""

    def __init__(self, seed: int = 7):
        rng = np.random.default_rng(seed)
        scale = 0.15
        self.p = {}
        for d in "fb":
            self.p["w" + d] = rng.normal(0, scale, (WIDTH, 4 * HIDDEN)).astype(np.float32)
            self.p["u" + d] = rng.normal(0, scale, (HIDDEN, 4 * HIDDEN)).astype(np.float32)
            bias = np.zeros(4 * HIDDEN, np.float32)
            bias[HIDDEN : 2 * HIDDEN] = 1  # remember at first
            self.p["c" + d] = bias
        self.p["o"] = rng.normal(0, scale, 2 * HIDDEN).astype(np.float32)
        self.p["z"] = np.zeros(1, np.float32)

    def _run(self, d: str, x: np.ndarray, mask: np.ndarray, keep: list | None = None, state: list | None = None) -> np.ndarray:
        """Hidden states (time, page, cell); masked steps carry the state on unchanged.

        state holds the state to begin with, if any, and is left holding the last one.
        """
        steps, pages, _ = x.shape
        h, c = state or [np.zeros((pages, HIDDEN), np.float32)] * 2
        out = np.zeros((steps, pages, HIDDEN), np.float32)
        given = x.reshape(-1, WIDTH) @ self.p["w" + d] + self.p["c" + d]
        given = given.reshape(steps, pages, -1)
        for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
            a = given[t] + h @ self.p["u" + d]
            i, f, o = (_sigmoid(a[:, k * HIDDEN : (k + 1) * HIDDEN]) for k in (0, 1, 2))
            g = np.tanh(a[:, 3 * HIDDEN :])
            m = mask[t][:, None]
            nc = f * c + i * g
            th = np.tanh(nc)
            if keep is not None:
                keep.append((t, i, f, o, g, c, h, th, m))
            c = np.where(m, nc, c)
            h = np.where(m, o * th, h)
            out[t] = h
        if state is not None:
            state[:] = [h, c]
        return out

    def scores(self, pages: list[list[Block]]) -> list[np.ndarray]:
        """Probability of main text for each block of each page.

        Pages are read side by side, longest first. The vectors of at most BATCH_BLOCKS blocks are held; a longer
        page is read in parts, with the state of the cells carried over, which changes no result.
        """
        out: list[np.ndarray] = [np.zeros(0, np.float32)] * len(pages)
        order = sorted((i for i, p in enumerate(pages) if p), key=lambda i: -len(pages[i]))
        while order:
            n = max(1, BATCH_BLOCKS // len(pages[order[0]]))
            some, order = order[:n], order[n:]
            steps = range(0, len(pages[some[0]]), max(1, BATCH_BLOCKS // len(some)))
            parts: dict[int, np.ndarray] = {}
            held = None
            for d in "fb":
                state: list = []
                for at in steps if d == "f" else reversed(steps):
                    if held is None or held[0] != at:
                        held = at, *_stacked([vectors(pages[i], at, at + steps.step) for i in some])
                    parts[at] = parts.get(at, self.p["z"]) + self._run(d, *held[1:], state=state) @ self.p["o"].reshape(2, -1)["fb".index(d)]
            z = np.concatenate([parts[at] for at in steps])
            for k, i in enumerate(some):
                out[i] = _sigmoid(z[: len(pages[i]), k])
        return out

    def _back(self, d: str, x: np.ndarray, keep: list, gh: np.ndarray, grad: dict) -> None:
        pages = x.shape[1]
        dh, dc = np.zeros((pages, HIDDEN), np.float32), np.zeros((pages, HIDDEN), np.float32)
        da_all = np.zeros((*x.shape[:2], 4 * HIDDEN), np.float32)
        for t, i, f, o, g, c, h, th, m in reversed(keep):
            dh = dh + gh[t]
            now_h, now_c = dh * m, dc * m
            do = now_h * th
            dcell = now_c + now_h * o * (1 - th * th)
            da = np.concatenate([dcell * g * i * (1 - i), dcell * c * f * (1 - f), do * o * (1 - o), dcell * i * (1 - g * g)], axis=1)
            da_all[t] = da
            grad["u" + d] += h.T @ da
            dh = dh * ~m + da @ self.p["u" + d].T
            dc = dc * ~m + dcell * f
        grad["c" + d] += da_all.sum(axis=(0, 1))
        grad["w" + d] += x.reshape(-1, WIDTH).T @ da_all.reshape(-1, 4 * HIDDEN)

    def train(self, pages: list[np.ndarray], labels: list[np.ndarray], passes: int = PASSES, batch: int = 32, rate: float = 0.006, seed: int = 7) -> Labeller:
        """Adam on the mean cross-entropy of blocks; batches hold pages of similar length."""
        rng = np.random.default_rng(seed)
        first, second = ({k: np.zeros_like(v) for k, v in self.p.items()} for _ in range(2))
        order = np.argsort([len(p) for p in pages], kind="stable")
        step = 0
        batches = [order[k : k + batch] for k in range(0, len(order), batch)]
        for epoch in range(passes):
            for k in rng.permutation(len(batches)):
                some = batches[k]
                x, mask = _stacked([pages[i] for i in some])
                y = np.zeros(mask.shape, np.float32)
                for j, i in enumerate(some):
                    y[: len(labels[i]), j] = labels[i]
                keep_f, keep_b = [], []
                h = np.concatenate([self._run("f", x, mask, keep_f), self._run("b", x, mask, keep_b)], axis=2)
                dz = (_sigmoid(h @ self.p["o"] + self.p["z"]) - y) * mask / mask.sum()
                grad = {k: np.zeros_like(v) for k, v in self.p.items()}
                grad["o"] = np.tensordot(dz, h, ((0, 1), (0, 1)))
                grad["z"] = dz.sum(keepdims=True)[0]
                gh = dz[:, :, None] * self.p["o"]
                self._back("f", x, keep_f, gh[:, :, :HIDDEN], grad)
                self._back("b", x, keep_b, gh[:, :, HIDDEN:], grad)
                step += 1
                pace = rate * (1 - 0.9 * step / (passes * len(batches)))
                for name, g in grad.items():
                    g = np.clip(g, -1, 1)
                    first[name] += 0.1 * (g - first[name])
                    second[name] += 0.001 * (g * g - second[name])
                    self.p[name] -= pace * (first[name] / (1 - 0.9**step)) / (np.sqrt(second[name] / (1 - 0.999**step)) + 1e-8)
        return self


def _stacked(pages: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    x = np.zeros((max(map(len, pages)), len(pages), WIDTH), np.float32)
    mask = np.zeros(x.shape[:2], bool)
    for j, p in enumerate(pages):
        x[: len(p), j] = p
        mask[: len(p), j] = True
    return x, mask


@lru_cache(1)
def trained(pages: int = TRAINING_PAGES, passes: int = PASSES) -> Labeller:
    """The labeller, trained on invented pages from fixed seeds; the same on every run of a machine."""
    made = [labelled_page(seed) for seed in range(pages)]
    return Labeller().train([vectors(b) for b, _ in made], [np.array(y, np.float32) for _, y in made], passes)


def main_text(pages: list[str], labeller: Labeller) -> list[str]:
    """Main text of each page: its main blocks in page order, joined by a space."""
    cut = [blocks(p) for p in pages]
    chosen = labeller.scores(cut)
    return [" ".join(b.text for b, s in zip(c, scores) if s >= 0.5) for c, scores in zip(cut, chosen)]


def extract_text(pages: DataFrame, html: str = "html", column: str = "text", labeller: Labeller | None = None) -> DataFrame:
    """pages with their main text in a new column in place of html; it is empty where there is none.

    A null or empty page gives an empty text. Repeated rows stay; an empty table gives an empty result; other
    columns are kept, but one named like the new column is replaced.
    """
    sent = pages.sparkSession.sparkContext.broadcast(labeller or trained())
    kept = [c for c in pages.columns if c not in (html, column)]
    source = pages.select(*kept, F.coalesce(F.col(html).cast("string"), F.lit("")).alias(column))

    def run(batches):
        for b in batches:
            texts, part, size = [], [], 0
            for x in b.column(len(kept)):
                part.append(x.as_py())
                size += len(part[-1])
                if size > 1 << 20:
                    texts += main_text(part, sent.value)
                    part, size = [], 0
            texts += main_text(part, sent.value)
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], pa.array(texts, pa.string())], names=[*kept, column])

    return source.mapInArrow(run, StructType([*(source.schema[c] for c in kept), StructField(column, StringType())]))


def op4_html_extract(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    return extract_text(pages).withColumn("n_chars", F.length("text").cast("long"))
