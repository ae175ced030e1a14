"""Toxicity from class-conditional Kneser-Ney language models.

Two models of the letters of words, one of toxic and one of ordinary text, share their backoff: an expression
that a class has seen rarely gets the probability that an interpolated Kneser-Ney model of both classes'
counts gives it, so it moves the ratio little. Letters rather than words are predicted because words made of
known stems are rare each.

Few words of a toxic text are toxic, so the log-likelihood ratio is normalised by the length of a passage, not
of the text alone: for each of PASSAGES the largest mean ratio over that many words in a row, the whole text
included. A logistic curve over these and the logarithm of the length, fitted on cross-validated ratios of
the training rows, gives the score.

Scale: the models are fitted on at most per_class labelled rows a class (the least hashes of their ids, so reruns
agree) of at most fit_chars letters together; these documented bounds also bound the tables sent to the
workers. Every document is scored as a whole, in one pass without a shuffle.
"""

from __future__ import annotations

import math
from collections import Counter
from itertools import groupby
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from minimax_match.llm.rows import fresh

SAMPLE_PER_CLASS = 2500
FIT_CHARS = 1 << 25
FOLDS = 2
FLAG_AT = 0.3
ORDER = 8
#: With less, words of a few rows of one class (names, addresses, passages they share) pass for its language.
DISCOUNT = 2
#: Words of a passage; 0 stands for the whole text.
PASSAGES = (1, 2, 4, 8, 16, 64, 0)
RIDGE = 1.0
CACHE = 400_000
EDGE = " "
STRIP = ".,;:!?|\"'()[]{}*%$&#<>-_/\\"
CHUNK = 1 << 20
SKETCH = 16


def words(text: str) -> list[str]:
    """Lower-case words without marks at either end; a word of marks only stays as it is."""
    return [w.strip(STRIP) or w for w in text.lower().split()]


def gram_counts(texts: list[str], order: int = ORDER) -> Counter:
    """Letters with up to order - 1 letters before them in the word, its first letter or the mark before it.

    A word counts once a text, so a text that repeats a word without end weighs no more than another.
    """
    found: Counter = Counter()
    for t in texts:
        found.update(set(words(t)))
    grams: Counter = Counter()
    for w, n in found.items():
        w = EDGE + w + EDGE
        for i in range(1, len(w)):
            grams[w[max(0, i - order + 1) : i + 1]] += n
    return grams


def without_copies(texts: list[str], size: int = SKETCH) -> list[str]:
    """texts without those that share at least half a sketch (the least hashes of three words in a row) with an earlier one.

    Copies would make rare words look common in a class, and give folds away to each other.
    """
    seen: dict[int, list[int]] = {}
    kept: list[str] = []
    for t in texts:
        w = words(t)
        sketch = sorted({crc32(" ".join(x).encode("utf-8", "replace")) for x in (zip(w, w[1:], w[2:]) if len(w) > 2 else [w])})[:size]
        shared = Counter(i for x in sketch for i in seen.get(x, ()))
        if shared and 2 * max(shared.values()) >= len(sketch):
            continue
        for x in sketch:
            seen.setdefault(x, []).append(len(kept))
        kept.append(t)
    return kept


class SharedBackoff:
    """Interpolated Kneser-Ney probabilities of the wanted n-grams from the counts of both classes together.

    Below the highest order the count of an n-gram is the number of distinct letters to its left; one at the
    start of a word has no left neighbour but the mark and keeps its occurrences. Single letters back off to
    a uniform share.
    """

    def __init__(self, counts: list[Counter], wanted: set[str], order: int = ORDER):
        by_length: list[Counter] = [Counter() for _ in range(order + 1)]
        for grams in counts:
            for g, n in grams.items():
                by_length[len(g)][g] += n
        need: list[set[str]] = [set() for _ in range(order + 1)]
        for g in wanted:
            need[len(g)].add(g)
        levels = []
        for k in range(order, 0, -1):  # only one level of all n-grams is held, besides what the wanted ones need
            table, by_length[k] = by_length[k], Counter()
            if k > 1:
                lower = by_length[k - 1]
                for g in table:
                    lower[g[1:]] += 1
                need[k - 1].update(g[1:] for g in need[k])
            total, followers = dict.fromkeys((g[:-1] for g in need[k]), 0), Counter()
            once = twice = 0
            for g, n in table.items():
                once += n == 1
                twice += n == 2
                if g[:-1] in total:
                    total[g[:-1]] += n
                    followers[g[:-1]] += 1
            discount = once / (once + 2 * twice) if once and twice else 0.5
            levels.append({g: (table.get(g, 0), total[g[:-1]], followers[g[:-1]], discount) for g in need[k]})
            need[k], uniform = set(), 1 / (len(table) + 1)  # of single letters when the loop ends
        self.of: dict[str, float] = {}
        while levels:
            for g, (n, total, followers, d) in levels.pop().items():
                lower = self.of[g[1:]] if len(g) > 1 else uniform
                self.of[g] = (max(n - d, 0) + d * followers * lower) / total if total else lower


class ClassCounts:
    """Counts of one class with an absolute discount: what DISCOUNT texts or fewer have said is left to the shared model.

    Only contexts of told n-grams are held: any other leaves all of its probability to the shared model.
    """

    def __init__(self, grams: Counter, told: set[str]):
        self.grams = {g: grams[g] for g in told}
        self.total = dict.fromkeys((g[:-1] for g in told), 0)
        self.freed = dict(self.total)
        for g, n in grams.items():
            if g[:-1] in self.total:
                self.total[g[:-1]] += n
                self.freed[g[:-1]] += min(n, DISCOUNT)

    def backoff(self, h: str) -> float:
        """The share of context h that goes to the shared model."""
        total = self.total.get(h, 0)
        return self.freed[h] / total if total else 1.0

    def probability(self, g: str, shared: float) -> float:
        total = self.total.get(g[:-1], 0)
        own = max(self.grams.get(g, 0) - DISCOUNT, 0) / total if total else 0.0
        return own + self.backoff(g[:-1]) * shared


class RatioModel:
    """Log-likelihood ratio of a toxic and an ordinary Kneser-Ney model of the letters of words.

    An n-gram that neither class has seen more than DISCOUNT times has the shared probability times each class's backoff share, so
    its ratio is that of the shares, whatever the shared probability: one table of n-grams and one of
    contexts hold all ratios that aren't zero. The smaller class leaves more to the shared model, which would
    make texts of unknown words look like it, so a ratio of shares only counts against toxicity.
    """

    def __init__(self, toxic: list[str], ordinary: list[str], order: int = ORDER):
        self.order = order
        counts = [gram_counts(texts, order) for texts in (toxic, ordinary)]
        told = {g for c in counts for g, n in c.items() if n > DISCOUNT}
        a, b = (ClassCounts(c, told) for c in counts)
        shared = SharedBackoff(counts, told, order).of
        self.gram = {g: math.log(a.probability(g, shared[g]) / b.probability(g, shared[g])) for g in told}
        ratios = {h: math.log(a.backoff(h) / b.backoff(h)) for h in a.total}
        self.context = {h: r for h, r in ratios.items() if r < 0}  # what nobody has said is no evidence of toxicity
        self.known: dict[str, float] = {}

    def word(self, w: str) -> float:
        """Sum of the log ratios of the letters of w and of its end."""
        w = EDGE + w + EDGE
        total, gram, context, back = 0.0, self.gram.get, self.context.get, self.order - 1
        for i in range(1, len(w)):
            at = i - back if i > back else 0
            r = gram(w[at : i + 1])
            total += context(w[at:i], 0.0) if r is None else r
        return total

    def ratios(self, text: str) -> np.ndarray:
        """Log ratios of the words of text in order; a word said many times in a row counts once."""
        found, tail, known, last = [], "", self.known, None
        for at in range(0, max(len(text), 1), CHUNK):
            part = tail + text[at : at + CHUNK]
            tail = ""
            if at + CHUNK < len(text) and part.strip() and not part[-1].isspace():  # the last word may go on
                tail = part.rsplit(None, 1)[-1]
                part = part[: len(part) - len(tail)]
            some = []
            for w, _ in groupby(words(part)):
                if w == last:
                    continue
                last = w
                r = known.get(w)
                if r is None:
                    if len(known) > CACHE:
                        known.clear()
                    r = known[w] = self.word(w)
                some.append(r)
            found.append(np.array(some))
        return np.concatenate(found)


def measures(ratios: np.ndarray) -> np.ndarray:
    """The largest mean ratio over each of PASSAGES, then the logarithm of one more than the number of words."""
    n = len(ratios)
    if not n:
        return np.zeros(len(PASSAGES) + 1)
    upto = np.concatenate([[0.0], np.cumsum(ratios)])
    out = []
    for size in PASSAGES:
        size = min(size, n) if size else n
        out.append((upto[size:] - upto[:-size]).max() / size)
    return np.array([*out, math.log1p(n)])


class ToxicityModel:
    """Ratio model plus the logistic curve over the length-normalised ratios; .curve holds its weights.

    The curve is fitted on texts that the ratio model of their fold hasn't seen. Texts are dealt to folds in the
    order of their own hashes, so the order of the arguments has no effect. Copies within a class count once.
    odds are those of a toxic text outside the sample (None: as in it).
    """

    def __init__(self, toxic: list[str], ordinary: list[str], odds: float | None = None, folds: int = FOLDS):
        split = [without_copies(sorted(s, key=lambda t: (crc32(t.encode("utf-8", "replace")), t))) for s in (toxic, ordinary)]
        x, y = [], []
        if all(len(s) >= folds for s in split):
            for f in range(folds):
                part = RatioModel(*[[t for i, t in enumerate(s) if i % folds != f] for s in split])
                for label, texts in zip((1, 0), split):
                    x += [measures(part.ratios(t)) for t in texts[f::folds]]
                    y += [label] * len(texts[f::folds])
                del part  # before the next is made
        self.model = RatioModel(*split)
        self.curve = fit_logistic(np.array(x), np.array(y))
        if odds and all(split):  # the sample has another share of toxic texts than the table
            self.curve[-1] += math.log(odds * len(split[1]) / len(split[0]))

    def score(self, text: str) -> float:
        z = float(measures(self.model.ratios(text)) @ self.curve[:-1] + self.curve[-1])
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))


def fit_logistic(x: np.ndarray, y: np.ndarray, rounds: int = 60) -> np.ndarray:
    """Weights and offset by Newton steps with a ridge on standardised columns; the mean ratio alone where a class is missing."""
    k = len(PASSAGES) + 1
    if len(y) == 0 or y.min() == y.max():
        return np.array([0.0] * (k - 2) + [1.0, 0.0, -2.0])
    mean, scale = x.mean(axis=0), x.std(axis=0)
    scale[scale < 1e-6] = 1.0  # a column without variation gets no weight
    a = np.c_[(x - mean) / scale, np.ones(len(x))]
    ridge = np.diag([RIDGE] * k + [1e-6])
    beta = np.zeros(k + 1)
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ beta, -30, 30)))
        beta += np.clip(np.linalg.solve((a * (p * (1 - p))[:, None]).T @ a + ridge, a.T @ (y - p) - ridge @ beta), -2, 2)
    weights = beta[:-1] / scale
    return np.append(weights, beta[-1] - weights @ mean)


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % 4 == 2


def fit(
    docs: DataFrame, labels: DataFrame, text: str = "text", doc_id: str = "doc_id", per_class: int = SAMPLE_PER_CLASS, fit_chars: int = FIT_CHARS
) -> ToxicityModel:
    """Fit on labelled rows that aren't held out: at most per_class a class and fit_chars letters of both.

    Rows are taken by increasing hash of their ids. Null ids and labels, and empty or null texts, are left out;
    of several labels of an id the largest counts, of several texts the longest (ties: the greatest). A row
    that would take the letters past the bound is left out whole.
    """
    marks = labels.select(F.col("doc_id").alias("__id"), F.col("toxic").cast("int").alias("__toxic"))
    marks = marks.where("__id IS NOT NULL AND __toxic IN (0, 1)").where(~held_out(F.col("__id"))).groupBy("__id").agg(F.max("__toxic").alias("__toxic"))
    order = F.xxhash64("__id")
    chosen = None
    for label in (1, 0):
        some = marks.where(F.col("__toxic") == label).orderBy(order, "__id").limit(per_class)
        chosen = some if chosen is None else chosen.union(some)
    texts = docs.select(F.col(doc_id).alias("__doc"), F.col(text).cast("string").alias("__text")).join(F.broadcast(chosen), F.col("__doc") == F.col("__id"))
    texts = texts.withColumn("__size", F.length("__text")).where(F.col("__size").between(1, fit_chars // 2))
    sizes = texts.groupBy("__id", "__toxic").agg(F.max(F.struct("__size", "__text")).alias("__best"))
    so_far = F.sum("__best.__size").over(W.partitionBy("__toxic").orderBy(order, "__id"))
    rows = sizes.withColumn("__chars", so_far).where(F.col("__chars") <= fit_chars // 2).select("__toxic", "__best.__text").collect()
    total = {r[0]: r[1] for r in marks.groupBy("__toxic").count().collect()}
    odds = total[1] / total[0] if len(total) == 2 else None
    return ToxicityModel([r[1] for r in rows if r[0] == 1], [r[1] for r in rows if r[0] == 0], odds)


def score_toxicity(docs: DataFrame, model: ToxicityModel, text: str = "text", column: str = "score") -> DataFrame:
    """docs with a score in [0, 1], higher where label 1 is likelier; all columns stay.

    An empty or null text has ratio zero and so the score of no evidence. Equal texts have equal scores. A column
    of the same name is replaced.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)
    docs = docs.drop(column)
    kept = docs.columns
    at = kept.index(text)

    def run(batches):
        model = sent.value
        for b in batches:
            found = [model.score(str(t) if (t := x.as_py()) is not None else "") for x in b.column(at)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(found, pa.float64())], names=[*kept, column])

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(column, DoubleType())]))


def drop_toxic(docs: DataFrame, labels: DataFrame, at: float = FLAG_AT) -> DataFrame:
    """docs without those that score at least at; all columns stay.

    Empty and null texts are judged by the score of no evidence, repeated rows alike; without usable labels no
    text scores as toxic for lack of evidence, and an empty table stays empty.
    """
    column = fresh(docs, "__toxicity")
    return score_toxicity(docs, fit(docs, labels), column=column).where(F.col(column) < at).drop(column)


def op6_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = score_toxicity(docs, model)
    return scored.select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= FLAG_AT).cast("int").alias("predicted")
    )
