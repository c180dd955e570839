"""Quality classifier: supervised subword embeddings.

A word (a run of non-blanks, case and marks kept) has hashed features: itself and its character n-grams with border marks.
Its word bigrams and trigrams are features too, in a half of the table of their own; those that repeat one word, "w w" and
"w w w", also share a bucket each whichever the word is, as a word that training never saw is spam as well when it repeats.
A document is the mean of the learned vectors of all its words' features; a softmax over two classes follows. numpy
stochastic gradient descent trains it on at most `SAMPLE` labelled documents, taken by the least hash of doc_id among
rows of `labels` that are not held out; a sampled document travels to the driver as hashed feature counts, whose number
`TABLE` bounds, once for a doc_id (of repeated rows that with the least counts, byte by byte). All documents are scored whole. As the output is linear in the mean, each bucket's vector is folded to
one logit, and a worker keeps a bounded memo of words.

Defined results: null and empty texts score as the bias alone; without usable labels every score is 0.5; labels other
than 0 and 1 and null ids are left out of training; of repeated labels for a doc_id the greatest counts; equal texts get
equal scores; an empty table gives an empty result; a text of one long word is a document like any other.
"""

from __future__ import annotations

import itertools
import math
import zlib
from collections import Counter
from collections.abc import Iterator
from operator import and_, eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import narrowed, resident

SAMPLE = 3000
BUCKETS = 1 << 16
TABLE = 2 * BUCKETS
MIXERS = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F], np.uint64)
GRAMS = (3, 4)
REPEATS = (zlib.crc32(b"= =") % BUCKETS, zlib.crc32(b"= = =") % BUCKETS)
DIMENSIONS = 12
EPOCHS = 6
RATE = 0.5
THRESHOLD = 0.3
FOLDS = 5
MEMO_WORDS = 400_000
LONG = 64
SLICE = 1 << 16


def word_parts(word: str) -> Iterator[list[str]]:
    """A word with border marks and all its character n-grams, in lists of a bounded size."""
    data = f"<{word}>"
    if len(data) <= LONG + 2:
        yield [data, *(data[i : i + n] for n in GRAMS for i in range(len(data) - n + 1))]
        return
    yield [data]
    for n in GRAMS:
        for at in range(0, len(data) - n + 1, SLICE):
            yield [data[i : i + n] for i in range(at, min(at + SLICE, len(data) - n + 1))]


def bucket(part: str) -> int:
    return zlib.crc32(part.encode()) % BUCKETS


def repeats(words: list[str]) -> tuple[int, int]:
    """How many words equal the one before, and the two before."""
    same = list(map(eq, words, itertools.islice(words, 1, None)))
    return sum(same), sum(map(and_, same, itertools.islice(same, 1, None)))


def word_grams(codes: list[int]) -> np.ndarray:
    """Buckets of the bigrams and trigrams of a run of word codes, in the upper half of the table."""
    h = np.array(codes, np.uint64)
    two = (h[:-1] * MIXERS[0] + h[1:]) * MIXERS[1]
    three = (two[:-1] * MIXERS[0] + h[2:]) * MIXERS[1]
    return BUCKETS + (np.concatenate((two, three)) >> np.uint64(48)).astype(np.int64) % BUCKETS


class _Words(dict):
    """A bounded memo; words of more than `LONG` characters are made anew each time."""

    def __init__(self, make):
        super().__init__()
        self.make = make

    def __missing__(self, word):
        if len(word) > LONG + 2:
            return self.make(word)
        if len(self) >= MEMO_WORDS:
            self.clear()
        self[word] = value = self.make(word)
        return value


def _counted(batches):
    spots_of = _Words(bucket)
    words = _Words(lambda w: [np.array([spots_of[p] for p in some], np.int64) for some in word_parts(w)])

    def spotted(seen) -> np.ndarray:
        """How often each bucket occurs; at most about `SLICE` spots wait to be added."""
        total, parts, times, waiting = np.zeros(TABLE), [], [], 0
        for w, count in seen.items():
            for spots in words[w] if len(w) <= LONG else (np.array([bucket(p) for p in some], np.int64) for some in word_parts(w)):
                parts.append(spots)
                times.append(count)
                waiting += len(spots)
                if waiting >= SLICE:
                    total += np.bincount(np.concatenate(parts), np.repeat(np.array(times, float), list(map(len, parts))), TABLE)
                    parts, times, waiting = [], [], 0
        return total + np.bincount(np.concatenate(parts), np.repeat(np.array(times, float), list(map(len, parts))), TABLE) if parts else total

    for batch in batches:
        docs, spots, counts = [], [], []
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            run = (text or "").split()
            total = spotted(Counter(run))
            total[list(REPEATS)] += repeats(run)
            total += np.bincount(word_grams([zlib.crc32(w.encode()) for w in run]), minlength=TABLE)
            at = np.flatnonzero(total)
            docs.append(doc)
            spots.append(at.astype(np.int32).tobytes())
            counts.append(total[at].astype(np.float32).tobytes())
        yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(spots, pa.binary()), pa.array(counts, pa.binary())], names=["doc_id", "spots", "counts"])


class Model:
    """One logit per bucket and a bias: what is left of vectors and output layer when scoring."""

    def __init__(self, logits: np.ndarray, bias: float):
        self.logits, self.bias = logits, bias
        self.mark = zlib.crc32(logits.tobytes() + np.float64(bias).tobytes())

    def scorer(self):
        """A function from a text to its score, with the worker's memo of this model."""
        return resident(("quality", self.mark), self._fresh_scorer)

    def _fresh_scorer(self):
        logits, bias, table = self.logits[:BUCKETS].tolist(), self.bias, self.logits
        parts = _Words(lambda p: logits[bucket(p)])

        def weighed(word: str) -> tuple[float, int, int]:
            made = parts.__getitem__ if len(word) <= LONG else lambda p: logits[bucket(p)]
            total, count = 0.0, 0
            for some in word_parts(word):
                total += sum(map(made, some))
                count += len(some)
            return total, count, zlib.crc32(word.encode())

        words = _Words(weighed)
        twice, thrice = (logits[r] for r in REPEATS)

        def score(text: str | None) -> float:
            run = (text or "").split()
            if not run:
                return logistic(bias)
            sums, counts, codes = zip(*map(words.__getitem__, run), strict=True)
            grams = word_grams(codes)
            two, three = repeats(run)
            z = (sum(sums) + two * twice + three * thrice + float(table[grams].sum())) / (sum(counts) + two + three + len(grams)) + bias
            return logistic(z)

        return score


def logistic(z: float) -> float:
    return 1 / (1 + math.exp(-z)) if z >= 0 else math.exp(z) / (1 + math.exp(z))


def fit(rows: list[tuple[np.ndarray, np.ndarray, int]], seed: int = 1) -> Model:
    """Train on (buckets, counts, label) rows in the given order."""
    rng = np.random.default_rng(seed)
    vectors = rng.uniform(-1 / DIMENSIONS, 1 / DIMENSIONS, (TABLE, DIMENSIONS)).astype(np.float32)
    output, bias = np.zeros((2, DIMENSIONS), np.float32), np.zeros(2, np.float32)
    rows = [(s, c / c.sum(), y) for s, c, y in rows if len(s)]
    steps, step = EPOCHS * len(rows), 0
    for _ in range(EPOCHS):
        for k in rng.permutation(len(rows)):
            spots, weights, label = rows[k]
            mean = weights @ vectors[spots]
            z = output @ mean + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[label] -= 1
            rate = np.float32(RATE * (1 - step / steps))
            back = p @ output
            output -= rate * np.outer(p, mean)
            bias -= rate * p * 0.1
            vectors[spots] -= np.outer(np.float32(rate * 50) * weights, back)
            step += 1
    side = output[1] - output[0]
    return Model((vectors @ side).astype(np.float64), float(bias[1] - bias[0]))


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    """The model of the bounded sample of labelled rows that are not held out."""
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS == 0
    usable = narrowed(labels, "doc_id", "quality").where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1) & ~held_out)
    chosen = usable.groupBy("doc_id").agg(F.max("quality").alias("label")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample).collect()
    if not chosen:
        return Model(np.zeros(TABLE), 0.0)
    ids = docs.sparkSession.createDataFrame([(r.doc_id,) for r in chosen], "doc_id long")
    texts = narrowed(docs, "doc_id", "text").join(F.broadcast(ids), "doc_id", "left_semi")
    counted = texts.mapInArrow(_counted, "doc_id long, spots binary, counts binary").groupBy("doc_id").agg(F.min(F.struct("spots", "counts")).alias("f"))
    found = {r.doc_id: r.f for r in counted.collect()}
    rows = [(np.frombuffer(found[r.doc_id].spots, np.int32), np.frombuffer(found[r.doc_id].counts, np.float32), r.label) for r in chosen if r.doc_id in found]
    return fit(rows)


def scored(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, score, predicted) of every whole text."""

    def run(batches):
        score = model.scorer()
        for batch in batches:
            scores = [score(t) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(scores, pa.float64()), pa.array([int(s >= threshold) for s in scores], pa.int32())], names=["doc_id", "score", "predicted"])

    return narrowed(docs, "doc_id", "text").mapInArrow(run, "doc_id long, score double, predicted int")


def op1_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS == 0
    return scored(docs, model).select("doc_id", F.coalesce(held_out, F.lit(False)).alias("held_out"), "score", "predicted")


def stage_quality(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier doesn't reject, judged row by row in one pass over the stage's input."""
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))

    def run(batches):
        score = model.scorer()
        for batch in batches:
            keep = [score(t) >= THRESHOLD for t in batch.column("text").to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
