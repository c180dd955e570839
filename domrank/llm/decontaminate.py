"""Benchmark decontamination: rare word seeds, then Smith-Waterman alignment.

1. An alignment of the least score `score` or more matches at least `need` of the item's n words, half that score, within
   `reach` words of a text, 3n less that score. A foreign word after each word of a copy leaves no two neighbours together and
   a score over 0.5, so seeds are single words: longer n-grams would lose such copies. An item's seeds are its words
   without those that more than `COMMON` items of the block use, the commonest left out first and at most `need` - 1
   words, so that each qualifying alignment holds `need` less the words left out, one at least.
2. One pass over all whole texts finds, by word ids of the benchmark, the places where so many seeds of an item stand within
   its reach. Such places with the reach on both sides are a region (words no item uses are 0, which matches nothing).
3. Stretches of a region whose words could reach the threshold at all are aligned with the item word by word; the score is the best
   local alignment over that of the item with itself. No pair that reaches the threshold is left out.

The benchmark is taken in blocks of `BLOCK_ITEMS` items, each small enough to send to every executor.

Defined results: words are runs of letters and digits, lower-cased; null texts have none; items under three words match the
texts that consist of their words alone; different texts of one item_id are searched each, and the best is reported;
items and documents without an id are searched too and reported under null; of equally good alignments of a pair that with
most seeds, then the last, is reported; repeated documents of an id are reported once; texts of any length are searched
whole, by their seeds' places; extra columns are not read; an empty table gives an empty result.
"""

from __future__ import annotations

import itertools
import math
import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import narrowed, resident

LEAST_WORDS = 3
MATCH, MISMATCH, GAP = 2, -1, -1
THRESHOLD = 0.5
BLOCK_ITEMS = 20_000
COMMON = 32
_WORDS = re.compile(r"\w+").findall
#: Latin-1 bytes that stand in no word as spaces.
_SPACED = bytes(c if _WORDS(chr(c)) else 32 for c in range(256))


def words_of(text: str | None) -> list[str]:
    """Runs of letters and digits; texts within Latin-1 are cut by a table of bytes, which takes a third of the time."""
    text = (text or "").lower()
    try:
        return text.encode("latin-1").translate(_SPACED).decode("latin-1").split()
    except UnicodeEncodeError:
        return _WORDS(text)


def alignment(item: np.ndarray, region: np.ndarray) -> tuple[int, int]:
    """(best local score, end of the best in region) of two arrays of word ids; 0 matches nothing."""
    if not len(item) or not len(region):
        return 0, 0
    ramp = np.arange(len(region) + 1) * -GAP
    row, best, at = np.zeros(len(region) + 1, np.int64), 0, 0
    for word in item:
        fresh = np.zeros_like(row)
        hit = (region == word) & (word != 0)
        fresh[1:] = np.maximum(row[:-1] + np.where(hit, MATCH, MISMATCH), row[1:] + GAP)
        np.maximum(fresh, 0, out=fresh)
        row = np.maximum.accumulate(fresh + ramp) - ramp
        top = int(row.argmax())
        if row[top] > best:
            best, at = int(row[top]), top
    return best, at


class _Block:
    """Word ids of a block of items, and for each word the items that it is a seed of."""

    def __init__(self, items: list[tuple[int | None, str]], threshold: float):
        self.vocabulary: dict[str, int] = {}
        self.short: dict[tuple[str, ...], list[int | None]] = {}
        for key, text in items:
            if 0 < len(words := words_of(text)) < LEAST_WORDS:
                self.short.setdefault(tuple(words), []).append(key)
        texts = [(key, words) for key, text in items if len(words := words_of(text)) >= LEAST_WORDS]
        self.keys = [key for key, _ in texts]
        self.items = [np.array([self.vocabulary.setdefault(w, len(self.vocabulary) + 1) for w in words], np.int32) for _, words in texts]
        users = Counter(w for words in self.items for w in set(words.tolist()))
        self.score, self.need, self.least, self.reach = np.zeros((4, len(self.items)), np.int64)
        held: list[list[int]] = [[] for _ in range(len(self.vocabulary) + 1)]
        for i, words in enumerate(self.items):
            self.score[i] = score = max(1, math.ceil(threshold * MATCH * len(words) - 1e-9))
            self.need[i] = need = -(-score // MATCH)
            self.reach[i] = 3 * len(words) - score
            spare = need - 1
            for word, times in sorted(Counter(words.tolist()).items(), key=lambda x: (-users[x[0]], x[0])):
                if users[word] > COMMON and times <= spare:
                    spare -= times
                else:
                    held[word].append(i)
            self.least[i] = spare + 1
        self.starts = np.cumsum([0, *map(len, held)])
        # numpy sorts numbers of 16 bits by digits
        self.holders = np.array([i for h in held for i in h], np.uint16 if len(self.items) < 1 << 16 else np.int32)

    def regions(self, ids: np.ndarray):
        """(item, first, last, words of seeds) of each region of ids with as many seeds of an item as an alignment must hold."""
        places = np.flatnonzero(ids)
        words = ids[places]
        counts = self.starts[words + 1] - self.starts[words]
        ends = np.cumsum(counts)
        if not len(ends) or not ends[-1]:
            return
        items = self.holders[np.arange(ends[-1]) + np.repeat(self.starts[words] - ends + counts, counts)]
        order = np.argsort(items, kind="stable")
        items, places, words = items[order], np.repeat(places, counts)[order], np.repeat(words, counts)[order]
        last = np.arange(len(items)) + self.least[items] - 1
        inside = np.minimum(last, len(items) - 1)
        full = np.flatnonzero((last < len(items)) & (items[inside] == items) & (places[inside] - places < self.reach[items]))
        if not len(full):
            return
        item = items[full]
        low, high = places[full] - self.reach[item], places[last[full]] + self.reach[item] + 1
        fresh = (item[1:] != item[:-1]) | (low[1:] > high[:-1])
        first, final = np.flatnonzero(np.append(True, fresh)), np.flatnonzero(np.append(fresh, True))
        for f, e in zip(first.tolist(), final.tolist(), strict=True):
            yield int(item[f]), max(0, int(low[f])), int(high[e]), words[full[f] : last[full[e]] + 1]

    def leaks(self, text: str | None, present: np.ndarray):
        """(item_id, score, seeds, end_word) of each region whose alignment reaches the threshold; `present` is a free mark for each word."""
        words = words_of(text)
        if len(words) < LEAST_WORDS:
            for key in self.short.get(tuple(words), ()):
                yield key, 1.0, len(set(words)), len(words)
        ids = np.fromiter(map(self.vocabulary.get, words, itertools.repeat(0)), np.int32, len(words))
        for item, first, last, seeds in self.regions(ids):
            mine, least = self.items[item], self.score[item]
            present[mine] = True
            used = present[ids[first:last]]
            present[mine] = False
            if np.count_nonzero(used) < self.need[item]:
                continue
            able = _able(np.where(used, MATCH, -1), least)
            if not able.any():
                continue
            edges = np.flatnonzero(np.diff(able, prepend=False, append=False)).tolist()
            for low, high in zip(edges[::2], edges[1::2], strict=True):
                region = ids[first + low : first + high]
                present[region] = True
                present[0] = False
                shared = int(present[mine].sum())
                present[region] = False
                if shared >= self.need[item]:
                    score, end = alignment(mine, region)
                    if score >= least:
                        yield self.keys[item], score / (MATCH * len(mine)), len(np.unique(seeds)), first + low + end


def _able(gains: np.ndarray, least: int) -> np.ndarray:
    """The places in some stretch of gains whose sum is the least score or more: a word of a text that an alignment takes in gains
    `MATCH` at most, and one that the item lacks costs one."""
    sums = np.cumsum(gains)
    before = sums - gains
    onward = sums - np.minimum.accumulate(before)
    if onward.max() < least:
        return np.zeros(len(gains), bool)
    back = np.maximum.accumulate(sums[::-1])[::-1] - before
    return onward + back - gains >= least


def _leaked(block: _Block):
    def run(batches):
        resident()
        present = np.zeros(len(block.vocabulary) + 1, bool)
        for batch in batches:
            rows = [(doc, *found) for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for found in block.leaks(text, present)]
            cols = zip(*rows, strict=True) if rows else ([],) * 5
            kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(cols, kinds, strict=True)], names=["doc_id", "item_id", "score", "seeds", "end_word"])

    return run


def _clean(block: _Block):
    def run(batches):
        resident()
        present = np.zeros(len(block.vocabulary) + 1, bool)
        for batch in batches:
            keep = [next(block.leaks(t, present), None) is None for t in batch.column("text").to_pylist()]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return run


def _blocks(benchmark: DataFrame, size: int):
    """Lists of about `size` distinct (item_id, text), each small enough to send to every executor."""
    items = narrowed(benchmark, "item_id", "text").where("text IS NOT NULL").select(F.col("item_id").cast("long").alias("item_id"), "text").distinct()
    count = max(1, -(-items.count() // size))
    for k in range(count):
        yield sorted(((r.item_id, r.text) for r in items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(count)) == k).collect()), key=lambda x: (x[0] is None, x[0] or 0, x[1]))


def leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """(doc_id, item_id, score, seeds, end_word) of each document and item whose best alignment reaches the threshold."""
    out = None
    for items in _blocks(benchmark, block_items):
        found = narrowed(docs, "doc_id", "text").mapInArrow(_leaked(_Block(items, threshold)), "doc_id long, item_id long, score double, seeds long, end_word long")
        out = found if out is None else out.union(found)
    best = out.groupBy("doc_id", "item_id").agg(F.max(F.struct("score", "seeds", "end_word")).alias("b"))
    return best.select("doc_id", "item_id", "b.score", "b.seeds", "b.end_word")


def op5_decontamination(spark, sf_dir: str) -> DataFrame:
    return leaks(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def stage_decontaminate(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a copied or edited benchmark item, judged row by row, so that ids don't matter."""
    for items in _blocks(spark.read.parquet(f"{sf_dir}/benchmark.parquet"), BLOCK_ITEMS):
        docs = docs.mapInArrow(_clean(_Block(items, THRESHOLD)), docs.schema)
    return docs
