"""SimHash near-duplicate linking by multi-index hashing over two 32-bit segments.

Two fingerprints at distance two or less either differ by at most one bit in the high segment or agree in the
low one. So the table holds both segments of each distinct fingerprint, and a fingerprint probes the Hamming ball
of radius one around its high segment (only 0->1 flips: the other side of a pair makes the opposite flip) and the
ball of radius zero of its low segment. Full distances of the fetched pairs are then verified. Segment values held
by more than `bucket_cap` distinct fingerprints are not paired; their members and their probers meet instead at
the 65 keys of their full-width radius-one balls: two fingerprints share such a key exactly when their distance
is two or less, and a key has 65 members at most, so that the exact rest is linear too.

Defined results: a null or empty text (or one of white space only) has fingerprint 0; a null doc_id keeps its row
and gets the component of its fingerprint; repeated rows stay repeated; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh_name, narrowed, resident, stored

SHINGLE = 3
RADIUS = 2
BUCKET_CAP = 64
_BLOCK = 1 << 16


def _digest(data: bytes) -> int:
    return xxhash.xxh64_intdigest(data, 42)


def fingerprint(text: str | None, width: int = SHINGLE) -> int:
    """64-bit SimHash of the word shingles (repeats count) of one whole text."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    if len(words) <= width:
        return _digest(b" ".join(words))
    n = len(words) - width + 1
    columns = [words[i:] for i in range(width)]
    hashes = np.fromiter(map(_digest, map(b" ".join, zip(*columns, strict=False))), np.uint64, n)
    votes = np.zeros(64, np.int64)
    for at in range(0, n, _BLOCK):
        part = hashes[at : at + _BLOCK]
        votes += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(votes * 2 > n, bitorder="little").view(np.uint64)[0])


def _fingerprint_batches(batches):
    resident()
    for batch in batches:
        prints = np.array([fingerprint(t) for t in batch.column(1).to_pylist()], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(prints, pa.int64())], names=["doc_id", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp) of every whole text."""
    return narrowed(docs, "doc_id", "text").mapInArrow(_fingerprint_batches, "doc_id long, fp long")


def linked_pairs(prints: DataFrame, radius: int = RADIUS, bucket_cap: int = BUCKET_CAP) -> DataFrame:
    """(u, v) links between distinct fingerprints of column `fp`; their closure is that of all pairs within two bits."""
    if radius != 2:
        raise ValueError("the segment balls are laid out for a radius of two bits")
    high, low = F.shiftrightunsigned("fp", 32), F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF))
    table = prints.select("fp", F.explode(F.array(F.struct(F.lit(0).alias("s"), high.alias("v")), F.struct(F.lit(1).alias("s"), low.alias("v")))).alias("k")).select("k.s", "k.v", "fp")
    sizes = table.groupBy("s", "v").agg(F.count("*").alias("n"))
    table = stored(table.join(sizes, ["s", "v"]), "simhash-table")
    sizes = table.select("s", "v", "n").distinct()
    flips = F.filter(F.transform(F.sequence(F.lit(0), F.lit(31)), lambda i: high.bitwiseOR(F.expr("1L").cast("long") * F.pow(F.lit(2.0), i).cast("long"))), lambda v: v != high)
    probes = prints.select("fp", F.explode(flips).alias("v")).select(F.lit(0).alias("s"), "v", "fp")
    probes = stored(probes.join(sizes, ["s", "v"]), "simhash-probes")
    distance = F.bit_count(F.col("u").bitwiseXOR(F.col("v")))

    cold = table.where(F.col("n").between(2, bucket_cap)).select("s", F.col("v").alias("seg"), F.col("fp").alias("u"))
    same = cold.join(cold.withColumnRenamed("u", "v"), ["s", "seg"]).where((F.col("u") < F.col("v")) & (distance <= radius)).select("u", "v")
    held = table.where((F.col("s") == 0) & (F.col("n") <= bucket_cap)).select(F.col("v").alias("seg"), F.col("fp").alias("v"))
    near = probes.where(F.col("n") <= bucket_cap).select(F.col("v").alias("seg"), F.col("fp").alias("u")).join(held, "seg").where(distance <= radius).select("u", "v")

    crowded = table.where(F.col("n") > bucket_cap).select("fp").union(probes.where(F.col("n") > bucket_cap).select("fp")).distinct()
    ball = F.concat(F.array("fp"), F.transform(F.sequence(F.lit(0), F.lit(63)), lambda i: F.col("fp").bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), i))))
    stars = crowded.select("fp", F.explode(ball).alias("key")).groupBy("key").agg(F.min("fp").alias("u"), F.collect_list("fp").alias("all")).where(F.size("all") > 1)
    rest = stars.select("u", F.explode("all").alias("v")).where("u <> v")
    return same.union(near).union(rest).distinct()


def components(links: DataFrame) -> DataFrame:
    """(node, root) of every linked node, root the smallest of its component: alternating large and small stars."""
    edges = stored(links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct(), "cc-0")
    seen = None
    while True:
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lows = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.where("v > u").join(lows, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        lows = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(lows, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v")
        small = small.union(lows.select("u", F.col("m").alias("v"))).distinct()
        edges = stored(small, "cc-n")
        row = edges.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0)).alias("h")).first()
        if seen == (row.n, row.h):
            break
        seen = (row.n, row.h)
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).union(edges.select(F.col("v"), F.col("v")).distinct())


def near_duplicates(docs: DataFrame, bucket_cap: int = BUCKET_CAP) -> DataFrame:
    """(doc_id, fingerprint, component_id) per document; component_id is the smallest doc_id reachable by links."""
    prints = stored(fingerprints(docs), "simhash-fp")
    firsts = stored(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "simhash-first")
    roots = stored(components(linked_pairs(firsts.select("fp"), bucket_cap=bucket_cap)), "simhash-cc")
    grown = firsts.join(roots, firsts.fp == roots.node, "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    least = grown.groupBy("root").agg(F.min("first").alias("component_id"))
    labels = stored(grown.join(least, "root").select("fp", "component_id"), "simhash-label")
    return prints.join(labels, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op6_simhash_links(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def stage_simhash(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep, of each component, the document with the smallest doc_id (one row of it); rows without doc_id stay."""
    found, copy = near_duplicates(docs), fresh_name(docs, "copy")
    keep = found.where(F.col("doc_id") == F.col("component_id")).select("doc_id").distinct()
    named = docs.where(F.col("doc_id").isNotNull()).join(keep, "doc_id", "left_semi").select(*docs.columns)
    one = named.withColumn(copy, F.row_number().over(Window.partitionBy("doc_id").orderBy(F.xxhash64("text"), "text"))).where(F.col(copy) == 1).drop(copy)
    return one.union(docs.where(F.col("doc_id").isNull()))
