"""Document lengths of flat token files that have no index.

A flat file is a run of fixed-width ids in which an end-of-document id closes each document. Its blocks know nothing of
document borders: numpy finds the separators of a block in one vectorised comparison, and a prefix scan over the block
summaries (ids, separators, last separator) gives each block what came before it, so that documents over several blocks
are stitched without reading them again. The scan has two levels (blocks of a span, spans of a file), so that one huge
file is not one task.

`token_blocks` writes documents as such files (a file for each input partition, blocks of `BLOCK_IDS` ids), with a
manifest of the order of documents; `read_flat_files` takes files from any store that Spark reads.

Defined results: null or empty text: 0 tokens; ids after the last separator are a document with terminated = false;
a payload must be a whole number of ids; repeated rows and null doc_ids are counted row by row; a text of any length runs
over as many blocks as it needs; equal lengths aren't told apart by anything but place; extra columns are not read; empty
tables give empty results.
"""

from __future__ import annotations

import numpy as np
from domrank import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import RANK_FILE, coder
from .common import narrowed, stored

END_OF_DOCUMENT = 50256
BLOCK_IDS = 1 << 16
SPAN_BLOCKS = 256


def token_blocks(docs: DataFrame, rank_file: str | None = None, block_ids: int = BLOCK_IDS) -> DataFrame:
    """(kind, file, place, doc_id, payload): kind 0 are blocks by place, kind 1 the manifest, a row a document."""
    path = rank_file or _tokenizer_assets.path(RANK_FILE)
    end = np.array([END_OF_DOCUMENT], np.uint16).tobytes()

    def rows(file, kind, places, docs, payloads):
        n = len(places)
        return pa.RecordBatch.from_arrays([pa.array([kind] * n, pa.int8()), pa.array([file] * n, pa.int64()), pa.array(places, pa.int64()), pa.array(docs, pa.int64()), pa.array(payloads, pa.binary())], names=["kind", "file", "place", "doc_id", "payload"])

    def run(batches):
        c, file, rest, block, ordinal, size = coder(path), TaskContext.get().partitionId(), b"", 0, 0, block_ids * 2
        for batch in batches:
            ids = batch.column(0).to_pylist()
            yield rows(file, 1, range(ordinal, ordinal + len(ids)), ids, [None] * len(ids))
            ordinal += len(ids)
            for at in range(0, len(ids), 256):
                rest += b"".join([c.flat(t or "") + end for t in batch.column(1).slice(at, 256).to_pylist()])
                full = len(rest) // size
                if full:
                    yield rows(file, 0, range(block, block + full), [None] * full, [rest[k * size : (k + 1) * size] for k in range(full)])
                    rest, block = rest[full * size :], block + full
        if rest:
            yield rows(file, 0, [block], [None], [rest])

    return narrowed(docs, "doc_id", "text").mapInArrow(run, "kind byte, file long, place long, doc_id long, payload binary")


def read_flat_files(spark, path: str, block_bytes: int = BLOCK_IDS * 2) -> DataFrame:
    """(file, place, payload) blocks of flat files under `path`, cut by Spark's binary file source: a file is read by one task
    and is under 2 GB, Spark's bound for a value; its blocks are slices, so that its content isn't copied for each."""
    files = spark.read.format("binaryFile").load(path).where("length > 0").select(F.xxhash64("path").alias("file"), "content", "length")
    places = F.sequence(F.lit(0), F.floor((F.col("length") - 1) / block_bytes).cast("int"))
    blocks = F.transform(places, lambda k: F.struct(k.cast("long").alias("place"), F.substring(F.col("content"), k * block_bytes + 1, F.lit(block_bytes)).alias("payload")))
    return files.select("file", F.explode(blocks).alias("b")).select("file", "b.place", "b.payload")


def _scan_blocks(width, end):
    def run(batches):
        for batch in batches:
            counts, found = [], []
            for payload in batch.column(2):
                ids = np.frombuffer(payload.as_py() or b"", width)
                counts.append(len(ids))
                found.append(np.flatnonzero(ids == end))
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(1).cast(pa.int64()), pa.array(counts, pa.int64()), pa.array(found, pa.list_(pa.int64()))], names=["file", "place", "n_ids", "ends"])

    return run


def document_lengths(blocks: DataFrame, end: int = END_OF_DOCUMENT, width: str = "uint16", span_blocks: int = SPAN_BLOCKS) -> DataFrame:
    """(file, ordinal, first_id, n_tokens, terminated) of (file, place, payload) blocks."""
    found = stored(narrowed(blocks, "file", "place", "payload").mapInArrow(_scan_blocks(np.dtype(width), end), "file long, place long, n_ids long, ends array<long>"), "separators")
    found = found.withColumn("span", F.floor(F.col("place") / span_blocks))
    before = Window.partitionBy("file", "span").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    local = found.withColumn("base", F.coalesce(F.sum("n_ids").over(before), F.lit(0))).withColumn("closed", F.coalesce(F.sum(F.size("ends")).over(before), F.lit(0)))
    local = local.withColumn("last", F.col("base") + F.try_element_at("ends", F.lit(-1))).withColumn("carry", F.max("last").over(before))
    spans = local.groupBy("file", "span").agg(F.sum("n_ids").alias("ids"), F.sum(F.size("ends")).alias("seps"), F.max("last").alias("span_last"))
    earlier = Window.partitionBy("file").orderBy("span").rowsBetween(Window.unboundedPreceding, -1)
    spans = spans.withColumn("span_base", F.coalesce(F.sum("ids").over(earlier), F.lit(0))).withColumn("span_closed", F.coalesce(F.sum("seps").over(earlier), F.lit(0)))
    spans = spans.withColumn("span_carry", F.coalesce(F.max(F.col("span_base") + F.col("span_last")).over(earlier), F.lit(-1)))
    tail = spans.groupBy("file").agg(F.sum("ids").alias("total"), F.sum("seps").alias("ordinal"), F.coalesce(F.max(F.col("span_base") + F.col("span_last")), F.lit(-1)).alias("prev"))
    open_end = tail.where("total > prev + 1").select("file", "ordinal", (F.col("prev") + 1).alias("first_id"), (F.col("total") - F.col("prev") - 1).alias("n_tokens"), F.lit(False).alias("terminated"))
    whole = local.join(spans.select("file", "span", "span_base", "span_closed", "span_carry"), ["file", "span"])
    whole = whole.withColumn("start", F.col("base") + F.col("span_base")).withColumn("prev", F.coalesce(F.col("carry") + F.col("span_base"), "span_carry"))
    ends = whole.select("file", (F.col("closed") + F.col("span_closed")).alias("k"), "start", "prev", "ends", F.posexplode("ends").alias("i", "at"))
    previous = F.when(F.col("i") == 0, F.col("prev")).otherwise(F.col("start") + F.try_element_at("ends", F.greatest(F.col("i"), F.lit(1))))
    closed = ends.select("file", (F.col("k") + F.col("i")).alias("ordinal"), (previous + 1).alias("first_id"), (F.col("start") + F.col("at") - previous - 1).alias("n_tokens"), F.lit(True).alias("terminated"))
    return closed.union(open_end)


def token_counts(docs: DataFrame, rank_file: str | None = None) -> DataFrame:
    """(doc_id, n_tokens) of every document, counted by scanning the flat files it was written to."""
    written = stored(token_blocks(docs, rank_file), "flat-tokens")
    order = written.where("kind = 1").select("file", F.col("place").alias("ordinal"), "doc_id")
    lengths = document_lengths(written.where("kind = 0").select("file", "place", "payload"))
    return order.join(lengths, ["file", "ordinal"]).select("doc_id", "n_tokens")


def op7_token_counts(spark, sf_dir: str) -> DataFrame:
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
