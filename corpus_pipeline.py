"""Corpus pipeline: quality filter, near-duplicates, repeated strings, benchmark leaks, tokens.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next
one's documents. All but the last return the columns of `documents`.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession

from domrank.llm.bpe import stage_bpe
from domrank.llm.common import settled
from domrank.llm.decontaminate import stage_decontaminate
from domrank.llm.quality import stage_quality
from domrank.llm.simhash import stage_simhash
from domrank.llm.suffix_dedup import stage_suffix_dedup

STAGES = [
    ("quality", stage_quality),
    ("near_duplicates", stage_simhash),
    ("repeated_strings", stage_suffix_dedup),
    ("benchmark_leaks", stage_decontaminate),
    ("tokens", stage_bpe),
]

#: A learned model, fingerprints and alignments aren't SQL; tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = settled(spark, partial(stage, spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
