"""From raw documents to packed training sequences: toxicity, near-duplicates, repeated passages, benchmark items, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from offmeter.llm import common, decontam, minhash, packing, substring, toxicity

STAGES = [
    ("toxicity", toxicity.stage),
    ("minhash_near_dedup", minhash.stage),
    ("substring_dedup", substring.stage),
    ("benchmark_decontamination", decontam.stage),
    ("packing", packing.stage),
]

#: Nearest-neighbour votes and the tokenizer are beyond SQL; tests/llm holds each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written and read again."""
    docs = common.table(spark, sf_dir, "documents")
    before = None
    for name, stage in STAGES[:-1]:
        path = common.scratch(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if before:
            common.delete(spark, before)
        before = path
    return STAGES[-1][1](spark, docs, sf_dir)
