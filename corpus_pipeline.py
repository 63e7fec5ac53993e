"""Corpus pipeline: five stages from raw documents to token ids, each written and read again.

Defined results, as each stage's module states them: null and empty texts fail the quality rules and go in the
first stage; null ids and sources are values like any other; rows that repeat one another are judged alike and
become one in the near-duplicate stage; columns besides those of documents come through under their own names,
also where an operator uses the same name; an empty table gives an empty table with the same columns.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rowsense.common import materialise
from rowsense.llm import bpe, mixing, quality, rules, simhash

STAGES = [
    ("quality_rules", rules.stage),
    ("quality_classifier", quality.stage),
    ("simhash_near_dedup", simhash.stage),
    ("temperature_mixing", mixing.stage),
    ("bpe_encoding", bpe.stage),
]

#: Learned lists, trained dictionaries and merges have no SQL form; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of documents that all stages keep, in blocks of the mixture, with token ids in the text's place."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
