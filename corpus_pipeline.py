"""Corpus cleaning in five stages over `documents`, each written as Parquet and read again as the next one's input."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from traceflow.llm import bpe, decontaminate, ngram_join, substrings, toxicity
from traceflow.llm.common import documents, materialize

STAGES = [
    ("toxicity", toxicity.filter_stage),
    ("ngram_join", ngram_join.keep_one_stage),
    ("substring_dedup", substrings.remove_stage),
    ("decontamination", decontaminate.filter_stage),
    ("bpe", bpe.round_trip_stage),
]

#: A trained classifier, components and merges stand in the way of SQL; tests compare with plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = materialize(docs, name, "snappy")
    return docs
