"""The corpus pipeline: language ID, line dedup, near dedup, benchmark decontamination, BPE tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from paretojoin.llm import common, stages

STAGES = [
    ("language_id", stages.language),
    ("line_dedup", stages.line_dedup),
    ("near_dedup", stages.near_dedup),
    ("decontamination", stages.decontaminated),
    ("bpe", stages.tokens),
]

#: Viterbi paths, template trees and merges are beyond SQL; tests hold the pipeline against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, mark = common.table(spark, sf_dir, "documents"), common.made()
    for name, stage in STAGES[:-1]:
        docs = common.cut(stage(spark, docs, sf_dir), f"pipeline-{name}", wide=False)
        common.drop_since(spark, mark, docs)  # what only earlier stages have read
    return STAGES[-1][1](spark, docs, sf_dir)
