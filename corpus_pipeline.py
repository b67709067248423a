"""Five text operators in a row over ``documents``: each stage is written and read again by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from auditloom.llm.common import cut
from auditloom.llm.queries import bpe_stage, decontaminate_stage, near_dup_stage, quality_stage, substring_stage

STAGES = [
    ("quality rules", quality_stage),
    ("minhash near-dedup", near_dup_stage),
    ("substring dedup", substring_stage),
    ("benchmark decontamination", decontaminate_stage),
    ("byte-level bpe", bpe_stage),
]

#: SQL can't express the signatures, the tiling and the tokenizer; the tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}")
    return STAGES[-1][1](spark, docs, sf_dir)
