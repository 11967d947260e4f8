"""The corpus pipeline: stages over ``documents``, each written as Parquet and read again by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from simjoin.llm.common import materialize, table
from simjoin.llm.decontamination import stage_decontamination
from simjoin.llm.quality import stage_quality
from simjoin.llm.sentencepiece_codec import stage_sentencepiece
from simjoin.llm.simhash import stage_simhash
from simjoin.llm.toxicity import stage_toxicity

STAGES = [
    ("toxicity", stage_toxicity),
    ("quality", stage_quality),
    ("simhash", stage_simhash),
    ("decontamination", stage_decontamination),
    ("sentencepiece", stage_sentencepiece),
]
#: Classifiers and the piece codec have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
