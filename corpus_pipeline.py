"""The corpus pipeline: toxicity filter, near-duplicate removal, benchmark decontamination, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from lodecube.llm.decontaminate import drop_contaminated
from lodecube.llm.near_dedup import drop_near_duplicates
from lodecube.llm.packing import pack_documents
from lodecube.llm.toxicity import fit_toxicity, score_toxicity
from lodecube.llm.workspace import materialize


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score stays below 0.3; the model learns from the labelled rows of this stage's input."""
    model = fit_toxicity(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score_toxicity(docs, model).filter("toxicity_predicted = 0").select(docs.columns)


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by five-word shingles at 80 % similarity, the width and share set for this pipeline."""
    return drop_near_duplicates(docs, width=5, percent=80)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of at most 4096 tokens with their sequence and offset."""
    return pack_documents(docs, capacity=4096, end_id=1)


STAGES = [("toxicity", reject_toxic), ("near_dedup", deduplicate), ("decontamination", decontaminate), ("packing", pack)]

#: The stages can't be put in SQL; tests/llm compares the rows that each keeps with those of a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in order over ``documents``; each stage's output is written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
