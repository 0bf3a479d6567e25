"""A training corpus from `documents`, in stages that each call one operator.

Each function takes (spark, docs, sf_dir) and returns a DataFrame; it is written as Parquet
and read again as the next one's docs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from extremagrid.llm import decontaminate, exactdedup, packing, simhash, toxicity
from extremagrid.llm.tokens import default_vocabulary
from extremagrid.llm.workspace import written
from extremagrid.shipping import ship_package


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of an expected severity below the model's limit; it is fitted on the labelled ones.

    Null and empty texts stay, and all documents where labels are of one kind only. No rows: no rows.
    """
    ship_package(spark)
    return toxicity.without_toxic(docs, toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents with identical texts (null counts as empty) the one with the largest doc_id. No rows: no rows."""
    ship_package(spark)
    return exactdedup.deduplicate(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: five-word shingles, similarity 0.8 or more.

    Texts without words are one group. No rows: no rows.
    """
    ship_package(spark)
    return simhash.deduplicate(docs)


def leak_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no item of `benchmark`; null and empty texts stay. No rows: no rows."""
    ship_package(spark)
    return decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences; a null or empty text is a document of the end id alone. No rows: no pieces."""
    ship_package(spark)
    return packing.pack(docs, default_vocabulary())


STAGES = [("toxicity", toxicity_stage), ("exact dedup", exact_stage), ("near dedup", near_stage), ("decontamination", leak_stage), ("packing", packing_stage)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each stage's rows are written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name.replace(" ", "_"))
    return STAGES[-1][1](spark, docs, sf_dir)


#: A fitted model, fingerprints and tokenization are beyond SQL; tests/llm/test_pipeline.py holds run() against a plain version of all stages.
ORACLE_SQL = None
