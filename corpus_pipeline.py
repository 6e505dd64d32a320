"""A corpus pipeline of five stages; each one's result is written as Parquet and read again as the next one's documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from walkcover.llm import neardup, packing, personal, quality, toxicity
from walkcover.llm.registry import tokenizer_path
from walkcover.llm.runtime import shared_dir, table


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules reject go."""
    return quality.keep_good(spark, docs, table(spark, sf_dir, "labels"))


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a toxicity score of the threshold or more go."""
    return toxicity.keep_clean(spark, docs, table(spark, sf_dir, "labels"))


def neardup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates stays, the one with the least doc_id."""
    return neardup.keep_one(spark, docs)


def personal_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data in the texts is masked by its kind's name."""
    return personal.mask(spark, docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents' tokens are packed into sequences; a row for each piece."""
    return packing.pack(spark, docs, tokenizer_path("word_bpe_49k.json"))


STAGES = [("quality", quality_stage), ("toxicity", toxicity_stage), ("near_dedup", neardup_stage), ("personal_data", personal_stage), ("packing", packing_stage)]

#: Learned scores and tokenizer ids are not SQL; tests hold each stage's operator against brute force, and the documents that reach the end.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents; the tables between them lie in the shared folder."""
    docs = table(spark, sf_dir, "documents")
    home = f"{shared_dir(spark)}/pipeline-{spark.sparkContext._jvm.java.util.UUID.randomUUID()}"
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs.write.parquet(f"{home}/{k}_{name}")
            docs = spark.read.parquet(f"{home}/{k}_{name}")
    return docs
