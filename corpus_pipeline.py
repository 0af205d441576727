"""The corpus pipeline: five stages over `documents`, each written and reread.

Quality rejection, near-duplicate removal, PII surrogates, source mixing, packing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathreach.llm import mixing, nbsvm, order_minhash, packing, pii
from pathreach.llm.common import give_back, staged, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the rows that the classifier accepts. It is trained on labelled rows of
    `docs`; rows are judged by their own text, so repeated ids are no matter."""
    return nbsvm.accepted(docs, nbsvm.fit(docs, table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of equal or near-duplicate texts stays."""
    give_back(spark)
    return order_minhash.drop_near_duplicates(docs)


def private_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Detected entities become surrogates; n_chars follows the text."""
    give_back(spark)
    out = pii.replace_pii(docs, count=None)
    if "n_chars" in docs.columns:
        kind = docs.schema["n_chars"].dataType
        out = out.withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text")).cast(kind))
    return out.select(*docs.columns)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as many times as the mix takes it; those it does not take go."""
    give_back(spark)
    return mixing.mixed(docs)


def packs(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents in their sequences."""
    give_back(spark)
    return packing.pack(docs)


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("private_data", private_data), ("source_mix", source_mix), ("packs", packs)]

#: The stages learn, hash and tokenise: SQL cannot express them.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
