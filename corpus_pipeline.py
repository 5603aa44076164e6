"""A corpus pipeline over ``documents``: quality, near duplicates, secrets, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns the documents it leaves, with the columns of
``documents`` (the last one returns packed pieces).  ``run`` writes every stage's result as Parquet in
the shared folder and rereads it as the next one's input, so that a lost executor costs one stage at
most.  Null texts count as empty; an empty table goes through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from histboost.llm._support import materialise
from histboost.llm.catalogue import MIX_WEIGHTS, source_domain, vocabulary
from histboost.llm.kn_quality import quality_filter
from histboost.llm.secret_scan import redact_secrets
from histboost.llm.shingle_join import shingle_representatives
from histboost.llm.slack_packing import packed_sequences
from histboost.llm.source_mixing import mixed_documents, word_tokens


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 10: documents that the n-gram model rejects go."""
    return quality_filter(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 9, five words and a similarity of 0.8: one document of each group stays, the one with the smallest id."""
    return shingle_representatives(docs, width=5, percent=80)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 6: secrets are replaced in the text by a mark, and the length is set anew where it was known."""
    cleaned = redact_secrets(docs, vocabulary=vocabulary("byte_bpe_50k.json"))
    return cleaned.withColumn("n_chars", F.when(F.col("n_chars").isNotNull(), F.coalesce(F.length("text"), F.lit(0)).cast("long"))).select(*docs.columns)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 3: nine tenths of the words there are, by the weights of domains, languages and sources, no document twice."""
    return mixed_documents(docs, source_domain(), word_tokens(F.col("text")), F.expr("total * 9 div 10"), MIX_WEIGHTS)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 7: the documents' pieces, placed in sequences of 2048 tokens."""
    return packed_sequences(docs, vocabulary("byte_bpe_50k.json"))


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("secrets", secrets), ("mixing", mixing), ("packing", packing)]

#: None: perplexities, guess costs and token ids are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
