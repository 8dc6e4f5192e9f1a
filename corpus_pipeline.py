"""The corpus pipeline: stages over `documents`, each written and read again.

Toxic documents go, one document of each group of near duplicates stays,
documents with benchmark passages go, personal data is replaced and what is left
is encoded. Nulls, empty texts, repeated rows and empty tables are treated as the
operators say.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.llm import bpe, decontaminate, simhash, surrogates, toxicity
from plantrace.llm.common import shared_dir, table


def civil(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.keep_civil(docs, table(spark, sf_dir, "labels"))


def distinct(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_one(docs)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replaces personal data; n_chars follows where a text has changed."""
    out = surrogates.replace(docs, surrogates.own_key(spark), count="_replaced")
    return out.withColumn("n_chars", F.when(F.col("_replaced") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """(doc_id, lang, source, n_tokens, ids, ids_sha256): the ids are what training reads."""
    return bpe.encode(docs, bpe.default_path(), keep=["doc_id", "lang", "source"]).drop("decoded", "decoded_sha256")


STAGES = [
    ("toxicity", civil),
    ("near_duplicates", distinct),
    ("decontamination", uncontaminated),
    ("personal_data", private),
    ("encoding", encoded),
]
#: The classifier and the hashes have no SQL; tests/llm/test_pipeline.py compares with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; what a stage keeps is written to the shared folder and is the next one's input."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            path = f"{shared_dir(spark)}/plantrace-{uuid.uuid4().hex}"
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
