"""A corpus pipeline: five of the operators in ``timeplane.llm``, each stage on all that its predecessor kept.

Language identification learns from the labelled part of the documents it gets and drops those whose language it can't
tell; exact copies go; of each component of near copies one document stays; secrets are masked in the texts; and what is
left is packed into windows of tokens.

Defined results: rows with a null or empty text, or one without a letter, go in the first stage; null ids are ids like any
other, and the smallest id of a group is never a null one if there is another; of rows that repeat id and text one stays;
a null ``lang`` is filled with the prediction; texts of any length pass whole; columns beyond those of documents pass
through all stages but the last; where no language could be learned every text with a letter passes the first stage; an
empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from timeplane.llm import exact_dedup, jaccard_join, langid, packing, secret_scan
from timeplane.plans.lineage import cut


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    learning = docs.filter(F.coalesce(~langid.held_out("doc_id", 4, 2), F.lit(True))).select("doc_id", "text", "lang")
    return langid.keep_identified(docs, langid.learn(learning))


def exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.drop_copies(docs)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard_join.keep_first(docs)


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secret_scan.redact(docs)


def windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("language_id", language_id),
    ("exact_copies", exact_copies),
    ("near_copies", near_copies),
    ("secrets", secrets),
    ("windows", windows),
]

#: Packing depends on a tokenizer's ids, which SQL has not; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = cut(docs)
    return docs
