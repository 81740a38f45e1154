"""A training corpus from ``documents``: language, near-duplicates, secrets, mixing, packing.

Each stage takes (spark, docs, sf_dir) and works on every row its predecessor kept. All but the last return
the columns of ``documents``.

* language: documents without a known language, or where none stands out, go.
* near_dedup: of each group of near-duplicates (five-word shingles, similarity 0.8) the document with the
  smallest id stays. Repeated rows of one id are one document; rows without an id stay.
* secrets: found spans are replaced in the text; no document goes.
* mixing: one row for each copy that the mix takes, in training order; documents not taken go.
* packing: one row a piece of at most 2048 tokens, with its sequence and offset.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from neighborank.llm import languages, mixing, near_dedup, packing, secrets
from neighborank.llm.common import cut, scratch


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    held = languages.bucket_of("doc_id", 3) == 1
    return languages.accepted(docs, languages.fit(docs.where(~held)))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    gone = near_dedup.near_duplicates(docs, words=5, percent=80).where("not kept").select("doc_id").distinct()
    return docs.join(gone, docs["doc_id"] == gone["doc_id"], "left_anti")


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return secrets.redacted(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.training_order(docs, position=None)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(cut(packing.pieces(docs), "pieces"))


STAGES = [("language", language), ("near_dedup", near_duplicates), ("secrets", secret_scan), ("mixing", mix), ("packing", pack)]

#: Trained and hashed stages are not SQL; tests/llm holds the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        path = scratch(spark, f"pipeline-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
