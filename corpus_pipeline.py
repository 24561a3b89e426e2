"""Corpus pipeline: toxic texts out, near copies out, repeated passages out, sources mixed, ids in.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next
stage's docs. All but the last return the columns of documents. Rows with null texts are texts without words: never
toxic beyond the model's bias, near copies of each other, and encoded as begin and end alone. Empty tables pass through.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netcorr.llm.mixing import mixed
from netcorr.llm.sentencepieces import encode
from netcorr.llm.simhash import one_of_each_group
from netcorr.llm.substring import without_repeats
from netcorr.llm.toxicity import not_toxic
from netcorr.plans.runtime import stored


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the toxicity model does not call toxic. Without labels none is; null texts stay; an empty table stays empty."""
    return not_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def simhash_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each near-duplicate group, that of the least id. Rows with a null id stay; null texts are texts without words."""
    return one_of_each_group(docs)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages that repeat, n_chars following them. Null texts stay null; no row goes."""
    return without_repeats(docs).withColumn("n_chars", F.coalesce(F.length("text").cast("long"), F.col("n_chars")))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows as often as the mix of sources takes them. A null source is one source; a null text has no words."""
    return mixed(docs)


def encoding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows with their ids. Null texts have begin and end alone."""
    return encode(docs)


STAGES = [
    ("toxicity", toxicity_stage),
    ("simhash_near_dedup", simhash_stage),
    ("substring_dedup", substring_stage),
    ("mixing", mixing_stage),
    ("sentencepiece", encoding_stage),
]

#: No SQL can express the first, second and last stage; tests/llm hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), name)
    return docs
