"""A corpus pipeline of five stages, each over all rows that the stage before it kept.

quality classifier -> near-dedup -> benchmark decontamination -> secret scan -> mix. Each stage is a function
(spark, docs, sf_dir) -> DataFrame; what it returns is written as Parquet and read again for the next stage. All but
the last return the columns of `documents`.

No stage can be stated in SQL as a whole (fitted models, fingerprints, an index search), so ORACLE_SQL is None; the
tests hold the stages against brute-force versions.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefroute.llm import contamination, mixing, perplexity, secrets, simhash
from prefroute.llm.common import table
from prefroute.session import shared_dir

ORACLE_SQL = None


def good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the perplexity classifier rejects go."""
    return perplexity.keep_good(docs, table(spark, sf_dir, "labels"))


def unique(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays."""
    return simhash.keep_one(docs)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with a verified benchmark item go."""
    return contamination.clean(docs, table(spark, sf_dir, "benchmark"))


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced by a mark in the text; n_chars follows."""
    clean = secrets.redact(docs, table(spark, sf_dir, "labels"))
    return clean.withColumn("n_chars", F.when(F.col("n_chars").isNotNull(), F.char_length("text").cast("bigint"))) if "n_chars" in clean.columns else clean


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """How many words of each document the mix takes."""
    return mixing.digest(docs)


STAGES = [("quality", good), ("near_dedup", unique), ("decontamination", uncontaminated), ("secrets", without_secrets), ("mix", mixed)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = f"{shared_dir(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
