"""From raw documents to packed training sequences, in five stages.

Each stage takes (spark, docs, sf_dir), works on everything its predecessor kept, and returns a frame; all but the
last return the columns of ``documents``. ``run`` writes every stage's result as Parquet in the shared folder and
reads it again, so a lost executor costs one stage at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cutwatch.llm import line_dedup, near_dedup, packing, quality_model, quality_rules
from cutwatch.sources.scratch import Scratch

#: Documents whose calibrated probability of good quality is below this go.
LEAST_SCORE = 0.3


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what the fixed base rules or the adaptive fences of its language and source reject."""
    return quality_rules.keep(docs)


def classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops what a classifier learned from the labels of the documents left finds to be of low quality."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").filter(~quality_model.held_out())
    model = quality_model.fit(docs, labels)
    return docs.filter(quality_model.scores(docs, model) >= LEAST_SCORE)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts later occurrences of repeated three-line windows out of the texts; n_chars follows the text."""
    cut = line_dedup.dedup_lines(docs)
    return cut.withColumn("n_chars", F.char_length("text").cast("long"))


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near-duplicates: five-word shingles, similarity 0.8 or more."""
    return near_dedup.keep_one(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs the documents left into sequences of at most 1024 tokens; one row a piece."""
    return packing.pack(docs, with_ids=False)


STAGES = [("quality_rules", rules), ("quality_model", classifier), ("line_dedup", lines), ("near_dedup", near), ("packing", packed)]

#: The classifier and the packing cannot be expressed in SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    scratch = Scratch(spark, "pipeline")
    for name, stage in STAGES:
        docs = scratch.save(stage(spark, docs, sf_dir), name)
    return docs
