"""A corpus pipeline of five stages over ``documents``; each works on all rows that the one before kept.

Stages return the columns of ``documents`` (others that the table has are carried along); the last adds its own. Every
stage takes null and empty texts, repeated rows, empty tables and extra columns as the operators' docstrings say.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidelake.llm import string_kernel_toxicity
from tidelake.llm.common import shared_dir
from tidelake.llm.compression_quality import training_rows
from tidelake.llm.mixing import mix_sources
from tidelake.llm.ngram_jaccard import one_per_class
from tidelake.llm.sharding import shard_records
from tidelake.llm.string_tiling import without_leaks

TOXIC_FROM = 0.7
SHARDS = 16


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the string-kernel machine scores as toxic go."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = string_kernel_toxicity.fit(training_rows(docs, labels, "toxic", F.lit(True), string_kernel_toxicity.TRAIN_ROWS))
    return string_kernel_toxicity.without_toxic(docs, model, TOXIC_FROM)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of near copies stays: of the smallest id; rows are told apart by id and text."""
    return one_per_class(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that cover two fifths of a benchmark item or more go."""
    return without_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents are sampled by calibrated probabilities for tempered source, language and topic shares: at the largest share
    of tokens at which no probability passes 1, so that the rows kept have these shares without weights."""
    return mix_sources(docs, share=None).select(*docs.columns)


def sharding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds each row's shard, slot and checksum; the text is not carried, records are found by doc_id."""
    return shard_records(docs, [1.0] * SHARDS, [1.0] * (SHARDS + 1), keep=[c for c in docs.columns if c != "text"])


STAGES = [("toxicity", toxicity), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("mixing", mixing), ("sharding", sharding)]

#: A trained model and iterative fitting are not expressible in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each stage's rows are written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        out.write.parquet(f"{base}/{k}-{name}")
        docs = spark.read.schema(out.schema).parquet(f"{base}/{k}-{name}")
    return docs
