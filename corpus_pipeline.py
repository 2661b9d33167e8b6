"""From raw documents to token files in five stages, each over all that the stage before kept.

Stages take (spark, docs, sf_dir) and return a DataFrame; all but the last return the columns of
documents. ``run`` writes each stage's rows to the shared checkpoint folder as Parquet and reads
them again for the next.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from dirtyspj.llm import decontamination, mixing, near_dedup, token_output, toxicity
from dirtyspj.llm.queries import tokenizer_path
from dirtyspj.llm.shared import table
from dirtyspj.operators.lineage import scratch_path


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.reject(docs, table(spark, sf_dir, "labels"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.keep_one(docs)


def drop_benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontamination.clean(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.sample(docs)


def write_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    path = scratch_path(spark, "tokens")
    token_output.write(docs, path, tokenizer_path())
    return token_output.read(spark, path)


STAGES = [
    ("toxicity", drop_toxic),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", drop_benchmark_passages),
    ("mixing", mix_sources),
    ("token_output", write_tokens),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        path = scratch_path(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
