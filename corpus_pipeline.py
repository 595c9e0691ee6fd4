"""The corpus pipeline: quality rules, near duplicates, repeated passages, source mix, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written and read again as the next one's docs.
"""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from jsonshape.llm import chaining, gather, jaccard, mixing, packing, quality
from jsonshape.llm.common import ARROW_ROWS, after_stage, new_path, small_batches, stash, temporary
from jsonshape.llm.queries import tokenizer_file

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
NEAR_WORDS, NEAR_PERCENT = 5, 80
#: Words a packing worker remembers: fewer than alone, since idle workers keep them while other stages run.
REMEMBER = 150_000


Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def releasing(stage: Stage) -> Stage:
    """A stage that first removes the temporary tables of the stage before, whose result is written by then."""

    @functools.wraps(stage)
    def released(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        with after_stage(spark, docs):
            return stage(spark, docs, sf_dir)

    return released


def _documents(rows: DataFrame) -> DataFrame:
    return rows.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


@releasing
def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass, without their hosts' boilerplate lines."""
    return _documents(quality.clean(docs))


@releasing
def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of documents linked by five-word Jaccard similarity of 0.8 or more, the one with the smallest id."""
    small_batches(spark)
    linked = stash(jaccard.link(docs, k=NEAR_WORDS, percent=NEAR_PERCENT), "groups")
    gone = linked.where("component_id <> doc_id").select("doc_id").distinct()
    bits = gather.bloom(gone)  # of fixed size: only the texts that it lets through meet the exact join
    stay = gather.sift(docs, "doc_id", bits, inside=True).join(gone, "doc_id", "left_anti").select(*docs.columns)
    return stay.union(gather.sift(docs, "doc_id", bits, inside=False)).select(*COLUMNS)


@releasing
def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the passages that one with a smaller id holds too."""
    small_batches(spark)
    found = stash(chaining.passages(docs), "passages")
    return _documents(chaining.remove(docs, found))


@releasing
def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Whole documents, each as often as the mix takes it, shard by shard in shuffled order."""
    return mixing.repeated(docs, mixing.mix(docs, whole_documents=True, shards=None)).select(*COLUMNS)


@releasing
def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    return packing.pack(docs, tokenizer_file, remember=REMEMBER, stay_warm=False)


STAGES = [("quality_rules", quality_rules), ("near_duplicates", near_duplicates), ("repeated_passages", repeated_passages), ("source_mix", source_mix), ("packing", packed)]
#: SQL cannot express the stages. Tests hold the operators against brute force; the pipeline as a whole has invariants only.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = small_batches(spark)
    try:
        for name, stage in STAGES:
            path = new_path(spark, f"pipeline-{name}")
            with temporary(spark):
                stage(spark, docs, sf_dir).write.parquet(path)
            docs = spark.read.parquet(path)
    finally:
        spark.conf.set(ARROW_ROWS, rows)
    return docs
