"""The bag of distinct types with multiplicities: every later pass reads this, not the data."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from jsonshape.functions import shred


def parse(df: DataFrame, json_col: str = "json", id_col: str = "id", keep: Sequence[str] = ()) -> tuple[DataFrame, DataFrame]:
    """(docs(id, v), rejects(id, json, reason)), both with the columns to keep. A NULL cell is no record and goes to neither."""
    rows = df.select(F.col(id_col).alias("id"), *keep, F.col(json_col).alias("json"), F.try_parse_json(F.col(json_col)).alias("v"))
    docs = rows.where("v is not null").select("id", *keep, "v")
    rejects = rows.where("json is not null and v is null").select("id", *keep, "json", F.lit("not_json").alias("reason"))
    return docs, rejects


def build(docs: DataFrame, depth: int | None = None, max_depth: int = 64) -> DataFrame:
    """type_key, n, nodes from docs(id, v): partial counts in each task, one shuffle of at most the distinct types of a task."""
    return collapse(shred.nodes(docs, depth, max_depth))


def collapse(shredded: DataFrame) -> DataFrame:
    keyed = shredded.select(shred.type_key(F.col("nodes")).alias("type_key"), "nodes")
    return keyed.groupBy("type_key").agg(F.count("*").alias("n"), F.first("nodes").alias("nodes"))


def rows(bag: DataFrame) -> DataFrame:
    """type_key, n, path, kind, len: one row per node of each distinct type."""
    return bag.select("type_key", "n", F.explode("nodes").alias("x")).select("type_key", "n", "x.*")


def scratch(df: DataFrame, name: str = "table") -> DataFrame:
    """Written to the shared folder and read again: passes over it start from a file, and executors may be lost."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/jsonshape-{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def shared_dir(spark: SparkSession) -> str:
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        own = tempfile.mkdtemp(prefix="jsonshape-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(own)
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")
