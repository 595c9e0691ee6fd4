"""Reading records and writing what discovery makes of them."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from jsonshape import schema
from jsonshape.operators import validate
from jsonshape.operators.typebag import parse as parse_json_column
from jsonshape.plans.workloads import WORKLOADS

__all__ = ["parse_json_column", "read_csv_rows", "read_json_lines", "read_workload", "unwrap", "write_schema", "read_schema_text", "materialize", "version_asof"]


def read_json_lines(spark: SparkSession, path: str) -> DataFrame:
    """id, json of text files with one record a line; ids are unique, not consecutive."""
    return spark.read.text(path).select(F.monotonically_increasing_id().alias("id"), F.col("value").alias("json"))


def read_csv_rows(spark: SparkSession, path: str, header: bool = False) -> DataFrame:
    """CSV rows as JSON arrays of strings, the way tabular logs are often shipped."""
    df = spark.read.option("header", header).csv(path)
    return df.select(F.monotonically_increasing_id().alias("id"), F.to_json(F.array(*[F.col(f"`{c}`") for c in df.columns])).alias("json"))


def unwrap(df: DataFrame, path: str, json_col: str = "json", id_col: str = "id") -> DataFrame:
    """One record per element of the array at a path such as `$.docs`: id, pos, json."""
    items = F.try_variant_get(F.try_parse_json(json_col), path, "array<variant>")
    rows = df.select(F.col(id_col).alias("id"), F.posexplode(items).alias("pos", "v"))
    return rows.select("id", "pos", F.to_json("v").alias("json"))


def read_workload(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return WORKLOADS[name](spark, sf_dir)


def write_schema(s: schema.Schema, spark: SparkSession, path: str, version: str) -> None:
    """Append a schema version: version, valid_from, json_schema, ddl, text."""
    row = [(version, json.dumps(schema.to_json_schema(s)), schema.to_ddl(s), schema.to_text(s))]
    spark.createDataFrame(row, "version string, json_schema string, ddl string, text string").withColumn("valid_from", F.current_timestamp()).write.mode("append").parquet(path)


def read_schema_text(spark: SparkSession, path: str, version: str) -> str:
    return spark.read.parquet(path).where(F.col("version") == version).select("json_schema").first()[0]


def version_asof(events: DataFrame, versions: DataFrame, ts: str = "ts") -> DataFrame:
    """Each event with the schema version in force at its time; versions(version, valid_from) are few.

    As-of join: versions become intervals, and an event falls into exactly one.
    """
    from pyspark.sql.window import Window

    spans = versions.withColumn("valid_to", F.lead("valid_from").over(Window.orderBy("valid_from")))
    inside = (F.col(ts) >= F.col("valid_from")) & (F.col("valid_to").isNull() | (F.col(ts) < F.col("valid_to")))
    return events.join(spans, inside, "left")


def materialize(df: DataFrame, s: schema.Schema, path: str, json_col: str = "json", id_col: str = "id") -> DataFrame:
    """A read-optimised layout: one typed table per root entity under path/entity=k; returns the verdicts."""
    verdict = validate.check(df, s, json_col, id_col)
    tuples = [a for a in (s.alts if isinstance(s, schema.Union) else (s,)) if isinstance(a, (schema.ObjTuple, schema.ArrTuple))]
    joined = df.select(F.col(id_col).alias("id"), json_col).join(verdict.where("admitted"), "id")
    for k, entity in enumerate(tuples):
        typed = joined.where(F.col("entity") == k).select("id", F.from_json(json_col, schema.to_ddl(entity)).alias("r"))
        typed.write.mode("overwrite").parquet(f"{path}/entity={k}")
    return verdict
