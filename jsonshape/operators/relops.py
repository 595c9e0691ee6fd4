"""Relational helpers around the methods, over any tables: the joins, roll-ups, windows and set operations they need."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W


def containment_join(a: DataFrame, b: DataFrame, key: str, items: str) -> DataFrame:
    """a_key, b_key where a's array of items lies within b's: looked up under a's rarest item only."""
    wide = b.select(F.col(key).alias("b_key"), F.col(items).alias("b_items"), F.explode(F.array_distinct(items)).alias("item"))
    count = wide.groupBy("item").agg(F.count("*").alias("c"))
    own = a.select(F.col(key).alias("a_key"), F.col(items).alias("a_items"), F.explode(F.array_distinct(items)).alias("item")).join(count, "item", "left")
    rare = own.groupBy("a_key", "a_items").agg(F.min(F.struct(F.coalesce("c", F.lit(0)), "item")).alias("r")).select("a_key", "a_items", F.col("r.item").alias("item"))
    return rare.join(wide, "item").where(F.size(F.array_except("a_items", "b_items")) == 0).select("a_key", "b_key")


def top_k(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:  # noqa: ANN001
    return df.withColumn("rank", F.row_number().over(W.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def rollup_counts(df: DataFrame, *cols: str) -> DataFrame:
    return df.rollup(*cols).agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


def cube_counts(df: DataFrame, *cols: str) -> DataFrame:
    return df.cube(*cols).agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


def pivot_counts(df: DataFrame, by: str, column: str, values: list) -> DataFrame:
    return df.groupBy(by).pivot(column, values).agg(F.count(F.lit(1)))


def unpivot(df: DataFrame, ids: list[str], values: list[str], name: str = "name", value: str = "value") -> DataFrame:
    return df.unpivot(ids, values, name, value)


def running_new(df: DataFrame, key: str, order: str) -> DataFrame:
    """order, fresh, total: how many keys each step sees first, and so far."""
    first = df.groupBy(key).agg(F.min(order).alias(order)).groupBy(order).agg(F.count("*").alias("fresh"))
    return first.withColumn("total", F.sum("fresh").over(W.orderBy(order)))


def interval_join(points: DataFrame, spans: DataFrame, at: str, start: str, end: str, width: int) -> DataFrame:
    """Points inside [start, end) of integer spans, by an equi-join on buckets of `width`."""
    wide = spans.withColumn("_b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width))))
    return points.withColumn("_b", F.floor(F.col(at) / width)).join(wide, "_b").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_b")
