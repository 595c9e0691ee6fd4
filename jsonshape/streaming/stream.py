"""Streams: admission and drift by window, sessions, first-seen types, and the additive key merge."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

from jsonshape import schema
from jsonshape.functions import shred
from jsonshape.operators import baselines, typebag, validate


def source(spark: SparkSession, path: str, fmt: str = "parquet", files: int = 1) -> DataFrame:
    """A file stream with the schema of what is there, `files` files a batch; path is a folder or one file of it."""
    reader = spark.readStream.schema(spark.read.format(fmt).load(path).schema).option("maxFilesPerTrigger", files).format(fmt)
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(where).isFile():
        return reader.option("pathGlobFilter", where.getName()).load(path.rsplit("/", 1)[0])
    return reader.load(path)


def kafka(spark: SparkSession, servers: str, topic: str) -> DataFrame:
    """id, json, ts of a Kafka topic; needs the connector on the class path."""
    raw = spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).load()
    return raw.select(F.col("offset").alias("id"), F.col("value").cast("string").alias("json"), F.col("timestamp").alias("ts"))


def verdicts(stream: DataFrame, s: schema.Schema, json_col: str = "json") -> DataFrame:
    """The stream with `admitted`: narrow, in the JVM."""
    return validate.check_native(stream, s, json_col)


def watch(stream: DataFrame, s: schema.Schema, ts: str = "ts", window: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """start, n, rejected, reject_rate per window: an alert where the rate jumps. Rows later than `late` are dropped."""
    span = F.window(ts, window, slide) if slide else F.window(ts, window)
    judged = verdicts(stream, s)
    judged = judged.withWatermark(ts, late) if stream.isStreaming else judged
    out = judged.groupBy(span.alias("w")).agg(F.count("*").alias("n"), F.sum((~F.col("admitted")).cast("long")).alias("rejected"))
    return out.select(F.col("w.start").alias("start"), "n", "rejected", (F.col("rejected") / F.col("n")).alias("reject_rate"))


def sessions(stream: DataFrame, s: schema.Schema, user: str, ts: str = "ts", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    judged = verdicts(stream, s)
    judged = judged.withWatermark(ts, late) if stream.isStreaming else judged
    out = judged.groupBy(F.session_window(ts, gap).alias("w"), F.col(user)).agg(F.count("*").alias("n"), F.sum((~F.col("admitted")).cast("long")).alias("rejected"))
    return out.select(user, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "rejected")


def first_seen_types(stream: DataFrame, depth: int, json_col: str = "json", ts: str = "ts", late: str = "1 day") -> DataFrame:
    """type_key, ts: each type when it is first seen; state ends with the watermark."""
    shredded = shred.nodes(stream.select(F.col(ts), F.try_parse_json(json_col).alias("v")).where("v is not null"), depth)
    keyed = shredded.select(ts, shred.type_key(F.col("nodes")).alias("type_key"))
    return keyed.withWatermark(ts, late).dropDuplicatesWithinWatermark(["type_key"])


def online_counts(stream: DataFrame, depth: int, json_col: str = "json") -> DataFrame:
    """path, kind, n so far: a stateful operator over the key merge's additive counters."""
    shredded = shred.nodes(stream.select(F.try_parse_json(json_col).alias("v")).where("v is not null"), depth)
    flat = shredded.select(F.explode("nodes").alias("x")).select(F.concat(F.lit("$"), F.array_join(F.transform("x.path", lambda p: F.when(p.startswith("["), "[*]").otherwise(p)), "")).alias("path"), F.col("x.kind").alias("kind"))

    def add(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:  # noqa: ANN001
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"path": [key[0]], "kind": [key[1]], "n": [n]})

    return flat.groupBy("path", "kind").applyInPandasWithState(add, "path string, kind string, n long", "n long", "update", "NoTimeout")


def key_merge_stream(stream: DataFrame, depth: int, sink: str, json_col: str = "json", checkpoint: str | None = None, on_batch: Callable[[DataFrame], None] | None = None) -> StreamingQuery:
    """Keeps the key-merge node table of everything seen, a version per batch under sink/batch=k: partial results are merged.

    A batch that is run again after a failure overwrites its own version, so the result is exact.
    """

    def step(batch: DataFrame, k: int) -> None:
        docs = batch.select(F.monotonically_increasing_id().alias("id"), F.try_parse_json(json_col).alias("v")).where("v is not null")
        nodes = baselines.key_merge(typebag.build(docs, depth))
        if k:
            nodes = baselines.merge_nodes(nodes, batch.sparkSession.read.parquet(f"{sink}/batch={k - 1}"))
        nodes.write.mode("overwrite").parquet(f"{sink}/batch={k}")
        if on_batch:
            on_batch(batch.sparkSession.read.parquet(f"{sink}/batch={k}"))

    writer = stream.writeStream.foreachBatch(step)
    return (writer.option("checkpointLocation", checkpoint) if checkpoint else writer).trigger(availableNow=True).start()
