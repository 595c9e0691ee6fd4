"""Shared plumbing: shared-folder tables, streamed sorted groups, connected components."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from typing import TypeVar

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

T = TypeVar("T")

#: A word is a maximal run of characters other than these six ASCII white-space characters.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir; a temporary one only where it is unset (local mode)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="jsonshape-")
        atexit.register(shutil.rmtree, found, ignore_errors=True)
        spark.sparkContext.setCheckpointDir(found)
        found = spark.sparkContext.getCheckpointDir()
    return found.rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


_STASHED: list[str] = []


def stash(df: DataFrame, name: str) -> DataFrame:
    """Write to the shared folder and read again: cuts lineage and survives the loss of executors."""
    path = new_path(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    _STASHED.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def temporary(spark: SparkSession) -> Iterator[None]:
    """Tables stashed inside are removed at its end, for results that are written by then, and so are shuffles and
    broadcasts that nothing refers to any more: Spark drops those when the driver collects its garbage."""
    mark = len(_STASHED)
    try:
        yield
    finally:
        for path in _STASHED[mark:]:
            drop_path(spark, path)
        del _STASHED[mark:]
        gc.collect()
        spark.sparkContext._jvm.System.gc()


_STAGE: list[str] = []


@contextlib.contextmanager
def after_stage(spark: SparkSession, docs: DataFrame) -> Iterator[None]:
    """Around a stage whose `docs` are the written result of the stage before: what that one stashed is removed first,
    with its shuffles, but for tables that `docs` reads (a stage that was not written in between)."""
    read = docs.inputFiles() if _STAGE else []
    for path in [x for x in _STAGE if x in _STASHED and not any(x.rsplit("/", 1)[-1] in f for f in read)]:
        drop_path(spark, path)
        _STASHED.remove(path)
    gc.collect()
    spark.sparkContext._jvm.System.gc()
    known = set(_STASHED)
    yield
    _STAGE[:] = [x for x in _STASHED if x not in known or x in _STAGE]


def drop_path(spark: SparkSession, path: str) -> None:
    """Remove a table of the shared folder once nothing reads it any more."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


ARROW_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def small_batches(spark: SparkSession, rows: int = 2000) -> str:
    """Lower the session's Arrow batch size (a setting made to be changed at run time) where it is larger, and give the old one.

    A batch of texts stands several times in an executor, in direct buffers of the JVM and in the worker. Results do not
    depend on it. It stays lowered, since stages run lazily; who called puts it back when results are written.
    """
    old = spark.conf.get(ARROW_ROWS)
    if not 0 < int(old) <= rows:
        spark.conf.set(ARROW_ROWS, str(rows))
    return old


def words(text: Column) -> Column:
    """Array of the words of a text; null and empty texts have none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE + "+"), "")


def n_words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


_KEPT: dict[str, object] = {}


def kept(name: str, make: Callable[[], T]) -> T:
    """A Python worker's memory of one operator: tasks that follow find it warm, another operator's first call drops it."""
    if name not in _KEPT:
        _KEPT.clear()
        _KEPT[name] = make()
    return _KEPT[name]  # type: ignore[return-value]


def tidy() -> None:
    """Give a worker's free memory back: idle workers live on beside the stages that follow."""
    gc.collect()
    release()


def release() -> None:
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL(None).malloc_trim(0)


def lean(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A function for mapInArrow that gives memory back as it goes and tidies up when its task ends."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            for i, out in enumerate(run(batches), 1):
                yield out
                del out
                if i % 16 == 0:
                    release()
        finally:
            tidy()

    return wrapped


def sorted_groups(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Tables of whole groups from batches sorted by `key`; only the group under way is held back."""
    held: list[pa.Table] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        k = t.column(key).combine_chunks()
        last = k[len(k) - 1]
        if held and held[-1].column(key)[held[-1].num_rows - 1] == last and k[0] == last:
            held.append(t)
            continue
        start = len(k) - 1
        step = 1
        while start > 0 and k[start - 1] == last:  # gallop back to where the last group starts
            step = min(step * 2, start)
            if k[start - step] == last:
                start -= step
            else:
                step = 1
                start -= 1
        whole = pa.concat_tables([*held, t.slice(0, start)]) if held else t.slice(0, start)
        if whole.num_rows:
            yield whole.combine_chunks()
        held = [t.slice(start)]
    if held:
        yield pa.concat_tables(held).combine_chunks()


def joined_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, component) of batches (hi, lo), by union-find."""
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := root.setdefault(x, x)) != x:
            root[x] = root[up]
            x = up
        return x

    for b in batches:
        for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            x, y = find(x), find(y)
            root[max(x, y)] = min(x, y)
    ids = list(root)
    for a in range(0, len(ids), 100_000):
        part = ids[a : a + 100_000]
        yield pa.RecordBatch.from_arrays([pa.array(part, pa.int64()), pa.array([find(x) for x in part], pa.int64())], names=["id", "component"])


def components(links: DataFrame, max_rounds: int = 60, one_task: int = 1 << 19) -> DataFrame:
    """(id, component): the smallest id reachable, for every id in links(a, b).

    Up to `one_task` links, by their checked number, are joined up in one executor task. Beyond it, each round hooks every
    neighbourhood onto its smallest member (large star, then small star), each a min-aggregation by key and so free of
    unbounded groups; rounds are logarithmic in the diameter in practice.
    """
    spark = links.sparkSession
    edges = stash(links.select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).where("hi <> lo").distinct(), "cc")
    if edges.count() <= one_task:
        return edges.coalesce(1).mapInArrow(lean(joined_up), "id long, component long")
    for _ in range(max_rounds):
        both = edges.select("hi", "lo").union(edges.select("lo", "hi")).toDF("u", "v")
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        # every node points at the smallest label around it, and so do its larger neighbours
        hooked = both.join(low, "u").where("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo"))
        star = hooked.union(low.where("m < u").select(F.col("u").alias("hi"), F.col("m").alias("lo"))).where("hi <> lo").distinct()
        least = star.groupBy("hi").agg(F.min("lo").alias("m"))
        small = star.join(least, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
        old = _STASHED[-1]
        edges = stash(small.union(least.select("hi", F.col("m").alias("lo"))).distinct(), "cc")
        drop_path(spark, old)
        _STASHED.remove(old)
        if small_done(edges):
            break
    else:
        raise RuntimeError("components did not settle")
    stars = edges.groupBy("hi").agg(F.min("lo").alias("component")).withColumnRenamed("hi", "id")
    roots = stars.select(F.col("component").alias("id"), "component").distinct()
    return stars.union(roots)


def small_done(edges: DataFrame) -> bool:
    """Whether edges are stars: no node both hangs on another and has something hanging on it, and none hangs twice."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("hi").alias("x"), F.lit(1).alias("up")), F.struct(F.col("lo").alias("x"), F.lit(0).alias("up")))).alias("e"))
    nodes = ends.groupBy("e.x").agg(F.sum("e.up").alias("ups"), F.count("*").alias("n"))
    return nodes.where("ups > 1 or (ups > 0 and n > ups)").isEmpty()
