"""Sums of fixed-size numpy arrays over all partitions, and a Bloom filter made by one."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jsonshape.llm.common import lean

SHAPE = "chunk int, part int, data binary"


def sum_arrays(df: DataFrame, local: Callable[[Iterator[pa.RecordBatch]], np.ndarray], size: int, dtype: str, chunks: int = 32, combine: Callable[[np.ndarray, np.ndarray], np.ndarray] = np.add) -> np.ndarray:
    """The sum over partitions of local(batches), arrays of `size` numbers.

    Arrays travel in compressed chunks and meet in two stages of fan-in sqrt(partitions), so no task gathers those of
    all partitions; what reaches the driver is one array. Addition is in double precision and in order of partition;
    `combine` may be another associative operation, such as np.bitwise_or.
    """
    parts = df.rdd.getNumPartitions()
    fan = max(1, int(parts**0.5))
    step = -(-size // chunks)

    def packed(rows: list[tuple[int, int, np.ndarray]]) -> pa.RecordBatch:
        z = zstandard.ZstdCompressor(level=1)
        chunk, part, data = zip(*rows, strict=True)
        return pa.RecordBatch.from_arrays([pa.array(chunk, pa.int32()), pa.array(part, pa.int32()), pa.array([z.compress(np.ascontiguousarray(d).tobytes()) for d in data], pa.binary())], names=["chunk", "part", "data"])

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = local(batches).astype(dtype, copy=False)
        here = TaskContext.get().partitionId()
        yield packed([(c, here, total[c * step : (c + 1) * step]) for c in range(chunks)])

    def add(t: pa.Table) -> pa.Table:
        z, total = zstandard.ZstdDecompressor(), None
        for d in t.sort_by("part").column("data"):
            x = np.frombuffer(z.decompress(d.as_py()), dtype)
            total = (x.astype(np.float64) if combine is np.add else x) if total is None else combine(total, x)
        return pa.Table.from_batches([packed([(t.column("chunk")[0].as_py(), min(t.column("part").to_pylist()), total.astype(dtype))])])

    rows = df.mapInArrow(lean(emit), SHAPE).withColumn("slot", F.col("part") % fan)
    met = rows
    if parts > 1:
        met = rows.groupBy("chunk", "slot").applyInArrow(add, SHAPE).groupBy("chunk").applyInArrow(add, SHAPE)
    out = np.zeros(size, dtype)
    z = zstandard.ZstdDecompressor()
    for r in met.collect():
        got = np.frombuffer(z.decompress(r.data), dtype)
        out[r.chunk * step : r.chunk * step + len(got)] = got
    return out


BLOOM_BITS = 25


def bloom_cells(ids: np.ndarray) -> list[np.ndarray]:
    with np.errstate(over="ignore"):
        h = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
    return [((h >> np.uint64(s)) & np.uint64((1 << BLOOM_BITS) - 1)).astype(np.int64) for s in (0, 19, 38)]


def bloom(ids: DataFrame, one_task: int = 1 << 20) -> np.ndarray:
    """A filter of 4 MB, whatever the number of ids (one long column): it never misses one; with many it lets more through.

    Few ids, by their checked number, are read by one task.
    """
    if ids.limit(one_task + 1).count() <= one_task:
        ids = ids.coalesce(1)

    def local(batches: Iterator[pa.RecordBatch]) -> np.ndarray:
        bits = np.zeros(1 << BLOOM_BITS, bool)
        for b in batches:
            for c in bloom_cells(b.column(0).to_numpy()):
                bits[c] = True
        return np.packbits(bits)

    return sum_arrays(ids, local, 1 << (BLOOM_BITS - 3), "uint8", combine=np.bitwise_or)


def in_bloom(bits: np.ndarray, ids: np.ndarray) -> np.ndarray:
    hits = [(bits[c >> 3] >> (7 - (c & 7)).astype(np.uint8)) & 1 for c in bloom_cells(ids)]
    return (hits[0] & hits[1] & hits[2]).astype(bool)


def sift(df: DataFrame, key: str, bits: np.ndarray, inside: bool) -> DataFrame:
    """The rows whose integer key may be (inside) or surely is not (outside) in a bloom(); null keys are outside.

    Joins of few ids with wide rows then shuffle few wide rows, at any size.
    """
    shared, at = df.sparkSession.sparkContext.broadcast(bits), df.columns.index(key)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column(at)
            hit = in_bloom(shared.value, ids.fill_null(0).to_numpy(zero_copy_only=False)) & ids.is_valid().to_numpy(zero_copy_only=False)
            yield b.filter(pa.array(hit == inside))

    return df.mapInArrow(lean(run), df.schema)
