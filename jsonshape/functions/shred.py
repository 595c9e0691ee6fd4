"""Shredding: each record's nodes (steps, kind, number of children), level by level with higher-order functions."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape.functions import paths, types

NODE = "array<struct<path:array<string>,kind:string,len:int>>"


def _cell(path: Column, v: Column) -> Column:
    """A value with its fields and items, cast once: its children, its length and its kind come from these."""
    return F.struct(path.alias("p"), v.alias("v"), v.try_cast("map<string,variant>").alias("m"), v.try_cast("array<variant>").alias("a"))


def _root() -> Column:
    return F.array(_cell(F.expr("cast(array() as array<string>)"), F.col("v")))


def _children(level: Column) -> Column:
    """Cells one step below; objects by key, arrays by position."""

    def of(x: Column) -> Column:
        named = F.transform(F.map_entries(x["m"]), lambda e: _cell(F.array_append(x["p"], paths.quote_col(e["key"])), e["value"]))
        placed = F.transform(x["a"], lambda e, i: _cell(F.array_append(x["p"], F.concat(F.lit("["), i.cast("string"), F.lit("]"))), e))
        return F.coalesce(named, placed, F.filter(F.array(x), lambda _: F.lit(False)))

    return F.flatten(F.transform(level, of))


def _node(x: Column) -> Column:
    kind = F.when(x["m"].isNotNull(), "O").when(x["a"].isNotNull(), "A").otherwise(types.kind_col(x["v"]))
    size = F.coalesce(F.size(F.map_keys(x["m"])), F.size(x["a"]), F.lit(0))
    return F.struct(x["p"].alias("path"), kind.alias("kind"), size.alias("len"))


def levels(docs: DataFrame, max_depth: int = 64, step: int = 4) -> int:
    """Depth of the deepest node of docs(v), probed `step` levels at a time."""
    depth, level = 0, docs.select(_root().alias("l"))
    while depth < max_depth:
        probe, names = level, []
        for k in range(step):
            probe = probe.withColumn(f"l{k}", _children(F.col("l" if not k else f"l{k - 1}")))
            names.append(f"l{k}")
        found = probe.agg(*[F.max(F.size(c)).alias(c) for c in names]).first()
        for c in names:
            if not found[c]:
                return depth
            depth += 1
        level = probe.select(F.col(names[-1]).alias("l"))
    raise ValueError(f"records are nested deeper than {max_depth}")


def nodes(docs: DataFrame, depth: int | None = None, max_depth: int = 64) -> DataFrame:
    """docs(id, v VARIANT) with nodes NODE in place of v; narrow, in the JVM. Depth is probed if not given."""
    depth = levels(docs, max_depth) if depth is None else depth
    out = docs.withColumn("l0", _root())
    for k in range(depth):
        out = out.withColumn(f"l{k + 1}", _children(F.col(f"l{k}")))
    every = F.concat(*[F.transform(f"l{k}", _node) for k in range(depth + 1)])
    return out.withColumn("nodes", every).drop("v", *[f"l{k}" for k in range(depth + 1)])


def explode_nodes(docs: DataFrame, depth: int | None = None) -> DataFrame:
    """One row per node: the columns of docs but v, path, kind, len."""
    rest = [c for c in docs.columns if c != "v"]
    return nodes(docs, depth).select(*rest, F.explode("nodes").alias("x")).select(*rest, "x.*")


def nodes_arrow(docs: DataFrame, id_col: str = "id", json_col: str = "json") -> DataFrame:
    """(id, nodes) in a Python worker, for records of any depth; unreadable ones are left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("path", pa.list_(pa.string())), ("kind", pa.string()), ("len", pa.int32())]))
        for b in batches:
            ids, out = [], []
            for i, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                try:
                    t = types.of_json(text)
                except (ValueError, TypeError):
                    continue
                ids.append(i)
                out.append([{"path": list(p), "kind": k, "len": n} for p, k, n in types.nodes(t)])
            yield pa.RecordBatch.from_arrays([pa.array(ids, b.schema.field(0).type), pa.array(out, kind)], names=[id_col, "nodes"])

    return docs.select(id_col, json_col).mapInArrow(run, f"`{id_col}` {docs.schema[id_col].dataType.simpleString()}, nodes {NODE}")


def type_key(column: Column) -> Column:
    """Canonical text of a node array; equal for equal types only. Array positions are kept."""
    return F.array_join(F.sort_array(F.transform(column, lambda n: F.concat(paths.text_col(n["path"]), F.lit(":"), n["kind"]))), ",")

