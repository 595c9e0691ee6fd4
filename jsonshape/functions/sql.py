"""Functions for SQL users: json_kind, json_type, admits_<name>, key_space_entropy, shred_json, discover_json_schema."""

from __future__ import annotations

import json
import math
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from jsonshape import schema
from jsonshape.functions import paths, types
from jsonshape.operators import recursive


def _type(text: str | None) -> types.Type | None:
    try:
        return types.of_json(text) if text is not None else None
    except ValueError:
        return None


def json_kind(texts: pd.Series) -> pd.Series:
    return texts.map(lambda x: None if (t := _type(x)) is None else types.kind(t))


def json_type(texts: pd.Series) -> pd.Series:
    """Canonical type text: the same as shred.type_key."""
    return texts.map(lambda x: None if (t := _type(x)) is None else ",".join(sorted(f"{paths.text(list(p))}:{k}" for p, k, _ in types.nodes(t))))


def key_space_entropy(texts: pd.Series) -> float:
    """Of a group's objects. A grouped aggregate without partial sums: for large groups use detect.key_entropy."""
    found = [t for t in map(_type, texts) if t is not None and types.kind(t) == "O"]
    counts = Counter(k for t in found for k in t[1])
    return -math.fsum(c / len(found) * math.log(c / len(found)) for c in counts.values()) if found else 0.0


class ShredJson:
    def eval(self, text: str) -> Iterator[tuple]:
        t = _type(text)
        if t is not None:
            yield from ((paths.text(list(p)), k, n) for p, k, n in types.nodes(t))


class DiscoverJsonSchema:
    """Recursive discovery of one partition of a table argument; for groups that fit a task."""

    def __init__(self) -> None:
        self.bag: list[types.Type] = []

    def eval(self, row) -> None:  # noqa: ANN001
        t = _type(row["json"])
        if t is not None:
            self.bag.append(t)

    def terminate(self) -> Iterator[tuple]:
        if self.bag:
            s = recursive.discover(self.bag)
            yield json.dumps(schema.to_json_schema(s)), schema.entity_count(s)


def admits(s: schema.Schema):  # noqa: ANN201
    def check(texts: pd.Series) -> pd.Series:
        return texts.map(lambda x: None if x is None else (t := _type(x)) is not None and schema.admits(s, t))

    return pandas_udf(check, "boolean")


def register(spark: SparkSession, schemas: dict[str, schema.Schema] | None = None) -> None:
    # made here, not at import: workers import this module too, and types are parsed by a session
    spark.udf.register("json_kind", pandas_udf(json_kind, "string"))
    spark.udf.register("json_type", pandas_udf(json_type, "string"))
    spark.udf.register("key_space_entropy", pandas_udf(key_space_entropy, "double"))
    spark.udtf.register("shred_json", udtf(ShredJson, returnType="path string, kind string, len int"))
    spark.udtf.register("discover_json_schema", udtf(DiscoverJsonSchema, returnType="json_schema string, entities int"))
    for name, s in (schemas or {}).items():
        spark.udf.register(f"admits_{name}", admits(s))
