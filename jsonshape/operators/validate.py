"""Validation: each distinct type is decided once, records take the verdict of their type."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape import schema
from jsonshape.functions import paths, shred, types
from jsonshape.functions.types import kind_col
from jsonshape.operators import detect, typebag
from jsonshape.schema import ArrColl, ArrTuple, Never, ObjColl, ObjTuple, Prim, Schema, Union

VERDICT = "type_key string, n long, admitted boolean, entity int, reason string, path string"


def verdicts(bag: DataFrame, s: Schema) -> DataFrame:
    """VERDICT of each type of a bag (type_key, n, nodes): reason and path are those of the first violation."""
    shared = bag.sparkSession.sparkContext.broadcast(s)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[list] = [[], [], [], []]
            for nodes in b.column("nodes").to_pylist():
                t = types.of_nodes((x["path"], x["kind"]) for x in nodes)
                found = schema.violations(shared.value, t)
                reason, path = min(found) if found else (None, None)
                for c, v in zip(out, (not found, None if found else schema.entity_of(shared.value, t), reason, path), strict=True):
                    c.append(v)
            kinds = (pa.bool_(), pa.int32(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([b.column("type_key"), b.column("n"), *(pa.array(c, k) for c, k in zip(out, kinds, strict=True))], names=["type_key", "n", "admitted", "entity", "reason", "path"])

    return bag.select("type_key", "n", "nodes").mapInArrow(run, VERDICT)


def verdicts_by_nodes(bag: DataFrame, nodes: DataFrame, rules: list[str]) -> DataFrame:
    """verdicts by joins with the node table of a schema without entities and array tuples, of any size.

    There a place has one alternative of each kind, so a type's nodes are judged apart: by what the schema has at their
    place, and for those it lacks by what it has above. Below a place of an unlike kind it has nothing.
    """
    bag = typebag.scratch(bag.select("type_key", "n", "nodes").withColumn("t", F.monotonically_increasing_id()), "judged")
    rows = bag.select("t", F.explode("nodes").alias("x")).select("t", F.col("x.path").alias("at"), F.col("x.kind").alias("kind"), detect.rewrite(F.col("x.path"), rules).alias("path"))
    parent = F.when(F.size("path") > 0, F.slice("path", 1, F.size("path") - 1))
    holder = F.when(F.size("path") > 0, F.when(paths.of_array(F.element_at("path", -1)), "A").otherwise("O"))
    # each place and kind is judged once
    known = nodes.groupBy("path").agg(F.count("*").alias("alts"), F.collect_list("kind").alias("kinds"), F.sum("n").alias("seen"))
    above = nodes.select(F.col("path").alias("parent"), F.col("kind").alias("holder"), "role", F.col("n").alias("n_above"))
    places = rows.select("path", "kind").distinct().join(known, "path", "left").where("kinds is null or not array_contains(kinds, kind)")
    places = places.withColumn("parent", parent).withColumn("holder", holder).join(above, ["parent", "holder"], "left")
    lacking = F.when(F.size("path") == 0, "kind").when(F.col("role") == "tuple", "unknown_key").when(F.col("role") == "collection", "kind")
    bad = places.select("path", "kind", F.when(F.col("alts") > 1, "no_alternative").when(F.col("alts") == 1, "kind").otherwise(lacking).alias("reason")).where("reason is not null")
    found = rows.join(bad, ["path", "kind"]).select("t", "reason", paths.text_col(F.col("at")).alias("path"))
    # required keys: no more than the least record of their place holds
    required = known.withColumn("parent", parent).withColumn("holder", holder).join(above.where("role = 'tuple' and holder = 'O'"), ["parent", "holder"]).where("seen = n_above").select("path")
    required = typebag.scratch(required, "required")
    wanted = required.groupBy(parent.alias("path")).agg(F.collect_list(F.try_element_at("path", F.lit(-1))).alias("wanted"))
    up = F.slice("at", 1, F.greatest(F.size("at") - 1, F.lit(0)))
    held = rows.join(required, "path", "left_semi").groupBy("t", up.alias("at")).agg(F.collect_list(F.try_element_at("at", F.lit(-1))).alias("held"))
    objects = rows.where("kind = 'O'").join(wanted, "path").join(held, ["t", "at"], "left")
    missing = F.explode(F.array_except("wanted", F.coalesce("held", F.expr("cast(array() as array<string>)"))))
    found = found.union(objects.select("t", F.lit("missing_required"), "at", missing.alias("key")).select("t", "missing_required", F.concat(paths.text_col(F.col("at")), "key")))
    first = found.groupBy("t").agg(F.min(F.struct("reason", "path")).alias("x"))
    admitted = F.col("x").isNull()
    own = nodes.where("size(path) = 0 and kind = 'O' and role = 'tuple'").isEmpty()
    root = F.exists("nodes", lambda x: (F.size(x["path"]) == 0) & (x["kind"] == "O"))
    entity = F.lit(None).cast("int") if own else F.when(admitted & root, F.lit(0))
    return bag.join(first, "t", "left").select("type_key", "n", admitted.alias("admitted"), entity.alias("entity"), "x.reason", "x.path")


def check(df: DataFrame, s: Schema, json_col: str = "json", id_col: str = "id", depth: int | None = None) -> DataFrame:
    """id, admitted, entity, reason, path for every record; unreadable records are rejected as `not_json`."""
    docs, rejects = typebag.parse(df, json_col, id_col)
    keyed = typebag.scratch(shred.nodes(docs, depth).withColumn("type_key", shred.type_key(F.col("nodes"))), "keyed")
    bag = keyed.groupBy("type_key").agg(F.count("*").alias("n"), F.first("nodes").alias("nodes"))
    return judged(keyed.select("id", "type_key"), bag, rejects, s)


def judged(keyed: DataFrame, bag: DataFrame, rejects: DataFrame, s: Schema) -> DataFrame:
    """The verdict of each record (id, type_key, and what else it keeps, as the rejects do) from that of its type."""
    keep = [c for c in keyed.columns if c not in ("id", "type_key")]
    out = keyed.join(verdicts(bag, s).drop("n"), "type_key").drop("type_key")
    return out.unionByName(rejects.select("id", *keep, F.lit(False).alias("admitted"), F.lit(None).cast("int").alias("entity"), "reason", F.lit("$").alias("path")))


def native(s: Schema, v: Column) -> Column:
    """Admission as one JVM expression on a VARIANT, for schemas of up to a few hundred nodes; no shuffle, streams too."""
    if isinstance(s, Never):
        return F.lit(False)
    if isinstance(s, Prim):
        return kind_col(v) == s.kind
    if isinstance(s, Union):
        out = F.lit(False)
        for a in s.alts:
            out = out | native(a, v)
        return out
    fields, items = v.try_cast("map<string,variant>"), v.try_cast("array<variant>")
    if isinstance(s, ObjColl):
        return F.coalesce(F.forall(F.map_values(fields), lambda x: native(s.value, x)), F.lit(False))
    if isinstance(s, ArrColl):
        return F.coalesce(F.forall(items, lambda x: native(s.item, x)), F.lit(False))
    if isinstance(s, ArrTuple):
        ok = F.size(items).between(s.min_len, len(s.items))
        for i, x in enumerate(s.items):
            ok = ok & ((F.size(items) <= i) | native(x, F.get(items, i)))
        return F.coalesce(ok & items.isNotNull(), F.lit(False))
    known = [*s.required, *s.optional]
    ok = F.forall(F.map_keys(fields), lambda k: k.isin(known) if known else F.lit(False))
    for k, x in {**s.required, **s.optional}.items():
        value = F.element_at(fields, F.lit(k))
        ok = ok & (native(x, value) if k in s.required else value.isNull() | native(x, value))
    return F.coalesce(ok & fields.isNotNull(), F.lit(False))


def check_native(df: DataFrame, s: Schema, json_col: str = "json", limit: int = 500) -> DataFrame:
    """df with `admitted`, by the native expression."""
    if schema.size(s) > limit:
        raise ValueError(f"a schema of over {limit} nodes; use check")
    v = F.try_parse_json(json_col)
    return df.withColumn("admitted", F.coalesce(native(s, v), F.lit(False)))
