"""Synthesis: with collections and entities fixed, the schema is one associative aggregation over rewritten paths."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from jsonshape import schema
from jsonshape.functions import paths
from jsonshape.operators.detect import literal, rule

NODES = ["path", "kind", "role", "n", "min_len", "max_len", "domain"]


def tagged(path: Column, rules: list[str], tags: Column) -> Column:
    """struct(steps, text, concrete, tag): rewritten steps with `#e` after each instance; tag of the node itself is apart."""
    known = literal(rules)

    def step(a: Column, s: Column) -> Column:
        wild = F.when(F.array_contains(known, rule(a["text"], s)), F.when(paths.of_array(s), paths.ANY_INDEX).otherwise(paths.ANY_KEY)).otherwise(s)
        concrete = F.concat(a["concrete"], s)
        before = F.when(a["tag"].isNull(), a["steps"]).otherwise(F.array_append(a["steps"], F.concat(F.lit("#"), a["tag"].cast("string"))))
        return F.struct(F.array_append(before, wild).alias("steps"), F.concat(a["text"], wild).alias("text"), concrete.alias("concrete"), F.element_at(tags, concrete).alias("tag"))

    start = F.struct(F.expr("cast(array() as array<string>)").alias("steps"), F.lit("$").alias("text"), F.lit("$").alias("concrete"), F.element_at(tags, F.lit("$")).alias("tag"))
    return F.aggregate(path, start, step)


def build(bag: DataFrame, rules: list[str], tags: DataFrame | None = None) -> DataFrame:
    """NODES of bag(type_key, n, nodes); tags(type_key, tags map<string,int>) gives instances their entity."""
    rows = bag.join(tags, "type_key", "left") if tags is not None else bag.withColumn("tags", F.lit(None).cast("map<string,int>"))
    rows = rows.withColumn("tags", F.coalesce("tags", F.expr("cast(map() as map<string,int>)")))
    rows = rows.select("n", "tags", F.explode("nodes").alias("x")).withColumn("y", tagged(F.col("x.path"), rules, F.col("tags")))
    own = F.array_append(F.col("y.steps"), F.concat(F.lit("#"), F.col("y.tag").cast("string")))
    places = F.when((F.col("x.kind") == "O") & F.col("y.tag").isNotNull(), F.array(F.col("y.steps"), own)).otherwise(F.array(F.col("y.steps")))
    role = F.when(F.array_contains(literal(rules), F.concat(F.col("y.text"), F.lit("|"), F.col("x.kind"))), "collection").when(F.col("x.kind").isin("O", "A"), "tuple").otherwise("value")
    flat = rows.select("n", F.col("x.kind").alias("kind"), F.col("x.len").alias("len"), role.alias("role"), F.explode(places).alias("path"))
    nodes = flat.groupBy("path", "kind", "role").agg(F.sum("n").alias("n"), F.min("len").cast("long").alias("min_len"), F.max("len").cast("long").alias("max_len"))
    wild = F.element_at("path", -1) == paths.ANY_KEY
    keys = rows.select(F.col("y.steps").alias("path"), F.element_at("x.path", -1).alias("key")).where((F.size("path") > 0) & wild)
    domains = keys.select(F.slice("path", 1, F.size("path") - 1).alias("path"), "key").distinct().groupBy("path").agg(F.count("*").alias("domain")).withColumn("kind", F.lit("O")).withColumn("role", F.lit("collection"))
    return nodes.join(domains, ["path", "kind", "role"], "left").withColumn("domain", F.coalesce("domain", F.lit(0))).select(*NODES)


def schema_nodes(nodes: DataFrame) -> DataFrame:
    """The flat schema: entity_path, kind, role, required, n_present, n_parent, min_len, max_len, domain_size."""
    steps = F.col("path")
    parent = F.when(F.size(steps) > 0, F.slice(steps, 1, F.size(steps) - 1))
    holder = F.when(F.element_at(steps, -1).startswith("["), "A").otherwise("O")
    me = nodes.withColumn("parent", parent).withColumn("holder", F.when(F.size(steps) > 0, holder))
    up = nodes.select(F.col("path").alias("parent"), F.col("kind").alias("holder"), F.col("n").alias("n_parent"))
    total = F.sum("n").over(Window.partitionBy("path"))
    out = me.withColumn("total", total).join(up, ["parent", "holder"], "left")
    return out.select(paths.text_col(F.col("path")).alias("entity_path"), "kind", "role", (F.col("total") == F.col("n_parent")).alias("required"), F.col("n").alias("n_present"), "n_parent", "min_len", "max_len", F.col("domain").alias("domain_size"))


def tree(nodes: DataFrame, limit: int = 500_000) -> schema.Schema:
    rows = nodes.limit(limit + 1).collect()
    if len(rows) > limit:
        raise ValueError(f"a schema of more than {limit} nodes; decide collections first")
    return schema.from_nodes([r.asDict() for r in rows])
