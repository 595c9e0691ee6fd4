"""Feature vectors: the set of paths of each tuple instance, per scope (the root and every object in a collection)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape.config import DiscoveryConfig
from jsonshape.functions import paths
from jsonshape.operators.detect import literal, rule


def located(path: Column, rules: list[str]) -> Column:
    """struct(steps, text, scope, depth): the rewritten path, and the innermost collection element it lies in or is."""
    known = literal(rules)

    def step(a: Column, s: Column) -> Column:
        hit = F.array_contains(known, rule(a["text"], s))
        wild = F.when(hit, F.when(paths.of_array(s), paths.ANY_INDEX).otherwise(paths.ANY_KEY)).otherwise(s)
        text, steps = F.concat(a["text"], wild), F.array_append(a["steps"], wild)
        return F.struct(steps.alias("steps"), text.alias("text"), F.when(hit, text).otherwise(a["scope"]).alias("scope"), F.when(hit, F.size(steps)).otherwise(a["depth"]).alias("depth"))

    start = F.struct(F.expr("cast(array() as array<string>)").alias("steps"), F.lit("$").alias("text"), F.lit("$").alias("scope"), F.lit(0).alias("depth"))
    return F.aggregate(path, start, step)


def instances(rows: DataFrame, rules: list[str], cfg: DiscoveryConfig) -> DataFrame:
    """type_key, n, scope, inst (concrete path text), fv: the vector of every object instance of every type."""
    x = rows.withColumn("x", located(F.col("path"), rules))
    if cfg.entity_scope == "every_tuple":  # each node counts for every tuple above it, up to the innermost collection element
        k = F.explode(F.sequence(F.col("x.depth"), F.size("path")))
        x = x.withColumn("k", k).withColumn("x", F.struct(F.col("x.steps"), F.col("x.text"), F.concat(F.lit("$"), F.array_join(F.slice("x.steps", 1, F.col("k")), "")).alias("scope"), F.col("k").alias("depth"))).drop("k")
    if cfg.entity_scope == "root" or not cfg.prune_nested:
        root = x.withColumn("x", F.struct(F.col("x.steps"), F.col("x.text"), F.lit("$").alias("scope"), F.lit(0).alias("depth")))
        x = root if cfg.entity_scope == "root" else x.where("x.depth > 0").unionByName(root)
    inner = F.size("path") > F.col("x.depth")
    if cfg.feature_depth == "keys":
        inner = F.size("path") == F.col("x.depth") + 1
    elif cfg.entity_scope == "root" and cfg.prune_nested:
        own = located(F.col("path"), rules)
        inner = inner & (own["depth"] == 0)
    inst = F.concat(F.lit("$"), F.array_join(F.slice("path", 1, F.col("x.depth")), ""))
    out = x.groupBy("type_key", "n", F.col("x.scope").alias("scope"), inst.alias("inst")).agg(
        F.sort_array(F.collect_set(F.when(inner, F.col("x.text")))).alias("fv"),
        F.max(F.when(F.size("path") == F.col("x.depth"), F.col("kind"))).alias("kind"),
    )
    return out.where((F.col("kind") == "O") & ~F.array_contains(literal(rules), F.concat(F.col("scope"), F.lit("|O")))).drop("kind")


def vectors(inst: DataFrame) -> DataFrame:
    """scope, fv, n (instances): the set of distinct vectors with counts."""
    return inst.groupBy("scope", "fv").agg(F.sum("n").alias("n"))


def dictionary(vecs: DataFrame) -> DataFrame:
    """scope, feature, n: feature frequencies, for dense encodings and rarest-first indexes."""
    return vecs.select("scope", "n", F.explode("fv").alias("feature")).groupBy("scope", "feature").agg(F.sum("n").alias("n"))


def dense(vecs: DataFrame, scope: str = "$", limit: int = 50_000) -> DataFrame:
    """fv, n, bits of one scope: a byte of 0 or 1 per feature of its dictionary, for records with mostly mandatory fields."""
    mine = vecs.where(F.col("scope") == scope)
    names = [r.feature for r in dictionary(mine).orderBy(F.desc("n"), "feature").limit(limit + 1).collect()]
    if len(names) > limit:
        raise ValueError(f"more than {limit} features; keep the sparse encoding")
    bits = F.transform(literal(names), lambda f: F.when(F.array_contains("fv", f), "1").otherwise("0"))
    return mine.select("fv", "n", F.array_join(bits, "").cast("binary").alias("bits"))


def memory(vecs: DataFrame) -> DataFrame:
    """scope, vectors, features, sparse_cells, dense_bytes."""
    wide = vecs.select("scope", F.explode("fv").alias("feature")).groupBy("scope").agg(F.countDistinct("feature").alias("features"))
    base = vecs.groupBy("scope").agg(F.count("*").alias("vectors"), F.sum(F.size("fv")).alias("sparse_cells"))
    return base.join(wide, "scope").withColumn("dense_bytes", F.col("vectors") * F.ceil(F.col("features") / 8))
