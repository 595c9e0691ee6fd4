"""Collection or tuple? Type similarity and key-space entropy per path, decided top-down on an additive summary.

The bag is read once, into counts per concrete path, kind and length. The level loop runs on that summary: the paths of a
level are rewritten by what was decided above, so that values of a collection pool, and only decided paths (as many as
the schema has containers) reach the driver.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape.config import DiscoveryConfig
from jsonshape.functions import paths
from jsonshape.operators import typebag

STATS = "path string, kind string, n bigint, n_keys bigint, entropy double, dissimilar boolean, is_collection boolean"


def literal(values: list[str]) -> Column:
    return F.array(*map(F.lit, values)) if values else F.expr("cast(array() as array<string>)")


def rule(text: Column, step: Column) -> Column:
    """The name under which a container that this step leaves may be a collection."""
    return F.concat(text, F.when(paths.of_array(step), "|A").otherwise("|O"))


def rewrite(path: Column, rules: list[str]) -> Column:
    """Concrete steps with those below collections as wildcards."""
    known = literal(rules)

    def step(a: Column, s: Column) -> Column:
        wild = F.when(F.array_contains(known, rule(a["text"], s)), F.when(paths.of_array(s), paths.ANY_INDEX).otherwise(paths.ANY_KEY)).otherwise(s)
        return F.struct(F.array_append(a["steps"], wild).alias("steps"), F.concat(a["text"], wild).alias("text"))

    return F.aggregate(path, F.struct(F.expr("cast(array() as array<string>)").alias("steps"), F.lit("$").alias("text")), step, lambda a: a["steps"])


def summarize(rows: DataFrame) -> DataFrame:
    """path, kind, len, n over concrete paths; the one pass over the bag's nodes."""
    return rows.groupBy("path", "kind", "len").agg(F.sum("n").alias("n"))


def key_entropy(counts: DataFrame, totals: DataFrame, by: list[str]) -> DataFrame:
    """-sum p ln p with p the share of the container's instances that hold a key (or, for arrays, a length)."""
    p = F.col("c") / F.col("total")
    return counts.join(totals, by).groupBy(*by).agg((-F.sum(p * F.ln(p))).alias("entropy"), F.count("*").alias("n_keys"))


def unlike_kinds(kind: Column, length: Column, similarity: str = "strict") -> Column:
    """Aggregate: whether values at one place are dissimilar. Null agrees with all; see config for empty containers."""
    if similarity == "strict":
        known = F.when(kind != "N", kind)
        return F.coalesce(F.min(known) != F.max(known), F.lit(False))
    simple = F.when(kind.isin("B", "R", "S"), kind)
    full = F.when(kind.isin("O", "A") & (length > 0), kind)
    complex_ = F.bool_or(kind.isin("O", "A"))
    return F.coalesce(F.min(simple) != F.max(simple), F.lit(False)) | F.coalesce(F.min(full) != F.max(full), F.lit(False)) | (complex_ & F.min(simple).isNotNull())


def level_stats(summary: DataFrame, level: int, rules: list[str], mixed: DataFrame | None = None, similarity: str = "strict") -> DataFrame:
    """container, kind, n, n_keys, entropy, dissimilar of the containers at a level."""
    at = F.concat(F.lit("$"), F.array_join(rewrite(F.slice("path", 1, level), rules), ""))
    deep = summary.where(F.size("path") >= level).withColumn("container", at)
    here = deep.where((F.size("path") == level) & F.col("kind").isin("O", "A"))
    totals = here.groupBy("container", "kind").agg(F.sum("n").alias("total"))
    below = deep.where(F.size("path") > level).withColumn("ck", F.when(paths.of_array(F.get("path", F.lit(level))), "A").otherwise("O"))
    relative = F.array_join(F.slice("path", level + 2, 1 << 20), "")
    unlike = below.groupBy("container", F.col("ck").alias("kind"), relative.alias("rel")).agg(unlike_kinds(F.col("kind"), F.col("len"), similarity).alias("u"))
    unlike = unlike.groupBy("container", "kind").agg(F.bool_or("u").alias("dissimilar"))
    if mixed is not None:
        unlike = mixed.where(F.size("path") == level).select(at.alias("container"), "kind", "mixed").groupBy("container", "kind").agg(F.bool_or("mixed").alias("dissimilar"))
    keys = below.where((F.size("path") == level + 1) & (F.col("ck") == "O")).groupBy("container", F.col("ck").alias("kind"), F.get("path", F.lit(level)).alias("key")).agg(F.sum("n").alias("c"))
    lengths = here.where("kind = 'A'").groupBy("container", "kind", F.col("len").cast("string").alias("key")).agg(F.sum("n").alias("c"))
    entropy = key_entropy(keys.unionByName(lengths), totals, ["container", "kind"])
    out = totals.join(entropy, ["container", "kind"], "left").join(unlike, ["container", "kind"], "left")
    return out.select("container", "kind", F.col("total").alias("n"), F.coalesce("n_keys", F.lit(0)).alias("n_keys"), F.greatest(F.lit(0.0), F.coalesce("entropy", F.lit(0.0))).alias("entropy"), F.coalesce("dissimilar", F.lit(False)).alias("dissimilar"))


def concrete_stats(rows: DataFrame) -> DataFrame:
    """The same statistics for every concrete container path, before any decision pools values."""
    summary = typebag.scratch(summarize(rows), "summary")
    depth = summary.agg(F.max(F.size("path"))).first()[0] or 0
    out = level_stats(summary, 0, [])
    for level in range(1, depth + 1):
        out = out.unionByName(level_stats(summary, level, []))
    return out


def mixed_kinds(rows: DataFrame) -> DataFrame:
    """path, kind, mixed: whether one record's container holds values of several kinds, null counting as one."""
    inside = rows.where(F.size("path") > 0)
    parent = F.slice("path", 1, F.size("path") - 1)
    kind = F.when(paths.of_array(F.element_at("path", -1)), "A").otherwise("O")
    return inside.groupBy("type_key", parent.alias("path"), kind.alias("kind")).agg((F.min(F.col("kind")) != F.max(F.col("kind"))).alias("mixed")).groupBy("path", "kind").agg(F.bool_or("mixed").alias("mixed"))


@dataclass
class Decisions:
    stats: list[dict] = field(default_factory=list)

    @property
    def rules(self) -> list[str]:
        return [f"{s['path']}|{s['kind']}" for s in self.stats if s["is_collection"]]

    def frame(self, spark) -> DataFrame:  # noqa: ANN001
        return spark.createDataFrame([(s["path"], s["kind"], s["n"], s["n_keys"], s["entropy"], s["dissimilar"], s["is_collection"]) for s in self.stats], STATS)


def decide(kind: str, dissimilar: bool, entropy: float, cfg: DiscoveryConfig) -> bool:
    mode = cfg.objects if kind == "O" else cfg.arrays
    if mode != "auto":
        return mode == "collection"
    return not dissimilar and entropy > cfg.threshold


def collections(rows: DataFrame, cfg: DiscoveryConfig) -> Decisions:
    """Decisions for every container path, top-down."""
    summary = typebag.scratch(summarize(rows), "summary")
    mixed = typebag.scratch(mixed_kinds(rows), "mixed") if cfg.type_rule == "kind_entropy" else None
    out = Decisions()
    depth = summary.agg(F.max(F.size("path"))).first()[0] or 0
    for level in range(depth + 1):
        found = level_stats(summary, level, out.rules, mixed, cfg.similarity).limit(cfg.max_rules + 1).collect()
        if len(found) + len(out.stats) > cfg.max_rules:
            raise ValueError(f"more than {cfg.max_rules} container paths; sample first, or set objects='collection'")
        if not found:
            break
        for r in sorted(found, key=lambda r: (r.container, r.kind)):
            out.stats.append({"path": r.container, "kind": r.kind, "n": r.n, "n_keys": r.n_keys, "entropy": r.entropy, "dissimilar": r.dissimilar, "is_collection": decide(r.kind, r.dissimilar, r.entropy, cfg)})
    return out


def entropy_of_counts(counts: list[int], total: int) -> float:
    """The same sum for counts in hand."""
    return -math.fsum(c / total * math.log(c / total) for c in counts if c)
