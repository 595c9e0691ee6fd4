"""The whole pipeline: records to type bag, then three passes over the bag: collections, entities, synthesis."""

from __future__ import annotations

import functools
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jsonshape.config import FULL, DiscoveryConfig
from jsonshape.functions import shred
from jsonshape.operators import detect, entities, features, synth, typebag, validate
from jsonshape.schema import Schema, to_text


@dataclass
class Discovery:
    nodes: DataFrame
    decisions: detect.Decisions
    scopes: dict[str, entities.Scope]
    bag: DataFrame
    vectors: DataFrame | None = None
    warnings: list[str] = field(default_factory=list)

    @functools.cached_property
    def schema(self) -> Schema:
        """The tree, made when it is asked for: `verdicts` does without where it is large."""
        return synth.tree(self.nodes)

    def explain(self) -> str:
        lines = [f"{s['path']} {s['kind']}: entropy {s['entropy']:.4f}, {'dissimilar' if s['dissimilar'] else 'similar'}, {'collection' if s['is_collection'] else 'tuple'}" for s in self.decisions.stats]
        lines += [f"{k}: {len(s.entities)} entities from {len(s.seeds)} clusters" for k, s in self.scopes.items()]
        return "\n".join([*lines, *self.warnings, to_text(self.schema)])


def bag_of(df: DataFrame, json_col: str = "json", id_col: str = "id") -> DataFrame:
    """The written type bag of a column of JSON texts."""
    docs, _ = typebag.parse(df, json_col, id_col)
    return typebag.scratch(typebag.build(docs), "bag")


def decide(bag: DataFrame, cfg: DiscoveryConfig = FULL) -> detect.Decisions:
    return detect.collections(typebag.rows(bag), cfg)


def sampled(df: DataFrame, cfg: DiscoveryConfig, id_col: str = "id") -> DataFrame:
    """The records whose id hashes below `sample_fraction`."""
    share = F.conv(F.substring(F.md5(F.concat(F.col(id_col).cast("string"), F.lit(f"-{cfg.seed}"))), 1, 8), 16, 10).cast("long") / F.lit(float(1 << 32))
    return df.where(share < cfg.sample_fraction)


def from_bag(bag: DataFrame, cfg: DiscoveryConfig = FULL, decisions: detect.Decisions | None = None) -> Discovery:
    """Discovery on a bag (type_key, n, nodes), which is read in full by each pass."""
    warnings: list[str] = []
    decisions = decisions or decide(bag, cfg)
    if cfg.partition == "single":
        nodes = typebag.scratch(synth.build(bag, decisions.rules), "nodes")
        return Discovery(nodes, decisions, {}, bag, None, warnings)
    inst = typebag.scratch(features.instances(typebag.rows(bag), decisions.rules, cfg), "instances")
    vecs = typebag.scratch(features.vectors(inst), "vectors")
    scopes = entities.partition(vecs, cfg, warnings)
    placed = entities.assign(inst, scopes, cfg.partition == "per_vector").where("entity is not null")
    tags = placed.groupBy("type_key").agg(F.map_from_entries(F.collect_list(F.struct("inst", "entity"))).alias("tags"))
    nodes = typebag.scratch(synth.build(bag, decisions.rules, tags), "nodes")
    return Discovery(nodes, decisions, scopes, bag, vecs, warnings)


def verdicts(bag: DataFrame, found: Discovery, tree_nodes: int = 100_000) -> DataFrame:
    """validate.verdicts of the types of a bag. A schema of one entity and over `tree_nodes` nodes is joined as a table
    and never held as a tree, which gives the same verdicts."""
    if not found.scopes and found.nodes.where("kind = 'A' and role = 'tuple'").isEmpty() and found.nodes.count() > tree_nodes:
        return validate.verdicts_by_nodes(bag, found.nodes, found.decisions.rules)
    return validate.verdicts(bag, found.schema)


def discover(df: DataFrame, json_col: str = "json", cfg: DiscoveryConfig = FULL, id_col: str = "id") -> Discovery:
    """Collections are decided on a sample of the records if `sample_fraction` asks for one; the schema is of all."""
    decisions = decide(bag_of(sampled(df, cfg, id_col), json_col, id_col), cfg) if cfg.sample_fraction < 1 else None
    return from_bag(bag_of(df, json_col, id_col), cfg, decisions)


def discover_and_check(df: DataFrame, json_col: str = "json", cfg: DiscoveryConfig = FULL, id_col: str = "id", keep: Sequence[str] = ()) -> tuple[Discovery, DataFrame]:
    """The schema, and validate.check of the same records against it: they are parsed and shredded once.

    Columns to `keep` stay with their record: ids need not be unique, so verdicts cannot be joined with them again.
    """
    docs, rejects = typebag.parse(df, json_col, id_col, keep)
    keyed = typebag.scratch(shred.nodes(docs).withColumn("type_key", shred.type_key(F.col("nodes"))), "keyed")
    bag = typebag.scratch(keyed.groupBy("type_key").agg(F.count("*").alias("n"), F.first("nodes").alias("nodes")), "bag")
    decisions = decide(bag_of(sampled(df, cfg, id_col), json_col, id_col), cfg) if cfg.sample_fraction < 1 else None
    found = from_bag(bag, cfg, decisions)
    return found, validate.judged(keyed.select("id", *keep, "type_key"), bag, rejects, found.schema)


def rewritten_bag(docs: DataFrame, decisions: detect.Decisions, depth: int | None = None) -> DataFrame:
    """A bag of wildcarded types, for map-like data with about as many types as records: decide on a sample, rewrite, then count.

    Types that differ in collection keys or lengths alone collapse before the shuffle.
    """
    flat = shred.nodes(docs, depth)
    rules = decisions.rules
    generic = F.array_distinct(F.transform("nodes", lambda x: F.struct(detect.rewrite(x["path"], rules).alias("path"), x["kind"].alias("kind"), F.lit(0).alias("len"))))
    return typebag.collapse(flat.withColumn("nodes", generic))
