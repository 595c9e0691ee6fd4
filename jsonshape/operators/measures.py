"""Recall, schema entropy, distance to true entities, counts, memory, and what rejections are made of."""

from __future__ import annotations

import math
from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jsonshape import schema
from jsonshape.functions.types import Type
from jsonshape.operators import validate
from jsonshape.schema import Schema


def recall(test_bag: DataFrame, s: Schema) -> float:
    """Share of held-out records that are admitted."""
    return share_admitted(validate.verdicts(test_bag, s))


def share_admitted(verdict: DataFrame) -> float:
    r = verdict.agg(F.sum(F.when(F.col("admitted"), F.col("n")).otherwise(0)).alias("hit"), F.sum("n").alias("n")).first()
    return (r.hit or 0) / r.n if r.n else 1.0


def exact_recall(test_bag: DataFrame, train_bag: DataFrame) -> float:
    hit = test_bag.join(train_bag.select("type_key"), "type_key", "left_semi").agg(F.sum("n")).first()[0] or 0
    total = test_bag.agg(F.sum("n")).first()[0]
    return hit / total if total else 1.0


def exact_entropy(bag: DataFrame) -> float:
    """log2 of the number of distinct types: the lower bound."""
    return math.log2(max(1, bag.count()))


schema_entropy = schema.entropy
entity_count = schema.entity_count


def spread(values: list[float]) -> tuple[float, float, float]:
    """mean, sample deviation, maximum."""
    mean = sum(values) / len(values)
    return mean, math.sqrt(sum((v - mean) ** 2 for v in values) / (len(values) - 1)) if len(values) > 1 else 0.0, max(values)


def jaccard(a: Iterable, b: Iterable) -> float:
    a, b = set(a), set(b)
    return len(a & b) / len(a | b) if a | b else 1.0


def min_sym_diff(clusters: list[set[str]], truth: dict[str, set[str]]) -> dict[str, int]:
    """For each true entity, the least sum of both set differences to a cluster."""
    return {name: min(len(c - t) + len(t - c) for c in clusters) for name, t in truth.items()}


def sym_diff_frame(clusters: DataFrame, truth: DataFrame) -> DataFrame:
    """truth, diff from clusters(entity, keys) and truth(truth, keys); both sides are as many as entities."""
    pairs = truth.select("truth", F.col("keys").alias("t"), F.lit(1).alias("one")).join(clusters.select("entity", F.col("keys").alias("c"), F.lit(1).alias("one")), "one")
    return pairs.groupBy("truth").agg(F.min(F.size(F.array_except("c", "t")) + F.size(F.array_except("t", "c"))).alias("diff"))


def set_errors(s: Schema, truth: Schema, universe: list[Type]) -> tuple[float, float]:
    """Shares of falsely admitted and falsely rejected types, over those of the universe that either admits."""
    mine = [schema.admits(s, t) for t in universe]
    theirs = [schema.admits(truth, t) for t in universe]
    both = sum(a or b for a, b in zip(mine, theirs, strict=True))
    wrong = sum(a and not b for a, b in zip(mine, theirs, strict=True))
    missed = sum(b and not a for a, b in zip(mine, theirs, strict=True))
    return (wrong / both, missed / both) if both else (0.0, 0.0)


def entropy_histogram(stats: DataFrame, thresholds: list[float]) -> DataFrame:
    """threshold, n_collections: similar containers whose entropy exceeds each threshold."""
    limits = F.explode(F.array(*[F.lit(float(t)) for t in thresholds])).alias("threshold")
    rows = stats.where("not dissimilar").select("entropy", limits)
    return rows.groupBy("threshold").agg(F.sum((F.col("entropy") > F.col("threshold")).cast("long")).alias("n_collections"))


def rejection_reasons(verdict: DataFrame) -> DataFrame:
    return verdict.where("not admitted").groupBy("reason").agg(F.sum("n").alias("n"))


def purity(pairs: DataFrame) -> float:
    """Share of records whose entity's most frequent truth is theirs; pairs(entity, truth, n)."""
    cells = pairs.groupBy("entity", "truth").agg(F.sum("n").alias("n")).groupBy("entity").agg(F.max("n").alias("top"), F.sum("n").alias("n"))
    r = cells.agg(F.sum("top").alias("top"), F.sum("n").alias("n")).first()
    return (r.top or 0) / r.n if r.n else 1.0


def maximal_record_need(p: float, options: int, chance: float | None = None) -> float:
    """Records until one with all independent options is expected, or is seen with a given chance."""
    q = p**options
    return 1 / q if chance is None else math.log1p(-chance) / math.log1p(-q)


def joint_record_need(shares: Iterable[float], chance: float | None = None) -> float:
    """maximal_record_need of options of unlike shares."""
    q = math.prod(shares)
    return 1 / q if chance is None else math.log1p(-chance) / math.log1p(-q)
