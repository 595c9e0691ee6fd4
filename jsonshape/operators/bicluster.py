"""Key-set biclusters: a greedy order of key sets, and clusters of the subsets of its heads.

Two forms. On the driver, over the distinct vectors. Distributed: the heads are exactly the inclusion-maximal vectors,
whose order depends on themselves alone, and a vector belongs to the first head that contains it; so maximal vectors
come from an anti-join on each vector's rarest feature, and only they reach the driver.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Cluster:
    rank: int
    seed: frozenset
    members: tuple


def by_size(sets: Iterable[frozenset]) -> list[frozenset]:
    """Largest first, ties by sorted keys: independent of input order."""
    return sorted(set(sets), key=lambda s: (-len(s), sorted(s)))


def clusters(sets: Iterable[frozenset]) -> list[Cluster]:
    """Clusters in discovery order: the head of the list takes its subsets, then what overlaps it precedes what does not."""
    rest, out = by_size(sets), []
    while rest:
        head = rest[0]
        groups: tuple[list, list, list] = ([], [], [])
        for s in rest:
            groups[0 if s <= head else 1 if s & head else 2].append(s)
        out.append(Cluster(len(out), head, tuple(groups[0])))
        rest = groups[1] + groups[2]
    return out


def order(sets: Iterable[frozenset]) -> list[frozenset]:
    """Key sets with like ones nearby."""
    return [s for c in clusters(sets) for s in c.members]


def order_fields(sets: Iterable[frozenset]) -> list[str]:
    """Fields in the order in which the ordered sets first hold them: columns of a readable matrix."""
    seen: dict[str, None] = {}
    for s in order(sets):
        seen.update(dict.fromkeys(sorted(s)))
    return list(seen)


def maximal(vecs: DataFrame) -> DataFrame:
    """scope, fv of the vectors of vecs(scope, fv) that no other one contains.

    A superset shares the vector's rarest feature, so each vector is looked up under that one feature only.
    """
    keyed = vecs.select("scope", "fv", F.explode("fv").alias("feature"))
    count = keyed.groupBy("scope", "feature").agg(F.count("*").alias("c"))
    rare = keyed.join(count, ["scope", "feature"]).groupBy("scope", "fv").agg(F.min(F.struct("c", "feature")).alias("r")).select("scope", "fv", F.col("r.feature").alias("feature"))
    small, large = rare.alias("a"), keyed.alias("b")
    inside = (F.col("a.scope") == F.col("b.scope")) & (F.col("a.feature") == F.col("b.feature")) & (F.size("a.fv") < F.size("b.fv")) & (F.size(F.array_except("a.fv", "b.fv")) == 0)
    return small.join(large, inside, "left_anti").select("scope", "fv")


def clusters_distributed(vecs: DataFrame) -> dict[str, list[Cluster]]:
    """Clusters per scope with heads only (members are the vectors a head is the first to contain)."""
    seeds: dict[str, list[frozenset]] = {}
    empty = vecs.where(F.size("fv") == 0).select("scope").distinct().collect()
    for r in maximal(vecs).collect():
        seeds.setdefault(r.scope, []).append(frozenset(r.fv))
    for r in empty:
        seeds.setdefault(r.scope, [frozenset()])
    return {k: [Cluster(c.rank, c.seed, (c.seed,)) for c in clusters(v)] for k, v in seeds.items()}
