"""Merging of biclusters by set cover, and the straw men it is compared with."""

from __future__ import annotations

import random
from collections.abc import Sequence
from dataclasses import dataclass
from itertools import combinations

from jsonshape.operators.bicluster import Cluster


@dataclass(frozen=True)
class Entity:
    keys: frozenset  # all keys of its members
    clusters: tuple  # ranks, the candidate's first


def greedy_cover(goal: frozenset, pool: Sequence[Cluster]) -> list[Cluster] | None:
    """Clusters whose seeds hold all of goal: the one with most uncovered keys each time, ties to the latest; spare ones dropped."""
    left, chosen = set(goal), []
    free = list(pool)
    while left:
        top = max(free, key=lambda c: (len(left & c.seed), c.rank), default=None)
        if top is None or not left & top.seed:
            return None
        chosen.append(top)
        free.remove(top)
        left -= top.seed
    for c in list(chosen):
        if len(chosen) > 1 and goal <= frozenset().union(*(x.seed for x in chosen if x is not c)):
            chosen.remove(c)
    return chosen or None


def exact_cover(goal: frozenset, pool: Sequence[Cluster], limit: int = 20) -> list[Cluster] | None:
    """A cover with fewest clusters, ties to the latest; beyond `limit` useful clusters the greedy one."""
    useful = sorted((c for c in pool if c.seed & goal), key=lambda c: -c.rank)
    if not goal or not goal <= frozenset().union(*(c.seed for c in useful), frozenset()):
        return None
    if len(useful) > limit:
        return greedy_cover(goal, pool)
    for k in range(1, len(useful) + 1):
        for some in combinations(useful, k):
            if goal <= frozenset().union(*(c.seed for c in some)):
                return list(some)
    return None


def merge(clusters: Sequence[Cluster], cover: str = "greedy", merge_order: str = "reverse_discovery", absorb_contained: bool = False, seed: int = 0) -> list[Entity]:
    """Entities: the last cluster of the pool absorbs covers of its keys until there is none, and is emitted."""
    find = greedy_cover if cover == "greedy" else exact_cover
    pool = sorted(clusters, key=lambda c: c.rank)
    if merge_order == "forward":
        pool.reverse()
    elif merge_order == "size":
        pool.sort(key=lambda c: (-len(c.seed), c.rank))
    elif merge_order == "random":
        random.Random(seed).shuffle(pool)
    out = []
    while pool:
        first = pool.pop()
        keys, taken = first.seed, [first.rank]
        while found := find(keys, pool):
            for c in found:
                pool.remove(c)
            taken += [c.rank for c in found]
            keys = keys.union(*(c.seed for c in found))
        if absorb_contained:
            inside = [c for c in pool if c.seed <= keys]
            taken += [c.rank for c in inside]
            pool = [c for c in pool if c not in inside]
        out.append(Entity(keys, tuple(taken)))
    return out


def linked(clusters: Sequence[Cluster]) -> list[Entity]:
    """Straw man: clusters that share any key are one entity."""
    out: list[Entity] = []
    for c in clusters:
        touching = [e for e in out if e.keys & c.seed]
        rest = [e for e in out if e not in touching]
        out = [*rest, Entity(c.seed.union(*(e.keys for e in touching)), tuple(r for e in touching for r in e.clusters) + (c.rank,))]
    return out


def graph(clusters: Sequence[Cluster]) -> list[tuple[int, int, int]]:
    """Edges (rank, rank, shared keys) between clusters: optional fields show as dense regions."""
    return [(a.rank, b.rank, len(a.seed & b.seed)) for a, b in combinations(clusters, 2) if a.seed & b.seed]
