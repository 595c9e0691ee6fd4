"""One option object for every parameter of discovery."""

from __future__ import annotations

from dataclasses import dataclass, replace

KINDS = ("B", "R", "S", "N", "O", "A")


@dataclass(frozen=True)
class DiscoveryConfig:
    threshold: float = 1.0  # key-space entropy (natural log) above which a self-similar container is a collection
    type_rule: str = "similar"  # or "kind_entropy": kinds inside one record
    similarity: str = "strict"  # or "empty_agrees": an empty object or array is similar to any complex value
    objects: str = "auto"  # or "tuple", "collection"
    arrays: str = "auto"
    partition: str = "cover_merge"  # or "bicluster", "single", "per_vector"
    cover: str = "greedy"  # or "exact"
    merge_order: str = "reverse_discovery"  # or "forward", "size", "random"
    absorb_contained: bool = False
    entity_scope: str = "collections"  # root and collection elements; or "root", or "every_tuple"
    prune_nested: bool = True
    feature_depth: str = "paths"  # or "keys"
    sample_fraction: float = 1.0  # of records, by id, for the path statistics only
    max_depth: int = 64
    driver_vectors: int = 200_000  # beyond it maximal vectors are found by a distributed join
    max_rules: int = 20_000  # decided paths that may be held as one literal
    seed: int = 0

    def but(self, **changes: object) -> DiscoveryConfig:
        return replace(self, **changes)


KEY_MERGE = DiscoveryConfig(objects="tuple", arrays="collection", partition="single")
BICLUSTER = DiscoveryConfig(partition="bicluster")
FULL = DiscoveryConfig()
