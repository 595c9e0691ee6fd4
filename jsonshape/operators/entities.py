"""Which instances belong to which entity: the partitions and the deterministic assignment of vectors."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape.config import DiscoveryConfig
from jsonshape.operators import bicluster, covermerge
from jsonshape.operators.detect import literal


@dataclass
class Scope:
    """Entities of one scope, in emission order, and the seeds that vectors are looked up by."""

    seeds: list[frozenset] = field(default_factory=list)
    entity_of_seed: list[int] = field(default_factory=list)
    entities: list[frozenset] = field(default_factory=list)


def partition(vecs: DataFrame, cfg: DiscoveryConfig, warnings: list[str] | None = None) -> dict[str, Scope]:
    """Entities per scope from distinct vectors (scope, fv, n)."""
    if cfg.partition == "single":
        keys = vecs.select("scope", F.explode_outer("fv").alias("k")).distinct().groupBy("scope").agg(F.collect_list("k").alias("k")).collect()
        return {r.scope: Scope([frozenset(r.k)], [0], [frozenset(r.k)]) for r in keys}
    sample = vecs.select("scope", "fv").limit(cfg.driver_vectors + 1).collect()
    if cfg.partition == "per_vector":
        if len(sample) > cfg.driver_vectors:
            raise ValueError("too many distinct vectors for one entity each; use exact types")
        by: dict[str, list[frozenset]] = {}
        for r in sample:
            by.setdefault(r.scope, []).append(frozenset(r.fv))
        return {k: Scope(v := bicluster.by_size(s), list(range(len(v))), v) for k, s in by.items()}
    if len(sample) > cfg.driver_vectors:
        if warnings is not None:
            warnings.append(f"more than {cfg.driver_vectors} vectors: seeds by distributed join")
        found = bicluster.clusters_distributed(vecs)
    else:
        by = {}
        for r in sample:
            by.setdefault(r.scope, []).append(frozenset(r.fv))
        found = {k: bicluster.clusters(s) for k, s in by.items()}
    out = {}
    for scope, clusters in found.items():
        merged = [covermerge.Entity(c.seed, (c.rank,)) for c in clusters] if cfg.partition == "bicluster" else covermerge.merge(clusters, cfg.cover, cfg.merge_order, cfg.absorb_contained, cfg.seed)
        home = {rank: e for e, x in enumerate(merged) for rank in x.clusters}
        out[scope] = Scope([c.seed for c in clusters], [home[c.rank] for c in clusters], [x.keys for x in merged])
    return out


def assigned(scopes: dict[str, Scope], per_vector: bool = False) -> Column:
    """Entity of (scope, fv): that of the first seed that contains the vector, else the first entity whose keys do, else null.

    Seeds are few; they are literals of a narrow expression. A vector that is its own entity must equal its seed.
    """
    out = F.lit(None).cast("int")
    for scope, s in scopes.items():
        if len(s.entities) == 1 and not per_vector:
            out = F.when(F.col("scope") == scope, F.when(F.size(F.array_except("fv", literal(sorted(s.entities[0])))) == 0, F.lit(0))).otherwise(out)
            continue
        if per_vector:
            exact = F.array(*[F.concat_ws("\x01", literal(sorted(x))) for x in s.seeds])
            at = F.array_position(exact, F.concat_ws("\x01", F.sort_array("fv"))).cast("int")
            out = F.when(F.col("scope") == scope, F.when(at > 0, at - 1)).otherwise(out)
            continue
        seeds = F.array(*[F.struct(F.lit(e).alias("e"), literal(sorted(x)).alias("k")) for x, e in [*zip(s.seeds, s.entity_of_seed, strict=True), *((x, e) for e, x in enumerate(s.entities))]])
        holds = F.filter(seeds, lambda x: F.size(F.array_except("fv", x["k"])) == 0)
        out = F.when(F.col("scope") == scope, F.get(holds, 0)["e"]).otherwise(out)
    return out


def assign(vectors: DataFrame, scopes: dict[str, Scope], per_vector: bool = False) -> DataFrame:
    return vectors.withColumn("entity", assigned(scopes, per_vector))


def kmeans(vecs: DataFrame, k: int, seed: int = 0, max_iter: int = 50) -> DataFrame:
    """fv, n, entity: k-means over 0/1 vectors with Euclidean distance, weighted by count. A baseline: k must be known."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import CountVectorizer

    model = CountVectorizer(inputCol="fv", outputCol="x", binary=True, minDF=1.0, vocabSize=1 << 18).fit(vecs)
    x = model.transform(vecs).withColumn("w", F.col("n").cast("double"))
    fit = KMeans(k=k, seed=seed, maxIter=max_iter, featuresCol="x", weightCol="w", predictionCol="entity").fit(x)
    return fit.transform(x).drop("x", "w")


def frame(scopes: dict[str, Scope], spark) -> DataFrame:  # noqa: ANN001
    rows = [(k, e, sorted(keys), s.entity_of_seed.count(e)) for k, s in scopes.items() for e, keys in enumerate(s.entities)]
    return spark.createDataFrame(rows, "scope string, entity int, keys array<string>, n_clusters int")
