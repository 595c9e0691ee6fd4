"""K-d tree partitioning: nodes are split at the weighted median of their widest dimension until leaves hold the target bytes.

Coordinates are functions of the text (length, characters, multi-byte share, lines), so equal texts share them and fall
together. A dimension is paired with a 32-bit text hash to one integer key, and its median is found by refining a
histogram of at most `BINS` sums a node: what reaches the driver is nodes x BINS numbers, whatever the input. A group of
equal texts that is itself too heavy for a fair cut is cut by a hash of the row's id; only then do equal texts part.

Defined results: a null text has no bytes (size 1) and crc 0. Repeated rows are rows. Null ids are allowed. An empty
table gives no rows. Further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from jsonshape.llm.common import stash

BINS, HASH_BITS = 4096, 31
DIMENSIONS = ("bytes", "chars", "wide", "lines")


def coordinates(text: Column) -> dict[str, Column]:
    t = F.coalesce(text, F.lit(""))
    return {"bytes": F.octet_length(t).cast("long"), "chars": F.length(t).cast("long"), "wide": (F.octet_length(t) - F.length(t)).cast("long"), "lines": F.regexp_count(t, F.lit("\n")).cast("long")}


def _key(dimension: str) -> Column:
    return F.shiftleft(F.least(F.col(dimension), F.lit((1 << 31) - 1)), HASH_BITS).bitwiseOR(F.col("h"))


def _by_node(values: dict[int, int]) -> Column:
    return F.coalesce(*[F.when(F.col("node") == k, F.lit(v).cast("long")) for k, v in values.items()])


def _medians(rows: DataFrame, goals: dict[int, dict], tolerance: float) -> dict[int, dict]:
    """For rows (node, v, size): the cut of each node's values whose left weight is nearest to `want`.

    goals: low, high, want, total. Result: cut (left is v < cut), left (its weight), and the value range across which
    the wanted weight falls, with the weight below it.
    """
    done: dict[int, dict] = {}
    live = {k: g | {"below": 0} for k, g in goals.items()}
    while live:
        span = {k: max(1, -(-(g["high"] - g["low"] + 1) // BINS)) for k, g in live.items()}
        low, high = _by_node({k: g["low"] for k, g in live.items()}), _by_node({k: g["high"] for k, g in live.items()})
        sums: dict[int, list[tuple[int, int]]] = {k: [] for k in live}
        binned = rows.where((F.col("v") >= low) & (F.col("v") <= high)).withColumn("low", low).withColumn("span", _by_node(span))
        for r in binned.groupBy("node", F.expr("(v - low) div span").alias("b")).agg(F.sum("size").alias("s")).collect():
            sums[r.node].append((r.b, r.s))
        for k, g in list(live.items()):
            run, across, edges = g["below"], None, []
            for b, s in sorted(sums[k]):
                at = g["low"] + b * span[k]
                edges += [(abs(run - g["want"]), at, run), (abs(run + s - g["want"]), at + span[k], run + s)]
                if across is None and run + s >= g["want"]:
                    across = (at, min(g["high"], at + span[k] - 1), run)
                run += s
            off, cut, left = min(edges)
            if off <= tolerance * g["total"] or span[k] == 1 or across is None:
                done[k] = {"cut": cut, "left": left, "off": off, "across": across}
                del live[k]
            else:
                g["low"], g["high"], g["below"] = across
    return done


def shard(docs: DataFrame, shards: int | None = None, target_bytes: int | None = None, doc_id: str = "doc_id", text: str = "text", tolerance: float = 0.0005, group_limit: float = 0.04, bucket_rows: int = 4000) -> DataFrame:
    """doc_id, size, text_crc32, shard, slot: one row per input row; leaves of near equal bytes, slots gapless from 0.

    Give the number of shards, or the bytes a shard should hold. `group_limit`: share of a node's bytes by which a cut
    between groups of equal texts may miss its goal before the group itself is cut.
    """
    t = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(F.col(doc_id).alias("doc_id"), (F.octet_length(t) + 1).cast("long").alias("size"), F.crc32(F.encode(t, "UTF-8")).alias("text_crc32"), *[v.alias(k) for k, v in coordinates(F.col(text)).items()], F.shiftrightunsigned(F.xxhash64(t), 64 - HASH_BITS).alias("h"))
    rows = stash(rows.withColumn("i", F.shiftrightunsigned(F.xxhash64("doc_id", "text_crc32"), 2)), "shard")
    whole = rows.agg(F.sum("size").alias("s"), F.count("*").alias("n"), *[F.min(d).alias(f"a_{d}") for d in DIMENSIONS], *[F.max(d).alias(f"b_{d}") for d in DIMENSIONS]).first()
    leaves = shards or max(1, -(-(whole.s or 0) // (target_bytes or 1 << 27)))
    tree: dict[int, int] = {0: leaves}  # node -> leaves below it
    node = F.lit(0)
    fresh = 1
    while any(n > 1 for n in tree.values()) and whole.n:
        at = rows.withColumn("node", node)
        stats = at.groupBy("node").agg(F.sum("size").alias("s"), *[f(d).alias(f"{p}_{d}") for d in DIMENSIONS for p, f in (("a", F.min), ("b", F.max))])
        goals, dims = {}, {}
        for r in stats.collect():
            if tree[r.node] > 1:
                d = max(DIMENSIONS, key=lambda d: (r[f"b_{d}"] - r[f"a_{d}"]) / max(1, whole[f"b_{d}"] - whole[f"a_{d}"]))
                dims[r.node] = d
                cap = (1 << 31) - 1
                goals[r.node] = {"low": min(r[f"a_{d}"], cap) << HASH_BITS, "high": (min(r[f"b_{d}"], cap) << HASH_BITS) + (1 << HASH_BITS) - 1, "want": r.s * (tree[r.node] // 2) / tree[r.node], "total": r.s}
        key = F.coalesce(*[F.when(F.col("node") == k, _key(d)) for k, d in dims.items()])
        keyed = at.where(F.col("node").isin(list(goals))).select("node", key.alias("v"), "size", "i")
        cuts = _medians(keyed.select("node", "v", "size"), goals, tolerance)
        heavy = {k: c for k, c in cuts.items() if c["across"] and c["off"] > group_limit * goals[k]["total"]}
        inner = {}
        if heavy:
            one = keyed.where(F.col("v") == _by_node({k: c["across"][0] for k, c in heavy.items()})).select("node", F.col("i").alias("v"), "size")
            inner = _medians(one, {k: {"low": 0, "high": (1 << 62) - 1, "want": goals[k]["want"] - c["across"][2], "total": goals[k]["total"]} for k, c in heavy.items()}, tolerance)
        following, nodes = node, {}
        for k, n in tree.items():
            if k not in cuts:
                nodes[k] = n if n == 1 else 1
                continue
            v, right = _key(dims[k]), fresh
            fresh += 1
            goes_right = v >= cuts[k]["cut"]
            if k in inner:
                edge = cuts[k]["across"][0]
                goes_right = (v > edge) | ((v == edge) & (F.col("i") >= inner[k]["cut"]))
            following = F.when((node == k) & goes_right, F.lit(right)).otherwise(following)
            nodes[k], nodes[right] = n // 2, n - n // 2
        # written anew each level: the rule stays one level deep and the tree never nests
        rows = stash(rows.withColumn("node", following), "shard")
        node, tree = F.col("node"), nodes
    rows = rows.withColumn("node", node)
    number = {k: i for i, k in enumerate(sorted(tree))}
    rows = rows.withColumn("shard", F.coalesce(*[F.when(F.col("node") == k, F.lit(i)) for k, i in number.items()]))
    buckets = max(16, (whole.n or 0) // bucket_rows)
    rows = rows.withColumn("bucket", F.pmod(F.col("i"), F.lit(buckets)))
    heads = rows.groupBy("shard", "bucket").agg(F.count("*").alias("m"))
    heads = heads.withColumn("head", F.sum("m").over(W.partitionBy("shard").orderBy("bucket")) - F.col("m")).drop("m")
    place = F.row_number().over(W.partitionBy("shard", "bucket").orderBy("i", "doc_id", "text_crc32", "size")) - 1
    out = rows.withColumn("place", place).join(heads, ["shard", "bucket"])
    return out.select("doc_id", "size", "text_crc32", "shard", (F.col("head") + F.col("place")).alias("slot"))
