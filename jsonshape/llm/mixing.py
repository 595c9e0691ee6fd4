"""Mixing sources to target weights with a multivariate-hypergeometric splitting tree. DataFrame functions only.

1. Targets: sources in code-point order (null last) weigh `weights` in turn; they share `share` of all words, a target
   stops at `most` times its source, and what is over goes to the others by weight (water filling over a sort).
2. A source is a line of words: its documents by hash. Starts come from a two-level prefix sum (hash buckets of about
   `bucket_rows` rows, then rows inside a bucket), so a source with most of the rows is no single task.
3. The quotas, in blocks of words, go down a binary tree to the output shards: at each node the left child draws half of
   the blocks, and how many of each source is a sequential hypergeometric draw by inversion around the mode.
4. The blocks of a source are permuted, and each shard draws its number of them from the permuted row: disjoint blocks
   that cover the quota. A document gives each shard the words of its blocks, or goes whole where its middle word lies.
5. Inside a shard rows are ordered by hash (`shuffled`).

Defined results: a null text has no words and is taken 0 times; null sources are one source, the last; repeated rows are
separate documents, told apart by a number (`twin`); an empty table gives no rows. Runs agree: every draw is a hash of
`seed`. All sources together are one row of the tree: their number, not their size, must fit a task.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from jsonshape.llm.common import WORD, n_words, stash

WEIGHTS = (5.0, 2.0, 1.0)
#: A prime above any number of blocks of a source, so that steps of it go through them all.
STEP = (1 << 31) - 1
KEY = ("doc_id", "source", "text_hash", "twin")


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """(src, source_size, target) from rows (src, size)."""
    by = sizes.groupBy("src").agg(F.sum("size").alias("source_size"))
    at = F.row_number().over(W.orderBy("src")) - 1
    w = F.get(F.array(*map(F.lit, weights)), at % len(weights))
    by = by.withColumn("w", w).withColumn("cap", most * F.col("source_size")).withColumn("r", F.col("cap") / F.col("w"))
    order, everything = W.orderBy("r", "src"), W.orderBy("r", "src").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    by = by.withColumn("before_cap", F.sum("cap").over(order.rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("cap"))
    by = by.withColumn("rest_w", F.sum("w").over(order.rowsBetween(W.currentRow, W.unboundedFollowing)))
    by = by.withColumn("level", (share * F.sum("source_size").over(everything) - F.col("before_cap")) / F.col("rest_w"))
    by = by.withColumn("free", F.col("level") <= F.col("r")).withColumn("first", F.min(F.when(F.col("free"), F.struct("r", "src", "level"))).over(everything))
    open_ = (F.col("first").isNotNull()) & (F.struct("r", "src") >= F.struct(F.col("first.r"), F.col("first.src")))
    return by.select("src", "source_size", F.when(open_, F.least(F.col("first.level") * F.col("w"), F.col("cap"))).otherwise(F.col("cap")).alias("target"))


def hypergeometric(total: Column, marked: Column, draws: Column, u: Column) -> Column:
    """Marked items among `draws` of `total`, by inversion of u in [0, 1) within ten deviations of the mode."""
    total, marked, draws = (x.cast("double") for x in (total, marked, draws))
    low, high = F.greatest(F.lit(0.0), draws + marked - total), F.least(marked, draws)
    mode = F.least(high, F.greatest(low, F.floor((draws + 1) * (marked + 1) / (total + 2)).cast("double")))
    p = marked / F.greatest(total, F.lit(1.0))
    reach = F.ceil(10 * F.sqrt(F.greatest(F.lit(0.0), draws * p * (1 - p) * (total - draws) / F.greatest(total - 1, F.lit(1.0)))) + 10).cast("double")
    first, last = F.greatest(low, mode - reach), F.least(high, mode + reach)
    steps = F.sequence(first.cast("long"), F.greatest(first, last).cast("long"))

    def step(x: Column) -> Column:  # ratio of the probabilities of x + 1 and x
        return (marked - x) * (draws - x) / ((x + 1) * F.greatest(total - marked - draws + x + 1, F.lit(1.0)))

    whole = F.aggregate(steps, F.struct(F.lit(1.0).alias("f"), F.lit(0.0).alias("sum")), lambda a, x: F.struct((a["f"] * step(x)).alias("f"), (a["sum"] + a["f"]).alias("sum")), lambda a: a["sum"])
    start = F.struct(F.lit(1.0).alias("f"), F.lit(0.0).alias("sum"), F.lit(None).cast("long").alias("hit"))
    return F.aggregate(
        F.array(whole),
        F.lit(0).cast("long"),
        lambda _, goal: F.coalesce(
            F.aggregate(steps, start, lambda a, x: F.struct((a["f"] * step(x)).alias("f"), (a["sum"] + a["f"]).alias("sum"), F.when(a["hit"].isNull() & (a["sum"] + a["f"] > u * goal), x).otherwise(a["hit"]).alias("hit")), lambda a: a["hit"]),
            F.greatest(first, last).cast("long"),
        ),
    )


def _draw(seed: int, depth: int) -> Callable[[Column, Column], Column]:
    """One source's step at a node: how many of its blocks go left, given what is left of both."""

    def step(a: Column, x: Column) -> Column:
        u = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(depth), F.col("node"), x["src"]), 11) / F.lit(float(1 << 53))
        return F.aggregate(
            F.array(hypergeometric(a["total"], x["blocks"], a["left"], u)),
            a,
            lambda b, g: F.struct((b["total"] - x["blocks"]).alias("total"), (b["left"] - g).alias("left"), F.array_append(b["got"], g).alias("got")),
        )

    return step


def split_quotas(quotas: DataFrame, shards: int, seed: int) -> DataFrame:
    """(shard, src, blocks): rows (src, blocks) dealt to 2^k shards by the tree; each shard's total differs by one at most."""
    nodes = quotas.agg(F.sort_array(F.collect_list(F.struct("src", F.col("blocks").cast("long").alias("blocks")))).alias("q")).select(F.lit(0).alias("node"), "q")
    for depth in range(shards.bit_length() - 1):
        everything = F.aggregate("q", F.lit(0).cast("long"), lambda a, x: a + x["blocks"])
        begin = F.struct(everything.alias("total"), F.ceil(everything / 2).cast("long").alias("left"), F.expr("array()").cast("array<long>").alias("got"))

        drawn = nodes.withColumn("got", F.aggregate("q", begin, _draw(seed, depth), lambda a: a["got"]))
        left = F.zip_with("q", "got", lambda x, g: F.struct(x["src"].alias("src"), g.alias("blocks")))
        right = F.zip_with("q", "got", lambda x, g: F.struct(x["src"].alias("src"), (x["blocks"] - g).alias("blocks")))
        nodes = drawn.select(F.explode(F.array(F.struct((F.col("node") * 2).alias("node"), left.alias("q")), F.struct((F.col("node") * 2 + 1).alias("node"), right.alias("q")))).alias("c")).select("c.node", "c.q")
    return nodes.select(F.col("node").alias("shard"), F.explode("q").alias("x")).select("shard", "x.src", "x.blocks")


def text_hash(text: str) -> Column:
    return F.xxhash64(F.coalesce(F.col(text), F.lit("")))


def numbered(rows: DataFrame, name: str, *key: str) -> DataFrame:
    """Rows of one key numbered from 1: the key tells equal rows apart by nothing else."""
    return rows.withColumn(name, F.row_number().over(W.partitionBy(*key).orderBy(F.lit(0))))


def mix(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source", weights: tuple[float, ...] = WEIGHTS, share: float = 1.5, most: float = 2.0, shards: int | None = 64, seed: int = 0, bucket_rows: int = 1000, least_block: int = 256, shard_words: int = 1 << 22, whole_documents: bool = False) -> DataFrame:
    """Pieces of the mix: KEY, h, size, source_size, target, shard, copy, from_word, to_word, place.

    A document that the mix does not take gives one row with a null shard. With `whole_documents` a document goes
    whole to the shard in which its middle word falls, and targets hold to within one document. `shards` is a power of
    two; None takes as many as give a shard at most `shard_words` words.
    """
    src = F.when(F.col(source).isNull(), "n").otherwise(F.concat(F.lit("a"), F.col(source)))
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), text_hash(text).alias("text_hash"), src.alias("src"), n_words(F.col(text)).alias("size"))
    rows = numbered(rows, "twin", *KEY[:3])
    rows = stash(rows.withColumn("h", F.xxhash64(F.lit(seed), "doc_id", "text_hash", "twin")), "mix")
    n = rows.count()
    buckets = min(65536, max(16, n // bucket_rows))
    goal = targets(rows, weights, share, most).withColumn("quota", F.least(F.round("target"), most * F.col("source_size")).cast("long"))
    goal = stash(goal, "mix-targets")
    everything = goal.agg(F.sum("quota")).first()[0] or 0
    if shards is None:
        shards = 1 << max(0, (-(-everything // shard_words) - 1).bit_length())
    block = max(least_block, -(-everything // (shards * 1024)))
    parts = split_quotas(goal.select("src", F.ceil(F.col("quota") / block).cast("long").alias("blocks")), shards, seed)
    ends = F.sum("blocks").over(W.partitionBy("src").orderBy("shard"))
    parts = stash(parts.select("src", "shard", ends.alias("end")), "mix-parts")
    ranges = parts.groupBy("src").agg(F.transform(F.sort_array(F.collect_list(F.struct("shard", "end"))), lambda x: x["end"]).alias("ends"))
    goal = goal.join(ranges, "src").withColumn("blocks", F.ceil(F.col("quota") / block).cast("long"))

    rows = rows.withColumn("bucket", ((F.shiftright("h", 48) + 32768) * buckets / 65536).cast("int"))
    heads = rows.groupBy("src", "bucket").agg(F.sum("size").alias("in_bucket"))
    heads = heads.withColumn("head", F.sum("in_bucket").over(W.partitionBy("src").orderBy("bucket")) - F.col("in_bucket")).drop("in_bucket")
    here = F.sum("size").over(W.partitionBy("src", "bucket").orderBy("h", "doc_id", "text_hash", "twin").rowsBetween(W.unboundedPreceding, W.currentRow)) - F.col("size")
    rows = rows.withColumn("here", here).join(heads, ["src", "bucket"]).withColumn("start", F.col("head") + F.col("here")).drop("head", "here", "bucket")
    rows = rows.join(goal, "src")

    copies = F.transform(F.sequence(F.lit(0), F.lit(int(-(-most // 1)))), lambda c: F.struct(c.alias("copy"), (F.col("start") + c * F.col("source_size")).alias("a")))
    if whole_documents:
        copies = F.transform(copies, lambda x: F.struct(x["copy"].alias("copy"), (x["a"] + F.floor(F.col("size") / 2)).alias("a"), (x["a"] + F.floor(F.col("size") / 2) + 1).alias("b")))
    else:
        copies = F.transform(copies, lambda x: F.struct(x["copy"].alias("copy"), x["a"].alias("a"), (x["a"] + F.col("size")).alias("b")))
    taken = F.filter(copies, lambda x: (x["a"] < F.col("quota")) & (F.col("size") > 0))
    mine = ["doc_id", "source", "text_hash", "twin", "src", "h", "size", "source_size", "target", "quota", "start"]
    rows = rows.select(*mine, "ends", "blocks", F.explode_outer(taken).alias("x"))
    last = F.floor((F.least(F.col("x.b"), F.col("quota")) - 1) / block)
    rows = rows.select(*mine, "ends", "blocks", "x", F.explode_outer(F.when(F.col("x").isNotNull(), F.sequence(F.floor(F.col("x.a") / block), last))).alias("block"))
    drawn = F.pmod(F.col("block") * F.pmod(F.lit(STEP), F.col("blocks")) + F.pmod(F.xxhash64(F.lit(seed + 2), "src"), F.col("blocks")), F.col("blocks"))
    # the permuted row goes to the shards by their numbers of blocks: a search for the first end beyond, by halves
    shard = F.when(F.col("block").isNotNull(), _first_above("ends", drawn, shards))
    low = F.greatest(F.col("x.a"), F.col("block") * block)
    high = F.least(F.col("x.b"), F.col("quota"), (F.col("block") + 1) * block)
    base = F.col("start") + F.col("x.copy") * F.col("source_size")
    cut = (F.lit(0).cast("long"), F.col("size")) if whole_documents else (low - base, high - base)
    some = F.col("block").isNotNull()
    out = rows.select(*[c for c in mine if c not in ("src", "quota", "start")], shard.alias("shard"), F.col("x.copy").alias("copy"), F.when(some, cut[0]).alias("from_word"), F.when(some, cut[1]).alias("to_word"))
    return out.withColumn("place", F.xxhash64(F.lit(seed + 1), "doc_id", "copy", "from_word", "text_hash", "twin"))


def _first_above(ends: str, value: Column, n: int) -> Column:
    """Index of the first of n rising ends that is greater than value; n is a power of two."""
    half = n // 2
    steps = []
    while half:
        steps.append(half)
        half //= 2
    if not steps:
        return F.lit(0)
    return F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda at, s: F.when(F.get(ends, at + s - 1) <= value, at + s).otherwise(at))


def shuffled(pieces: DataFrame) -> DataFrame:
    """The taken rows, whole shards to a partition, in their shuffled order; sorts spill, so a shard need not fit memory."""
    return pieces.where("shard is not null").repartition("shard").sortWithinPartitions("shard", "place")


def taken_words(pieces: DataFrame) -> DataFrame:
    """One row per document: how many of its words the mix takes, repeats counted, and the pieces by shard and place."""
    piece = F.when(F.col("shard").isNotNull(), F.struct("shard", "place", "copy", "from_word", "to_word"))
    words = F.sum(F.coalesce(F.col("to_word") - F.col("from_word"), F.lit(0))).cast("long")
    return pieces.groupBy(*KEY, "size", "source_size", "target").agg(words.alias("taken"), F.sort_array(F.collect_list(piece)).alias("pieces"))


def repeated(docs: DataFrame, pieces: DataFrame, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """The documents, each as often as a whole-document mix takes it, in the shuffled order of the shards.

    Texts move twice: to their pieces, and to their shards. Only equal rows, by their keys, are numbered as well.
    """
    names = {n: f"_m_{n}" for n in (*KEY, "shard", "place")}
    pieces = pieces.select(*[F.col(n).alias(a) for n, a in names.items()])
    taken = pieces.where("_m_shard is not null")
    same = F.col(doc_id).eqNullSafe(F.col("_m_doc_id")) & F.col(source).eqNullSafe(F.col("_m_source")) & (F.col("_m_hash") == F.col("_m_text_hash"))
    mine = docs.withColumn("_m_hash", text_hash(text))
    equal = stash(pieces.where("_m_twin > 1").select("_m_doc_id", "_m_source", "_m_text_hash").distinct(), "mix-equal")
    columns = [*[F.col(f"`{c}`") for c in docs.columns], F.col("_m_shard"), F.col("_m_place")]
    rows = mine.join(taken, same)
    if not equal.isEmpty():
        keys = [F.col(f"_m_{n}").eqNullSafe(F.col(f"_e_{n}")) for n in KEY[:3]]
        marks = equal.toDF("_e_doc_id", "_e_source", "_e_text_hash")
        rows = mine.join(taken.join(marks, keys, "left_anti"), same)
        twins = numbered(mine.join(equal, same, "left_semi"), "_m_twin_", doc_id, source, "_m_hash")
        rows = rows.select(*columns).union(twins.join(taken, same & (F.col("_m_twin_") == F.col("_m_twin"))).select(*columns))
    rows = rows.select(*columns).repartition("_m_shard").sortWithinPartitions("_m_shard", "_m_place")
    return rows.select(*columns[:-2])
