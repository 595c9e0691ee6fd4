"""Quality rules: word statistics, repeated windows and cross-document line frequency. DataFrame functions only.

Lines are normalised (lower case of all of Unicode, outer white space off, inner runs of it one space) and hashed to 64 bits. A
host's line is boilerplate when it stands on more than `line_share` of the host's distinct texts and on more than
`min_texts` of them; exact copies count once, so a document is never lost for having been copied. Since a host's texts
share `line_share` at least, a host has at most (mean lines a text) / line_share such lines, whatever its size: they
travel as one array a host.

Defined results: a null text is an empty one (no words, base_failed). A null host is a host of its own. Repeated rows
each get their verdict. Empty tables give empty results. Input columns other than the named ones pass through `clean`
untouched; working columns carry the prefix `_q_`.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape.llm.common import SPACE, WORD, stash, words

LINE_SHARE, MIN_TEXTS, KEEP_SHARE = 0.05, 8, 0.3


def let(value: Column, then: Callable[[Column], Column]) -> Column:
    """`then` of a value that is computed once."""
    return F.get(F.transform(F.array(value), then), 0)


def repeat_words(w: Column, n: int = 5) -> Column:
    """Words inside n-word windows that the word array holds twice or more, first ones included.

    Windows are hashed to 64 bits; arrays without a repeat, nearly all, stop at the size of the distinct set. Otherwise
    hashes are sorted with their starts, starts with an equal neighbour kept and the union of their windows measured.
    """
    starts = F.when(F.size(w) >= n, F.sequence(F.lit(0), F.size(w) - n)).otherwise(F.expr("array()").cast("array<int>"))
    hashes = F.transform(starts, lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(n)]))

    def union_of_windows(h: Column) -> Column:
        pairs = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        twins = let(pairs, lambda p: F.filter(F.transform(p, lambda x, i: F.when((F.get(p, i - 1)["h"] == x["h"]) | (F.get(p, i + 1)["h"] == x["h"]), x["i"])), lambda s: s.isNotNull()))
        return let(F.sort_array(twins), lambda s: F.aggregate(F.transform(s, lambda x, i: F.least(F.lit(n), F.coalesce(F.get(s, i + 1) - x, F.lit(n)))), F.lit(0), lambda a, b: a + b))

    return let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(union_of_windows(h))).cast("long")


def line_hash(line: Column) -> Column:
    return F.xxhash64(F.lower(F.regexp_replace(F.regexp_replace(line, f"^{SPACE}+|{SPACE}+$", ""), SPACE + "+", " ")))


def has_word(lines: Column) -> Column:
    return F.filter(lines, lambda x: x.rlike(WORD))


def boilerplate(docs: DataFrame, host: str = "source", text: str = "text", line_share: float = LINE_SHARE, min_texts: int = MIN_TEXTS) -> DataFrame:
    """(host, lines): for hosts that have any, the hashes of the lines above the limits."""
    rows = docs.select(F.col(host).alias("host"), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("t"), F.explode(F.array_distinct(F.transform(has_word(F.split(F.coalesce(F.col(text), F.lit("")), "\n")), line_hash))).alias("line"))
    counts = rows.distinct().groupBy("host", "line").agg(F.count("*").alias("n")).where(F.col("n") > min_texts)
    texts = docs.select(F.col(host).alias("host"), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("t")).distinct().groupBy("host").agg(F.count("*").alias("texts"))
    over = counts.alias("c").join(texts.alias("t"), F.col("c.host").eqNullSafe(F.col("t.host"))).where(F.col("n") > F.col("texts") * line_share)
    return over.groupBy("c.host").agg(F.collect_set("line").alias("lines"))


def assess(docs: DataFrame, host: str = "source", text: str = "text", line_share: float = LINE_SHARE, min_texts: int = MIN_TEXTS, keep_share: float = KEEP_SHARE) -> DataFrame:
    """The input rows with `_q_` columns: statistics, base verdict, removed words, the cleaned text, `_q_kept`.

    Hosts with boilerplate are a written table, so Spark knows its size: below its threshold it is broadcast and the
    texts stay where they are, beyond it the join sorts and splits.
    """
    t = F.coalesce(F.col(text), F.lit(""))
    lines = has_word(F.split(t, "\n"))
    stats = (
        docs.withColumn("_q_counts", let(words(t), lambda w: F.struct(F.size(w).cast("long").alias("words"), repeat_words(w).alias("repeats"))))
        .withColumn("_q_words", F.col("_q_counts.words"))
        .withColumn("_q_word_chars", (F.length(t) - F.regexp_count(t, F.lit(SPACE))).cast("long"))
        .withColumn("_q_symbols", F.regexp_count(t, F.lit(r"[#*$%&|<>]")).cast("long"))
        .withColumn("_q_dup_lines", (F.size(lines) - F.size(F.array_distinct(lines))).cast("long"))
        .withColumn("_q_repeat_words", F.col("_q_counts.repeats"))
        .withColumn("_q_base_failed", (F.col("_q_words") < 10) | (100 * F.col("_q_repeat_words") > 20 * F.col("_q_words")))
        .drop("_q_counts")
    )
    bad = stash(boilerplate(docs, host, text, line_share, min_texts), "boilerplate").select(F.col("host").alias("_q_host"), F.col("lines").alias("_q_lines"))
    out = stats.join(bad, F.col(host).eqNullSafe(F.col("_q_host")), "left").drop("_q_host")
    stay = F.filter(F.split(t, "\n"), lambda x: ~(F.array_contains(F.col("_q_lines"), line_hash(x)) & x.rlike(WORD)))
    out = out.withColumn("_q_text", F.when(F.col("_q_lines").isNull(), t).otherwise(F.array_join(stay, "\n"))).drop("_q_lines")
    kept_words = F.when(F.length("_q_text") == F.length(t), F.col("_q_words")).otherwise(F.regexp_count("_q_text", F.lit(WORD)).cast("long"))
    return out.withColumn("_q_removed", F.col("_q_words") - kept_words).withColumn("_q_kept", ~F.col("_q_base_failed") & (F.col("_q_words") - F.col("_q_removed") >= keep_share * F.col("_q_words")))


def clean(docs: DataFrame, host: str = "source", text: str = "text", **limits: float) -> DataFrame:
    """The kept rows, boilerplate lines taken out of their text, other columns as they were."""
    out = assess(docs, host, text, **limits)
    # a generator, since a filter would be pushed below the statistics and reckon them twice
    kept = out.withColumn("_q_text", F.explode(F.when(F.col("_q_kept"), F.array("_q_text"))))
    return kept.select(*[F.col("_q_text").alias(text) if c == text else F.col(f"`{c}`") for c in docs.columns])
