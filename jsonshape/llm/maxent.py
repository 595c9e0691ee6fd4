"""A hashed maximum-entropy language model with a class-factored softmax.

P(word | history) = P(class | history) * P(word | class). The class softmax has three hashed indicator features of the
history: the word before (n-gram), the word before that (skip) and the two together (n-gram), each a row of class
weights. The word softmax has the word's own indicator, whose maximum-entropy weights are the log counts.

* Vocabulary: exact counts of all training tokens, a distributed table. The most frequent words (`head` at most) are
  broadcast; all others are looked up by a join, so nothing that is broadcast grows with the corpus.
* Classes: the `clustered` most frequent words and the suffix buckets of all others are clustered by their neighbours
  (k-means on bounded co-occurrence counts).
* Training: weights begin from exact counts of the class after each feature row. Then come `rounds` synchronous gradient
  steps, each over its own slice of the documents, so that together they read every training token once. Sums over
  tokens do not depend on partitions, nor do slices (by a document's tokens), nor, but for rounding, do scores.
* Unknown words: in each class of rare words an unknown word has the share of that class's words seen once.

Learning rows are those whose crc32(doc_id) modulo `folds` is not `held`. Defined results: a null text is an empty one
(one end token); a null doc_id hashes as the empty string; repeated rows count and are scored as often as they come; no
training rows leave an untrained model. Further columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jsonshape.llm.common import lean, stash
from jsonshape.llm.gather import sum_arrays
from jsonshape.llm.shingles import lower_words

Batches = Iterator[pa.RecordBatch]
END = b""


@dataclass(frozen=True)
class Config:
    folds: int = 7
    held: int = 2
    head: int = 1 << 18
    clustered: int = 1 << 14
    suffixes: int = 1 << 10
    word_classes: int = 48
    suffix_classes: int = 16
    neighbours: int = 64
    rows: int = 1 << 12  # hashed rows of the one-word features; the pair feature has twice as many
    block: int = 1 << 16  # tokens whose equal histories are reckoned once
    batch: int = 1 << 12  # histories at a time, to stay in a core's cache
    start: float = 0.4  # share of a row's log odds to begin from
    rate: float = 0.5
    rounds: int = 3
    damping: float = 8.0  # events added to those behind a weight
    longest: int = 128  # bytes of a head word

    @property
    def classes(self) -> int:
        return self.word_classes + self.suffix_classes

    @property
    def table(self) -> int:
        return 4 * self.rows


def held_out(doc_id: Column, cfg: Config) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % cfg.folds == cfg.held


def tokens(text: str | None) -> list[bytes]:
    return [*lower_words(text), END]


def word_counts(docs: DataFrame, most: int = 200_000) -> DataFrame:
    """word, c over docs(text): counted in each partition, flushed at `most` words, then summed by word."""

    def run(batches: Batches) -> Batches:
        counts: Counter = Counter()

        def flush() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(list(counts.keys()), pa.binary()), pa.array(list(counts.values()), pa.int64())], names=["word", "c"])
            counts.clear()
            return out

        for b in batches:
            for t in b.column(0):
                counts.update(tokens(t.as_py()))
                if len(counts) >= most:
                    yield flush()
        if counts:
            yield flush()

    return docs.select("text").mapInArrow(lean(run), "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


class Codes(dict):
    """Word to code: its rank in the head, or `head` + suffix bucket."""

    def __init__(self, words: list[bytes], cfg: Config):
        super().__init__(zip(words, range(len(words)), strict=True))
        self.cfg = cfg

    def __missing__(self, word: bytes) -> int:
        return self.cfg.head + zlib.crc32(word[-3:]) % self.cfg.suffixes


def encoded(docs: DataFrame, words: list[bytes], cfg: Config) -> DataFrame:
    """uid, doc_id, held_out, codes (int32 bytes), tail (the words outside the head) of docs(doc_id, text, held_out)."""
    shared = docs.sparkSession.sparkContext.broadcast(words)

    def run(batches: Batches) -> Batches:
        codes_of, uid = Codes(shared.value, cfg), TaskContext.get().partitionId() << 33
        for b in batches:
            for at in range(0, b.num_rows, 1024):
                part, codes, tails = b.slice(at, 1024), [], []
                for t in part.column("text"):
                    ws = tokens(t.as_py())
                    c = np.fromiter(map(codes_of.__getitem__, ws), np.int32, len(ws))
                    codes.append(c.tobytes())
                    tails.append([ws[i] for i in np.flatnonzero(c >= cfg.head)])
                yield pa.RecordBatch.from_arrays([pa.array(range(uid, uid + part.num_rows), pa.int64()), part.column("doc_id"), part.column("held_out"), pa.array(codes, pa.binary()), pa.array(tails, pa.list_(pa.binary()))], names=["uid", "doc_id", "held_out", "codes", "tail"])
                uid += part.num_rows

    return docs.select("doc_id", "text", "held_out").mapInArrow(lean(run), "uid long, doc_id long, held_out boolean, codes binary, tail array<binary>")


def blocks(batches: Batches, size: int) -> Iterator[tuple[np.ndarray, np.ndarray, pa.RecordBatch]]:
    """(codes of some documents end to end, where each starts, their rows): at least `size` tokens but for the last."""
    for b in batches:
        lengths = np.array([len(x.as_buffer()) // 4 for x in b.column("codes")])
        ends, a = np.cumsum(lengths), 0
        while a < b.num_rows:
            z = min(b.num_rows, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + size)) + 1)
            part = b.slice(a, z - a)
            codes = np.frombuffer(b"".join(x.as_buffer() for x in part.column("codes")), np.int32)
            yield codes, np.concatenate([[0], np.cumsum(lengths[a:z])[:-1]]), part
            a = z


def history(items: np.ndarray, starts: np.ndarray, nothing: int) -> tuple[np.ndarray, np.ndarray]:
    one, two = np.roll(items, 1), np.roll(items, 2)
    one[starts] = nothing
    two[starts] = nothing
    after = starts + 1
    two[after[after < len(items)]] = nothing  # a document of one token is followed by a start, set again below
    two[starts] = nothing
    return one, two


def features(one: np.ndarray, two: np.ndarray, cfg: Config) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of the three features of histories (the item before, the one before that)."""
    one, two = one.astype(np.uint32), two.astype(np.uint32)
    bits = cfg.rows.bit_length() - 1
    mix = lambda x, b: ((x * np.uint32(0x9E3779B1)) >> np.uint32(32 - b)).astype(np.int32)
    return mix(one, bits), mix(two, bits) + cfg.rows, mix(one * np.uint32(0x85EBCA6B) + two, bits + 1) + 2 * cfg.rows


def distinct_histories(one: np.ndarray, two: np.ndarray, cfg: Config) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (one, two), sorted by first feature row, with the index of each token's history and how often each occurs."""
    bits = (cfg.clustered + cfg.suffixes).bit_length()
    keys, at, times = np.unique((features(one, two, cfg)[0].astype(np.int64) << 2 * bits) | (one.astype(np.int64) << bits) | two, return_inverse=True, return_counts=True)
    return keys >> bits & (1 << bits) - 1, keys & (1 << bits) - 1, at, times


def pieces(n: int, size: int) -> list[slice]:
    return [slice(a, a + size) for a in range(0, n, size)]


def softmax(bias: np.ndarray, weights: np.ndarray, f: tuple[np.ndarray, ...]) -> np.ndarray:
    p = weights[f[0]]
    p += weights[f[1]]
    p += weights[f[2]]
    p += bias
    p -= p.max(axis=1, keepdims=True)
    np.exp(p, out=p)
    p /= p.sum(axis=1, keepdims=True)
    return p


def log10_of(bias: np.ndarray, weights: np.ndarray, one: np.ndarray, two: np.ndarray, y: np.ndarray, cfg: Config) -> np.ndarray:
    """log10 probability of the classes y after histories (one, two); each distinct history is normalised once."""
    a, b, at, _ = distinct_histories(one, two, cfg)
    f, whole = features(a, b, cfg), np.empty(len(a))
    for part in pieces(len(a), cfg.batch):
        z = weights[f[0][part]]
        z += weights[f[1][part]]
        z += weights[f[2][part]]
        z += bias
        top = z.max(axis=1, keepdims=True)
        z -= top
        np.exp(z, out=z)
        whole[part] = top[:, 0] + np.log(z.sum(axis=1, dtype=np.float64))
    own = bias[y].astype(np.float64)
    for rows in f:
        own += weights[rows[at], y]
    return (own - whole[at]) / np.log(10)


def add_rows(total: np.ndarray, f: tuple[np.ndarray, ...], p: np.ndarray) -> None:
    """Add each line of p to the rows of its features, in place; the first feature's rows are sorted already."""
    for i, rows in enumerate(f):
        lines = p
        if i:
            order = np.argsort(rows.astype(np.uint16) if len(total) <= 1 << 16 else rows, kind="stable")  # 16 bits: a radix sort
            rows, lines = rows[order], p[order]
        first = np.flatnonzero(np.concatenate([[True], rows[1:] != rows[:-1]]))
        total[rows[first]] += np.add.reduceat(lines, first, axis=0)


def expect(total: np.ndarray, bias: np.ndarray, weights: np.ndarray, one: np.ndarray, two: np.ndarray, cfg: Config) -> None:
    """Add the events that the model expects after these histories, by feature row and class, in place."""
    a, b, _, times = distinct_histories(one, two, cfg)
    f = features(a, b, cfg)
    for part in pieces(len(a), cfg.batch):
        rows = tuple(x[part] for x in f)
        p = softmax(bias, weights, rows)
        p *= times[part, None].astype(np.float32)
        add_rows(total, rows, p)


def counted(one: np.ndarray, two: np.ndarray, y: np.ndarray, cfg: Config) -> np.ndarray:
    """Events that occurred, by feature row and class."""
    cells = np.concatenate([x.astype(np.int64) * cfg.classes + y for x in features(one, two, cfg)])
    return np.bincount(cells, minlength=cfg.table * cfg.classes).reshape(cfg.table, cfg.classes)


def first_weights(observed: np.ndarray, bias: np.ndarray, cfg: Config) -> np.ndarray:
    """A part of each row's smoothed log odds over the bias: the gradient rounds begun from here need few steps."""
    prior = np.exp(bias.astype(np.float64))
    prior /= prior.sum()
    share = (observed + cfg.damping * prior) / (observed.sum(axis=1, keepdims=True) + cfg.damping)
    return (cfg.start * (np.log(share) - np.log(prior))).astype(np.float32)


def step(weights: np.ndarray, slopes: np.ndarray, observed: np.ndarray, used: np.ndarray, cfg: Config) -> np.ndarray:
    """One gradient step, each weight's slope divided by the events behind it: the larger of expected and observed ones.

    `slopes` are expected less observed events of one slice, in which the rows were used `used` times; what the slice
    observed is taken in proportion to all observations.
    """
    seen = observed * (used / np.maximum(1.0, observed.sum(axis=1)))[:, None]
    return (weights - cfg.rate * slopes / (np.maximum(seen, seen + slopes) + cfg.damping)).astype(np.float32)


def cluster(profiles: np.ndarray, weight: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Weighted k-means, begun from the k heaviest rows; ties to the first centre."""
    x = profiles / np.maximum(1e-9, np.linalg.norm(profiles, axis=1, keepdims=True))
    centres = x[np.argsort(-weight, kind="stable")[:k]].copy()
    for _ in range(rounds):
        near = np.argmin((centres * centres).sum(axis=1) - 2 * x @ centres.T, axis=1)
        mass = np.bincount(near, weights=weight, minlength=len(centres))
        sums = np.stack([np.bincount(near, weights=weight * c, minlength=len(centres)) for c in x.T], axis=1)
        centres = np.where(mass[:, None] > 0, sums / np.maximum(mass, 1e-9)[:, None], centres)
    return near


@dataclass
class Model:
    """What scoring needs, of fixed size but for `counts` and `data`, which are written tables."""

    cfg: Config
    counts: DataFrame  # word, c: all training words
    data: DataFrame  # all documents, encoded
    total: int
    vocabulary: int
    item: np.ndarray  # of a code: rank of a clustered word, else suffix bucket
    class_of_code: np.ndarray
    in_class: np.ndarray  # log10 P(word | class) of head words
    base: np.ndarray  # log10(c + 1) of head words
    bias: np.ndarray
    weights: np.ndarray
    tail_seen: np.ndarray  # by suffix bucket: what log10 c lacks of log10 P(word | class)
    tail_unseen: np.ndarray


def frequent(counts: DataFrame, cfg: Config) -> tuple[list[bytes], np.ndarray]:
    """The `head` most frequent words, or somewhat fewer, since no count is cut in two: bytes and counts, by rank.

    A histogram of the counts, of bounded size, gives the least count that is taken; no task sorts or gathers more words.
    """
    c = F.col("c")
    fine = F.when(c < 1024, c).otherwise(F.floor(F.log2(c) * 32) + 704)  # 1024 falls into bin 1024
    short = counts.where(F.length("word") <= cfg.longest)
    taken, least = 0, None
    for r in sorted(short.groupBy(fine.cast("int").alias("bin")).agg(F.count("*").alias("n"), F.min("c").alias("c")).collect(), reverse=True):
        if taken + r.n > cfg.head:
            break
        taken, least = taken + r.n, r.c
    top = short.where(c >= least if least is not None else F.lit(False)).toArrow()
    pairs = sorted(zip(top.column("c").to_pylist(), top.column("word").to_pylist(), strict=True), key=lambda x: (-x[0], x[1]))
    return [bytes(w) for _, w in pairs], np.array([n for n, _ in pairs], np.int64)


def fit(docs: DataFrame, cfg: Config) -> Model:
    """A model of the rows of docs(doc_id, text, held_out) that are not held out."""
    counts = stash(word_counts(docs.where("not held_out")), "counts")
    by_bucket = np.zeros((cfg.suffixes, 2))
    total = vocabulary = 0
    for r in counts.groupBy(suffix_bucket(cfg).alias("b")).agg(F.sum("c").alias("c"), F.count_if(F.col("c") == 1).alias("once"), F.count("*").alias("v")).collect():  # `suffixes` rows
        by_bucket[r.b] = r.c, r.once
        total, vocabulary = total + r.c, vocabulary + r.v
    words, c_head = frequent(counts, cfg)

    # codes: ranks of the head, then suffix buckets; items: ranks of the clustered words, then suffix buckets
    head, t = cfg.head, cfg.clustered
    suffix = np.array([zlib.crc32(w[-3:]) % cfg.suffixes for w in words], np.int64)
    item = np.concatenate([np.arange(head), np.arange(cfg.suffixes) + t]).astype(np.int32)
    item[t : len(words)] = t + suffix[t:]
    item[len(words) : head] = t
    np.subtract.at(by_bucket[:, 0], suffix[:t], c_head[:t])
    np.subtract.at(by_bucket[:, 1], suffix[:t], c_head[:t] == 1)
    data = stash(encoded(docs, words, cfg), "encoded")
    learn = data.where("not held_out").select("codes")
    m, n_items = cfg.neighbours, t + cfg.suffixes + 1

    def neighbours(batches: Batches) -> np.ndarray:
        left, right = np.zeros(n_items * m, np.int64), np.zeros(n_items * m, np.int64)
        for codes, starts, _ in blocks(batches, cfg.block):
            x = item[codes].astype(np.int64)
            near = np.minimum(x, m - 1)
            before = np.roll(near, 1)
            before[starts] = m - 1
            left += np.bincount(x * m + before, minlength=len(left))
            x_prev = np.roll(x, 1)
            x_prev[starts] = n_items - 1
            right += np.bincount(x_prev * m + near, minlength=len(right))
        return np.concatenate([left, right])

    seen = sum_arrays(learn, neighbours, 2 * n_items * m, "float64").reshape(2, n_items, m)
    profile = np.sqrt(np.concatenate([seen[0], seen[1]], axis=1))[:-1]
    weight = seen[0].sum(axis=1)[:-1]
    class_of_item = np.zeros(t + cfg.suffixes, np.int32)
    class_of_item[:t] = cluster(profile[:t], weight[:t], cfg.word_classes)
    class_of_item[t:] = cfg.word_classes + cluster(profile[t:], weight[t:], cfg.suffix_classes)
    class_of_code = class_of_item[item]

    # the word given its class; rare-word classes keep a share for words never seen
    mass = np.zeros(cfg.classes)
    np.add.at(mass, class_of_item[: min(t, len(words))], c_head[:t])
    np.add.at(mass, class_of_item[t:], by_bucket[:, 0])
    once = np.zeros(cfg.classes)
    np.add.at(once, class_of_item[t:], by_bucket[:, 1])
    unknown = np.zeros(cfg.classes)
    unknown[cfg.word_classes :] = np.where(mass[cfg.word_classes :] > 0, np.clip((once + 0.5) / (mass + 1), 1e-9, 0.5)[cfg.word_classes :], 1.0)
    bias = np.log(mass + 1).astype(np.float32)
    bias -= np.float32(np.log((mass + 1).sum()))
    in_class, base = np.zeros(head + cfg.suffixes), np.zeros(head + cfg.suffixes)
    cls = class_of_code[: len(words)]
    in_class[: len(words)] = np.log10(c_head) + np.log10(1 - unknown[cls]) - np.log10(mass[cls])
    base[: len(words)] = np.log10(c_head + 1)
    kinds = class_of_item[t:]
    tail_seen = np.log10(1 - unknown[kinds] + 1e-300) - np.log10(np.maximum(mass[kinds], 1))
    weights = trained(learn, item, class_of_code, bias, cfg)
    return Model(cfg, counts, data, total, vocabulary, item, class_of_code, in_class, base, bias, weights, tail_seen, np.log10(unknown[kinds] + 1e-300))


def trained(learn: DataFrame, item: np.ndarray, class_of_code: np.ndarray, bias: np.ndarray, cfg: Config) -> np.ndarray:
    """Weights of the feature rows: begun from exact counts of all tokens, then one gradient step a slice of documents.

    Counts and slopes are sums over tokens and slices depend on a document's tokens, so partitions change nothing.
    """
    spark = learn.sparkSession

    size = (cfg.table, cfg.classes)

    def observe(batches: Batches) -> np.ndarray:
        out = np.zeros(size, np.int64)
        for codes, starts, _ in blocks(batches, cfg.block):
            out += counted(*history(item[codes], starts, cfg.clustered + cfg.suffixes), class_of_code[codes], cfg)
        return out.ravel()

    observed = sum_arrays(learn, observe, cfg.table * cfg.classes, "float64").reshape(size)
    weights = first_weights(observed, bias, cfg)
    for r in range(cfg.rounds):
        begun = spark.sparkContext.broadcast(weights)

        def slopes(batches: Batches) -> np.ndarray:
            total, used = np.zeros(size), np.zeros(cfg.table)
            for codes, starts, _ in blocks(batches, cfg.block):
                one, two = history(item[codes], starts, cfg.clustered + cfg.suffixes)
                seen = counted(one, two, class_of_code[codes], cfg)
                expect(total, bias, begun.value, one, two, cfg)
                total -= seen
                used += seen.sum(axis=1)
            return np.concatenate([total.ravel(), used])

        out = sum_arrays(learn.where(F.crc32("codes") % cfg.rounds == r), slopes, cfg.table * (cfg.classes + 1), "float32").astype(np.float64)
        weights = step(weights, out[: cfg.table * cfg.classes].reshape(size), observed, out[cfg.table * cfg.classes :], cfg)
        begun.unpersist()
    return weights


def suffix_bucket(cfg: Config) -> Column:
    return (F.crc32(F.expr("substring(word, greatest(1, length(word) - 2))")) % cfg.suffixes).cast("int")


def score(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", cfg: Config | None = None) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score: one row per document."""
    cfg = cfg or Config()
    docs = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"), held_out(F.col(doc_id), cfg).alias("held_out"))
    return judged(fit(docs, cfg))


def judged(model: Model) -> DataFrame:
    """The documents of the model's data with their scores: head words in numpy, the others by a join with the counts."""
    cfg, data, head = model.cfg, model.data, model.cfg.head
    item, class_of_code, in_class, base, bias = model.item, model.class_of_code, model.in_class, model.base, model.bias
    shared = data.sparkSession.sparkContext.broadcast(model.weights)
    floor = float(np.log10(model.total + model.vocabulary + 1))

    def judge(batches: Batches) -> Batches:
        w = shared.value
        for codes, starts, rows in blocks(batches, cfg.block):
            one, two = history(item[codes], starts, cfg.clustered + cfg.suffixes)
            lp = log10_of(bias, w, one, two, class_of_code[codes], cfg) + in_class[codes]
            n = np.diff(np.append(starts, len(codes)))
            cols = [rows.column("uid"), rows.column("doc_id"), rows.column("held_out"), pa.array(n), pa.array(np.add.reduceat((codes < head).astype(np.int64), starts)), pa.array(np.add.reduceat(base[codes], starts) - n * floor), pa.array(np.add.reduceat(lp, starts))]
            yield pa.RecordBatch.from_arrays(cols, names=["uid", "doc_id", "held_out", "n_tokens", "known", "base_part", "score_part"])

    heads = data.select("uid", "doc_id", "held_out", "codes").mapInArrow(lean(judge), "uid long, doc_id long, held_out boolean, n_tokens long, known long, base_part double, score_part double")
    terms = data.sparkSession.createDataFrame([(b, float(x), float(y)) for b, (x, y) in enumerate(zip(model.tail_seen, model.tail_unseen, strict=True))], "b int, seen double, unseen double")
    tail = data.select("uid", F.explode("tail").alias("word")).join(model.counts, "word", "left").select("uid", suffix_bucket(cfg).alias("b"), "c")
    tail = tail.join(F.broadcast(terms), "b").groupBy("uid").agg(F.sum(F.log10(F.coalesce("c", F.lit(0)) + 1)).alias("tail_base"), F.count("c").alias("tail_known"), F.sum(F.when(F.col("c").isNull(), F.col("unseen")).otherwise(F.log10("c") + F.col("seen"))).alias("tail_score"))
    rows = heads.join(tail, "uid", "left")
    zero = F.lit(0.0)
    return rows.select("doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("tail_known", F.lit(0))).alias("n_known"), F.lit(model.total).cast("long").alias("train_tokens"), (F.col("base_part") + F.coalesce("tail_base", zero)).alias("base_score"), (F.col("score_part") + F.coalesce("tail_score", zero)).alias("score"))
