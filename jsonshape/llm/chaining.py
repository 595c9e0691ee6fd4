"""Fuzzy passages shared by documents: minimizer seeds, collinear chains by a Fenwick tree, alignment of chains.

1. Seeds: of every `window` consecutive k-word windows the one with the least hash; shared runs share their seeds.
2. Matches: postings are sorted by seed. Each occurrence is matched with the seed's first document (its leader) and with
   the occurrence before it, never with all: a passage of m documents gives at most 2 m matches a seed, not m^2.
3. Chains: for a pair of documents, matches in increasing position of both are chained for the highest
   sum of seed weights less `gap_cost` times the words skipped on either side. The best predecessor of a match is a
   prefix maximum over the other document's positions of score + gap_cost * (pos + ref_pos): a Fenwick tree.
4. Alignment: the words of a chain and a margin around it are fetched and matched in order. Every run of matching blocks
   that is long and alike enough is a passage: the best first, then those on either side of it. What seeds miss at the
   ends, the alignment finds.
5. Exact round: where frequent seeds have other leaders, a pair's matches can be too few. Stretches of a document all
   of whose seeds occur in smaller ones, as far as no passage covers them, give the hash of every run of `min_words`
   words, and each is matched with the smallest document that holds the same run: none that is shared word for word is lost.

Seeds need runs of unchanged words, so they reach less than MIN_ALIKE where edits are spread evenly: see the README for
the measured share of edited passages whose chain is aligned.

Defined results: null and empty texts have no passages; texts under k words
neither. Rows that share a doc_id are one document. Passages repeated inside one document alone are no finding. Other
columns are ignored by `passages` and kept by `remove`. Empty tables give no rows.
"""

from __future__ import annotations

import bisect
import re
from collections.abc import Iterator
from difflib import SequenceMatcher

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window as W

from jsonshape.llm.common import WORD, lean, sorted_groups, stash
from jsonshape.llm.gather import bloom, in_bloom, sift
from jsonshape.llm.shingles import GOLD, U, mixed, text_hashes, windows

Batches = Iterator[pa.RecordBatch]
K, WINDOW, MIN_WORDS, MIN_ALIKE, GAP_COST, MARGIN = 5, 5, 50, 0.75, 0.15, 30


def minimizers(h: np.ndarray, window: int) -> np.ndarray:
    """Positions of the least hash (all of equals) of each run of `window` hashes; of all, if there are fewer."""
    n = len(h)
    if not n:
        return np.empty(0, np.int64)
    w = min(window, n)
    least = h[: n - w + 1].copy()
    for j in range(1, w):
        np.minimum(least, h[j : n - w + 1 + j], out=least)
    most = np.zeros(n, U)  # of the least of all runs that hold a position
    for j in range(w):
        np.maximum(most[j : n - w + 1 + j], least, out=most[j : n - w + 1 + j])
    return np.flatnonzero(h == most)


def seeds(docs: DataFrame, k: int, window: int, hot: np.ndarray | None = None, salts: int = 1) -> DataFrame:
    """seed, salt, doc, pos: the salt of a hot seed is 1 to `salts`, by document, that of any other 0."""
    hot = np.sort(hot) if hot is not None and len(hot) else None

    def run(batches: Batches) -> Batches:
        for b in batches:
            for a in range(0, b.num_rows, 512):
                part, out = b.slice(a, 512), []
                for d, words in zip(part.column(0).to_pylist(), text_hashes(part.column(1)), strict=True):
                    if len(words) >= k:
                        h = windows(words, k)
                        at = minimizers(h, window)
                        seed = h[at].view(np.int64)
                        salt = np.zeros(len(at), np.int32)
                        if hot is not None:
                            salt[hot[np.minimum(np.searchsorted(hot, seed), len(hot) - 1)] == seed] = 1 + int(mixed(np.array([d]).view(U))[0]) % salts
                        out.append((seed, salt, np.full(len(at), d, np.int64), at.astype(np.int32)))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], names=["seed", "salt", "doc", "pos"])

    return docs.mapInArrow(lean(run), "seed long, salt int, doc long, pos int")


def hot_seeds(docs: DataFrame, k: int, window: int, sample_docs: int, share: float) -> np.ndarray:
    """Seeds of at least `share` of a sample of `sample_docs` documents: they are salted, which changes no result's reach."""
    rows = docs.count()
    few = docs.sample(min(1.0, sample_docs / rows), seed=1) if rows else docs
    counts = seeds(few, k, window).select("seed", "doc").distinct().groupBy("seed").agg(F.count("*").alias("n"))
    least = max(8.0, share * min(rows, sample_docs))
    return counts.where(F.col("n") >= least).orderBy(F.desc("n"), "seed").limit(1 << 16).toArrow().column("seed").to_numpy()


def matches(postings: DataFrame) -> DataFrame:
    """doc, ref, pos, ref_pos with ref < doc: each seed occurrence against its leader and the occurrence before it; and
    with a seed in place of a null ref the leaders of salted seeds, to be matched among themselves.

    A posting streams through: only its leader and last row are remembered.
    """
    names = ["doc", "ref", "pos", "ref_pos", "seed"]

    def run(batches: Batches) -> Batches:
        held: tuple[int, int, int, int, int, int] | None = None  # seed, salt, leader's doc and position, last doc and position
        for b in batches:
            if not b.num_rows:
                continue
            seed, salt, doc, pos = (b.column(c).to_numpy().astype(np.int64) for c in ("seed", "salt", "doc", "pos"))
            first = np.flatnonzero(np.concatenate([[True], (seed[1:] != seed[:-1]) | (salt[1:] != salt[:-1])]))
            size = np.diff(np.append(first, len(seed)))
            lead_doc, lead_pos = np.repeat(doc[first], size), np.repeat(pos[first], size)
            prev_doc, prev_pos = np.concatenate([doc[:1], doc[:-1]]), np.concatenate([pos[:1], pos[:-1]])
            prev_doc[first], prev_pos[first] = doc[first], pos[first]
            if held and held[:2] == (seed[0], salt[0]):
                lead_doc[: size[0]], lead_pos[: size[0]] = held[2], held[3]
                prev_doc[0], prev_pos[0] = held[4], held[5]
            new = np.flatnonzero((salt > 0) & (doc == lead_doc))  # all occurrences in a leader: none of them is matched here
            a, c = doc != lead_doc, (doc != prev_doc) & (prev_doc != lead_doc)
            held = (seed[-1], salt[-1], lead_doc[-1], lead_pos[-1], doc[-1], pos[-1])
            if a.any() or len(new):
                cols = [np.concatenate([doc[a], doc[c]]), np.concatenate([lead_doc[a], prev_doc[c]]), np.concatenate([pos[a], pos[c]]).astype(np.int32), np.concatenate([lead_pos[a], prev_pos[c]]).astype(np.int32)]
                some, none = pa.array([None] * len(cols[0]), pa.int64()), [pa.array([None] * len(new), t) for t in (pa.int64(), pa.int32())]
                yield pa.RecordBatch.from_arrays([*[pa.array(x) for x in cols], some], names=names)
                if len(new):
                    yield pa.RecordBatch.from_arrays([pa.array(doc[new]), none[0], pa.array(pos[new].astype(np.int32)), none[1], pa.array(seed[new])], names=names)

    rows = postings.repartition("seed", "salt").sortWithinPartitions("seed", "salt", "doc", "pos")
    return rows.mapInArrow(lean(run), "doc long, ref long, pos int, ref_pos int, seed long")


def all_matches(docs: DataFrame, k: int, window: int, sample_docs: int, share: float) -> DataFrame:
    """doc, ref, pos, ref_pos: hot seeds are matched inside their salts, and then the leaders of these."""
    salts = max(16, int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    hot = hot_seeds(docs, k, window, sample_docs, share)
    found = stash(matches(seeds(docs, k, window, hot, salts)), "matches")
    inside = found.where("ref is not null").drop("seed")
    if not len(hot):
        return inside
    leaders = found.where("ref is null").select("seed", F.lit(0).alias("salt"), "doc", "pos")
    return inside.union(stash(matches(leaders), "matches").drop("seed"))


class PrefixMax:
    """Fenwick tree of (value, index) maxima over prefixes."""

    def __init__(self, n: int):
        self.n, self.best = n, [(-1e18, -1)] * (n + 1)

    def put(self, i: int, value: tuple[float, int]) -> None:
        i += 1
        while i <= self.n:
            if value > self.best[i]:
                self.best[i] = value
            i += i & -i

    def below(self, i: int) -> tuple[float, int]:
        """Over positions under i."""
        out = (-1e18, -1)
        while i > 0:
            out = max(out, self.best[i])
            i -= i & -i
        return out


def chains(pos: np.ndarray, ref: np.ndarray, weight: float, gap_cost: float, least: float) -> list[tuple[int, int, int, int]]:
    """Disjoint chains (first pos, last pos, first ref, last ref) by falling score; pos ascending."""
    n = len(pos)
    d, e = np.diff(pos), np.diff(ref)
    if n > 1 and (d == e).all() and d.min() > 0 and d.max() * 2 * gap_cost < weight:  # one diagonal without wide gaps
        return [(int(pos[0]), int(pos[-1]), int(ref[0]), int(ref[-1]))] if n * weight - gap_cost * 2 * d.sum() >= least else []
    p, r = pos.tolist(), ref.tolist()
    rank = np.unique(ref, return_inverse=True)[1].tolist()
    score, back, tree = [0.0] * n, [-1] * n, PrefixMax(max(rank) + 1)
    i = 0
    while i < n:
        j = i
        while j < n and p[j] == p[i]:  # matches at one position do not follow each other
            value, before = tree.below(rank[j])
            value -= gap_cost * (p[j] + r[j])
            score[j], back[j] = (weight + value, before) if value > 0 else (weight, -1)
            j += 1
        for x in range(i, j):
            tree.put(rank[x], (score[x] + gap_cost * (p[x] + r[x]), x))
        i = j
    used, out = [False] * n, []
    for j in sorted(range(n), key=lambda x: -score[x]):
        if score[j] < least:
            break
        first, x, fresh = j, j, not used[j]
        while x >= 0 and not used[x]:
            used[x] = True
            first, x = x, back[x]
        own = score[j] - score[first] + weight  # without the chain that it hangs on, and the gap to it
        if fresh and own >= least:
            out.append((p[first], p[j], r[first], r[j]))
    return out


def stretches(pos: np.ndarray, k: int, window: int, min_words: int) -> list[tuple[int, int]]:
    """First and last + 1 words of the runs of words that may be shared whole, if long enough, from matched positions.

    Inside a shared run no two seeds are more than `window` apart, and it goes on for less than that at either end.
    """
    at = np.unique(pos)
    cut = np.flatnonzero(np.diff(at) > window)
    first, last = at[np.concatenate([[0], cut + 1])], at[np.append(cut, len(at) - 1)]
    spans = zip(np.maximum(first - window + 1, 0).tolist(), (last + k + window - 1).tolist(), strict=True)
    return [(a, b) for a, b in spans if b - a >= min_words]


def chained(found: DataFrame, k: int, window: int, min_words: int, gap_cost: float, least: float) -> DataFrame:
    """Chains, and with a null ref the stretches from word a to b of a document that smaller ones may share."""
    names = ["doc", "ref", "a", "b", "ra", "rb"]

    def run(batches: Batches) -> Batches:
        for t in sorted_groups(batches, "doc"):
            doc, ref, pos, rp = (t.column(c).to_numpy() for c in ("doc", "ref", "pos", "ref_pos"))
            first = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | (ref[1:] != ref[:-1])]))
            last = np.append(first[1:], len(doc))
            many = last - first > 1
            rows = [(doc[i], ref[i], *c) for i, j in zip(first[many].tolist(), last[many].tolist(), strict=True) for c in chains(pos[i:j], rp[i:j], float(k), gap_cost, least)]
            ends = np.append(np.flatnonzero(doc[1:] != doc[:-1]) + 1, len(doc)).tolist()
            rows += [(doc[i], None, a, b, None, None) for i, j in zip([0, *ends], ends, strict=False) for a, b in stretches(pos[i:j], k, window, min_words)]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*rows, strict=True)], names=names)

    rows = found.repartition("doc").sortWithinPartitions("doc", "ref", "pos", "ref_pos")
    return rows.mapInArrow(lean(run), ", ".join(f"{c} long" for c in names))


Blocks = list[tuple[int, int, int]]


def best_run(blocks: Blocks) -> tuple[int, int] | None:
    """Of matching blocks (i, j, size) in order, the run with most matched less skipped words: its first and last block."""
    best, here = None, None
    for x, (i, j, size) in enumerate(blocks):
        if here:
            gain = here[1] - max(i - blocks[x - 1][0] - blocks[x - 1][2], j - blocks[x - 1][1] - blocks[x - 1][2])
            here = (here[0], gain + size) if gain > 0 else None
        here = here or (x, size)
        if best is None or here[1] > best[2]:
            best = (here[0], x, here[1])
    return best and best[:2]


def best_passage(blocks: Blocks, min_words: int, min_alike: float) -> tuple[int, int] | None:
    """Of the runs that are long and alike enough, the one with most matched less skipped words: its first and last block."""
    i, j, size = (np.array(x) for x in zip(*blocks, strict=True))
    skipped = np.concatenate([[0], np.cumsum(np.maximum(np.diff(i) - size[:-1], np.diff(j) - size[:-1]))])
    matched, best = np.concatenate([[0], np.cumsum(size)]), None
    for x in range(len(size)):
        common, di, dj = matched[x + 1 :] - matched[x], i[x:] + size[x:] - i[x], j[x:] + size[x:] - j[x]
        gain = np.where((np.minimum(di, dj) >= min_words) & (common >= min_alike * np.maximum(di, dj)), common - skipped[x:] + skipped[x], -(1 << 60))
        y = int(gain.argmax())
        if gain[y] > -(1 << 60) and (best is None or gain[y] > best[2]):
            best = (x, x + y, gain[y])
    return best and best[:2]


def runs(blocks: Blocks, min_words: int, min_alike: float) -> list[tuple[int, int, int, int, int]]:
    """Disjoint passages i0, i1, j0, j1, matched of blocks in order: the best, then those before and after it in turn."""
    out, todo = [], [[b for b in blocks if b[2]]]
    while todo:
        part = todo.pop()
        if sum(b[2] for b in part) < min_alike * min_words:
            continue
        spot = best_run(part)
        for _ in range(2):
            if spot is None:
                break
            (i0, j0, _), (i1, j1, n) = part[spot[0]], part[spot[1]]
            i1, j1, common = i1 + n, j1 + n, sum(b[2] for b in part[spot[0] : spot[1] + 1])
            if min(i1 - i0, j1 - j0) >= min_words and common >= min_alike * max(i1 - i0, j1 - j0):
                out.append((i0, i1, j0, j1, common))
                todo += [part[: spot[0]], part[spot[1] + 1 :]]
                break
            spot = best_passage(part, min_words, min_alike)
    return sorted(out)


def rising(j: np.ndarray) -> np.ndarray:
    """Indices of a longest strictly rising part of j."""
    if len(j) < 2 or (np.diff(j) > 0).all():
        return np.arange(len(j))
    tails: list[int] = []
    ends: list[int] = []
    back = [-1] * len(j)
    for x, v in enumerate(j.tolist()):
        at = bisect.bisect_left(tails, v)
        back[x] = ends[at - 1] if at else -1
        tails[at : at + 1], ends[at : at + 1] = [v], [x]
    out, x = [], ends[-1]
    while x >= 0:
        out.append(x)
        x = back[x]
    return np.array(out[::-1])


def anchors(a: np.ndarray, b: np.ndarray, k: int = 4) -> Blocks:
    """Runs of words around k-word windows that each side holds once, in order on both sides."""
    if min(len(a), len(b)) < k:
        return []
    sides = []
    for x in (a, b):
        h, at, n = np.unique(windows(x.astype(U), k), return_index=True, return_counts=True)
        sides.append((h[n == 1], at[n == 1]))
    _, x, y = np.intersect1d(sides[0][0], sides[1][0], assume_unique=True, return_indices=True)
    i, j = sides[0][1][x], sides[1][1][y]
    order = np.argsort(i)
    i, j = i[order], j[order]
    keep = rising(j)
    out: Blocks = []
    for p, q in zip(i[keep].tolist(), j[keep].tolist(), strict=True):
        n = k
        if out:
            i0, j0, m = out[-1]
            if p - q == i0 - j0 and p <= i0 + m:
                out[-1] = (i0, j0, p + n - i0)
                continue
            over = max(0, i0 + m - p, j0 + m - q)
            p, q, n = p + over, q + over, n - over
        if n > 0:
            out.append((p, q, n))
    return out


def align(a: np.ndarray, b: np.ndarray) -> Blocks:
    """The matching blocks of two word-hash arrays in order: windows that stand once on each side, and what lies between."""
    if len(a) == len(b):
        same = a == b
        if same.mean() >= 0.9:
            edges = np.flatnonzero(np.diff(np.concatenate([[0], same.view(np.int8), [0]])))
            return [(int(x), int(x), int(y - x)) for x, y in zip(edges[::2], edges[1::2], strict=True)]
    out: Blocks = []
    i = j = 0
    for p, q, n in [*anchors(a, b), (len(a), len(b), 0)]:
        if p > i and q > j:
            gaps = SequenceMatcher(None, a[i:p].tolist(), b[j:q].tolist(), autojunk=False).get_matching_blocks()
            out += [(i + m.a, j + m.b, m.size) for m in gaps if m.size]
        if n:
            out.append((p, q, n))
        i, j = p + n, q + n
    joined: Blocks = []
    for p, q, n in out:
        if joined and joined[-1][0] + joined[-1][2] == p and joined[-1][1] + joined[-1][2] == q:
            joined[-1] = (joined[-1][0], joined[-1][1], joined[-1][2] + n)
        else:
            joined.append((p, q, n))
    return joined


def word_hashes(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """doc_id, words (32-bit hashes) of the documents whose id may be among the given ones."""
    bits = docs.sparkSession.sparkContext.broadcast(bloom(ids))

    def run(batches: Batches) -> Batches:
        for b in batches:
            if b.num_rows:
                few = b.filter(pa.array(in_bloom(bits.value, b.column(0).to_numpy())))
                for at in range(0, few.num_rows, 512):
                    part = few.slice(at, 512)
                    yield pa.RecordBatch.from_arrays([part.column(0), pa.array([h.astype(np.uint32).tobytes() for h in text_hashes(part.column(1))], pa.binary())], names=["doc_id", "words"])

    return docs.mapInArrow(lean(run), "doc_id long, words binary")


def aligned(cands: DataFrame, docs: DataFrame, k: int, margin: int, min_words: int, min_alike: float) -> DataFrame:
    """doc_id, start_word, end_word, ref_id, ref_start, ref_end, alike of the chains whose words bear it out."""
    sides = F.array(F.struct(F.lit(0).alias("side"), F.col("doc").alias("doc_id"), F.col("a").alias("lo"), F.col("b").alias("hi")), F.struct(F.lit(1).alias("side"), F.col("ref").alias("doc_id"), F.col("ra").alias("lo"), F.col("rb").alias("hi")))
    asked = cands.withColumn("chain", F.xxhash64("doc", "ref", "a", "ra")).select("chain", "doc", "ref", F.explode(sides).alias("x")).select("chain", "doc", "ref", "x.*")
    asked = asked.withColumn("lo", F.greatest(F.col("lo") - margin, F.lit(0))).withColumn("hi", F.col("hi") + k + margin)
    # slices are cut in the JVM, row by row: a text asked for by many chains is never repeated as a whole
    cut = F.expr("substring(words, cast(4 * lo + 1 as int), cast(4 * (hi - lo) as int))")
    slices = asked.join(word_hashes(docs, asked.select("doc_id")), "doc_id").select("chain", "doc", "ref", "side", "lo", cut.alias("words"))
    names = ["doc_id", "start_word", "end_word", "ref_id", "ref_start", "ref_end"]

    def run(batches: Batches) -> Batches:
        for t in sorted_groups(batches, "chain"):
            chain, side, lo = (t.column(c).to_numpy() for c in ("chain", "side", "lo"))
            words, doc, ref, out = t.column("words").combine_chunks(), t.column("doc").to_numpy(), t.column("ref").to_numpy(), []
            for i in np.flatnonzero((chain[1:] == chain[:-1]) & (side[:-1] == 0) & (side[1:] == 1)):
                blocks = align(np.frombuffer(words[i].as_buffer(), np.uint32), np.frombuffer(words[i + 1].as_buffer(), np.uint32))
                for a0, a1, b0, b1, common in runs(blocks, min_words, min_alike):
                    out.append((doc[i], lo[i] + a0, lo[i] + a1, ref[i], lo[i + 1] + b0, lo[i + 1] + b1, common / max(a1 - a0, b1 - b0)))
            if out:
                cols = list(zip(*out, strict=True))
                yield pa.RecordBatch.from_arrays([*[pa.array(np.array(c, np.int64)) for c in cols[:6]], pa.array(cols[6])], names=[*names, "alike"])

    return slices.repartition("chain").sortWithinPartitions("chain", "side").mapInArrow(lean(run), ", ".join(f"{c} long" for c in names) + ", alike double")


def run_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of each run of n words, whatever n at the cost of one pass: differences of a running polynomial sum."""
    if len(h) < n:
        return h[:0]
    with np.errstate(over="ignore"):
        power = np.cumprod(np.concatenate([[U(1)], np.full(len(h), GOLD, U)]))
        back = np.cumprod(np.concatenate([[U(1)], np.full(len(h), U(pow(int(GOLD), -1, 1 << 64)), U)]))
        total = np.concatenate([[U(0)], np.cumsum(mixed(h) * power[:-1])])
        return mixed((total[n:] - total[:-n]) * back[: len(h) - n + 1])


def exact_runs(docs: DataFrame, spans: DataFrame, known: DataFrame, min_words: int) -> DataFrame:
    """Passages of min_words words or more that are shared word for word with a smaller document, not inside `known` ones.

    spans: (doc, a, b), the stretches to look at.
    """
    over = known.groupBy(F.col("doc_id").alias("_id")).agg(F.collect_list(F.struct("start_word", "end_word")).alias("known"))
    asked = spans.groupBy(F.col("doc").alias("doc_id")).agg(F.collect_list(F.struct("a", "b")).alias("spans"))
    asked = asked.join(over, F.col("doc_id") == F.col("_id"), "left").select("doc_id", "spans", "known")
    asked = stash(asked, "stretches")
    wanted = sift(docs, "doc_id", bloom(asked.select("doc_id")), inside=True)

    def open_runs(batches: Batches) -> Batches:
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part, out = b.slice(at, 256), []
                for d, spans, known, words in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), part.column(2).to_pylist(), text_hashes(part.column(3)), strict=True):
                    todo = np.zeros(max(0, len(words) - min_words + 1), bool)
                    for x in spans:
                        todo[x["a"] : max(0, x["b"] - min_words + 1)] = True
                    for x in known or ():
                        todo[x["start_word"] : max(0, x["end_word"] - min_words + 1)] = False
                    pos = np.flatnonzero(todo)
                    if len(pos):
                        out.append((run_hashes(words, min_words)[pos].view(np.int64), np.full(len(pos), d, np.int64), pos.astype(np.int32)))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], names=["run", "doc", "pos"])

    unknown = stash(asked.join(wanted, "doc_id").select("doc_id", "spans", "known", "text").mapInArrow(lean(open_runs), "run long, doc long, pos int"), "runs")
    bits = docs.sparkSession.sparkContext.broadcast(bloom(unknown.select("run")))

    def holders(batches: Batches) -> Batches:
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part, out = b.slice(at, 512), []
                for d, words in zip(part.column(0).to_pylist(), text_hashes(part.column(1)), strict=True):
                    if len(words) >= min_words:
                        h = run_hashes(words, min_words).view(np.int64)
                        pos = np.flatnonzero(in_bloom(bits.value, h))
                        if len(pos):
                            out.append((h[pos], np.full(len(pos), d, np.int64), pos.astype(np.int32)))
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], names=["run", "ref", "ref_pos"])

    first = docs.select("doc_id", "text").mapInArrow(lean(holders), "run long, ref long, ref_pos int").groupBy("run").agg(F.min(F.struct("ref", "ref_pos")).alias("x")).select("run", "x.*")
    found = unknown.join(first, "run").where("ref < doc").select("doc", "ref", "pos", "ref_pos")
    # runs that go on in both documents are one passage
    line = W.partitionBy("doc").orderBy("ref", "pos", "ref_pos")
    before = F.lag(F.struct("ref", (F.col("pos") + 1).alias("pos"), (F.col("ref_pos") + 1).alias("ref_pos"))).over(line)
    new = F.when(before == F.struct("ref", "pos", "ref_pos"), 0).otherwise(1)
    rows = found.withColumn("new", new).withColumn("piece", F.sum("new").over(line.rowsBetween(W.unboundedPreceding, W.currentRow)))
    out = rows.groupBy("doc", "ref", "piece").agg(F.min("pos").alias("a"), F.max("pos").alias("b"), F.min("ref_pos").alias("ra"), F.max("ref_pos").alias("rb"))
    cols = {"doc_id": "doc", "start_word": "a", "end_word": f"b + {min_words}", "ref_id": "ref", "ref_start": "ra", "ref_end": f"rb + {min_words}"}
    return out.select(*[F.expr(f"cast({v} as long)").alias(c) for c, v in cols.items()], F.lit(1.0).alias("alike"))


def passages(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", k: int = K, window: int = WINDOW, min_words: int = MIN_WORDS, min_alike: float = MIN_ALIKE, gap_cost: float = GAP_COST, margin: int = MARGIN, sample_docs: int = 4000, hot_share: float = 0.005) -> DataFrame:
    """Passages of at least `min_words` words that a document shares with one of a smaller id."""
    docs = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).where("doc_id is not null and text is not null")
    found = all_matches(docs, k, window, sample_docs, hot_share)
    # a chain is worth aligning from a third of the words asked for: the rest may lie in the margins
    cands = stash(chained(found, k, window, min_words, gap_cost, least=k + 0.1), "chains")
    chains_ = cands.where(F.col("ref").isNotNull() & (F.col("b") - F.col("a") + k + 2 * margin >= min_words))
    near = aligned(chains_, docs, k, margin, min_words, min_alike).dropDuplicates(["doc_id", "start_word", "end_word", "ref_id"])
    near = stash(near, "passages-near")
    return near.union(exact_runs(docs, cands.where("ref is null").select("doc", "a", "b"), near, min_words))


def remove(docs: DataFrame, found: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents without their found passages (the document with the smallest id keeps its own); none left, none kept."""
    spans = found.groupBy(F.col("doc_id").alias("_s_id")).agg(F.sort_array(F.collect_set(F.struct("start_word", "end_word"))).alias("_s_spans"))
    names, bits = docs.columns, bloom(found.select("doc_id"))
    joined = sift(docs, doc_id, bits, inside=True).join(spans, F.col(doc_id) == F.col("_s_id"), "left").drop("_s_id")
    word = re.compile(WORD)

    def run(batches: Batches) -> Batches:
        for b in batches:
            texts, keep = [], []
            for t, s in zip(b.column(names.index(text)).to_pylist(), b.column("_s_spans").to_pylist(), strict=True):
                if s and t:
                    at = [(m.start(), m.end()) for m in word.finditer(t)]
                    out, end = [], 0
                    for x in s:
                        if x["start_word"] < len(at):
                            a, z = at[x["start_word"]][0], at[min(x["end_word"], len(at)) - 1][1]
                            out.append(t[end : max(end, a)])
                            end = max(end, z)
                    t = "".join([*out, t[end:]])
                    keep.append(bool(word.search(t)))
                else:
                    keep.append(True)
                texts.append(t)
            cols = [pa.array(texts, pa.string()) if c == text else b.column(c) for c in names]
            yield pa.RecordBatch.from_arrays(cols, names=names).filter(pa.array(keep, pa.bool_()))

    return joined.mapInArrow(lean(run), docs.schema).union(sift(docs, doc_id, bits, inside=False))
