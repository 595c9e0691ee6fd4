"""Exact n-gram Jaccard join with adaptive multi-match prefixes, ending in link components.

A document is the set of its k-word shingles (64-bit hashes). Shingles are ordered from rare to frequent by a counting
sketch of fixed size (2^22 cells, gathered over all documents and broadcast as 4 MB), ties by hash: any order that all
documents share gives exact results. Two linked documents with sets of n words share a shingle among the first
n - ceil(t n) + 1 of each, and l shingles among the first l - 1 more. Each document picks its l from 1 to `most_l` by
estimated cost (scanned postings against verified candidates); a pair needs min(l, l') common prefix shingles.

No group of copies is expanded: equal sets collapse to one representative, and pairs are made in three steps, each only
between documents that the steps before left in different components.
1. Every posting is linked to its leader (the document in which the shingle stands earliest, in a group of near copies
   the least edited).
2. Documents near a leader, linked or not, are joined by prefixes of their sets relative to it: what they add and lack.
   Copies that are each edited in their own way have little in common there, so such a group gives few pairs.
3. Other documents that share enough prefix shingles are paired.
Pairs pass bounds on sizes and positions, then a bound from 256-cell histograms of the sets, and only then are whole
sets fetched and intersected.

Defined results: null and empty texts have empty sets, link with nothing and are their own component. Texts with fewer
than k words have one shingle. Repeated rows of a doc_id give a row each, and unlike texts of one doc_id are separate
documents under one id; rows without a doc_id are left out. Empty tables give no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jsonshape.llm.common import components, lean, sorted_groups, stash
from jsonshape.llm.gather import bloom, in_bloom, sum_arrays
from jsonshape.llm.shingles import U, text_hashes, windows

CELL_BITS, HIST = 22, 256
#: A part of a set that holds so many or more: its size is not known, and the bound by histograms lets such a set through.
FULL = 255
Batches = Iterator[pa.RecordBatch]


def sets_of(batches: Batches, k: int) -> Iterator[tuple[list, list[np.ndarray]]]:
    """(ids, sorted shingle sets) of batches (doc_id, text), a bounded number of documents at a time."""
    for b in batches:
        for a in range(0, b.num_rows, 1024):
            part = b.slice(a, 1024)
            yield part.column(0).to_pylist(), [np.unique(windows(h, k)) for h in text_hashes(part.column(1))]


def sketch(docs: DataFrame, k: int) -> np.ndarray:
    """Frequency classes of 2^CELL_BITS shingle cells over all documents, as bytes."""
    size = 1 << CELL_BITS

    def count(batches: Batches) -> np.ndarray:
        total = np.zeros(size, np.uint32)
        for _, sets in sets_of(batches, k):
            np.add.at(total, (np.concatenate(sets) >> U(64 - CELL_BITS)).astype(np.int64), np.uint32(1))
        return total

    cells = sum_arrays(docs, count, size, "uint32", chunks=64)
    return np.minimum(255, np.round(8 * np.log2(1 + cells / max(1.0, cells.mean())))).astype(np.uint8)


def need(nx: np.ndarray, ny: np.ndarray, percent: int, slack: int = 1) -> np.ndarray:
    """Least overlap of sets of these sizes whose symmetric difference is at most `slack` times that of linked ones."""
    return -(-(100 + percent - slack * (100 - percent)) * (nx + ny) // (2 * (100 + percent)))


def may_link(px: np.ndarray, nx: np.ndarray, py: np.ndarray, ny: np.ndarray, percent: int) -> np.ndarray:
    """Whether sets that share the shingle at positions px, py can link: bounds on sizes and on what is left."""
    most = np.minimum(px, py) + 1 + np.minimum(nx - px, ny - py) - 1
    return (most >= need(nx, ny, percent)) & (100 * np.minimum(nx, ny) >= percent * np.maximum(nx, ny))


def prefix_length(n: int, percent: int, matches: int = 1) -> int:
    return min(n, n - -(-percent * n // 100) + matches)


def choose_matches(classes: np.ndarray, n: int, percent: int, most_l: int, verify_cost: float = 8.0) -> int:
    """l with the least estimated cost: postings scanned in the prefix, plus candidates (no more than scanned / l share
    l shingles) times their verification. A frequency class is 8 log2(1 + count / mean)."""
    load = np.exp2(classes[: prefix_length(n, percent, most_l)] / 8.0) - 1
    scanned = np.cumsum(load)
    costs = []
    for matches in range(1, most_l + 1):
        length = prefix_length(n, percent, matches)
        if length < matches or matches > -(-percent * n // 100):  # linked sets may share no more
            break
        costs.append(scanned[length - 1] * (1 + verify_cost * np.sqrt(n) / matches))
    return int(np.argmin(costs)) + 1 if costs else 1


def signatures(docs: DataFrame, k: int, percent: int, classes: np.ndarray, most_l: int) -> DataFrame:
    """uid, doc_id, n, set_id, l, prefix (rare first), and hist: the sizes of the set's 256 parts by hash."""
    shared = docs.sparkSession.sparkContext.broadcast(classes)
    schema = pa.schema([("uid", pa.int64()), ("doc_id", pa.int64()), ("n", pa.int64()), ("set_id", pa.binary()), ("l", pa.int32()), ("prefix", pa.list_(pa.int64())), ("hist", pa.binary())])

    def run(batches: Batches) -> Batches:
        table, uid = shared.value, TaskContext.get().partitionId() << 33
        for ids, sets in sets_of(batches, k):
            out: list[list] = [list(range(uid, uid + len(ids))), ids, [], [], [], [], []]
            uid += len(ids)
            for s in sets:
                c = table[(s >> U(64 - CELL_BITS)).astype(np.int64)]
                order = np.argsort(c, kind="stable")  # sets are sorted by hash already
                matches = choose_matches(c[order], len(s), percent, most_l) if len(s) else 1
                hist = np.bincount((s & U(HIST - 1)).astype(np.int64), minlength=HIST)
                row = (len(s), digest(s) if len(s) else None, matches, s[order[: prefix_length(len(s), percent, matches)]].view(np.int64), np.minimum(hist, FULL).astype(np.uint8).tobytes())
                for column, value in zip(out[2:], row, strict=True):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(out, schema, strict=True)], schema=schema)

    return docs.mapInArrow(lean(run), "uid long, doc_id long, n long, set_id binary, l int, prefix array<long>, hist binary")


def digest(s: np.ndarray) -> bytes:
    return hashlib.blake2b(s.tobytes(), digest_size=16).digest()


def starts_of(token: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate([[True], token[1:] != token[:-1]]))


HIT = pa.schema([("token", pa.int64()), ("pos", pa.int32()), ("n", pa.int64()), ("l", pa.int32()), ("doc", pa.int64()), ("leader", pa.int64()), ("can", pa.bool_())])


def shared_postings(prefixes: DataFrame, percent: int) -> DataFrame:
    """Postings (token, pos, n, l, doc) of tokens with a possible partner, with their token's leader and whether they can link to it."""

    def emit(token: np.ndarray, pos: np.ndarray, n: np.ndarray, l: np.ndarray, doc: np.ndarray, leader: np.ndarray, can: np.ndarray, keep: np.ndarray) -> Batches:
        cols = [pa.array(x.astype(f.type.to_pandas_dtype(), copy=False)) for x, f in zip((token, pos, n, l, doc, leader, can), HIT, strict=True)]
        yield from pa.Table.from_arrays(cols, schema=HIT).filter(pa.array(keep)).to_batches(100_000)

    def run(batches: Batches) -> Batches:
        """A posting streams through: of one that goes on, the leader is remembered, and its only row so far."""
        lead: tuple[int, ...] = ()  # token, pos, n, l, doc of the first row of the last posting
        alone = False  # whether that row is all of it yet
        for b in batches:
            if not b.num_rows:
                continue
            token, pos, n, l, doc = (b.column(c).to_numpy() for c in ("token", "pos", "n", "l", "doc"))
            first = starts_of(token)
            size = np.diff(np.append(first, len(token)))
            at = np.repeat(first, size)
            lead_pos, lead_n, lead_doc, keep = pos[at], n[at], doc[at], np.repeat(size > 1, size)
            goes_on = bool(lead) and lead[0] == token[0]
            if goes_on:
                head = slice(0, size[0])
                lead_pos[head], lead_n[head], lead_doc[head], keep[head] = lead[1], lead[2], lead[4], True
                if alone:
                    yield from emit(*(np.array([x]) for x in (*lead, lead[4], False, True)))
            inside = (size > 1) & (size <= 64)
            inside[-1] = False  # may go on in the next batch
            inside[0] &= not goes_on
            for a, m in zip(first[inside], size[inside], strict=True):
                x = slice(a, a + m)
                can = may_link(pos[x, None], n[x, None], pos[None, x], n[None, x], percent)
                np.fill_diagonal(can, False)
                keep[x] = can.any(axis=1)
            link = may_link(pos, n, lead_pos, lead_n, percent) & (doc != lead_doc)
            yield from emit(token, pos, n, l, doc, lead_doc, link, keep)
            if len(first) > 1 or not goes_on:
                z = first[-1]
                lead, alone = (token[z], pos[z], n[z], l[z], doc[z]), size[-1] == 1
            else:
                alone = False

    postings = prefixes.repartition("token").sortWithinPartitions("token", "pos", "n", "doc")
    return postings.mapInArrow(lean(run), "token long, pos int, n long, l int, doc long, leader long, can boolean")


def cross_pairs(hits: DataFrame, percent: int) -> DataFrame:
    """(a, b) of different components that share enough prefix shingles and pass the bounds, but for pairs with the
    leader and pairs of documents that are both near it; postings carry comp, near and hist."""

    def run(batches: Batches) -> Batches:
        for t in sorted_groups(batches, "token"):
            token, pos, n, l, doc, comp, leader = (t.column(c).to_numpy().astype(np.int64) for c in ("token", "pos", "n", "l", "doc", "comp", "leader"))
            near = t.column("near").to_numpy()
            least = n - -(-percent * n // 100)
            first, hists = starts_of(token), t.column("hist").combine_chunks()
            left: list[np.ndarray] = []
            for a, b in zip(first, np.append(first[1:], len(token)), strict=True):
                c = comp[a:b]
                lone = ~near[a:b] & (doc[a:b] != leader[a:b])
                if b - a < 2 or not lone.any() or (c == c[0]).all():
                    continue
                hist = np.frombuffer(b"".join(hists[int(a) : int(b)].to_pylist()), np.uint8).reshape(-1, HIST)
                full = (hist == FULL).any(axis=1)
                at = np.arange(b - a)
                for i in np.flatnonzero(lone):
                    other = np.flatnonzero((c != c[i]) & (doc[a:b] != leader[a:b]) & (~lone | (at < i)))
                    y, x = a + other, a + i
                    both = np.minimum(l[x], l[y])
                    ok = may_link(pos[x], n[x], pos[y], n[y], percent) & (pos[x] < least[x] + both) & (pos[y] < least[y] + both)
                    y, other, both = y[ok], other[ok], both[ok]
                    most = np.minimum(hist[other], hist[i]).sum(axis=1, dtype=np.int64)
                    ok = full[other] | full[i] | (most >= need(n[x], n[y], percent))
                    if ok.any():
                        y = y[ok]
                        left.append(np.stack([np.minimum(doc[x], doc[y]), np.maximum(doc[x], doc[y]), both[ok]]))
            if left:
                a, b, m = np.concatenate(left, axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(m)], names=["a", "b", "m"])

    rows = hits.repartition("token").sortWithinPartitions("token").mapInArrow(lean(run), "a long, b long, m long")
    return rows.groupBy("a", "b").agg(F.count("*").alias("common"), F.max("m").alias("m")).where("common >= m").select("a", "b")


def relative_postings(near: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """center, token, pos, m, n, doc, home: of documents near a center, what they add to its set and then what they lack.

    Symmetric differences stay the same when both sets are taken relative to a third. Of two documents that link, with
    one not linked to the center, the relative sets share (m + m' - D) / 2 shingles at least, D being the most that
    linked sets of their sizes differ by: prefixes of the relative sets, which hold nothing of what all copies share.
    """
    full = near.join(sets.toDF("a", "sa"), "a").join(sets.toDF("b", "sb"), "b")
    added, lacking = F.array_sort(F.array_except("sa", "sb")), F.array_sort(F.array_except("sb", "sa"))
    rows = full.select("a", "b", "na", "nb", "home", F.concat(added, lacking).alias("items")).withColumn("m", F.size("items").cast("long"))
    # twice the least overlap with any partner: a linked document's partner is not linked to the center
    scale, gap = 100 + percent, 100 - percent
    apart = F.col("m") * scale - gap * (F.col("na") + F.col("nb"))
    twice = F.when(apart > 0, apart).otherwise(F.col("m") * scale + gap * (F.col("nb") - F.col("na")))
    least = F.greatest(F.lit(1).cast("long"), F.ceil(twice / (2.0 * scale) - 1e-9).cast("long"))
    head = F.expr("slice(items, 1, cast(greatest(m - least + 1, 0) as int))")
    rows = rows.withColumn("least", least).select(F.col("b").alias("center"), F.col("a").alias("doc"), F.col("na").alias("n"), "m", "home", F.posexplode(head).alias("pos", "token"))
    return rows.select("center", "token", "pos", "m", "n", "doc", "home")


def relative_pairs(postings: DataFrame, percent: int, leaders: bool) -> DataFrame:
    """(a, b) of different components that share enough of their sets relative to a center; postings carry comp.

    With `leaders`, every document that is not of the center's component (home) meets the first such of its posting
    only. Otherwise those meet each other, and then the center's, which stream past and are not held.
    """

    def can(x: tuple[np.ndarray, ...], y: tuple[np.ndarray, ...]) -> np.ndarray:
        (px, mx, nx, _, cx), (py, my, ny, _, cy) = x, y
        most = (100 - percent) * (nx + ny) // (100 + percent)
        least = np.maximum(1, -(-(mx + my - most) // 2))
        left = np.minimum(px, py) + np.minimum(mx - px, my - py)
        return (cx != cy) & (px <= mx - least) & (py <= my - least) & (left >= least) & (100 * np.minimum(nx, ny) >= percent * np.maximum(nx, ny))

    def run(batches: Batches) -> Batches:
        key, held = None, [np.empty(0, np.int64)] * 5  # documents of the posting under way that are not at home
        for b in batches:
            if not b.num_rows:
                continue
            center, token, home = (b.column(c).to_numpy(zero_copy_only=False) for c in ("center", "token", "home"))
            cols = [b.column(c).to_numpy().astype(np.int64) for c in ("pos", "m", "n", "doc", "comp")]
            first = np.flatnonzero(np.concatenate([[True], (center[1:] != center[:-1]) | (token[1:] != token[:-1])]))
            left = []
            for s, e in zip(first, np.append(first[1:], len(token)), strict=True):
                if (center[s], token[s]) != key:
                    key, held = (center[s], token[s]), [c[:0] for c in cols]
                away = e - int(home[s:e].sum())  # sorted: those not at home come first
                fresh = [c[s:away] for c in cols]
                if leaders:
                    held = held if len(held[0]) else [c[:1] for c in fresh]
                else:
                    before = len(held[0]) - s  # of earlier batches
                    held = [np.concatenate(x) for x in zip(held, fresh, strict=True)]
                if not len(held[0]):
                    continue
                for i in range(s, away if leaders else e):
                    one = tuple(c[i] for c in cols)
                    met = held if leaders or i >= away else [c[: before + i] for c in held]  # those that came before it
                    ok = can(one, met)
                    if ok.any():
                        other = met[3][ok]
                        left.append(np.stack([np.minimum(one[3], other), np.maximum(one[3], other)]))
            if left:
                a, c = np.concatenate(left, axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(c)], names=["a", "b"])

    rows = postings.where("not home") if leaders else postings
    rows = rows.repartition("center", "token").sortWithinPartitions("center", "token", "home", "pos", "m", "doc")
    return rows.mapInArrow(lean(run), "a long, b long").distinct()


class Sets:
    """Whole sets by uid, computed anew from the texts of the documents asked for."""

    def __init__(self, docs: DataFrame, reps: DataFrame, k: int):
        self.docs, self.reps, self.k = docs, reps, k

    def fetch(self, uids: DataFrame) -> DataFrame:
        """uid, items, of a column of uids."""
        asked = stash(self.reps.select("uid", "doc_id", "set_id").join(uids.toDF("uid").distinct(), "uid", "left_semi"), "asked")
        shared, k = self.docs.sparkSession.sparkContext.broadcast(bloom(asked.select("doc_id"))), self.k

        def whole(batches: Batches) -> Batches:
            few = (b.filter(pa.array(in_bloom(shared.value, b.column(0).to_numpy()))) for b in batches if b.num_rows)
            for _, sets in sets_of(few, k):
                yield pa.RecordBatch.from_arrays([pa.array([digest(s) if len(s) else None for s in sets], pa.binary()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], names=["set_id", "items"])

        found = self.docs.mapInArrow(lean(whole), "set_id binary, items array<long>")
        found = found.join(asked.select("set_id", "uid"), "set_id").groupBy("uid").agg(F.first("items").alias("items"))
        return stash(found, "sets")


def compared(pairs: DataFrame, narrow: DataFrame, sets: Sets, percent: int, slack: int = 1) -> DataFrame:
    """a, b, na, nb, common of the pairs within `slack`: first by histogram bound, then by whole sets, fetched only for what is left."""

    def bound(batches: Batches) -> Batches:
        for b in batches:
            if b.num_rows:
                x, y = (np.frombuffer(b"".join(b.column(c).to_pylist()), np.uint8).reshape(-1, HIST) for c in ("ha", "hb"))
                most = np.minimum(x, y).sum(axis=1, dtype=np.int64)
                full = (x == FULL).any(axis=1) | (y == FULL).any(axis=1)
                ok = full | (most >= need(b.column("na").to_numpy(), b.column("nb").to_numpy(), percent, slack))
                yield b.select(["a", "b", "na", "nb"]).filter(pa.array(ok))

    sides = [narrow.select(F.col("uid").alias(s), F.col("n").alias("n" + s), F.col("hist").alias("h" + s)) for s in "ab"]
    left = pairs.join(sides[0], "a").join(sides[1], "b").select("a", "b", "na", "nb", "ha", "hb")
    left = stash(left.mapInArrow(lean(bound), "a long, b long, na long, nb long"), "near")
    if left.isEmpty():
        return left.withColumn("common", F.lit(0).cast("long"))
    items = sets.fetch(left.select(F.explode(F.array("a", "b"))))
    # whole sets meet in the JVM, a pair at a time: in Arrow a batch of them has no bound in bytes
    full = left.join(items.toDF("a", "sa"), "a").join(items.toDF("b", "sb"), "b")
    full = full.select("a", "b", "na", "nb", F.size(F.array_intersect("sa", "sb")).cast("long").alias("common"))
    return stash(full.where(f"2 * {100 + percent} * common >= {100 + percent - slack * (100 - percent)} * (na + nb)"), "compared")


def links_of(found: DataFrame, percent: int) -> DataFrame:
    return found.where(f"100 * common >= {percent} * (na + nb - common)").select("a", "b")


def link(docs: DataFrame, k: int = 3, percent: int = 90, doc_id: str = "doc_id", text: str = "text", most_l: int = 4) -> DataFrame:
    """doc_id, n_shingles, component_id (the smallest doc_id reachable by links)."""
    docs = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")).where("doc_id is not null")
    sigs = stash(signatures(docs, k, percent, sketch(docs, k), most_l), "signatures")
    # equal sets are one: its label is the least doc_id, its uid names it (one doc_id may stand on two texts)
    classes = stash(sigs.where("n > 0").groupBy("set_id").agg(F.min(F.struct("doc_id", "uid")).alias("x")).select("set_id", F.col("x.doc_id").alias("doc_id"), F.col("x.uid").alias("uid")), "classes")
    reps = sigs.join(classes.select("uid"), "uid", "left_semi")
    narrow = stash(reps.select("uid", "doc_id", "set_id", "n", "hist"), "narrow")
    sets = Sets(docs, narrow, k)
    prefixes = reps.select(F.posexplode("prefix").alias("pos", "token"), "n", "l", F.col("uid").alias("doc")).select("token", "pos", "n", "l", "doc")
    hits = stash(shared_postings(prefixes, percent), "postings")

    # 1: every document against the leaders of its postings; those not linked may still be near
    near = compared(hits.where("can").select(F.col("doc").alias("a"), F.col("leader").alias("b")).distinct(), narrow, sets, percent, slack=2)
    links = links_of(near, percent)
    comps = stash(components(links), "components")

    def tagged(rows: DataFrame, key: str, name: str) -> DataFrame:
        return rows.join(comps.toDF(key, "_c"), key, "left").withColumn(name, F.coalesce("_c", key)).drop("_c")

    # 2: documents near one center, relative to it
    around = stash(tagged(tagged(near, "a", "ca"), "b", "cb"), "around")
    mixed = around.where("ca <> cb").select("b").distinct()
    around = stash(around.join(mixed, "b", "left_semi").withColumn("home", F.col("ca") == F.col("cb")).select("a", "b", "na", "nb", "home"), "around")
    relative = stash(relative_postings(around, sets.fetch(around.select(F.explode(F.array("a", "b")))), percent), "relative")
    for leaders in (True, False):
        more = links_of(compared(relative_pairs(tagged(relative, "doc", "comp"), percent, leaders), narrow, sets, percent), percent)
        if not more.isEmpty():
            links = stash(links.union(more), "links")
            comps = stash(components(links), "components")

    # 3: all others
    flags = near.select(F.col("a").alias("doc"), F.col("b").alias("leader"), F.lit(True).alias("near"))
    rest = hits.join(flags, ["doc", "leader"], "left").withColumn("near", F.coalesce("near", F.lit(False)))
    rest = stash(tagged(rest, "doc", "comp").select("token", "pos", "n", "l", "doc", "comp", "leader", "near"), "rest")
    # histograms go only to postings that can give a pair: with a document far from the leader, and of two components
    open_ = rest.groupBy("token").agg(F.max(~F.col("near") & (F.col("doc") != F.col("leader"))).alias("far"), F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("far and lo <> hi")
    rest = rest.join(open_.select("token"), "token", "left_semi").join(narrow.select(F.col("uid").alias("doc"), "hist"), "doc")
    rest = cross_pairs(rest.select("token", "pos", "n", "l", "doc", "comp", "leader", "near", "hist"), percent)
    more = links_of(compared(rest, narrow, sets, percent), percent)
    if not more.isEmpty():
        links = stash(links.union(more).distinct(), "links")
        comps = stash(components(links), "components")

    final = comps.toDF("uid", "_c")
    label = final.join(classes.select("uid", "doc_id"), "uid").groupBy("_c").agg(F.min("doc_id").alias("component_id"))
    known = classes.join(final.join(label, "_c").drop("_c"), "uid", "left")
    known = known.select("set_id", F.coalesce("component_id", "doc_id").alias("component_id"))
    out = sigs.select("doc_id", "n", "set_id").join(known, "set_id", "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))
