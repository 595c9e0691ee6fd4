"""Each operator against a brute-force version, with nulls, empty and long texts, ties, repeats and clashing columns."""

import base64
import collections
import hashlib
import math
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from jsonshape.llm import chaining, gather, jaccard, licenses, maxent, mixing, packing, quality, queries, sharding, topk, warc
from jsonshape.llm.common import ARROW_ROWS, components, sorted_groups

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def texts():
    rnd = random.Random(7)
    words = ["the", "of", "und", "la", "Word.", "don't", "x1", "é", "|", "#", "A,b"] + ["w%d" % i for i in range(400)]
    make = lambda n: " ".join(rnd.choice(words) + ("\n" if rnd.random() < 0.1 else "") for _ in range(n))
    base = [make(rnd.randint(5, 160)) for _ in range(60)]
    passage = make(70)
    out = base + [base[0]] * 4 + [None, "", " \n\t", "one", "two words"]
    for b in base[1:12]:  # near copies
        w = b.split(" ")
        w[len(w) // 2] = "changed"
        out.append(" ".join(w))
    out += [make(30) + " " + passage + " " + make(25) for _ in range(5)]
    out += [make(6000), "a" * 5000, "same line here\n" * 12]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", None if i % 11 == 0 else f"s{i % 4}" if i % 3 else "s0", len(t or "")) for i, t in enumerate(texts())]
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def plain(docs):
    return {r.doc_id: r for r in docs.collect()}


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def clash(df):
    """Extra columns whose names operators use inside."""
    return df.select("*", F.lit(1).alias("n"), F.lit("x").alias("size"), F.lit(2).alias("shard"), F.lit("h").alias("host"), F.lit(3).alias("token"), F.lit("t").alias("words"))


def size(t):
    return len(WORD.findall(t or ""))


def shingles(t, k):
    w = (t or "").encode().lower().split()
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])


# 1


def test_license_scan_and_inheritance(spark):
    rows = [
        (0, "/a/LICENSE", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction"),
        (1, "/a/x.py", "some code without notice"), (2, "/a/b/c/y.py", None), (3, "/z/y.py", ""), (4, "/a/b/own.py", "import alpha beta gamma\ndef delta epsilon zeta\nreturn eta theta iota kappa lambda mu\nLicensed under the Apache License, Version 2.0.\nmore"),
        (5, None, "text"), (6, "/a/b/NOTICE", "Licensed under CC BY-NC 4.0"), (7, "/a/b/d/q", "the license of the mit version"),
    ]
    files = spark.createDataFrame(rows, "id long, path string, text string")
    got = {r.id: r for r in licenses.inherit(licenses.scan(files, keep=("id", "path"))).collect()}
    want = {0: ("MIT", "own"), 1: ("MIT", "inherited"), 2: ("CC-BY-NC-4.0", "inherited"), 3: (None, "none"), 4: ("Apache-2.0", "own"), 5: (None, "none"), 6: ("CC-BY-NC-4.0", "own"), 7: ("CC-BY-NC-4.0", "inherited")}
    assert {i: (r.license, r.origin) for i, r in got.items()} == want
    assert got[2].levels_up == 1 and got[1].levels_up == 0


def test_license_filter_is_exact():
    idf = {t: 1.0 + (i % 7) for i, t in enumerate(sorted({t for _, x in licenses.TEMPLATES for t in licenses.terms(x)}))}
    m = licenses.Matcher(licenses.TEMPLATES, idf, 8.0, 0.75)
    rnd, vocabulary = random.Random(1), sorted(idf)
    for _ in range(3000):
        found = rnd.sample(vocabulary, rnd.randint(1, 8))
        assert m.best(m.line(found)[None], np.array([m.heavier({}, found)])) is None or not m.chosen.isdisjoint(found)


def test_license_runs_against_brute_force():
    """Every run of lines that is short enough, by plain cosines."""
    rnd = random.Random(5)
    idf = {t: 1.0 + rnd.random() for t in sorted({t for _, x in licenses.TEMPLATES for t in licenses.terms(x)})}
    m = licenses.Matcher(licenses.TEMPLATES, idf, 2.0, 0.75)
    vectors = []
    for name, text in licenses.TEMPLATES:
        v = {t: c * idf[t] for t, c in collections.Counter(licenses.terms(text)).items()}
        vectors.append((name, v, math.sqrt(sum(x * x for x in v.values()))))

    def plain(text):
        lines, hits = [x for line in text.split("\n") if (x := licenses.terms(line))], []
        spans = [lines[i:j] for i in range(len(lines)) for j in range(i + 1, len(lines) + 1) if j == i + 1 or sum(map(len, lines[i:j])) <= m.longest]
        for span in [*spans, lines]:
            w = {t: c * idf.get(t, 2.0) for t, c in collections.Counter(t for x in span for t in x).items()}
            norm = math.sqrt(sum(x * x for x in w.values()))
            for name, v, size in vectors:
                dot = sum(x * w.get(t, 0.0) for t, x in v.items()) / size
                if dot / norm >= 0.75:
                    hits.append((round(dot * dot / norm, 9), dot / norm, name))
        return max(hits, default=(0, None, None))

    for _ in range(40):
        words = licenses.terms(rnd.choice(licenses.TEMPLATES)[1])[:60]
        words = [x for x in words if rnd.random() < 0.9] + [b"code%d" % rnd.randrange(9) for _ in range(rnd.randrange(20))]
        text = "\n".join(b" ".join(words[i : i + 7]).decode() for i in range(0, len(words), 7))
        got, want = m.scan(text), plain(text)
        assert got[0] == want[2] and (got[1] is None or math.isclose(got[1], want[1], rel_tol=1e-9))


def test_sibling_licences_and_whole_texts(spark):
    import textwrap

    gnu = "This program is free software{} you can redistribute it and/or modify\nit under the terms of the GNU {}General Public License as published by\nthe Free Software Foundation{} either version {} of the License, or\n(at your option) any later version."
    text = {n: max((t for m, t in licenses.TEMPLATES if m == n), key=len) for n in ("MIT", "ISC", "BSD-2-Clause", "BSD-3-Clause")}
    head = "Copyright (c) 2019, Jane Roe. All rights reserved.\n\n"
    files = [
        ("MIT", "The MIT License\n\n" + head + textwrap.fill(text["MIT"], 78)), ("ISC", head + textwrap.fill(text["ISC"], 72)),
        ("GPL-2.0", gnu.format(";", "", ";", 2)), ("GPL-3.0", gnu.format(":", "", ",", 3)), ("AGPL-3.0", gnu.format(":", "Affero ", ",", 3)), ("LGPL-2.1", gnu.format(";", "Lesser ", ";", "2.1")),
        ("BSD-2-Clause", head + textwrap.fill(text["BSD-2-Clause"], 78)), ("BSD-3-Clause", head + textwrap.fill(text["BSD-3-Clause"].replace("the copyright holder nor the names of its", "Example Inc. nor the names of its"), 78)),
        ("GPL-3.0", "                    GNU GENERAL PUBLIC LICENSE\n                       Version 3, 29 June 2007\n\n Copyright (C) 2007 Free Software Foundation, Inc. <https://fsf.org/>\n Everyone is permitted to copy and distribute verbatim copies\n of this license document, but changing it is not allowed.\n" + "\n".join(f"clause {i} says that and this of the work" for i in range(300))),
        (None, "This agreement lets you read the handbook.\nYou may not copy it."),
    ]
    code = "\n".join(f"value{i} = compute{i}(left{i}, right{i})" for i in range(60))
    rows = [(i, t) for i, (_, t) in enumerate(files)] + [(100 + i, textwrap.indent(t, " * ") + "\n" + code) for i, (_, t) in enumerate(files)]
    got = {r.id: r.license for r in licenses.scan(spark.createDataFrame(rows, "id long, text string"), keep=("id",)).collect()}
    assert got == {i + k: n for i, (n, _) in enumerate(files) for k in (0, 100)}


def test_root_licence_is_inherited(spark):
    rows = [(0, "LICENSE", "MIT"), (1, "src/x.c", None), (2, "a/b/y.c", None), (3, "top.c", None)]
    scanned = spark.createDataFrame(rows, "id long, path string, license string").withColumn("is_license_file", F.col("id") == 0)
    got = {r.id: (r.license, r.levels_up) for r in licenses.inherit(scanned).collect()}
    assert got == {0: ("MIT", None), 1: ("MIT", 1), 2: ("MIT", 2), 3: ("MIT", 0)}


def test_wrapped_notices_in_longer_files(spark):
    import textwrap

    body = "\n".join(f"value{i} = compute{i}(left{i}, right{i})" for i in range(60))
    wrap = lambda t, n: "\n".join(" * " + x for x in textwrap.wrap(t, n))
    long = [(n, t) for n, t in licenses.TEMPLATES if len(t) > 100]
    rows = [(i, f"{body}\n{wrap(t, width)}\n{body}") for i, (_, t, width) in enumerate((n, t, w) for n, t in long for w in (40, 70))]
    got = {r.id: r.license for r in licenses.scan(spark.createDataFrame([*rows, (99, body)], "id long, text string"), keep=("id",)).collect()}
    assert got == {99: None} | {i: long[i // 2][0] for i in range(2 * len(long))}


def test_licenses_of_no_files(spark):
    files = spark.createDataFrame([], "id long, path string, text string")
    assert licenses.inherit(licenses.scan(files, keep=("id", "path"))).count() == 0


# 2


def test_language_model(docs, plain, empty):
    cfg = maxent.Config(head=64, clustered=32, suffixes=16, word_classes=6, suffix_classes=4, rows=1 << 6, batch=256)
    got = {r.doc_id: r for r in maxent.score(clash(docs), cfg=cfg).collect()}
    toks = lambda t: [*(t or "").encode().lower().split(), b""]
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in plain}
    counts = collections.Counter(w for i, r in plain.items() if not held[i] for w in toks(r.text))
    n, v = sum(counts.values()), len(counts)
    assert len(got) == len(plain)
    for i, r in plain.items():
        w = toks(r.text)
        assert (got[i].held_out, got[i].n_tokens, got[i].n_known, got[i].train_tokens) == (held[i], len(w), sum(x in counts for x in w), n)
        assert math.isclose(got[i].base_score, sum(math.log10((counts[x] + 1) / (n + v + 1)) for x in w), rel_tol=1e-9)
        assert got[i].score < 0
    assert maxent.score(empty, cfg=cfg).count() == 0


def test_language_model_ignores_partitions(docs):
    cfg = maxent.Config(head=64, clustered=32, suffixes=16, word_classes=6, suffix_classes=4, rows=1 << 6, batch=256)
    one, many = ({r.doc_id: r.score for r in maxent.score(docs.repartition(n), cfg=cfg).collect()} for n in (1, 7))
    assert one.keys() == many.keys() and all(math.isclose(one[i], many[i], rel_tol=1e-6) for i in one)


def test_language_model_is_a_distribution_and_learns(spark):
    """After any history the probabilities of all known words and of one unknown event a rare class add up to 1; on
    text where the next word follows from the two before, held-out documents score better than by word counts."""
    rnd = random.Random(3)
    follow = [rnd.randrange(40) for _ in range(40 * 40)]
    rows = []
    for i in range(400):
        w = [rnd.randrange(40), rnd.randrange(40)]
        for _ in range(60):
            w.append(follow[w[-2] * 40 + w[-1]] if rnd.random() < 0.9 else rnd.randrange(40))
        rows.append((i, " ".join("w%d" % x for x in w) + (" rare%d" % i if i % 5 == 0 else "")))
    cfg = maxent.Config(head=41, clustered=41, suffixes=16, word_classes=12, suffix_classes=3, rows=1 << 10, batch=512)
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("held_out", maxent.held_out(F.col("doc_id"), cfg))
    m = maxent.fit(df, cfg)
    out = maxent.judged(m).where("held_out").agg(F.sum("score").alias("s"), F.sum("base_score").alias("b")).first()
    assert out.s > 0.9 * out.b  # nearer to 0
    head = np.flatnonzero(m.in_class)
    word = np.bincount(m.class_of_code[head], 10.0 ** m.in_class[head], minlength=cfg.classes)
    tail = collections.Counter()
    for r in m.counts.collect():
        b = zlib.crc32(bytes(r.word)[-3:]) % cfg.suffixes
        if r.word.startswith(b"rare"):
            tail[int(m.class_of_code[cfg.head + b])] += r.c * 10 ** m.tail_seen[b]
    for b in range(cfg.suffixes):
        c = int(m.class_of_code[cfg.head + b])
        if c in tail:
            assert math.isclose(tail[c] + 10 ** m.tail_unseen[b] + word[c], 1, rel_tol=1e-6)
    assert all(math.isclose(x, 1, rel_tol=1e-6) for x in word[: cfg.word_classes] if x)
    one, two = m.item[np.array([3, 5, 3, 0])], m.item[np.array([1, 2, 1, 4])]
    p = 10.0 ** np.stack([maxent.log10_of(m.bias, m.weights, one, two, np.full(4, c), cfg) for c in range(cfg.classes)])
    assert np.allclose(p.sum(axis=0), 1, atol=1e-5)


def test_frequent_words(spark):
    counts = spark.createDataFrame([(b"%d" % i, i // 10) for i in range(10, 200)] + [(b"x" * 200, 99)], "word binary, c long")
    words, c = maxent.frequent(counts, maxent.Config(head=25))
    assert words == [b"%d" % i for k in (19, 18) for i in range(10 * k, 10 * k + 10)] and list(c) == [19] * 10 + [18] * 10
    assert len(maxent.frequent(counts, maxent.Config(head=5))[0]) == 0 and len(maxent.frequent(counts, maxent.Config())[0]) == 190


def test_gradient_steps_lower_the_loss():
    rnd = np.random.default_rng(0)
    cfg = maxent.Config(rows=4, word_classes=3, suffix_classes=2, clustered=8, suffixes=2, batch=64)
    one, two = rnd.integers(0, 8, 400), rnd.integers(0, 8, 400)
    f = maxent.features(one, two, cfg)
    y = np.where(rnd.random(400) < 0.6, f[0] % 5, rnd.integers(0, 5, 400))
    observed = np.zeros((16, 5))
    for x in f:
        np.add.at(observed, (x, y), 1)
    assert (maxent.counted(one, two, y, cfg) == observed).all()
    used, bias = observed.sum(axis=1), np.log(np.bincount(y, minlength=5) / 400).astype(np.float32)
    loss = lambda m: -maxent.log10_of(bias, m, one, two, y, cfg).sum()
    w = np.zeros((16, 5), np.float32)
    for move in range(4):
        p = maxent.softmax(bias, w, f)
        assert np.allclose(p.sum(axis=1), 1, atol=1e-5)
        assert math.isclose(loss(w), -np.log10(p[np.arange(400), y]).sum(), rel_tol=1e-5)
        plain = np.zeros((16, 5))
        for x in f:
            np.add.at(plain, x, p)
        total = np.zeros((16, 5))
        maxent.expect(total, bias, w, one, two, cfg)
        assert np.allclose(total, plain, atol=1e-3)
        after = maxent.first_weights(observed, bias, cfg) if move == 0 else maxent.step(w, total - observed, observed, used, cfg)
        assert loss(after) < loss(w)
        w = after


# 3


def test_packing_round_trip(docs, plain, empty):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(queries.tokenizer_file())
    ids = {i: np.array([*tok.encode(r.text or "", add_special_tokens=False).ids, 2], "<u4") for i, r in plain.items()}
    rows = packing.pack(clash(docs), queries.tokenizer_file, window=256).collect()
    seen = collections.defaultdict(int)
    for r in rows:
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert r.doc_tokens == len(ids[r.doc_id]) and zlib.crc32(part.tobytes()) == r.ids_crc32
        seen[r.doc_id] += r.length
    assert seen == {i: len(x) for i, x in ids.items()}
    assert len({(r.doc_id, r.start) for r in rows}) == len(rows)
    for s in {r.sequence_id for r in rows}:
        parts = sorted((r.offset, r.length) for r in rows if r.sequence_id == s)
        assert [o for o, _ in parts] == [sum(n for _, n in parts[:k]) for k in range(len(parts))] and sum(n for _, n in parts) <= 256
    assert packing.pack(empty, queries.tokenizer_file).count() == 0


def test_packing_programme_is_optimal():
    rnd = random.Random(5)
    for _ in range(300):
        gaps = [rnd.randint(1, 9) for _ in range(rnd.randint(1, 12))]
        pos = np.cumsum([0, *gaps])
        pen = np.array([0, *[rnd.choice([0, 2, 5]) for _ in gaps]], float)
        best = [0.0] + [math.inf] * len(gaps)
        for j in range(1, len(pos)):
            best[j] = min(best[i] + 10 - (pos[j] - pos[i]) + pen[j] for i in range(j) if pos[j] - pos[i] <= 10)
        cuts = packing.best_cuts(pos, pen, 10)
        assert cuts[0] == 0 and cuts[-1] == len(gaps)
        assert math.isclose(best[-1], sum(10 - (pos[b] - pos[a]) + pen[b] for a, b in zip(cuts, cuts[1:], strict=False)))


def test_word_encoder_equals_the_tokenizer():
    e = packing.WordEncoder(queries.tokenizer_file(), 2, limit=50)
    rnd = random.Random(2)
    cases = ["".join(rnd.choice("ab.,'\"!? \n\x85éÉß1|µİΣ") for _ in range(40)) for _ in range(300)] + ["", "x<|startoftext|>y", "İΣΑΣ ß ﬁ", "a.\tb"]
    for t, ids in zip(cases, e(cases), strict=True):
        assert ids.tolist() == [*e.tok.encode(t, add_special_tokens=False).ids, 2]


# 4


def fill(sizes, share=1.5, most=2.0):
    weights = dict(zip(sizes, [5.0, 2.0, 1.0] * len(sizes), strict=False))
    free, rest, out = set(sizes), share * sum(sizes.values()), {}
    while free:
        level = rest / sum(weights[s] for s in free)
        over = [s for s in free if level * weights[s] > most * sizes[s]]
        if not over:
            return out | {s: level * weights[s] for s in free}
        for s in over:
            out[s] = most * sizes[s]
            rest -= out[s]
        free -= set(over)
    return out


def test_mixing(docs, plain, empty):
    order = sorted({r.source for r in plain.values() if r.source is not None}) + [None]
    sizes = {s: sum(size(r.text) for r in plain.values() if r.source == s) for s in order}
    goal = fill(sizes)
    rows = mixing.taken_words(mixing.mix(clash(docs), shards=4)).collect()
    again = mixing.taken_words(mixing.mix(docs.repartition(5), shards=4)).collect()
    assert sorted(map(str, rows)) == sorted(map(str, again)) and len(rows) == len(plain)
    taken = collections.Counter()
    for r in rows:
        s = plain[r.doc_id].source
        assert r.size == size(plain[r.doc_id].text) and r.source_size == sizes[s] and math.isclose(r.target, goal[s]) and 0 <= r.taken <= 2 * r.size
        taken[s] += r.taken
    assert all(abs(taken[s] - goal[s]) <= 1 for s in order)
    assert mixing.taken_words(mixing.mix(empty)).count() == 0


def test_mixing_shards_are_even_and_disjoint(docs):
    pieces = mixing.mix(docs, shards=4, least_block=8).where("shard is not null")
    rows = pieces.collect()
    spans = collections.defaultdict(list)
    for r in rows:
        spans[r.doc_id, r.copy].append((r.from_word, r.to_word))
    for x in spans.values():
        x.sort()
        assert all(a[1] <= b[0] for a, b in zip(x, x[1:], strict=False))
    load = collections.Counter()
    for r in rows:
        load[r.shard] += r.to_word - r.from_word
    assert len(load) == 4 and max(load.values()) - min(load.values()) < 0.05 * sum(load.values())
    assert mixing.shuffled(pieces).count() == len(rows)


def test_mixing_keeps_repeated_rows_apart(spark):
    rows = [(1, "a b c d", "x")] * 3 + [(2, "e f g", "y"), (2, "e f g", "y"), (2, "other words", "y"), (3, None, None), (None, "p q", "y")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    for shards in (1, 4):
        got = mixing.taken_words(mixing.mix(df, shards=shards, least_block=1)).collect()
        assert len(got) == len(rows) and all(0 <= r.taken <= 2 * r.size and r.taken == sum(p.to_word - p.from_word for p in r.pieces) for r in got)
        assert sum(r.taken for r in got if r.source == "x") == 24 and {p.shard for r in got for p in r.pieces} == set(range(shards))
    whole = mixing.mix(df, shards=4, least_block=1, whole_documents=True)
    assert mixing.repeated(df, whole).count() == whole.where("shard is not null").count()


def test_hypergeometric_draws(spark):
    df = spark.range(20000).select(mixing.hypergeometric(F.lit(50), F.lit(20), F.lit(10), (F.col("id") + 0.5) / 20000).alias("x"))
    got = {r.x: r["count"] / 20000 for r in df.groupBy("x").count().collect()}
    want = {x: math.comb(20, x) * math.comb(30, 10 - x) / math.comb(50, 10) for x in range(11)}
    assert all(abs(got.get(x, 0) - p) < 1e-3 for x, p in want.items())


# 5


def test_sharding(docs, plain, empty):
    for shards in (1, 3, 8):
        rows = sharding.shard(clash(docs.where("length(text) < 2000 or text is null")), shards=shards).collect()
        kept = {i: r for i, r in plain.items() if r.text is None or len(r.text) < 2000}
        assert sorted(r.doc_id for r in rows) == sorted(kept)
        by = collections.defaultdict(list)
        for r in rows:
            t = kept[r.doc_id].text or ""
            assert r["size"] == len(t.encode()) + 1 and r.text_crc32 == zlib.crc32(t.encode())
            by[r.shard].append(r)
        assert all(sorted(r.slot for r in x) == list(range(len(x))) for x in by.values())
        load = [sum(r["size"] for r in x) for x in by.values()]
        assert len(load) == shards and max(load) - min(load) <= max(2500, 0.3 * sum(load) / shards)
    assert sharding.shard(empty, shards=8).count() == 0


def test_heavy_group_is_cut(spark):
    df = spark.createDataFrame([(i, "same text " * 20 if i < 600 else "other %d" % i) for i in range(700)], "doc_id long, text string")
    load = [r.s for r in sharding.shard(df, shards=8).groupBy("shard").agg(F.sum("size").alias("s")).collect()]
    assert len(load) == 8 and max(load) < 1.1 * min(load)


# 6


def test_warc_round_trip(spark, tmp_path):
    htmls = ["<p>é</p>", "WARC/1.1\r\n\r\nContent-Length: 3\r\n", "<p>é</p>", None, "", "a\r\n\r\nb" * 50, "<p>é</p>"]
    pages = spark.createDataFrame([(9 - i, None if i == 4 else f"http://h/{i}\nx", h, "clash") for i, h in enumerate(htmls)], "page_id long, url string, html string, first string")
    for codec in ("gzip", "none"):
        warc.write(warc.captures(pages), f"{tmp_path}/{codec}", captures_per_file=2, compression=codec)
        rows = {r.page_id: r for r in warc.page_digests(warc.assemble(warc.read(spark, f"{tmp_path}/{codec}"))).collect()}
        assert len(rows) == len(htmls)
        bodies = {9 - i: (h or "").encode() for i, h in enumerate(htmls)}
        for i, b in bodies.items():
            first = min(j for j, x in bodies.items() if x == b)
            assert rows[i].payload_bytes == len(b) and rows[i].payload_digest == base64.b32encode(hashlib.sha1(b).digest()).decode()
            assert (rows[i].record_type, rows[i].refers_to) == (("response", None) if first == i else ("revisit", first))
    nested = warc.assemble(warc.read(spark, f"{tmp_path}/gzip", with_payload=True)).collect()
    assert {r.capture.payload for r in nested if r.capture.type == "response"} == set(map(bytes, bodies.values()))
    assert all(r.request is not None and r.metadata for r in nested)


def test_warc_min_bytes_and_empty(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "aa"), (2, "u", "aa"), (3, "u", "bbbb"), (4, "u", "bbbb")], "page_id long, url string, html string")
    assert {r.page_id: r["first"] for r in warc.captures(pages, min_bytes=3).collect()} == {1: None, 2: None, 3: None, 4: 3}
    warc.write(warc.captures(pages.limit(0)), f"{tmp_path}/none")
    assert warc.page_digests(warc.assemble(warc.read(spark, f"{tmp_path}/none"))).count() == 0


# 7


def test_top_k(spark):
    rnd = np.random.default_rng(4)
    rows = [(i, [float(x) for x in rnd.normal(size=6)]) for i in range(300)] + [(300, None), (301, [1.0, None, 1.0, 1.0, 1.0, 1.0]), (302, [float("nan")] * 6), (303, [0.25] * 6), (304, [0.25] * 6), (305, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    good = {i: np.floor(np.array(v) * 256).astype(int) for i, v in rows if v and None not in v and np.isfinite(v).all()}
    got = collections.defaultdict(list)
    for r in topk.search(df, F.col("vec_id") % 20 == 0, k=5, cell_rows=64, cell_queries=4).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    for q in [i for i in good if i % 20 == 0]:
        want = sorted(((-int(good[q] @ v), i) for i, v in good.items() if i != q))[:5]
        assert got[q] == [(i, -s) for s, i in want]
    assert topk.search(df.limit(0), F.lit(True)).count() == 0


def test_threshold_stops_early():
    x = np.zeros((1000, 2))
    x[:, 0] = np.arange(1000)
    order = np.argsort(x, axis=0, kind="stable")
    _, found, depth = topk.threshold_search(np.array([1.0, 0.0]), -1, x, np.arange(1000), order, np.take_along_axis(x, order, axis=0), 3)
    assert found.tolist() == [999, 998, 997] and depth < 100


# 8


def test_quality(docs, plain, empty):
    rows = {r.doc_id: r for r in quality.assess(clash(docs)).collect()}
    for i, r in plain.items():
        t = r.text or ""
        w = WORD.findall(t)
        spots = collections.defaultdict(list)
        for k in range(len(w) - 4):
            spots[tuple(w[k : k + 5])].append(k)
        rep = len({k + j for v in spots.values() if len(v) > 1 for k in v for j in range(5)})
        lines = [x for x in t.split("\n") if WORD.search(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), rep, len(w) < 10 or 100 * rep > 20 * len(w))
        g = rows[i]
        assert (g._q_words, g._q_word_chars, g._q_symbols, g._q_dup_lines, g._q_repeat_words, g._q_base_failed) == want
    assert quality.clean(empty).count() == 0 and quality.clean(docs).columns == COLUMNS


def test_boilerplate_lines(spark):
    rows = [(i, f"Common  line\nown text number {i} is here with a few more words to stay", "h") for i in range(30)]
    rows += [(100 + i, "common line\ncommon line x", "h") for i in range(40)] + [(200, "common line\nother host has this once, so it stays as it is", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    out = {r.doc_id: r for r in quality.assess(df).collect()}
    assert out[0]._q_kept and out[0]._q_text == rows[0][1].split("\n")[1] and out[0]._q_removed == 2
    assert out[200]._q_text == rows[-1][1] and out[200]._q_removed == 0
    assert not out[100]._q_kept and out[100]._q_removed == 2  # forty copies are one text


# 9


@pytest.mark.parametrize(("k", "percent"), [(3, 90), (5, 80), (2, 50)])
def test_jaccard_links(docs, plain, empty, k, percent):
    sets = {i: shingles(r.text, k) for i, r in plain.items()}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    got = {r.doc_id: r for r in jaccard.link(clash(docs), k=k, percent=percent).collect()}
    assert {i: (r.n_shingles, r.component_id) for i, r in got.items()} == {i: (len(s), find(i)) for i, s in sets.items()}
    assert jaccard.link(empty, k=k, percent=percent).count() == 0


def test_jaccard_keeps_unlike_texts_of_one_id_apart(spark):
    v, w = [f"v{i}" for i in range(60)], [f"w{i}" for i in range(60)]
    rows = [(5, " ".join(w)), (5, " ".join(v)), (7, " ".join([*w[:-1], "z"])), (8, " ".join([*v[:-1], "z"])), (9, " ".join(w)), (9, " ".join(w))]
    got = sorted((r.doc_id, r.component_id) for r in jaccard.link(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == [(5, 5), (5, 5), (7, 5), (8, 5), (9, 5), (9, 5)]


def test_alignment_finds_what_edits_leave():
    rnd = np.random.default_rng(3)
    a = rnd.integers(0, 500, 400).astype(np.uint32)
    b = np.concatenate([rnd.integers(0, 500, 30).astype(np.uint32), a[:100], a[103:250], [7, 7], a[250:]])
    blocks = chaining.align(a, b)
    assert all((a[i : i + n] == b[j : j + n]).all() for i, j, n in blocks) and sum(n for *_, n in blocks) >= 397
    assert all(x[0] + x[2] <= y[0] and x[1] + x[2] <= y[1] for x, y in zip(blocks, blocks[1:], strict=False))


def test_components(spark):
    rnd = random.Random(3)
    edges = [(rnd.randint(0, 200), rnd.randint(0, 200)) for _ in range(150)] + [(i, i + 1) for i in range(300, 340)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    got = {r.id: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for x in root if any(x in e and e[0] != e[1] for e in edges)}


def test_sorted_groups():
    import pyarrow as pa

    rnd = random.Random(9)
    keys = sorted(rnd.choice([1, 2, 3, 50, 51]) for _ in range(200))
    batches = [pa.RecordBatch.from_arrays([pa.array(keys[a : a + 17])], names=["k"]) for a in range(0, 200, 17)]
    out = [t.column("k").to_pylist() for t in sorted_groups(iter(batches), "k")]
    assert sum(out, []) == keys and all(a[-1] != b[0] for a, b in zip(out, out[1:], strict=False))


# 10


def test_passages(docs, plain, empty):
    first, must = {}, set()
    for i in sorted(plain):
        w = (plain[i].text or "").encode().lower().split()
        for k in range(len(w) - 49):
            if first.setdefault(tuple(w[k : k + 50]), i) != i:
                must.add(i)
    found = chaining.passages(clash(docs))
    rows = found.collect()
    assert must <= {r.doc_id for r in rows}
    for r in rows:
        a = (plain[r.doc_id].text or "").encode().lower().split()[r.start_word : r.end_word]
        b = (plain[r.ref_id].text or "").encode().lower().split()[r.ref_start : r.ref_end]
        assert r.ref_id < r.doc_id and len(a) == r.end_word - r.start_word >= 50 and len(set(a) & set(b)) > 0.5 * len(set(a))
    left = {r.doc_id: r.text for r in chaining.remove(docs, found).collect()}
    clean = set(plain) - {r.doc_id for r in rows}
    assert all(left[i] == plain[i].text for i in clean)
    assert chaining.passages(empty).count() == 0


def test_chains_against_all_subsets():
    rnd = random.Random(11)
    for _ in range(200):
        n = rnd.randint(2, 7)
        pts = sorted({(rnd.randint(0, 30), rnd.randint(0, 30)) for _ in range(n)})
        best = 0.0
        for mask in range(1, 1 << len(pts)):
            c = [p for b, p in enumerate(pts) if mask >> b & 1]
            if all(x[0] < y[0] and x[1] < y[1] for x, y in zip(c, c[1:], strict=False)):
                best = max(best, 7 * len(c) - 0.15 * sum(y[0] - x[0] + y[1] - x[1] for x, y in zip(c, c[1:], strict=False)))
        pos, ref = np.array([p for p, _ in pts]), np.array([r for _, r in pts])
        got = chaining.chains(pos, ref, 7.0, 0.15, 7.1)
        if best >= 7.1:
            assert got
            inside = [(p, r) for p, r in pts if got[0][0] <= p <= got[0][1] and got[0][2] <= r <= got[0][3]]
            assert len(inside) >= 2
        else:
            assert not got


def test_every_run_of_a_chain_is_a_passage(spark):
    assert chaining.runs([(0, 0, 40), (60, 60, 40)], 50, 0.75) == [(0, 100, 0, 100, 80)]  # neither block is long enough alone
    assert chaining.runs([(0, 0, 2), (30, 30, 100)], 50, 0.75) == [(30, 130, 30, 130, 100)]
    for gap in (30, 60, 90):  # merged, merged too unlike, restarted
        side = lambda s, n: " ".join(f"{s}{i}" for i in range(n))
        rows = [(1, " ".join([side("p", 70), side("x", gap), side("q", 70)])), (2, " ".join([side("p", 70), side("y", gap), side("q", 70)]))]
        covered = {w for r in chaining.passages(spark.createDataFrame(rows, "doc_id long, text string")).collect() for w in range(r.start_word, r.end_word)}
        assert {*range(70), *range(70 + gap, 140 + gap)} <= covered


def test_passages_with_evenly_spread_edits(spark):
    side = lambda s, n: [f"{s}{i}" for i in range(n)]
    rows = []
    for d in range(40):
        p = side(f"p{d}_", 64)
        rows.append((d, " ".join([*side(f"a{d}_", 90), *p, *side(f"b{d}_", 90)])))
        rows.append((100 + d, " ".join([*side(f"c{d}_", 90), *[f"edit{d}_{i}" if i % 8 == 7 else w for i, w in enumerate(p)], *side(f"e{d}_", 90)])))
    got = {r.doc_id: r.ref_id for r in chaining.passages(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len(got) >= 38 and all(i == 100 + j for i, j in got.items())


def test_passages_of_frequent_lines(spark):
    line = lambda i: " ".join(f"line{i}_{j}" for j in range(20))
    own = lambda d: " ".join(f"own{d}_{j}" for j in range(60))
    rows = [(d, f"{own(d)} {line(d % 3)} {own(-d - 1)}") for d in [*range(1, 10), *range(50, 60)]]  # each line before X and between X and Y
    rows += [(d, f"{own(d)} {line(0)} {line(1)} {line(2)} {own(-d - 1)}") for d in (20, 80)]
    got = [r for r in chaining.passages(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.doc_id == 80]
    assert {w for r in got for w in range(r.start_word, r.end_word)} >= set(range(60, 120)) and {r.ref_id for r in got} == {20}


def test_run_hashes_are_those_of_the_words():
    h = np.random.default_rng(1).integers(0, 5, 300).astype(np.uint64)
    got, where = chaining.run_hashes(h, 4), collections.defaultdict(set)
    for i in range(297):
        where[tuple(h[i : i + 4])].add(got[i])
    assert all(len(x) == 1 for x in where.values()) and len(set(got)) == len(where)


def test_sums_of_arrays(spark):
    df = spark.range(1000).repartition(7)
    local = lambda batches: sum((np.bincount(b.column(0).to_numpy() % 10, minlength=10) for b in batches), np.zeros(10, np.int64))
    assert gather.sum_arrays(df, local, 10, "int64", chunks=3).tolist() == [100] * 10
    bits = gather.bloom(df)
    assert gather.in_bloom(bits, np.arange(1000)).all() and gather.in_bloom(bits, np.arange(10**6, 10**6 + 1000)).sum() < 5


def test_whole_documents_come_as_often_as_taken(docs):
    pieces = mixing.mix(docs, whole_documents=True, shards=4)
    want = collections.Counter({r.doc_id: r["count"] for r in pieces.where("shard is not null").groupBy("doc_id").count().collect()})
    got = mixing.repeated(docs, pieces)
    assert got.columns == COLUMNS and collections.Counter(r.doc_id for r in got.collect()) == want


def test_sift_loses_nothing(spark, docs):
    ids = docs.where("doc_id % 3 = 0").select("doc_id")
    bits = gather.bloom(ids)
    a, b = gather.sift(docs, "doc_id", bits, inside=True), gather.sift(docs, "doc_id", bits, inside=False)
    assert {r.doc_id for r in ids.collect()} <= {r.doc_id for r in a.collect()} and a.count() + b.count() == docs.count()


def test_results_do_not_depend_on_batches(spark, docs):
    whole = sorted(map(tuple, jaccard.link(docs, k=2, percent=50).collect())), sorted(map(str, chaining.passages(docs).collect()))
    size = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "3")
    try:
        assert (sorted(map(tuple, jaccard.link(docs, k=2, percent=50).collect())), sorted(map(str, chaining.passages(docs).collect()))) == whole
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", size)


def test_jaccard_pairs_across_batches(spark):
    """Documents of one posting that arrive in unlike batches, the larger id first."""
    rows = [(1, 7, 0, 4, 100, 50, False, 50), (1, 7, 1, 4, 100, 3, False, 3), (1, 7, 2, 4, 100, 20, False, 20)]
    df = spark.createDataFrame(rows, "center long, token long, pos int, m long, n long, doc long, home boolean, comp long")
    old = spark.conf.get(ARROW_ROWS)
    try:
        for size in ("1", "2", "100"):
            spark.conf.set(ARROW_ROWS, size)
            assert sorted(map(tuple, jaccard.relative_pairs(df, 90, leaders=False).collect())) == [(3, 20), (3, 50), (20, 50)]
    finally:
        spark.conf.set(ARROW_ROWS, old)


def test_jaccard_asks_no_more_matches_than_links_may_share():
    for percent in (30, 50, 80, 90):
        for n in range(1, 40):
            for c in (0, 8, 40):
                assert jaccard.choose_matches(np.full(n, c), n, percent, 4) <= max(1, -(-percent * n // 100))


def test_jaccard_of_sets_beyond_the_histogram(spark):
    words = [f"w{i}" for i in range(90_000)]
    rows = [(2, " ".join(words)), (1, " ".join(words[4_000:])), (3, " ".join(words[:60_000]))]
    got = {r.doc_id: r.component_id for r in jaccard.link(spark.createDataFrame(rows, "doc_id long, text string"), k=1).collect()}
    assert got == {1: 1, 2: 1, 3: 3}


def test_passages_across_a_line_that_its_salt_leader_holds_twice(spark):
    part = lambda s, n: " ".join(f"{s}{j}" for j in range(n))
    salts = max(16, int(spark.conf.get("spark.sql.shuffle.partitions")))
    salt = lambda d: int(chaining.mixed(np.array([d]).view(chaining.U))[0]) % salts
    last = next(d for d in range(100, 200) if salt(d) not in map(salt, range(5)))
    a, line, b = part("a", 24), part("line", 24), part("b", 24)
    own = iter(range(10_000))
    doc = lambda *x: " ".join([part(f"own{next(own)}_", 60), *x, part(f"own{next(own)}_", 60)])
    rows = [(0, doc(a, line)), (1, doc(line, b)), (2, doc(a, line, b)), (3, doc(a, line)), (4, doc(line, b))]
    rows += [(d, doc(line)) for d in range(5, 60) if salt(d) != salt(last)]
    rows.append((last, doc(line, part("between", 80), a, line, b)))
    found = [r for r in chaining.passages(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.doc_id == last]
    assert {w for r in found for w in range(r.start_word, r.end_word)} >= set(range(164, 236)) and {r.ref_id for r in found} == {2}
