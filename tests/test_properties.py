"""Properties over random types, vectors and seeds."""

import random

from hypothesis import given, settings
from hypothesis import strategies as st

from jsonshape import schema
from jsonshape.config import BICLUSTER, FULL
from jsonshape.functions import paths, types
from jsonshape.operators import baselines, bicluster, covermerge, edits, recursive
from jsonshape.schema import union

values = st.recursive(
    st.sampled_from([1, "x", True, None]),
    lambda x: st.lists(x, max_size=3) | st.dictionaries(st.sampled_from(["a", "b", "c.d", '"', "*", ""]), x, max_size=4),
    max_leaves=8,
)
bags = st.lists(values.map(types.of_value), min_size=1, max_size=8)
sets = st.lists(st.frozensets(st.integers(0, 7), max_size=6), min_size=1, max_size=25)


@settings(max_examples=150, deadline=None)
@given(bags)
def test_training_types_are_admitted(bag):
    for s in (baselines.exact_schema(bag), baselines.key_merge_types(bag), recursive.discover(bag, BICLUSTER), recursive.discover(bag)):
        assert all(schema.admits(s, t) for t in bag)
        assert schema.entropy(s) >= schema.entropy(baselines.exact_schema(bag)) - 1e-9


@settings(max_examples=100, deadline=None)
@given(bags, bags)
def test_key_merge_is_order_free_and_covers_parts(a, b):
    whole = baselines.key_merge_types([*a, *b])
    assert whole == baselines.key_merge_types([*b, *a])
    assert all(schema.admits(whole, t) for t in [*a, *b])


@settings(max_examples=200, deadline=None)
@given(values.map(types.of_value), values.map(types.of_value))
def test_similarity(a, b):
    assert types.similar(a, b) == types.similar(b, a) and types.similar(a, a)
    if types.similar(a, b):
        top = types.join(a, b)
        assert types.similar(top, a) and types.similar(top, b)
    assert types.of_nodes((p, k) for p, k, _ in types.nodes(a)) == a


def literal(sets_):
    """The ordering procedure on all vectors, to hold the theorem about heads against."""
    rest, heads = bicluster.by_size(sets_), []
    while rest:
        head = rest[0]
        sub = [s for s in rest if s <= head]
        over = [s for s in rest if not s <= head and s & head]
        away = [s for s in rest if not s <= head and not s & head]
        heads.append((head, sub))
        rest = over + away
    return heads


@settings(max_examples=300, deadline=None)
@given(sets)
def test_heads_are_the_maximal_vectors(vs):
    clusters = bicluster.clusters(vs)
    assert sorted(map(sorted, bicluster.order(vs))) == sorted(map(sorted, set(vs)))
    top = {v for v in vs if not any(v < w for w in vs)}
    assert {c.seed for c in clusters} == top
    assert [c.seed for c in bicluster.clusters(top)] == [c.seed for c in clusters] == [h for h, _ in literal(vs)]
    for c in clusters:
        for m in c.members:
            assert next(x.rank for x in clusters if m <= x.seed) == c.rank


@settings(max_examples=200, deadline=None)
@given(sets, st.sampled_from(["greedy", "exact"]), st.sampled_from(["reverse_discovery", "forward", "size", "random"]), st.booleans())
def test_cover_merge_partitions(vs, cover, order, absorb):
    clusters = bicluster.clusters(vs)
    merged = covermerge.merge(clusters, cover, order, absorb)
    assert sorted(r for e in merged for r in e.clusters) == [c.rank for c in clusters]
    for e in merged:
        assert e.keys == frozenset().union(*(c.seed for c in clusters if c.rank in e.clusters))


@settings(max_examples=150, deadline=None)
@given(bags, bags)
def test_edits_reach_full_recall(a, b):
    n, s = edits.plan([(t, 1) for t in b], recursive.discover(a))
    assert all(schema.admits(s, t) for t in b)
    assert (n == 0) == all(schema.admits(recursive.discover(a), t) for t in b)


@given(st.text(max_size=12))
def test_path_steps_round_trip(key):
    step = paths.quote(key)
    assert paths.key_of(step) == key and paths.parse("$" + step + "[3]") == [step, "[3]"]


def test_union_normal_form():
    p = [schema.Prim("R"), schema.Prim("S")]
    assert union([union(p), p[0]]) == union(reversed(p)) and union([]) == schema.Never()


def test_staged_equals_recursive_on_random_flat_bags(spark):
    from pyspark.sql import functions as F

    from jsonshape.plans import discover as plan

    rnd = random.Random(3)
    for _ in range(2):
        import json

        rows = [json.dumps({"id": 1, **{k: rnd.choice([1, "s"]) if k == "z" else 1 for k in "abcdz" if rnd.random() < 0.5}}) for _ in range(40)]
        df = spark.createDataFrame(list(enumerate(rows)), "id long, json string")
        assert plan.discover(df.withColumn("id", F.col("id"))).schema == recursive.discover([types.of_json(x) for x in rows], FULL)


@settings(max_examples=200, deadline=None)
@given(bags, bags)
def test_edits_in_place_are_those_of_single_fits(a, b):
    for s in (recursive.discover(a), baselines.key_merge_types(a)):
        total, want = 0, s
        for t in sorted(b, key=repr):
            n, want = edits.fit(want, t)
            total += n
        assert edits.plan([(t, 1) for t in b], s) == (total, want)


def test_verdicts_by_nodes_are_those_of_the_tree(spark, monkeypatch):
    import json

    from jsonshape.config import KEY_MERGE
    from jsonshape.operators import synth, validate
    from jsonshape.plans import discover as plan

    def value(rnd, depth):
        kind = rnd.choice("RSNBOOOA") if depth else rnd.choice("RSN")
        if kind == "O":
            return {k: value(rnd, depth - 1) for k in ("a", "b", "c.d", "*") if rnd.random() < 0.7}
        return [value(rnd, depth - 1) for _ in range(rnd.randrange(3))] if kind == "A" else {"R": 1, "S": "x", "N": None, "B": True}[kind]

    rnd = random.Random(5)
    bag = lambda rows: plan.bag_of(spark.createDataFrame([(i, json.dumps(x)) for i, x in enumerate(rows)], "id long, json string"))
    full = {"a": 1, "b": {"a": "x"}, "c.d": [{"a": 1}]}
    trains = [[full, {**full, "b": {"a": "x", "*": 1}}], [value(rnd, 3) for _ in range(12)], [{"a": []}, {"a": []}], [1, "s"]]
    test = bag([value(rnd, 3) for _ in range(60)] + [full, {**full, "b": {}}, {**full, "b": 1}, {**full, "z": {"y": 1}}, {**full, "c.d": [{}, {"q": 1}]}, {"a": [1]}, 1, None, [], {}])
    for rows in trains:
        found = plan.from_bag(bag(rows), KEY_MERGE)
        want = sorted(map(str, validate.verdicts(test, found.schema).collect()))
        with monkeypatch.context() as m:
            m.setattr(synth, "tree", None)  # not asked for
            got = sorted(map(str, plan.verdicts(test, plan.from_bag(bag(rows), KEY_MERGE), tree_nodes=0).collect()))
        assert got == want
