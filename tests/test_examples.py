"""The worked examples: types, naive and key merge, entropy, entities, cover merge, estimates."""

import math

from jsonshape import schema
from jsonshape.config import FULL, KEY_MERGE
from jsonshape.functions import types
from jsonshape.operators import baselines, bicluster, covermerge, measures, recursive
from jsonshape.operators.detect import entropy_of_counts
from jsonshape.plans.workloads import INVALID, LOGIN_SERVE
from jsonshape.schema import ArrColl, ArrTuple, ObjColl, ObjTuple, Prim

BAG = [types.of_json(x) for x in LOGIN_SERVE]


def test_type_and_kind():
    assert BAG[0] == ("O", {"ts": "R", "event": "S", "user": ("O", {"geo": ("A", ("R", "R")), "name": "S"})})
    assert types.kind(BAG[0]) == "O" and types.kind(types.field(BAG[0], "event")) == "S"
    assert types.of_nodes((p, k) for p, k, _ in types.nodes(BAG[0])) == BAG[0]


def test_naive_has_two_types():
    s = baselines.exact_schema(BAG)
    assert all(schema.admits(s, t) for t in BAG) and schema.entropy(s) == 1.0
    assert not any(schema.admits(s, types.of_json(x)) for x in INVALID)


def test_key_merge_is_too_permissive():
    s = baselines.key_merge_types(BAG)
    assert s.optional["files"] == ArrColl(Prim("S"), 2)
    assert set(s.required) == {"ts", "event"} and set(s.optional) == {"user", "files"}
    assert all(schema.admits(s, types.of_json(x)) for x in (*LOGIN_SERVE, *INVALID))


def test_full_discovery_separates_entities():
    s = recursive.discover(BAG)
    assert schema.entity_count(s) == 2
    assert all(schema.admits(s, t) for t in BAG)
    assert not any(schema.admits(s, types.of_json(x)) for x in INVALID)
    assert recursive.discover(BAG, KEY_MERGE) == baselines.key_merge_types(BAG)


def test_collections_by_entropy():
    drugs = [types.of_value({"npi": i, "counts": {f"d{j}": 1 for j in range(20) if (i * j + i) % 3}}) for i in range(40)]
    s = recursive.discover(drugs)
    assert isinstance(s.required["counts"], ObjColl) and s.required["counts"].value == Prim("R")
    geo = [types.of_value({"at": [1.0, 2.0]})] * 5
    assert recursive.discover(geo).required["at"] == ArrTuple((Prim("R"), Prim("R")), 2)


def test_key_space_entropy():
    assert math.isclose(entropy_of_counts([2, 2, 1, 1], 2), math.log(2))


def test_jaccard_is_misled_by_size():
    assert math.isclose(measures.jaccard("iab", "icde"), 1 / 6)
    assert measures.jaccard({1, 2, 3}, range(1, 21)) == 0.15


def test_record_need():
    assert math.isclose(measures.maximal_record_need(0.1, 10), 1e10, rel_tol=1e-9)
    assert math.isclose(measures.maximal_record_need(0.1, 10, 0.5), math.log(2) * 1e10, rel_tol=1e-6)


def test_cover_merge_example():
    clusters = [bicluster.Cluster(i, frozenset(x), (frozenset(x),)) for i, x in enumerate(("ABE", "BCE", "CDE", "BD"))]
    for cover in ("greedy", "exact"):
        assert [e.keys for e in covermerge.merge(clusters, cover)] == [frozenset("BCDE"), frozenset("ABE")]
    assert len(covermerge.linked(clusters)) == 1


def test_entropy_against_enumeration():
    s = ObjTuple({"a": Prim("R")}, {"b": schema.union([Prim("S"), Prim("N")]), "c": ArrColl(Prim("B"), 2)})
    assert math.isclose(schema.entropy(s), math.log2((1 + 2) * (1 + 3)))
    assert math.isclose(schema.entropy(ArrTuple((Prim("R"), Prim("S")), 1)), 1.0)
    assert schema.entropy(ObjColl(Prim("R"), 5000)) == 5000


def test_similarity_is_not_transitive():
    a, b, c = ("O", {"a": "R"}), ("O", {"b": "R"}), ("O", {"a": "S"})
    assert types.similar(a, b) and types.similar(b, c) and not types.similar(a, c)
    assert types.similar("N", c) and not types.similar("R", "S") and not types.similar(("A", ("R",)), a)
    assert not types.similar(("A", ()), a) and types.similar(("A", ()), a, "empty_agrees") and not types.similar(("A", ()), "R", "empty_agrees")


def test_kind_entropy_rule_differs():
    cfg = FULL.but(type_rule="kind_entropy")
    mixed = [types.of_value({"a": 1, "b": None}), types.of_value({"c": 1, "d": 2}), types.of_value({"e": 1, "f": 2})]
    assert recursive.is_collection(mixed) and not recursive.is_collection(mixed, cfg)


def test_exports():
    s = recursive.discover(BAG)
    j = schema.to_json_schema(s)
    assert len(j["anyOf"]) == 2 and j["anyOf"][0]["additionalProperties"] is False
    assert "struct" in schema.to_ddl(s) and "files" in schema.to_text(s)
    assert schema.covers(baselines.key_merge_types(BAG), s)
    assert schema.diff(s, ObjTuple({"ts": Prim("R")}, {}))["added"] == []
