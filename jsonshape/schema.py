"""The schema tree: construction, algebra, admission, entropy, exports and differences. Plain Python, O(schema)."""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

from jsonshape.functions import paths
from jsonshape.functions.types import Type, children, kind


@dataclass(frozen=True)
class Never:
    """Admits nothing: the element of collections that were always empty."""


@dataclass(frozen=True)
class Prim:
    kind: str


@dataclass(frozen=True)
class ArrTuple:
    items: tuple = ()
    min_len: int = 0


@dataclass(frozen=True)
class ObjTuple:
    required: dict = field(default_factory=dict)
    optional: dict = field(default_factory=dict)

    def __hash__(self) -> int:
        return hash((tuple(sorted(self.required.items(), key=lambda x: x[0])), tuple(sorted(self.optional.items(), key=lambda x: x[0]))))


@dataclass(frozen=True)
class ArrColl:
    item: object
    longest: int = field(default=0, compare=False)  # a statistic for entropy, not for admission


@dataclass(frozen=True)
class ObjColl:
    value: object
    domain: int = field(default=0, compare=False)


@dataclass(frozen=True)
class Union:
    alts: tuple = ()


Schema = Never | Prim | ArrTuple | ObjTuple | ArrColl | ObjColl | Union


def union(parts: Iterable[Schema]) -> Schema:
    """Normal form: flat, unique, sorted, no empty member, no union of one."""
    flat: dict[str, Schema] = {}
    for p in parts:
        for q in p.alts if isinstance(p, Union) else (p,):
            if not isinstance(q, Never):
                flat.setdefault(repr(q), q)
    alts = tuple(flat[k] for k in sorted(flat))
    return Never() if not alts else alts[0] if len(alts) == 1 else Union(alts)


def exact(t: Type) -> Schema:
    """The schema that admits one type."""
    if isinstance(t, str):
        return Prim(t)
    if t[0] == "O":
        return ObjTuple({k: exact(x) for k, x in t[1].items()}, {})
    return ArrTuple(tuple(exact(x) for x in t[1]), len(t[1]))


def violations(s: Schema, t: Type, at: tuple[str, ...] = ()) -> list[tuple[str, str]]:
    """(reason, path text) of what keeps the type out; of a union, those of the alternative with fewest."""
    here = paths.text(list(at))
    if isinstance(s, Union):
        options = [violations(a, t, at) for a in s.alts]
        if any(not o for o in options):
            return []
        alike = [o for a, o in zip(s.alts, options, strict=True) if _kind_of(a) == kind(t)]
        return min(alike, key=len) if alike else [("no_alternative", here)]
    if isinstance(s, Never) or _kind_of(s) != kind(t):
        return [("kind", here)]
    if isinstance(s, Prim):
        return []
    if isinstance(s, ObjTuple):
        own = dict(children(t))
        out = [("missing_required", here + paths.quote(k)) for k in s.required if k not in own]
        for k, x in own.items():
            inner = s.required.get(k, s.optional.get(k))
            out += [("unknown_key", here + paths.quote(k))] if inner is None else violations(inner, x, (*at, paths.quote(k)))
        return out
    if isinstance(s, ArrTuple):
        if not s.min_len <= len(t[1]) <= len(s.items):
            return [("length", here)]
        return [v for i, (a, x) in enumerate(zip(s.items, t[1], strict=False)) for v in violations(a, x, (*at, f"[{i}]"))]
    inner, wild = (s.item, lambda k: f"[{k}]") if isinstance(s, ArrColl) else (s.value, paths.quote)
    return [v for k, x in children(t) for v in violations(inner, x, (*at, wild(k)))]


def admits(s: Schema, t: Type) -> bool:
    return not violations(s, t)


def _kind_of(s: Schema) -> str:
    return s.kind if isinstance(s, Prim) else "A" if isinstance(s, (ArrTuple, ArrColl)) else "O" if isinstance(s, (ObjTuple, ObjColl)) else ""


def entity_of(s: Schema, t: Type) -> int | None:
    """Index among the root's object tuples of the first that admits the type."""
    tuples = [a for a in (s.alts if isinstance(s, Union) else (s,)) if isinstance(a, (ObjTuple, ArrTuple))]
    return next((i for i, a in enumerate(tuples) if admits(a, t)), None)


def entity_count(s: Schema) -> int:
    """Tuples at the root."""
    return sum(isinstance(a, (ObjTuple, ArrTuple)) for a in (s.alts if isinstance(s, Union) else (s,)))


def _log2_sum(xs: Iterable[float]) -> float:
    xs = [x for x in xs if x > -math.inf]
    if not xs:
        return -math.inf
    top = max(xs)
    return top + math.log2(math.fsum(2.0 ** (x - top) for x in xs))


def entropy(s: Schema) -> float:
    """log2 of the number of admitted types, in log space; alternatives count as disjoint."""
    if isinstance(s, Never):
        return -math.inf
    if isinstance(s, Prim):
        return 0.0
    if isinstance(s, Union):
        return _log2_sum(entropy(a) for a in s.alts)
    if isinstance(s, ObjTuple):
        return math.fsum([*(entropy(x) for x in s.required.values()), *(_log2_sum([0.0, entropy(x)]) for x in s.optional.values())])
    if isinstance(s, ObjColl):
        x = entropy(s.value)
        return 0.0 if x == -math.inf else s.domain * _log2_sum([0.0, x])
    if isinstance(s, ArrColl):
        x = entropy(s.item)
        return _log2_sum([0.0, *(n * x for n in range(1, s.longest + 1))]) if x > -math.inf else 0.0
    inner = [entropy(x) for x in s.items]
    return _log2_sum(math.fsum(inner[:n]) for n in range(s.min_len, len(s.items) + 1))


def covers(a: Schema, b: Schema) -> bool:
    """Whether a admits all that b admits; conservative for unions."""
    if isinstance(b, Never):
        return True
    if isinstance(b, Union):
        return all(covers(a, x) for x in b.alts)
    if isinstance(a, Union):
        return any(covers(x, b) for x in a.alts)
    if isinstance(a, Prim) or isinstance(b, Prim):
        return a == b
    if isinstance(a, ArrColl):
        return isinstance(b, ArrColl) and covers(a.item, b.item) or isinstance(b, ArrTuple) and all(covers(a.item, x) for x in b.items)
    if isinstance(a, ObjColl):
        return isinstance(b, ObjColl) and covers(a.value, b.value) or isinstance(b, ObjTuple) and all(covers(a.value, x) for x in [*b.required.values(), *b.optional.values()])
    if isinstance(a, ArrTuple):
        return isinstance(b, ArrTuple) and a.min_len <= b.min_len and len(a.items) >= len(b.items) and all(map(covers, a.items, b.items))
    if not isinstance(a, ObjTuple) or not isinstance(b, ObjTuple):
        return False
    mine, theirs = {**a.required, **a.optional}, {**b.required, **b.optional}
    return all(k in b.required for k in a.required) and all(k in mine and covers(mine[k], x) for k, x in theirs.items())


def attribute_paths(s: Schema, at: tuple[str, ...] = ()) -> set[str]:
    """Path texts of all attributes, collections as wildcards."""
    if isinstance(s, Union):
        return set().union(*(attribute_paths(a, at) for a in s.alts))
    out: set[str] = {paths.text(list(at))} if at else set()
    for step, x in _below(s):
        out |= attribute_paths(x, (*at, step))
    return out


def _below(s: Schema) -> Iterator[tuple[str, Schema]]:
    if isinstance(s, ObjTuple):
        yield from ((paths.quote(k), x) for k, x in [*s.required.items(), *s.optional.items()])
    elif isinstance(s, ArrTuple):
        yield from ((f"[{i}]", x) for i, x in enumerate(s.items))
    elif isinstance(s, ArrColl):
        yield paths.ANY_INDEX, s.item
    elif isinstance(s, ObjColl):
        yield paths.ANY_KEY, s.value


def from_nodes(rows: Iterable) -> Schema:
    """The tree of rows (path steps with tags, kind, n, role, min_len, max_len, domain): one row per path and kind."""
    at: dict[tuple[str, ...], list] = {}
    below: dict[tuple[str, ...], set[tuple[str, ...]]] = {}
    for r in rows:
        p = tuple(r["path"])
        at.setdefault(p, []).append(r)
        if p:
            below.setdefault(p[:-1], set()).add(p)
    seen = lambda p: sum(r["n"] for r in at.get(p, []))

    def one(p: tuple[str, ...], r: dict) -> Schema:
        if r["kind"] in "BRSN":
            return Prim(r["kind"])
        mine = [q for q in below.get(p, ()) if (q[-1][0] == "[") == (r["kind"] == "A")]
        if r["role"] == "collection":
            item = union(build(q) for q in mine)
            return ArrColl(item, r["max_len"]) if r["kind"] == "A" else ObjColl(item, r["domain"])
        if r["kind"] == "A":
            mine.sort(key=lambda q: paths.key_of(q[-1]))
            return ArrTuple(tuple(build(q) for q in mine), r["min_len"])
        named = {paths.key_of(q[-1]): q for q in mine}
        full = {k: q for k, q in sorted(named.items()) if seen(q) == r["n"]}
        return ObjTuple({k: build(q) for k, q in full.items()}, {k: build(q) for k, q in sorted(named.items()) if k not in full})

    def build(p: tuple[str, ...]) -> Schema:
        parts = []
        for r in at.get(p, []):
            tags = sorted((q for q in below.get(p, ()) if q[-1][0] == "#"), key=lambda q: int(q[-1][1:])) if r["kind"] == "O" and r["role"] != "collection" else []
            parts += [one(q, x) for q in tags for x in at[q]] if tags else [one(p, r)]
        return union(parts)

    return build(())


def to_json_schema(s: Schema) -> dict:
    """JSON Schema, draft 2020-12."""
    if isinstance(s, Never):
        return {"not": {}}
    if isinstance(s, Prim):
        return {"type": {"B": "boolean", "R": "number", "S": "string", "N": "null"}[s.kind]}
    if isinstance(s, Union):
        return {"anyOf": [to_json_schema(a) for a in s.alts]}
    if isinstance(s, ObjTuple):
        return {"type": "object", "properties": {k: to_json_schema(x) for k, x in {**s.required, **s.optional}.items()}, "required": sorted(s.required), "additionalProperties": False}
    if isinstance(s, ObjColl):
        return {"type": "object", "additionalProperties": to_json_schema(s.value)}
    if isinstance(s, ArrColl):
        return {"type": "array", "items": to_json_schema(s.item)}
    return {"type": "array", "prefixItems": [to_json_schema(x) for x in s.items], "minItems": s.min_len, "maxItems": len(s.items), "items": False}


def to_spark_type(s: Schema):  # noqa: ANN201
    """The closest Spark type; unions of tuples become one struct, mixed kinds VARIANT."""
    from pyspark.sql import types as T

    if isinstance(s, Prim):
        return {"B": T.BooleanType, "R": T.DoubleType, "S": T.StringType, "N": T.NullType}[s.kind]()
    if isinstance(s, Never):
        return T.NullType()
    if isinstance(s, Union):
        rest = [a for a in s.alts if a != Prim("N")]
        if len(rest) == 1:
            return to_spark_type(rest[0])
        if rest and all(isinstance(a, ObjTuple) for a in rest):
            names: dict[str, list] = {}
            for a in rest:
                for k, x in {**a.required, **a.optional}.items():
                    names.setdefault(k, []).append(x)
            always = set.intersection(*(set(a.required) for a in rest))
            return T.StructType([T.StructField(k, to_spark_type(union(x)), k not in always) for k, x in sorted(names.items())])
        return T.VariantType()
    if isinstance(s, ObjTuple):
        return T.StructType([T.StructField(k, to_spark_type(x), k not in s.required) for k, x in sorted({**s.required, **s.optional}.items())])
    if isinstance(s, ObjColl):
        return T.MapType(T.StringType(), to_spark_type(s.value))
    inner = union(s.items) if isinstance(s, ArrTuple) else s.item
    return T.ArrayType(to_spark_type(inner))


def to_ddl(s: Schema) -> str:
    return to_spark_type(s).simpleString()


def to_text(s: Schema, indent: int = 0) -> str:
    pad = "  " * indent
    if isinstance(s, (Prim, Never)):
        return pad + (s.kind if isinstance(s, Prim) else "never")
    if isinstance(s, Union):
        return pad + "one of\n" + "\n".join(to_text(a, indent + 1) for a in s.alts)
    name = {ObjTuple: "object", ArrTuple: f"array tuple (at least {getattr(s, 'min_len', 0)})", ObjColl: "object collection", ArrColl: "array collection"}[type(s)]
    optional = getattr(s, "optional", {})
    lines = [f"{pad}  {step}{'?' if paths.key_of(step) in optional else ''}:\n{to_text(x, indent + 2)}" for step, x in _below(s)]
    return "\n".join([pad + name, *lines])


def diff(old: Schema, new: Schema) -> dict[str, list[str]]:
    """Attribute paths that appeared and vanished: what drift looks like."""
    a, b = attribute_paths(old), attribute_paths(new)
    return {"added": sorted(b - a), "removed": sorted(a - b)}


def size(s: Schema) -> int:
    """Nodes of the tree."""
    return 1 + sum(size(x) for x in (s.alts if isinstance(s, Union) else (x for _, x in _below(s))))
