"""JSON types as plain values, for small bags, schemas and tests; and their kinds as columns.

A type is a kind letter (B, R, S, N), ("O", {key: type}) or ("A", (type, ...)).
"""

from __future__ import annotations

import json
from collections.abc import Iterable

from pyspark.sql import Column
from pyspark.sql import functions as F

from jsonshape.functions import paths

Type = str | tuple


def kind_col(v: Column) -> Column:
    """Kind letter of a VARIANT: all numbers are R. Walks a container whole; where it is cast anyway, see shred."""
    word = F.regexp_extract(F.schema_of_variant(v), "^[A-Z]+", 0)
    return (
        F.when(word == "OBJECT", "O").when(word == "ARRAY", "A").when(word == "STRING", "S")
        .when(word == "BOOLEAN", "B").when(word == "VOID", "N").otherwise("R")
    )


def of_value(v: object) -> Type:
    if isinstance(v, dict):
        return ("O", {k: of_value(x) for k, x in v.items()})
    if isinstance(v, list):
        return ("A", tuple(of_value(x) for x in v))
    return "N" if v is None else "B" if isinstance(v, bool) else "S" if isinstance(v, str) else "R"


def of_json(text: str) -> Type:
    return of_value(json.loads(text))


def kind(t: Type) -> str:
    return t if isinstance(t, str) else t[0]


def children(t: Type) -> list[tuple[str | int, Type]]:
    if isinstance(t, str):
        return []
    return sorted(t[1].items()) if t[0] == "O" else list(enumerate(t[1]))


def keys(t: Type) -> list[str | int]:
    return [k for k, _ in children(t)]


def field(t: Type, key: str | int) -> Type:
    return t[1][key]


def step(t: Type, key: str | int) -> str:
    return f"[{key}]" if kind(t) == "A" else paths.quote(key)


def nodes(t: Type, at: tuple[str, ...] = ()) -> list[tuple[tuple[str, ...], str, int]]:
    """(steps, kind, number of children) of every value in the type, root first."""
    own = children(t)
    out = [(at, kind(t), len(own))]
    for k, c in own:
        out += nodes(c, (*at, step(t, k)))
    return out


def of_nodes(rows: Iterable[tuple[Iterable[str], str]]) -> Type:
    """The type whose nodes these are."""
    below: dict[tuple[str, ...], dict] = {}
    kinds = {}
    for steps, k in rows:
        steps = tuple(steps)
        kinds[steps] = k
        if steps:
            below.setdefault(steps[:-1], {})[paths.key_of(steps[-1])] = steps

    def build(at: tuple[str, ...]) -> Type:
        mine = below.get(at, {})
        if kinds[at] == "O":
            return ("O", {k: build(s) for k, s in mine.items()})
        if kinds[at] == "A":
            return ("A", tuple(build(mine[i]) for i in sorted(mine)))
        return kinds[at]

    return build(())


def similar(a: Type, b: Type, rule: str = "strict") -> bool:
    """Null is similar to all, primitives to their own kind, complex types of one kind where shared keys lead to similar ones.

    With the rule `empty_agrees`, complex types of unlike kind are similar if one is empty: it has nothing to disagree.
    """
    if "N" in (a, b):
        return True
    if kind(a) != kind(b):
        return rule == "empty_agrees" and not isinstance(a, str) and not isinstance(b, str) and not (a[1] and b[1])
    if isinstance(a, str):
        return True
    mine = dict(children(b))
    return all(k not in mine or similar(x, mine[k], rule) for k, x in children(a))


def join(a: Type, b: Type) -> Type:
    """The maximal type of two similar ones."""
    if a == "N":
        return b
    if b == "N" or isinstance(a, str) or kind(a) != kind(b) and a[1]:
        return a
    if kind(a) != kind(b):
        return b
    x, y = dict(children(a)), dict(children(b))
    both = {k: join(x[k], y[k]) if k in x and k in y else x.get(k, y.get(k)) for k in sorted({*x, *y})}
    return ("O", both) if kind(a) == "O" else ("A", tuple(both[i] for i in sorted(both)))


def scan_similar(bag: Iterable[Type], rule: str = "strict") -> bool:
    """Whether all of a bag are similar, by one pass with a growing maximal type."""
    top: Type = "N"
    for t in bag:
        if not similar(top, t, rule):
            return False
        top = join(top, t)
    return True
