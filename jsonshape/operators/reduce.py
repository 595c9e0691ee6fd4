"""One reduction of a bag of types to a schema; algorithms differ only in how they split the containers of a kind.

Children are gathered by slot: their key or position in a tuple, one slot for all in a collection. For bags in hand; the
distributed forms, which aggregate over paths, are tested against it.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable

from jsonshape.functions.types import Type, children, keys, kind
from jsonshape.schema import ArrColl, ArrTuple, ObjColl, ObjTuple, Prim, Schema, union

#: Of the containers of one kind: None if they are one collection, else the sub-bags that are a tuple each.
Split = Callable[[str, list[Type]], list[list[Type]] | None]


def slots(members: list[Type], pooled: bool) -> dict[str | int | None, list[Type]]:
    out: dict[str | int | None, list[Type]] = {None: []} if pooled else {}
    for t in members:
        for k, child in children(t):
            out.setdefault(None if pooled else k, []).append(child)
    return out


def container(members: list[Type], pooled: bool, below: Callable[[list[Type]], Schema]) -> Schema:
    """The schema of containers of one kind as one collection or one tuple."""
    inner = {k: below(v) for k, v in slots(members, pooled).items()}
    held, lengths = Counter(k for t in members for k in keys(t)), [len(t[1]) for t in members]
    if kind(members[0]) == "A":
        return ArrColl(inner[None], max(lengths)) if pooled else ArrTuple(tuple(inner[i] for i in range(max(lengths))), min(lengths))
    if pooled:
        return ObjColl(inner[None], len(held))
    always = {k for k, n in held.items() if n == len(members)}
    return ObjTuple({k: s for k, s in sorted(inner.items()) if k in always}, {k: s for k, s in sorted(inner.items()) if k not in always})


def reduced(bag: list[Type], split: Split) -> Schema:
    parts: list[Schema] = [Prim(t) for t in bag if isinstance(t, str)]
    below = lambda b: reduced(b, split)
    for letter in ("A", "O"):
        members = [t for t in bag if kind(t) == letter]
        if members:
            groups = split(letter, members)
            parts += [container(members, True, below)] if groups is None else [container(g, False, below) for g in groups]
    return union(parts)
