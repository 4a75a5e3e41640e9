"""Relational expressions over union, composition, reflexive transitive closure and inverse."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass


class Expr:
    def __or__(self, other: Expr) -> Expr:
        return union(self, other)

    def __mul__(self, other: Expr) -> Expr:
        return concat(self, other)

    def __invert__(self) -> Expr:
        return push_inverse(Inv(self))

    @property
    def star(self) -> Expr:
        return simplify(Star(self))


@dataclass(frozen=True)
class Rel(Expr):
    name: str


@dataclass(frozen=True)
class Inv(Expr):
    of: Expr


@dataclass(frozen=True)
class Union(Expr):
    parts: tuple[Expr, ...]


@dataclass(frozen=True)
class Concat(Expr):
    parts: tuple[Expr, ...]


@dataclass(frozen=True)
class Star(Expr):
    of: Expr


@dataclass(frozen=True)
class Identity(Expr):
    pass


@dataclass(frozen=True)
class Empty(Expr):
    pass


ID, NONE = Identity(), Empty()


def union(*parts: Expr) -> Expr:
    flat: list[Expr] = []
    for p in parts:
        for x in p.parts if isinstance(p, Union) else (p,):
            if x != NONE and x not in flat:
                flat.append(x)
    return NONE if not flat else flat[0] if len(flat) == 1 else Union(tuple(flat))


def concat(*parts: Expr) -> Expr:
    flat: list[Expr] = []
    for p in parts:
        flat += p.parts if isinstance(p, Concat) else (p,)
    if NONE in flat:
        return NONE
    flat = [x for x in flat if x != ID]
    return ID if not flat else flat[0] if len(flat) == 1 else Concat(tuple(flat))


def children(e: Expr) -> tuple[Expr, ...]:
    return e.parts if isinstance(e, Union | Concat) else (e.of,) if isinstance(e, Inv | Star) else ()


def names(e: Expr) -> Iterator[str]:
    """Every occurrence of a relation."""
    if isinstance(e, Rel):
        yield e.name
    for x in children(e):
        yield from names(x)


def expr_size(e: Expr) -> int:
    """Occurrences of relations and identities."""
    return 1 if isinstance(e, Rel | Identity) else sum(map(expr_size, children(e)))


def simplify(e: Expr) -> Expr:
    if isinstance(e, Union):
        return union(*map(simplify, e.parts))
    if isinstance(e, Concat):
        return concat(*map(simplify, e.parts))
    if isinstance(e, Inv):
        x = simplify(e.of)
        return x if isinstance(x, Identity | Empty) else x.of if isinstance(x, Inv) else Inv(x)
    if isinstance(e, Star):
        x = simplify(e.of)
        return ID if isinstance(x, Identity | Empty) else x if isinstance(x, Star) else Star(x)
    return e


def push_inverse(e: Expr) -> Expr:
    """The same relation with inverses at relations only."""

    def go(x: Expr, turned: bool) -> Expr:
        if isinstance(x, Inv):
            return go(x.of, not turned)
        if isinstance(x, Union):
            return union(*(go(p, turned) for p in x.parts))
        if isinstance(x, Concat):
            return concat(*(go(p, turned) for p in (reversed(x.parts) if turned else x.parts)))
        if isinstance(x, Star):
            return Star(go(x.of, turned))
        return Inv(x) if turned and isinstance(x, Rel) else x

    return simplify(go(e, False))


def substitute(e: Expr, values: dict[str, Expr]) -> Expr:
    if isinstance(e, Rel):
        return values.get(e.name, e)
    if isinstance(e, Union):
        return union(*(substitute(p, values) for p in e.parts))
    if isinstance(e, Concat):
        return concat(*(substitute(p, values) for p in e.parts))
    if isinstance(e, Inv | Star):
        return simplify(type(e)(substitute(e.of, values)))
    return e


def factor(e: Expr, name: str) -> Expr:
    """Branches of a union that mention `name` share their common first and last parts, so that it stands once if it can."""
    if not isinstance(e, Union):
        return e
    own = [p for p in e.parts if name in names(p)]
    rest = [p for p in e.parts if name not in names(p)]
    if len(own) < 2:
        return e
    rows = [list(p.parts) if isinstance(p, Concat) else [p] for p in own]
    head, tail = [], []
    while all(rows) and all(r[0] == rows[0][0] for r in rows):
        head.append(rows[0][0])
        rows = [r[1:] for r in rows]
    while all(rows) and all(r[-1] == rows[0][-1] for r in rows):
        tail.insert(0, rows[0][-1])
        rows = [r[:-1] for r in rows]
    return union(*rest, concat(*head, union(*(concat(*r) for r in rows)), *tail))


def split_linear(e: Expr, name: str) -> tuple[Expr, Expr, Expr, bool]:
    """(base, climb, back, whether the call is inverted) with e = base | climb . call . back, the call standing once."""
    if e == Rel(name) or e == Inv(Rel(name)):
        return NONE, ID, ID, isinstance(e, Inv)
    if isinstance(e, Union):
        own = [p for p in e.parts if name in names(p)]
        if len(own) != 1:
            raise ValueError(f"{name} is called {len(own)} times")
        base, climb, back, turned = split_linear(own[0], name)
        return union(*(p for p in e.parts if p is not own[0]), base), climb, back, turned
    if isinstance(e, Concat):
        own = [i for i, p in enumerate(e.parts) if name in names(p)]
        if len(own) != 1:
            raise ValueError(f"{name} is called {len(own)} times")
        before, after = concat(*e.parts[: own[0]]), concat(*e.parts[own[0] + 1 :])
        base, climb, back, turned = split_linear(e.parts[own[0]], name)
        return concat(before, base, after), concat(before, climb), concat(back, after), turned
    raise ValueError(f"{name} isn't called once in {e}")


def unroll_nested(base: Expr, climb: Expr, back: Expr, k: int) -> Expr:
    """Answers of depth k at most, each level inside the one before: size grows with k."""
    out = base
    for _ in range(k):
        out = union(base, concat(climb, out, back))
    return out


def unroll_flat(base: Expr, climb: Expr, back: Expr, k: int) -> Expr:
    """The same as a union of matched powers: size grows with k squared."""
    return union(*(concat(*[climb] * i, base, *[back] * i) for i in range(k + 1)))
