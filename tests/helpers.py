"""Least fixpoints over small sets of pairs, in plain Python."""

from __future__ import annotations

from walklog.plans.expr import Concat, Empty, Expr, Identity, Inv, Rel, Star, Union


def value(e: Expr, db: dict[str, set], domain: set) -> set:
    if isinstance(e, Rel):
        return db[e.name]
    if isinstance(e, Inv):
        return {(b, a) for a, b in value(e.of, db, domain)}
    if isinstance(e, Identity):
        return {(x, x) for x in domain}
    if isinstance(e, Empty):
        return set()
    if isinstance(e, Union):
        return set().union(*(value(p, db, domain) for p in e.parts))
    if isinstance(e, Concat):
        out = value(e.parts[0], db, domain)
        for p in e.parts[1:]:
            right = value(p, db, domain)
            out = {(a, d) for a, b in out for c, d in right if b == c}
        return out
    assert isinstance(e, Star)
    step, out = value(e.of, db, domain), {(x, x) for x in domain}
    while True:
        more = out | {(a, d) for a, b in out for c, d in step if b == c}
        if more == out:
            return out
        out = more


def fixpoint(equations: dict[str, Expr], db: dict[str, set], domain: set) -> dict[str, set]:
    now = dict(db) | {n: set() for n in equations}
    while True:
        new = now | {n: value(e, now, domain) for n, e in equations.items()}
        if new == now:
            return {n: now[n] for n in equations}
        now = new
