"""Automata whose letters are relations and inverse relations, and the pile of frames of a linear relation."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

from walklog.plans.equations import EquationSystem
from walklog.plans.expr import Concat, Empty, Expr, Identity, Inv, Rel, Star, Union, names

EPSILON = ""


@dataclass(frozen=True)
class Arc:
    q: int
    label: str
    inverted: bool
    to: int


@dataclass(frozen=True)
class Nfa:
    states: int
    arcs: tuple[Arc, ...]
    start: int
    final: frozenset[int]

    @property
    def labels(self) -> set[tuple[str, bool]]:
        return {(a.label, a.inverted) for a in self.arcs if a.label != EPSILON}


def compile_nfa(e: Expr) -> Nfa:
    """States and empty arcs by the textbook construction; one start, one final state."""
    arcs, count = [], 0

    def new() -> int:
        nonlocal count
        count += 1
        return count - 1

    def build(x: Expr, a: int, b: int) -> None:
        if isinstance(x, Rel):
            arcs.append(Arc(a, x.name, False, b))
        elif isinstance(x, Inv) and isinstance(x.of, Rel):
            arcs.append(Arc(a, x.of.name, True, b))
        elif isinstance(x, Identity):
            arcs.append(Arc(a, EPSILON, False, b))
        elif isinstance(x, Union):
            for p in x.parts:
                build(p, a, b)
        elif isinstance(x, Concat):
            ends = [a, *(new() for _ in x.parts[1:]), b]
            for p, s, t in zip(x.parts, ends, ends[1:], strict=False):
                build(p, s, t)
        elif isinstance(x, Star):
            m = new()
            arcs.extend((Arc(a, EPSILON, False, m), Arc(m, EPSILON, False, b)))
            build(x.of, m, m)
        elif not isinstance(x, Empty):
            raise ValueError(f"push inverses first: {x}")

    start, final = new(), new()
    build(e, start, final)
    return Nfa(count, tuple(dict.fromkeys(arcs)), start, frozenset([final]))


def invert_nfa(n: Nfa) -> Nfa:
    """The automaton of the inverse: ends swapped, arcs and labels turned round."""
    if len(n.final) != 1:
        raise ValueError("one final state is needed")
    return Nfa(n.states, tuple(Arc(a.to, a.label, not a.inverted if a.label else False, a.q) for a in n.arcs), next(iter(n.final)), frozenset([n.start]))


def drop_epsilon(n: Nfa) -> Nfa:
    """The same language without empty arcs, states renumbered, those that lead nowhere left out."""
    empty = defaultdict(set)
    for a in n.arcs:
        if a.label == EPSILON:
            empty[a.q].add(a.to)

    def closure(q: int) -> set[int]:
        out, todo = {q}, [q]
        while todo:
            for t in empty[todo.pop()] - out:
                out.add(t)
                todo.append(t)
        return out

    by = defaultdict(list)
    for a in n.arcs:
        if a.label != EPSILON:
            by[a.q].append(a)
    seen, todo, arcs, final = {n.start}, [n.start], [], set()
    while todo:
        q = todo.pop()
        reach = closure(q)
        if reach & n.final:
            final.add(q)
        for r in sorted(reach):
            for a in by[r]:
                arcs.append((q, a.label, a.inverted, a.to))
                if a.to not in seen:
                    seen.add(a.to)
                    todo.append(a.to)
    live, grown = set(final), True
    while grown:
        more = {q for q, _, _, t in arcs if t in live} - live
        grown = bool(more)
        live |= more
    live.add(n.start)
    index = {q: i for i, q in enumerate(sorted(live, key=lambda q: (q != n.start, q)))}
    return Nfa(len(index), tuple(sorted({Arc(index[q], label, inv, index[t]) for q, label, inv, t in arcs if q in live and t in live}, key=lambda a: (a.q, a.label, a.inverted, a.to))), 0, frozenset(index[q] for q in final))


def expand(n: Nfa, system: EquationSystem) -> Nfa:
    """Every arc that names a derived relation replaced by a fresh copy of its automaton (reference form, for tests)."""
    arcs, count = [], n.states
    for a in n.arcs:
        if a.label not in system.equations:
            arcs.append(a)
            continue
        copy = compile_nfa(system.equations[a.label])
        copy = invert_nfa(copy) if a.inverted else copy
        arcs += [Arc(a.q, EPSILON, False, copy.start + count), *(Arc(c.q + count, c.label, c.inverted, c.to + count) for c in copy.arcs)]
        arcs += [Arc(f + count, EPSILON, False, a.to) for f in copy.final]
        count += copy.states
    return Nfa(count, tuple(arcs), n.start, n.final)


@dataclass(frozen=True)
class Frame:
    """The automaton of one kind of level: states offset so that no two frames share any; at most one call."""

    arcs: tuple[Arc, ...]
    start: int
    final: frozenset[int]
    calls: tuple[tuple[int, int], ...]  # (state that calls, state returned to)


@dataclass(frozen=True)
class Pile:
    """The frames by level: frames[0], frames[1] ..., then again from `loop` on."""

    frames: tuple[Frame, ...]
    loop: int | None  # None: the last frame calls nothing

    def kind(self, level: int) -> int:
        n = len(self.frames)
        return level if level < n else self.loop + (level - self.loop) % (n - self.loop)


def pile(system: EquationSystem, name: str, inverted: bool = False) -> Pile:
    """The frames of a relation. A level is a counter: copies of automata are never made."""
    frames, kinds, offset, loop = [], [], 0, None
    step: tuple[str, bool] | None = (name, inverted)
    while step is not None:
        if step in kinds:
            loop = kinds.index(step)
            break
        kinds.append(step)
        n = compile_nfa(system.equations[step[0]])
        n = drop_epsilon(invert_nfa(n) if step[1] else n)
        called = {(a.label, a.inverted) for a in n.arcs if a.label in system.equations}
        if len(called) > 1 or sum(w in system.equations for w in names(system.equations[step[0]])) > 1:
            raise ValueError(f"{step[0]} calls more than one relation")
        shift = lambda q: q + offset  # noqa: B023, E731
        frames.append(Frame(
            tuple(Arc(shift(a.q), a.label, a.inverted, shift(a.to)) for a in n.arcs if a.label not in system.equations),
            shift(n.start), frozenset(map(shift, n.final)),
            tuple((shift(a.q), shift(a.to)) for a in n.arcs if a.label in system.equations),
        ))
        offset += n.states
        step = next(iter(called), None)
    return Pile(tuple(frames), loop)
