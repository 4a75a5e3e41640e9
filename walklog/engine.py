"""One object for a session, its relations and a program: views in SQL, answers by name, and what a query would do."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from walklog.operators.linear import run_program
from walklog.operators.stats import RunStats
from walklog.operators.walk import reach_regular, seeds_of
from walklog.plans.automaton import compile_nfa, drop_epsilon, pile
from walklog.plans.equations import check_conditions, to_equations
from walklog.plans.expr import Concat, Empty, Expr, Identity, Inv, Rel, Star, Union, names
from walklog.plans.rules import Kind, parse_program
from walklog.sources.catalog import BaseRelation, Catalog


def show(e: Expr) -> str:
    """An expression as text: . composition, | union, * closure, ~ inverse, id the identity."""
    inner = lambda x: f"({show(x)})" if isinstance(x, Union | Concat) else show(x)
    if isinstance(e, Rel):
        return e.name
    if isinstance(e, Inv):
        return "~" + inner(e.of)
    if isinstance(e, Star):
        return inner(e.of) + "*"
    if isinstance(e, Concat):
        return " . ".join(f"({show(p)})" if isinstance(p, Union) else show(p) for p in e.parts)
    if isinstance(e, Union):
        return " | ".join(map(show, e.parts))
    return "id" if isinstance(e, Identity) else "none" if isinstance(e, Empty) else str(e)


class Engine:
    """Relations are registered by name, rules are added as text, queries are asked by the name of a relation."""

    _QUERY = re.compile(r"\s*([A-Za-z_]\w*)\s*\(\s*(.+?)\s*,\s*(.+?)\s*\)\s*")

    def __init__(self, spark: SparkSession, rules: str = ""):
        self.spark, self.rules, self.catalog = spark, rules, Catalog()
        self.system = to_equations(parse_program(rules))

    def relation(self, name: str, pairs: DataFrame, src: str = "src", dst: str = "dst", view: bool = True) -> Engine:
        """Register stored pairs, for walks and, as a temporary view of src and dst, for SQL."""
        own = BaseRelation.of(pairs, src, dst)
        self.catalog.add(name, own)
        if view:
            own.pairs.createOrReplaceTempView(name)
        return self

    def ask(self, name: str, seeds: DataFrame, direction: str = "forward", stats: RunStats | None = None) -> DataFrame:
        """Terms related to the seeds (column term; further columns travel along)."""
        if name in self.system.equations:
            return run_program(self.spark, self.system, name, self.catalog, seeds, stats, direction)
        return reach_regular(self.spark, Rel(name), self.catalog, seeds, stats, direction)

    def query(self, text: str) -> DataFrame:
        """A goal with one constant, like p(7, Y) or p(X, 'a'): the terms for its variable."""
        m = self._QUERY.fullmatch(text)
        if not m:
            raise ValueError(f"not a goal: {text!r}")
        name, *ends = m.groups()
        fixed = [not re.fullmatch(r"[A-Z_]\w*", x) for x in ends]
        if sum(fixed) != 1:
            raise ValueError("one of the two arguments must be a constant")
        raw = ends[fixed.index(True)]
        value, kind = (raw[1:-1], "string") if raw[0] in "'\"" else (int(raw), "bigint")
        return self.ask(name, seeds_of(self.spark, [value], kind), "forward" if fixed[0] else "backward")

    def walk(self, name: str, view: str, source: str) -> DataFrame:
        """All answers for the terms of a view's column, as a view of source and term for SQL."""
        seeds = self.spark.table(source)
        seeds = seeds.select(seeds.columns[0]).distinct().toDF("term").selectExpr("term", "term as source")
        out = self.ask(name, seeds).select("source", "term")
        out.createOrReplaceTempView(view)
        return out

    def explain(self, name: str) -> str:
        """The equation, its kind, what speaks against a walk, the automata of its levels, and how it is evaluated."""
        if name not in self.system.equations:
            return f"{name}: a stored relation"
        e, kind = self.system.equations[name], self.system.kinds[name]
        lines = [f"{name} = {show(e)}", f"kind: {kind.value}"]
        lines += [f"condition: {v.condition}" for v in check_conditions(self.system) if v.name == name]
        if kind is Kind.UNSUPPORTED:
            return "\n".join([*lines, "evaluated bottom up over pairs"])
        if not any(w in self.system.equations for w in names(e)):
            n = drop_epsilon(compile_nfa(e))
            arcs = [f"  {a.q} -{'~' if a.inverted else ''}{a.label}-> {a.to}" for a in n.arcs]
            return "\n".join([*lines, f"automaton: start {n.start}, final {sorted(n.final)}", *arcs, "evaluated by one walk over (state, term)"])
        p = pile(self.system, name)
        for k, f in enumerate(p.frames):
            lines.append(f"level {k}{' and on' if k == p.loop else ''}: start {f.start}, final {sorted(f.final)}")
            lines += [f"  {a.q} -{'~' if a.inverted else ''}{a.label}-> {a.to}" for a in f.arcs] + [f"  {a} calls the next level, back at {b}" for a, b in f.calls]
        return "\n".join([*lines, "evaluated by a walk over (level, state, term)"])
