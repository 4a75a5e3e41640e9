"""Linear recursion: level-counted walks, stop rules, the walk over pairs for cyclic data."""

from __future__ import annotations

import warnings
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walklog.operators.stats import RunStats
from walklog.operators.walk import answers, cut, cut_count, reach_regular, run
from walklog.plans.automaton import pile
from walklog.plans.equations import EquationSystem
from walklog.plans.expr import ID, NONE, Expr, Rel, concat, names, push_inverse, split_linear, union
from walklog.plans.rules import Kind
from walklog.sources.catalog import Catalog


@dataclass(frozen=True)
class MaxLevel:
    """Levels above are not entered; the result may be partial."""

    level: int


def linear_system(name: str, base: Expr, climb: Expr, back: Expr) -> EquationSystem:
    """name = base | climb . name . back"""
    return EquationSystem({name: union(base, concat(climb, Rel(name), back))}, {name: Kind.LINEAR})


def _parts(system: EquationSystem, name: str, direction: str) -> tuple[Expr, Expr, Expr, bool]:
    base, climb, back, turned = split_linear(system.equations[name], name)
    if direction == "backward":
        base, climb, back = push_inverse(~base), push_inverse(~back), push_inverse(~climb)
    return base, climb, back, turned


def climb_arcs(spark: SparkSession, climb: Expr, catalog: Catalog, seeds: DataFrame) -> DataFrame:
    """src, dst: one climb from every term that climbs from the seeds reach."""
    domain = reach_regular(spark, climb.star, catalog, seeds.select("term"))
    return cut(reach_regular(spark, climb, catalog, domain.select("term", F.col("term").alias("src"))).select("src", F.col("term").alias("dst")))


def is_cyclic(arcs: DataFrame) -> bool:
    """Whether arcs remain when terms without incoming arcs are peeled off until none is left."""
    left, n = arcs, arcs.count()
    while n:
        left, m = cut_count(left.join(left.select(F.col("dst").alias("src")).distinct(), "src", "left_semi"))
        if m == n:
            return True
        n = m
    return False


def longest_climb(spark: SparkSession, climb: Expr, catalog: Catalog, seeds: DataFrame) -> int:
    """Length of the longest path of climbs from the seeds; an error on cycles."""
    arcs = climb_arcs(spark, climb, catalog, seeds)
    if is_cyclic(arcs):
        raise ValueError("climbs form a cycle")
    at, k = seeds.select("term").distinct(), 0
    while True:
        at, n = cut_count(at.join(arcs, F.col("term") == F.col("src")).select(F.col("dst").alias("term")).distinct())
        if not n:
            return k
        k += 1


def solve_linear(spark: SparkSession, system: EquationSystem, name: str, catalog: Catalog, seeds: DataFrame, stop: str | MaxLevel = "auto", schedule: str = "frontier", direction: str = "forward", stats: RunStats | None = None, with_iteration: bool = False) -> DataFrame:
    """Terms related to the seeds. Columns of seeds beside term travel along.

    stop: 'no_entry' (nothing enters the newest level: exact, never ends where climbs form a cycle with entries),
    'pair_bound' (as many levels as there are pairs of climbing and returning terms), 'gap' (as the method states it;
    may stop early), MaxLevel, or 'auto', which looks for cycles and then takes no_entry or the walk over pairs.
    """
    stats = stats if stats is not None else RunStats()
    extra = [c for c in seeds.columns if c != "term"]
    p = pile(system, name, direction == "backward")
    if p.loop is None:
        stop = "no_entry"
    cap, rule = None, None
    if stop == "auto":
        if len(p.frames) == 1 and p.loop == 0:
            base, climb, back, _ = _parts(system, name, direction)
            if climb == ID or back == ID or is_cyclic(climb_arcs(spark, climb, catalog, seeds)):
                return solve_linear_pairs(spark, base, climb, back, catalog, seeds, stats).drop("depth").distinct()
            stop = "no_entry"
        else:
            stop = "pair_bound" if _entries_cyclic(spark, system, p, name, direction, catalog, seeds) else "no_entry"
    if stop == "pair_bound":
        cap = pair_bound(spark, system, name, catalog, seeds, direction)
    elif isinstance(stop, MaxLevel):
        cap = stop.level
    elif stop == "gap":
        warnings.warn("the gap rule may stop before the last answer", stacklevel=2)
        schedule, rule, stats.partial = "iteration", _gap(p), True  # it can't tell whether it stopped early
    elif stop != "no_entry":
        raise ValueError(f"no stop rule {stop!r}")
    if schedule == "two_sweep":
        return two_sweep(spark, system, name, catalog, seeds, direction, stats)
    nodes = run(p, catalog, seeds, stats, cap, schedule, rule, depth=with_iteration)
    out = answers(p, nodes)
    if with_iteration:
        if schedule != "iteration":
            raise ValueError("iterations are told apart by schedule='iteration'")
        out = out.groupBy(*extra, "term").agg(F.min("iteration").alias("iteration"))
        stats.answers_by_iteration = {r["iteration"]: r["count"] for r in out.groupBy("iteration").count().collect()}
        stats.last_answer_iteration = max(stats.answers_by_iteration, default=0)
        return out
    return out.select(*extra, "term").distinct()


def _entries_cyclic(spark, system, p, name, direction, catalog, seeds) -> bool:
    """Whether a term can enter a level again and again, for relations that call another one or their own inverse.

    Climbs of frames that alternate are taken together: one climb in either direction is one arc.
    """
    called = next(w for w in names(system.equations[name]) if w in system.equations)
    base, climb, back, turned = _parts(system, called, "forward")
    terms = seeds.select("term")
    turn = direction == "backward"
    if called != name:
        _, before, after, crossed = split_linear(system.equations[name], called)
        enter = push_inverse(~after) if turn else before
        terms, turn = reach_regular(spark, enter, catalog, terms), turn != crossed
    if turned:
        climb = climb | push_inverse(~back)
    elif turn:
        climb = push_inverse(~back)
    return climb == ID or is_cyclic(climb_arcs(spark, climb, catalog, terms))


def pair_bound(spark, system, name, catalog, seeds, direction="forward") -> int:
    """Terms that climb, times terms that return: a shortest derivation repeats no such pair."""
    p = pile(system, name, direction == "backward")
    called = [w for w in names(system.equations[name]) if w in system.equations]
    target, terms = called[0] if called else name, seeds.select("term")
    base, climb, back, turned = _parts(system, target, "forward")
    if turned or direction == "backward" or target != name:
        # either side may be climbed: both count
        climb, back, base = climb | ~back, back | ~climb, base | ~base
    if target != name:
        _, before, after, _ = split_linear(system.equations[name], target)
        terms = reach_regular(spark, before | ~after, catalog, terms)
    domain = reach_regular(spark, climb.star, catalog, terms)
    ends = reach_regular(spark, base * back.star, catalog, domain)
    return max(1, domain.count()) * max(1, ends.count()) + len(p.frames)


def _gap(p):
    entry = p.frames[-1].start

    def decide(stats: RunStats, visited: DataFrame) -> bool:
        done = answers(p, visited).groupBy("term").agg(F.min("iteration").alias("i")).agg(F.max("i")).first()[0] or 0
        domain = visited.where(F.col("q") == entry).select("term").distinct().count()
        return stats.iterations - done > domain

    return decide


def two_sweep(spark, system, name, catalog, seeds, direction="forward", stats: RunStats | None = None) -> DataFrame:
    """Climb completely, then come down once: answers of level k join what level k + 1 gave."""
    stats = stats if stats is not None else RunStats()
    base, climb, back, turned = _parts(system, name, direction)
    if turned:
        raise ValueError("an inverted call alternates directions; use the frontier schedule")
    if climb == ID or is_cyclic(climb_arcs(spark, climb, catalog, seeds)):
        raise ValueError("climbs form a cycle: climbing completely would never end")
    extra = [c for c in seeds.columns if c != "term"]
    levels, (at, n) = [], cut_count(seeds.distinct())
    while n:
        levels.append(at)
        at, n = cut_count(reach_regular(spark, climb, catalog, at, stats))
    stats.iterations = len(levels)
    out = None
    for k in range(len(levels) - 1, -1, -1):
        here = reach_regular(spark, base, catalog, levels[k], stats) if base != NONE else levels[k].limit(0)
        if out is not None:
            here = here.union(reach_regular(spark, back, catalog, out, stats).select(*here.columns)).distinct()
        out = cut(here)
    return (out if out is not None else seeds).select(*extra, "term")


def solve_linear_pairs(spark, base: Expr, climb: Expr, back: Expr, catalog: Catalog, seeds: DataFrame, stats: RunStats | None = None) -> DataFrame:
    """The exact fixpoint over pairs, restricted to terms that climbs reach: ends on any data.

    depth of an answer is the least number of calls that derive it.
    """
    stats = stats if stats is not None else RunStats()
    stats.state_arity = 2
    extra = [c for c in seeds.columns if c != "term"]
    arcs = climb_arcs(spark, climb, catalog, seeds)
    domain = cut(arcs.select(F.col("src").alias("term")).union(arcs.select(F.col("dst").alias("term"))).union(seeds.select("term")).distinct())
    delta, n = cut_count(reach_regular(spark, base, catalog, domain.select("term", F.col("term").alias("x"))).select("x", F.col("term").alias("y"), F.lit(0).alias("depth")))
    returns = climb_arcs(spark, back, catalog, delta.select(F.col("y").alias("term")).distinct()).select(F.col("src").alias("y"), F.col("dst").alias("z"))
    whole, depth = delta, 0
    while n:
        stats.rounds, stats.nodes, depth = stats.rounds + 1, stats.nodes + n, depth + 1
        up = delta.join(arcs, F.col("x") == F.col("dst")).select(F.col("src").alias("x"), "y")
        down, m = cut_count(up.join(returns, "y").select("x", F.col("z").alias("y")))
        stats.firings += m
        delta, n = cut_count(down.distinct().join(whole.select("x", "y"), ["x", "y"], "left_anti").select("x", "y", F.lit(depth).alias("depth")))
        if n:
            whole = cut(whole.union(delta))
    stats.iterations = depth
    if stats.detail:  # the base of all reached terms, climbs and returns as they were listed
        stats.facts += arcs.count() + returns.count() + whole.where("depth = 0").count()
    out = seeds.join(whole, F.col("term") == F.col("x")).select(*extra, F.col("y").alias("term"), "depth")
    return out


def run_program(spark, system: EquationSystem, name: str, catalog: Catalog, seeds: DataFrame, stats: RunStats | None = None, direction: str = "forward", stop="auto") -> DataFrame:
    """Answers of any derived relation with an equation."""
    extra = [c for c in seeds.columns if c != "term"]
    if system.kinds[name] is Kind.UNSUPPORTED:
        if system.program is None:
            raise ValueError(f"{name} has no equation that can be walked, and no rules are known; use a pair strategy")
        pairs = program_fixpoint(system, catalog, seeds.select("term"), stats)[name]
        ends = ("src", "dst") if direction == "forward" else ("dst", "src")
        found = pairs.select(F.col(ends[0]).alias("term"), F.col(ends[1]).alias("__to"))
        return seeds.join(found, "term").select(*extra, F.col("__to").alias("term")).distinct()
    e = system.equations[name]
    if not any(n in system.equations for n in names(e)):
        return reach_regular(spark, e, catalog, seeds, stats, direction)
    return solve_linear(spark, system, name, catalog, seeds, stop, direction=direction, stats=stats).select(*extra, "term")


def program_fixpoint(system: EquationSystem, catalog: Catalog, domain: DataFrame, stats: RunStats | None = None) -> dict[str, DataFrame]:
    """All pairs (src, dst) of every derived relation of a program, bottom up: each round, only rules that meet a new pair fire.

    For programs that no walk answers: two calls in a rule, or several rules that call the relation between different
    parts. Base relations must be listable; an identity rule holds on the terms of domain.
    """
    stats = stats if stats is not None else RunStats()
    stats.state_arity = 2
    names_ = system.program.derived
    same = cut(domain.select(F.col("term").alias("src"), F.col("term").alias("dst")).distinct())
    every = {n: same.limit(0) for n in names_}
    new: dict[str, DataFrame | None] = dict.fromkeys(names_)
    first = True
    while first or any(d is not None for d in new.values()):
        stats.rounds += 1
        made: dict[str, list[DataFrame]] = {n: [] for n in names_}
        for r in system.program.rules:
            own = [i for i, w in enumerate(r.body) if w in names_]
            # one atom takes the new pairs, the others all of them; without derived atoms a rule fires once
            for i in own if not first else [None] if not own else []:
                if i is not None and new[r.body[i]] is None:
                    continue
                parts = [(new if k == i else every)[w] if w in names_ else catalog.pairs(w) for k, w in enumerate(r.body)]
                out = same if not parts else parts[0].select("src", "dst")
                for p in parts[1:]:
                    step = p.select(F.col("src").alias("__key"), F.col("dst").alias("__to"))
                    out = out.join(step, F.col("dst") == F.col("__key")).select("src", F.col("__to").alias("dst"))
                made[r.head].append(out.select(F.col("dst").alias("src"), F.col("src").alias("dst")) if r.flipped else out)
        fresh: dict[str, DataFrame | None] = dict.fromkeys(names_)
        for n, parts in made.items():
            if parts:
                found, m = cut_count(reduce(DataFrame.union, parts))
                stats.firings += m
                delta, k = cut_count(found.distinct().join(every[n], ["src", "dst"], "left_anti"))
                if k:
                    fresh[n] = delta
                    stats.nodes += k
        for n, d in fresh.items():
            if d is not None:
                every[n] = cut(every[n].union(d))
        new, first = fresh, False
    return every


def same_generation(spark, catalog: Catalog, parent: str, seeds: DataFrame, stats: RunStats | None = None, stop="auto") -> DataFrame:
    """People as many generations below a common ancestor as the seeds, themselves included."""
    return solve_linear(spark, linear_system("sg", ID, Rel(parent), ~Rel(parent)), "sg", catalog, seeds, stop, stats=stats)
