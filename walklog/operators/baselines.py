"""Other strategies for p = base | climb . p . back, over pairs; what walks are compared with.

Every function takes a Form and the seeds (column term) and returns the answers (column term). Those that remember what
they derived end on any data. Those that count climbs refuse climbs that form a cycle, and recursion without a climb,
with a ValueError; given a cap they stop there, and stats.partial says whether something was left.

Counters: firings are rows that joins with facts make, before repeats go; nodes are the rows kept; facts (where
stats.detail asks for them) are the distinct facts that took part in a firing.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field
from functools import reduce
from threading import Lock

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from walklog.operators import rows, sharing
from walklog.operators.linear import is_cyclic
from walklog.operators.sharing import Shared, Steps, later
from walklog.operators.stats import RunStats
from walklog.operators.walk import cut, cut_count, metric, reach_regular
from walklog.plans.expr import Rel
from walklog.sources.catalog import BaseRelation, Catalog


@dataclass(frozen=True)
class Form:
    """Three stored relations (src, dst). None as climb or back: the identity (right- or left-linear recursion).

    naive, semi_naive and push_selection also take a tuple of relations as back: these are followed one after another.
    """

    base: DataFrame
    climb: DataFrame | None
    back: Steps
    #: by seeds, whether climbs from them form a cycle: several strategies ask this of one form.
    cyclic: dict[DataFrame, bool] = field(default_factory=dict, repr=False, compare=False)
    asking: Lock = field(default_factory=Lock, repr=False, compare=False)
    #: without a climb, the facts as blocks of first terms: several strategies work on these.
    nets: list[rows.Net] = field(default_factory=list, repr=False, compare=False)


def compose(a: DataFrame, b: DataFrame | None) -> DataFrame:
    if b is None:
        return a
    right = b.select(F.col("src").alias("__key"), F.col("dst").alias("__to"))
    return a.join(right, F.col("dst") == F.col("__key")).select("src", F.col("__to").alias("dst"))


def _before(a: DataFrame | None, b: DataFrame) -> DataFrame:
    return b if a is None else compose(a, b)


def _fired(made: DataFrame, then: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, int, int]:
    """What is left of some rows, its number, and how many rows there were before, counted as they pass."""
    seen = Observation()
    out, n = cut_count(then(made.observe(seen, F.count(F.lit(1)).alias("m"))))
    return out, n, metric(seen, "m") or made.count()  # a plan that ends empty may lose what it counted before


def _from(seeds: DataFrame, pairs: DataFrame) -> DataFrame:
    return pairs.join(seeds.select(F.col("term").alias("src")).distinct(), "src", "left_semi").select(F.col("dst").alias("term")).distinct()


def _image(terms: DataFrame, pairs: DataFrame | None) -> DataFrame:
    """terms with `term` replaced; other columns stay."""
    return terms if pairs is None else BaseRelation(pairs).step(terms, False, False)


def _met(pairs: DataFrame | None, end: str, terms: DataFrame) -> int:
    """Distinct facts with a term (column term) at one end."""
    return 0 if pairs is None else pairs.select("src", "dst").distinct().join(terms.select(F.col("term").alias(end)).distinct(), end, "left_semi").count()


def _facts(stats: RunStats, form: Form, every: DataFrame, asked: DataFrame | None = None) -> None:
    """Facts of a bottom-up run that derived all pairs of `every`. asked: terms for which climbs were looked up before."""
    if not stats.detail:
        return
    stats.facts += form.base.select("src", "dst").distinct().count()
    if asked is not None:
        stats.facts += _met(form.climb, "src", asked)
    else:
        stats.facts += _met(form.climb, "dst", every.select(F.col("src").alias("term")))
    ends = every if form.climb is None else compose(form.climb, every)
    stats.facts += _met(form.back, "src", ends.select(F.col("dst").alias("term")))


def _shared_facts(stats: RunStats, form: Form, every: Shared, asked: DataFrame | None = None) -> None:
    """As _facts, where the pairs are kept by classes."""
    if not stats.detail:
        return
    stats.facts += form.base.select("src", "dst").distinct().count()
    if asked is not None:
        stats.facts += _met(form.climb, "src", asked)
    else:
        stats.facts += _met(form.climb, "dst", every.member.select(F.col("src").alias("term")))
    ends = every.member.select(F.col("src").alias("term")) if form.climb is None else form.climb.select(F.col("dst").alias("term"))
    terms = every.from_(ends)
    for back in sharing.hops(form.back):
        stats.facts += _met(back, "src", terms)
        terms = _image(terms, back).distinct()


def _by_rows(form: Form, how: str, seeds: DataFrame, stats: RunStats) -> DataFrame:
    """Without a climb, each first term on its own: their sets seldom agree, so pairs are bits."""
    with form.asking:
        if not form.nets:
            form.nets.append(rows.Net.of(form.base, form.back))
    answers, ends = rows.whole(form.nets[0], how, seeds, stats)
    if stats.detail:
        stats.facts += form.base.select("src", "dst").distinct().count() + _met(form.back, "src", ends)
    return answers


def naive(form: Form, seeds: DataFrame, stats: RunStats | None = None, asked: DataFrame | None = None) -> DataFrame:
    """Everything derived anew from everything, until nothing changes; the seeds are chosen last."""
    stats = stats if stats is not None else RunStats()
    stats.state_arity = 2
    if form.climb is None and isinstance(form.back, DataFrame):
        return _by_rows(form, "naive", seeds, stats)
    given, base = form.base.count(), form.base.select("src", "dst").distinct()
    if not isinstance(form.back, tuple):
        return _naive_apart(form, given, cut(base), stats, asked).from_(seeds)
    now, fired = Shared.of(base), []
    n = now.count()
    while True:
        stats.rounds += 1
        k, now = sharing.fire(form.climb, now, form.back, base)
        fired.append(k)
        stats.nodes = m = now.count()
        if m == n:
            break
        n = m
    stats.firings += sum(given + k.result() for k in fired)
    _shared_facts(stats, form, now, asked)
    return now.from_(seeds)


def _naive_apart(form: Form, given: int, base: DataFrame, stats: RunStats, asked: DataFrame | None) -> Shared:
    """naive with the base facts apart, as rows: what rules give is shared by many terms, base facts seldom are. Those that
    rules have given too are left to these: else a term's set would be named by its own base facts too, and not be shared."""
    total = left = n = base.count()
    now = begun = Shared.of(base)
    fired = []
    while True:
        stats.rounds += 1
        k, made = sharing.fire(form.climb, now, form.back)
        fired.append(k)
        m = later(made.count)
        both, again = cut_count(made.among(base))
        stats.nodes = m = total + m.result() - again
        if m == n:
            break
        if total - again != left:  # what rules give never shrinks: as many left are the same ones
            left = total - again
            begun = Shared.of(base.join(both, ["src", "dst"], "left_anti")) if left else None
        n, now = m, made if begun is None else begun.beside(made)
    every = made.with_(base)
    _shared_facts(stats, form, every, asked)
    stats.firings += sum(given + k.result() for k in fired)
    return every


def semi_naive(form: Form, seeds: DataFrame, stats: RunStats | None = None, asked: DataFrame | None = None) -> DataFrame:
    """Only what is new joins again; the seeds are chosen last."""
    if form.climb is None and isinstance(form.back, DataFrame):
        return _by_rows(form, "semi_naive", seeds, stats if stats is not None else RunStats())
    return _fixpoint(form, form.base, stats, asked).from_(seeds)


def _fixpoint(form: Form, base: DataFrame, stats: RunStats | None = None, asked: DataFrame | None = None) -> Shared:
    stats = stats if stats is not None else RunStats()
    stats.state_arity = 2
    if form.climb is not None and not isinstance(form.back, tuple):
        return _fixpoint_apart(form, cut(base.select("src", "dst").distinct()), stats, asked)
    every = delta = Shared.of(base)
    n, fired = every.count(), []
    stats.firings += n
    while n:
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        k, made = sharing.fire(form.climb, delta, form.back)
        fired.append(k)
        delta = sharing.without(made, every)
        n = delta.count()
        every = sharing.together(every, delta) if n else every
    stats.firings += sum(k.result() for k in fired)
    _shared_facts(stats, Form(base, form.climb, form.back), every, asked)
    return every


def _fixpoint_apart(form: Form, base: DataFrame, stats: RunStats, asked: DataFrame | None) -> Shared:
    """_fixpoint with the base facts apart, as rows: sets that many terms share stay whole where each term's own base fact
    is known before. New pairs of a round hold base facts again; what rules make of these was made in the first round, so
    only the counters leave them out."""
    new, known, n, fired, twice = Shared.of(base), None, base.count(), [], []
    stats.firings += n
    while n:
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        k, made = sharing.fire(form.climb, new, form.back)
        fired.append(k)
        known = known and known.result()
        new = made if known is None else sharing.without(made, known)
        m = later(new.count)
        again, k = cut_count(new.among(base))
        n = m.result() - k
        if n:  # what is known by then is needed after the next round's firing
            twice.append(later(lambda again=again: sharing.fired_by(form.climb, again, form.back)))
            known = later(lambda old=known, new=new: new if old is None else sharing.together(old, new))
    stats.firings += sum(k.result() for k in fired) - sum(k.result() for k in twice)
    every = Shared.of(base) if known is None else known.with_(base)
    _shared_facts(stats, Form(base, form.climb, form.back), every, asked)
    return every


def _naive_pairs(form: Form, seeds: DataFrame, stats: RunStats | None = None, asked: DataFrame | None = None) -> DataFrame:
    """naive with its pairs as rows: fewer jobs a round where the asked terms are few."""
    stats = stats if stats is not None else RunStats()
    stats.state_arity = 2
    now, n = cut_count(form.base.select("src", "dst").distinct())
    while True:
        stats.rounds += 1
        now, m, k = _fired(form.base.select("src", "dst").unionByName(compose(_before(form.climb, now), form.back)), DataFrame.distinct)
        stats.firings += k
        stats.nodes = m
        if m == n:
            break
        n = m
    _facts(stats, form, now, asked)
    return _from(seeds, now)


def _fixpoint_pairs(form: Form, base: DataFrame, stats: RunStats | None = None, asked: DataFrame | None = None) -> DataFrame:
    """_fixpoint with its pairs as rows: fewer jobs a round where the asked terms are few."""
    stats = stats if stats is not None else RunStats()
    stats.state_arity = 2
    every, n = cut_count(base.select("src", "dst").distinct())
    delta = every
    stats.firings += n
    while n:
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        delta, n, m = _fired(compose(_before(form.climb, delta), form.back), lambda made: made.distinct().join(every, ["src", "dst"], "left_anti"))
        stats.firings += m
        every = cut(every.union(delta)) if n else every
    _facts(stats, Form(base, form.climb, form.back), every, asked)
    return every


def _ask(form: Form, seeds: DataFrame, stats: RunStats, again: bool) -> DataFrame:
    """The terms that a query can ask for. again: all that is known is looked up anew each round."""
    asked, n = cut_count(seeds.select("term").distinct())
    new = asked
    while n and form.climb is not None:
        stats.rounds += 1
        new, n, m = _fired(_image(asked if again else new, form.climb), lambda made: made.distinct().join(asked, "term", "left_anti"))
        stats.firings += m
        asked = cut(asked.union(new)) if n else asked
    stats.nodes += asked.count()
    return asked


def _only(form: Form, asked: DataFrame) -> Form:
    src = asked.select(F.col("term").alias("src"))
    keep = lambda d: None if d is None else d.join(src, "src", "left_semi")
    return Form(keep(form.base), keep(form.climb), form.back)


def query_subquery(form: Form, seeds: DataFrame, mode: str = "iterative", stats: RunStats | None = None) -> DataFrame:
    """Top-down: subqueries (terms asked for) and their answers, in turn. 'iterative' evaluates all of them each round
    again, 'recursive' goes on from new subqueries and new answers only."""
    stats = stats if stats is not None else RunStats()
    stats.state_arity = 2
    if mode == "iterative":
        asked = _ask(form, seeds, stats, True)
        kept = stats.nodes
        out = _naive_pairs(_only(form, asked), seeds, stats, asked)
        stats.nodes += kept
        return out
    # answers of a subquery go on to the subqueries that asked for it as soon as they are there
    asked, n = cut_count(seeds.select("term").distinct())
    every, new, fresh = None, asked, None
    while n:
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        begun = form.base.join(new.select(F.col("term").alias("src")), "src", "left_semi").select("src", "dst")
        if form.climb is not None:
            new, n1, m = _fired(_image(new, form.climb), lambda made: made.distinct().join(asked, "term", "left_anti"))
            stats.firings += m
            up = form.climb.join(cut(asked.union(new) if n1 else asked).select(F.col("term").alias("src")), "src", "left_semi")
        else:
            new, n1, up = new.limit(0), 0, None
        passed = begun if fresh is None else begun.unionByName(compose(_before(up, fresh), form.back))
        fresh, n2, m = _fired(passed, lambda made: made.distinct() if every is None else made.distinct().join(every, ["src", "dst"], "left_anti"))
        stats.firings += m
        if n1:
            asked = cut(asked.union(new))
            # a new subquery may be answered by what another one found already
        every = fresh if every is None else cut(every.union(fresh)) if n2 else every
        fresh = every if n1 else fresh
        n = n1 + n2
    _facts(stats, _only(form, asked), every, asked)
    return _from(seeds, every)


def _ends(form: Form, seeds: DataFrame, cap: int | None) -> None:
    """Refuse what counting climbs would never end on."""
    if cap is not None:
        return
    if form.climb is None:
        raise ValueError("without a climb there is nothing to count: the recursion has no last level")
    with form.asking:
        if seeds not in form.cyclic:
            reached = reach_regular(None, Rel("climb").star, Catalog({"climb": BaseRelation(form.climb)}), seeds.select("term"))
            form.cyclic[seeds] = is_cyclic(cut(form.climb.select("src", "dst").distinct().join(reached.select(F.col("term").alias("src")), "src", "left_semi")))
    if form.cyclic[seeds]:
        raise ValueError("climbs form a cycle: levels would never end")


def _levels(form: Form, at: DataFrame, stats: RunStats, cap: int | None, next_: str = "level + 1", mark: str = "level") -> list[DataFrame]:
    """The terms of each number of climbs; further columns travel along."""
    out, (up, n) = [], cut_count(at.distinct())
    while n:
        if cap is not None and len(out) > cap:
            stats.partial = True
            break
        out.append(up)
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        up, n, m = _fired(_image(up, form.climb).withColumn(mark, F.expr(next_)), DataFrame.distinct)
        stats.firings += m
    return out


def _come_down(form: Form, levels: list[DataFrame], stats: RunStats, mark: str, less: str) -> list[DataFrame]:
    """Cross the base from every level and come down together; the rows of each level, the ground's last."""
    out: list[DataFrame] = []
    for at in reversed(levels):
        here = _image(at, form.base)
        if out:
            here = here.union(_image(out[-1], form.back).withColumn(mark, F.expr(less)).select(*here.columns))
        down, n, m = _fired(here, DataFrame.distinct)
        stats.firings += m
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        out.append(down)
    return out


def _level_facts(stats: RunStats, form: Form, ups: list[DataFrame], downs: list[DataFrame]) -> None:
    """Facts of a run by levels: climbs and the base from all terms that were climbed to, returns from all above the ground."""
    if stats.detail:
        up = reduce(DataFrame.union, (u.select("term") for u in ups))
        stats.facts += _met(form.climb, "src", up) + _met(form.base, "src", up)
        if len(downs) > 1:
            stats.facts += _met(form.back, "src", reduce(DataFrame.union, (d.select("term") for d in downs[:-1])))


def level_by_level(form: Form, seeds: DataFrame, stats: RunStats | None = None, cap: int | None = None) -> DataFrame:
    """For every depth on its own: climb so often, cross the base, come back so often. Unary intermediates, no sharing."""
    stats = stats if stats is not None else RunStats()
    _ends(form, seeds, cap)
    levels = _levels(form, seeds.select("term", F.lit(0).alias("level")), stats, cap)
    found, passed = None, []
    for k, at in enumerate(levels):
        down, _, m = _fired(_image(at.select("term"), form.base), DataFrame.distinct)
        stats.firings += m
        for _ in range(k):
            passed.append(down)
            down, _, m = _fired(_image(down, form.back), DataFrame.distinct)
            stats.firings, stats.rounds, stats.nodes = stats.firings + m, stats.rounds + 1, stats.nodes + m
        found = down if found is None else cut(found.union(down).distinct())
        stats.iterations = k + 1
    _level_facts(stats, form, levels, [*passed, found])
    return found.distinct()


def fact_expansion(form: Form, seeds: DataFrame, stats: RunStats | None = None) -> DataFrame:
    """Facts that a query can touch are gathered along the rules first, then fired: climbs from the seeds, the base from
    all terms climbed to, returns from all that the base or a return leads to. An approximation of its idea."""
    stats = stats if stats is not None else RunStats()
    catalog = Catalog({n: BaseRelation(d) for n, d in (("base", form.base), ("climb", form.climb), ("back", form.back)) if d is not None})
    up = cut(seeds.select("term").distinct() if form.climb is None else reach_regular(None, Rel("climb").star, catalog, seeds.select("term"), stats))
    own = _only(form, up)
    if form.back is not None:
        down = reach_regular(None, Rel("base") * Rel("back").star, catalog, up, stats)
        own = Form(own.base, own.climb, form.back.join(down.select(F.col("term").alias("src")).distinct(), "src", "left_semi"))
    out = _from(seeds, _fixpoint_pairs(own, own.base, stats))
    if stats.detail:  # what was gathered was read, fired or not
        stats.facts = sum(d.select("src", "dst").distinct().count() for d in (own.base, own.climb, own.back) if d is not None)
    return out


def top_down_bag(form: Form, seeds: DataFrame, max_depth: int | None = None, stats: RunStats | None = None) -> DataFrame:
    """Proof by proof: nothing is remembered, each answer comes as often as it has proofs (column term, repeated)."""
    stats = stats if stats is not None else RunStats()
    _ends(form, seeds, max_depth)
    (at, n), out, ups, downs, k = cut_count(seeds.select("term").distinct()), None, [], [], 0
    while n:
        if max_depth is not None and k > max_depth:
            stats.partial = True
            break
        ups.append(at)
        down, m = cut_count(_image(at, form.base))
        stats.firings += m
        for _ in range(k):
            downs.append(down)
            down, m = cut_count(_image(down, form.back))
            stats.firings += m
        stats.nodes += n + m
        out = down if out is None else out.union(down)
        at, n = cut_count(_image(at, form.climb))
        stats.firings += n
        stats.rounds, k = stats.rounds + k + 1, k + 1
    _level_facts(stats, form, ups, [*downs, out])
    return out


def push_selection(form: Form, seeds: DataFrame, stats: RunStats | None = None) -> DataFrame:
    """The seeds move inside the fixpoint where recursion keeps the bound column: only without a climb."""
    if form.climb is not None:
        raise ValueError("the bound column changes in the recursion; it can't be chosen first")
    only = seeds.select(F.col("term").alias("src")).distinct()
    return _fixpoint(form, form.base.join(only, "src", "left_semi"), stats).from_(seeds)


def static_filter(form: Form, seeds: DataFrame, stats: RunStats | None = None) -> DataFrame:
    """Filters fixed beforehand: base facts whose first term is a seed or some climb's end, climbs that lead to a base
    fact or a climb, returns from a term that the base or a return gives."""
    if form.climb is None:
        return push_selection(form, seeds, stats)
    end = lambda d, of, as_: d.select(F.col(of).alias(as_))
    base = form.base.join(end(form.climb, "dst", "src").union(seeds.select(F.col("term").alias("src"))).distinct(), "src", "left_semi")
    climb = form.climb.join(end(base, "src", "dst").union(end(form.climb, "src", "dst")).distinct(), "dst", "left_semi")
    back = form.back if form.back is None else form.back.join(end(base, "dst", "src").union(end(form.back, "dst", "src")).distinct(), "src", "left_semi")
    return semi_naive(Form(cut(base.select("src", "dst")), cut(climb.select("src", "dst")), back if back is None else cut(back.select("src", "dst"))), seeds, stats)


def magic_sets(form: Form, seeds: DataFrame, stats: RunStats | None = None) -> DataFrame:
    """The terms a query can ask for are computed first; facts about others stay out of the bottom-up run."""
    stats = stats if stats is not None else RunStats()
    magic = _ask(form, seeds, stats, False)
    own = _only(form, magic)
    return _from(seeds, _fixpoint_pairs(own, own.base, stats, magic if form.climb is not None else None))


def counting(form: Form, seeds: DataFrame, stats: RunStats | None = None, cap: int | None = None) -> DataFrame:
    """Climb with the number of climbs, come down as often: (level, term) rows."""
    stats = stats if stats is not None else RunStats()
    _ends(form, seeds, cap)
    levels = _levels(form, seeds.select("term", F.lit(0).alias("level")), stats, cap)
    downs = _come_down(form, levels, stats, "level", "level - 1")
    _level_facts(stats, form, levels, downs)
    return downs[-1].select("term").distinct()


def _turn(form: Form) -> Form:
    inverse = lambda d: None if d is None else d.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return Form(inverse(form.base), inverse(form.back), inverse(form.climb))


def reverse_counting(form: Form, seeds: DataFrame, stats: RunStats | None = None, cap: int | None = None) -> DataFrame:
    """From the candidates' side: for every term that may be an answer, count back and see whether a seed is met."""
    stats = stats if stats is not None else RunStats()
    candidates = form.base.select(F.col("dst").alias("term"))
    if form.back is not None:
        candidates = candidates.union(form.back.select(F.col("dst").alias("term")))
    turned, candidates = _turn(form), cut(candidates.distinct())
    _ends(turned, candidates, cap)
    levels = _levels(turned, candidates.select("term", F.col("term").alias("of"), F.lit(0).alias("level")), stats, cap)
    now, terms, fired, kept = None, [], [], []
    start = lambda at: later(lambda: cut_count(_image(at.select("term", "of"), turned.base).select(F.col("term").alias("src"), F.col("of").alias("dst"))))
    begun = start(levels[-1])
    for i in range(len(levels) - 1, -1, -1):  # candidates that come down to the same terms come down together
        (here, m), begun = begun.result(), start(levels[i - 1]) if i else None
        stats.firings += m
        if now is None:
            now = Shared.of(here)
        else:
            down = None if turned.back is None else _turn(turned).climb
            k, now = sharing.fire(down, now, None, here)
            fired.append(k)
        stats.rounds += 1
        kept.append(later(now.count))
        terms.append(now.member.select(F.col("src").alias("term")))
    stats.firings += sum(k.result() for k in fired)
    stats.nodes += sum(k.result() for k in kept)
    _level_facts(stats, turned, levels, terms)
    return now.from_(seeds)


def generalized_counting(form: Form, seeds: DataFrame, stats: RunStats | None = None, cap: int | None = None, rules: Sequence[tuple[DataFrame, DataFrame]] | None = None) -> DataFrame:
    """As counting, but the index is the string of rules used on the way up; the way down takes it off mark by mark.

    rules: (climb, back) of each recursive rule, where there are several; the form's own is the only one otherwise.
    """
    stats = stats if stats is not None else RunStats()
    if rules is None:
        _ends(form, seeds, cap)
        rules = [(form.climb, form.back)]
    else:
        rules = list(rules)
        _ends(Form(form.base, reduce(DataFrame.union, (c.select("src", "dst") for c, _ in rules)), None), seeds, cap)
    (up, n), levels = cut_count(seeds.select("term", F.lit("").alias("path")).distinct()), []
    while n:
        if cap is not None and len(levels) > cap:
            stats.partial = True
            break
        levels.append(up)
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        made = [_image(up, c).withColumn("path", F.concat("path", F.lit(chr(97 + i)))) for i, (c, _) in enumerate(rules)]
        up, n, m = _fired(reduce(DataFrame.unionByName, made), DataFrame.distinct)
        stats.firings += m
    downs: list[DataFrame] = []
    for at in reversed(levels):
        here = _image(at, form.base)
        for i, (_, back) in enumerate(rules) if downs else ():
            own = downs[-1].where(F.substring("path", -1, 1) == chr(97 + i))
            here = here.unionByName(_image(own, back).withColumn("path", F.expr("substring(path, 1, length(path) - 1)")))
        down, n, m = _fired(here, DataFrame.distinct)
        stats.firings += m
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        downs.append(down)
    if stats.detail:
        for c, b in rules:
            _level_facts(stats, Form(form.base.limit(0), c, b), levels, downs)
        stats.facts += _met(form.base, "src", reduce(DataFrame.union, (u.select("term") for u in levels)))
    return downs[-1].select("term").distinct()


def static_product_graph(form: Form, seeds: DataFrame, stats: RunStats | None = None, depth: int | None = None) -> DataFrame:
    """All arcs of the levelled graph are built before the search begins, whether or not the seeds reach them."""
    stats = stats if stats is not None else RunStats()
    up = seeds.select("term").distinct()
    if depth is None:
        _ends(form, seeds, None)
        depth = len(_levels(form, up.withColumn("level", F.lit(0)), RunStats(), None))
    node = lambda level, side, t: F.struct(F.lit(level).alias("level"), F.lit(side).alias("side"), F.col(t).alias("term"))
    arcs = None
    for k in range(depth + 1):
        parts = [form.base.select(node(k, "up", "src").alias("src"), node(k, "down", "dst").alias("dst"))]
        if form.climb is not None:
            parts.append(form.climb.select(node(k, "up", "src").alias("src"), node(k + 1, "up", "dst").alias("dst")))
        if form.back is not None and k:
            parts.append(form.back.select(node(k, "down", "src").alias("src"), node(k - 1, "down", "dst").alias("dst")))
        for part in parts:
            arcs = part if arcs is None else arcs.union(part)
    arcs, n = cut_count(arcs)
    stats.firings += n
    if stats.detail:  # every fact is made into arcs
        stats.facts += sum(d.select("src", "dst").distinct().count() for d in (form.base, form.climb, form.back) if d is not None)
    at, n = cut_count(up.select(node(0, "up", "term").alias("term")))
    seen = at
    while n:
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        at, n = cut_count(_image(at, arcs).distinct().join(seen, "term", "left_anti"))
        seen = cut(seen.union(at)) if n else seen
    return seen.where("term.level = 0 and term.side = 'down'").select(F.col("term.term").alias("term")).distinct()


def recursive_sql(spark: SparkSession, form: Form, seeds: DataFrame, max_level: int | None = None, stats: RunStats | None = None) -> DataFrame:
    """Spark's own recursive query: a bag that grows with the proofs. Its level limit is the longest climb's length."""
    stats = stats if stats is not None else RunStats()
    if max_level is None and form.climb is not None:
        _ends(form, seeds, None)
        max_level = len(_levels(form, seeds.select("term", F.lit(0).alias("level")), RunStats(), None))
    elif form.climb is not None:
        stats.partial = True  # a limit given from outside may cut answers off
    names = {}
    for k, d in (("base", form.base), ("climb", form.climb), ("back", form.back), ("seeds", seeds)):
        if d is not None:
            names[k] = f"walklog_{k}_{id(d)}"
            d.createOrReplaceTempView(names[k])
    up = f"select c.dst, u.level + 1 from up u join {names['climb']} c on c.src = u.term where u.level < {max_level}" if form.climb is not None else None
    sql = f"with recursive up(term, level) as (select term, 0 from {names['seeds']}" + (f" union all {up}" if up else "") + ")"
    sql += f", down(term, level) as (select b.dst, u.level from (select distinct term, level from up) u join {names['base']} b on b.src = u.term"
    sql += f" union all select k.dst, d.level - 1 from down d join {names['back']} k on k.src = d.term where d.level > 0)" if form.back is not None else ")"
    return spark.sql(sql + " select distinct term from down where level = 0" + (" or true" if form.back is None else ""))


def brute_force(base: set, climb: set | None, back: set | None, seeds: set) -> set:
    """Plain sets on the driver, for tests."""
    now: set = set()
    while True:
        new = set(base)
        for x, y in now:
            xs = {x} if climb is None else {a for a, b in climb if b == x}
            ys = {y} if back is None else {b for a, b in back if a == y}
            new |= {(a, b) for a in xs for b in ys}
        if new == now:
            return {b for a, b in now if a in seeds}
        now = new | now


METHODS = {
    "naive": naive,
    "semi_naive": semi_naive,
    "query_subquery_iterative": lambda f, s, st=None: query_subquery(f, s, "iterative", st),
    "query_subquery_recursive": lambda f, s, st=None: query_subquery(f, s, "recursive", st),
    "level_by_level": level_by_level,
    "fact_expansion": fact_expansion,
    "top_down_bag": lambda f, s, st=None: top_down_bag(f, s, None, st).distinct(),
    "push_selection": push_selection,
    "static_filter": static_filter,
    "magic_sets": magic_sets,
    "counting": counting,
    "reverse_counting": reverse_counting,
    "generalized_counting": generalized_counting,
    "static_product_graph": static_product_graph,
}
