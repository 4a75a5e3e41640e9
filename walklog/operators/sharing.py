"""Whole relations of pairs, kept by classes: first terms that lead to the same second terms share one set of them.

Nothing is left out: the pairs are the join of `member` and `held`, and every operation below gives the pairs that the
same operation on them would give. Only the sets that are there more than once are made and stored once. Where no two
sets agree, a class has one member, and the form is as large as the pairs.
"""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import Future, ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walklog.operators.walk import cut, cut_count


def later(call: Callable) -> Future:
    """A call begun beside what follows: most jobs here are short and leave cores idle."""
    pool = ThreadPoolExecutor(1)
    try:
        return pool.submit(call)
    finally:
        pool.shutdown(wait=False)


@dataclass(frozen=True)
class Shared:
    """member (src, cls): one class a term; held (cls, dst): what a class leads to, each once, never nothing."""

    member: DataFrame
    held: DataFrame

    @staticmethod
    def of(pairs: DataFrame) -> Shared:
        """A class for every first term; those that agree are found."""
        held = cut(pairs.select(F.col("src").alias("cls"), "dst").distinct())
        return merged(held.select(F.col("cls").alias("src"), "cls").distinct(), held)

    def count(self) -> int:
        """How many pairs there are."""
        return _total(self.member, self.held)

    def from_(self, terms: DataFrame) -> DataFrame:
        """dst of the pairs that begin with some terms (column term), as term."""
        classes = self.member.join(terms.select(F.col("term").alias("src")).distinct(), "src", "left_semi").select("cls").distinct()
        return self.held.join(classes, "cls", "left_semi").select(F.col("dst").alias("term")).distinct()

    def among(self, rows: DataFrame) -> DataFrame:
        """Those of some pairs (src, dst; each once) that are here."""
        return rows.join(self.member, "src").join(self.held, ["cls", "dst"], "left_semi").select("src", "dst").distinct()

    def with_(self, rows: DataFrame) -> Shared:
        """These pairs and some more (src, dst)."""
        return _written(self.member, self.held, rows)

    def beside(self, other: Shared) -> Shared:
        """Both as they are: a term has a class in each, and a pair may be in both. For `fired` and `composed` only."""
        mark = lambda d, k: d.withColumn("cls", F.struct(F.lit(k).alias("of"), F.col("cls").alias("cls")))
        both = lambda a, b: mark(a, 0).unionByName(mark(b, 1))
        return Shared(both(self.member, other.member), both(self.held, other.held))


def _total(at: DataFrame, led: DataFrame) -> int:
    """Rows of the join on the class, counted without it."""
    sizes = led.groupBy("cls").agg(F.count(F.lit(1)).alias("n"))
    return at.groupBy("cls").agg(F.count(F.lit(1)).alias("m")).join(sizes, "cls").agg(F.sum(F.col("n") * F.col("m"))).first()[0] or 0


def merged(member: DataFrame, held: DataFrame) -> Shared:
    """Classes with the same set become one: those whose hashes agree are compared in full first."""
    bits = lambda seed: F.bit_xor(F.xxhash64(F.lit(seed), F.col("dst")))
    marks = held.groupBy("cls").agg(F.count(F.lit(1)).alias("n"), bits(1).alias("a"), bits(2).alias("b"))
    first = marks.groupBy("n", "a", "b").agg(F.min("cls").alias("rep"))
    kept = later(lambda: cut(member.select("src", "cls")))
    alike, k = cut_count(marks.join(first, ["n", "a", "b"]).where(F.col("cls") != F.col("rep")).select("cls", "rep", "n"))
    if not k:
        return Shared(kept.result(), held)
    met = held.join(alike, "cls").join(held.select(F.col("cls").alias("rep"), "dst"), ["rep", "dst"])
    same = cut(met.groupBy("cls", "rep", "n").agg(F.count(F.lit(1)).alias("m")).where("n = m").select("cls", "rep"))
    own = later(lambda: cut(held.join(same, "cls", "left_anti").select("cls", "dst")))
    member = kept.result().join(same, "cls", "left").select("src", F.coalesce("rep", "cls").alias("cls"))
    return Shared(cut(member), own.result())


def _before(climb: DataFrame | None, now: Shared) -> DataFrame:
    """src, cls for every fact of climb that leads to a member; repeated facts repeat."""
    if climb is None:
        return now.member
    return climb.select(F.col("src").alias("__x"), F.col("dst").alias("src")).join(now.member, "src").select(F.col("__x").alias("src"), "cls")


#: A relation, the identity (None), or several that are followed one after another and never joined to each other.
Steps = DataFrame | tuple[DataFrame, ...] | None


def hops(steps: Steps) -> tuple[DataFrame, ...]:
    return () if steps is None else steps if isinstance(steps, tuple) else (steps,)


def _after(now: Shared, steps: Steps) -> DataFrame:
    """cls, dst with dst replaced by what the last step leads to; its repeated facts repeat."""
    held = now.held
    for k, back in enumerate(hops(steps)):
        held = _hop(held.distinct() if k else held, back)
    return held


def _hop(held: DataFrame, back: DataFrame) -> DataFrame:
    return held.join(back.select(F.col("src").alias("dst"), F.col("dst").alias("__to")), "dst").select("cls", F.col("__to").alias("dst"))


def fired(climb: DataFrame | None, now: Shared, back: Steps) -> int:
    """Rows of the join climb . now . back before repeats go."""
    return _total(_before(climb, now), _after(now, back))


def fired_by(climb: DataFrame | None, rows: DataFrame, back: DataFrame | None) -> int:
    """`fired` for pairs that are rows (src, dst; each once); counted without the join."""
    for end, facts, of in (("src", climb, "dst"), ("dst", back, "src")):
        if facts is not None:
            rows = rows.join(facts.groupBy(F.col(of).alias(end)).agg(F.count(F.lit(1)).alias(f"n_{end}")), end)
        else:
            rows = rows.withColumn(f"n_{end}", F.lit(1))
    return rows.agg(F.sum(F.col("n_src") * F.col("n_dst"))).first()[0] or 0


def composed(climb: DataFrame | None, now: Shared, back: Steps, more: DataFrame | None = None) -> Shared:
    """climb . now . back, and the pairs of `more` (src, dst)."""
    led = cut(_after(now, back).distinct())
    at = _before(climb, now).distinct().join(led.select("cls").distinct(), "cls", "left_semi")
    return _written(at, led, more)


def _written(at: DataFrame, led: DataFrame, more: DataFrame | None) -> Shared:
    """The join of at (src, cls) and led (cls, dst), and `more`. A term's set is named by the classes that make it up and by
    the pairs of `more` that these don't hold; each name is written out once."""
    at = at.select("src", "cls") if more is None else cut(at.select("src", "cls"))
    named = at.groupBy("src").agg(F.sort_array(F.collect_set("cls")).alias("made"))
    if more is None:
        named = named.withColumn("rest", F.array().cast(led.select(F.array("dst")).schema[0].dataType))
    else:
        more = more.select("src", "dst").distinct()
        covered = more.join(at, "src").join(led, ["cls", "dst"], "left_semi").select("src", "dst")
        rest = more.join(covered.distinct(), ["src", "dst"], "left_anti").groupBy("src").agg(F.sort_array(F.collect_set("dst")).alias("rest"))
        none = lambda c: F.coalesce(c, F.array())
        named = named.join(rest, "src", "full").select("src", none(F.col("made")).alias("made"), none(F.col("rest")).alias("rest"))
    named = _first(named, ["made", "rest"])
    member, names = named.select("src", F.col("id").alias("cls")), named.where("src = id")
    held = names.select("id", F.explode("made").alias("cls")).join(led, "cls").select(F.col("id").alias("cls"), "dst")
    held = held.union(names.select(F.col("id").alias("cls"), F.explode("rest").alias("dst")))
    held = cut(held.distinct())
    return Shared(member, held) if more is None else merged(member, held)


def _first(t: DataFrame, by: list[str]) -> DataFrame:
    """t (src, by) with the least src of those that agree in `by`, as id; `by` itself is written with that one only."""
    ids = t.groupBy(*by).agg(F.min("src").alias("id"))
    same = reduce(Column.__and__, (F.col(f"t.{c}").eqNullSafe(F.col(f"n.{c}")) for c in by))
    once = [F.when(F.col("t.src") == F.col("n.id"), F.col(f"t.{c}")).alias(c) for c in by]
    return cut(t.alias("t").join(ids.alias("n"), same).select("t.src", "n.id", *once))


def fire(climb: DataFrame | None, now: Shared, back: Steps, more: DataFrame | None = None) -> tuple[Future, Shared]:
    """`fired`, counted beside what follows, and `composed`."""
    n = later(lambda: fired(climb, now, back))
    return n, composed(climb, now, back, more)


def _both(t: DataFrame, a: Column, b: Column) -> tuple[DataFrame, DataFrame]:
    """t (src, a, b) with the id of each combination of two classes, and the combinations: (src, id), (id, a, b)."""
    t = _first(t.select("src", a.alias("a"), b.alias("b")), ["a", "b"])
    return t.select("src", "id"), t.where("src = id").select("id", "a", "b")


def without(made: Shared, every: Shared) -> Shared:
    """The pairs of made that are not in every."""
    t = made.member.join(every.member.select("src", F.col("cls").alias("old")), "src", "left")
    member, names = _both(t, F.col("cls"), F.col("old"))
    wide = names.join(made.held.select(F.col("cls").alias("a"), "dst"), "a").select("id", "b", "dst")
    held = cut(wide.join(every.held.select(F.col("cls").alias("b"), "dst"), ["b", "dst"], "left_anti").select(F.col("id").alias("cls"), "dst"))
    member = member.withColumnRenamed("id", "cls").join(held.select("cls").distinct(), "cls", "left_semi")
    return merged(member, held)


def together(every: Shared, delta: Shared) -> Shared:
    """The pairs of both; no pair may be in both of them."""
    t = every.member.join(delta.member.select("src", F.col("cls").alias("new")), "src", "full")
    member, names = _both(t, F.col("cls"), F.col("new"))
    held = names.join(every.held.select(F.col("cls").alias("a"), "dst"), "a").select(F.col("id").alias("cls"), "dst")
    held = held.union(names.join(delta.held.select(F.col("cls").alias("b"), "dst"), "b").select(F.col("id").alias("cls"), "dst"))
    return merged(member.withColumnRenamed("id", "cls"), cut(held))
