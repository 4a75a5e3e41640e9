"""Relations over vectors of values, reduced to binary ones by packing each half of a row into one struct term.

A spec's rows have two struct columns, `head` and `tail`. Conditions link terms; equal keys in them become hash joins,
comparisons are tested on what those leave. The views (entry, step, exit) are joined at the frontier and never written.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from walklog.operators.linear import linear_system, solve_linear, solve_linear_pairs
from walklog.operators.stats import RunStats
from walklog.operators.walk import FEW, cut, cut_count, reach_regular
from walklog.plans.expr import Expr, Rel
from walklog.sources.catalog import Catalog, EvaluablePredicate

Condition = Callable[[Column, Column], Column]
#: Parts that the rows of one place are dealt to where its bounds are too many to go to every task.
PARTS = 32


def equal(a: Column, b: Column) -> Column:
    return a == b


def check_exit_predicate(pairs: DataFrame) -> bool:
    """Whether a finite exit predicate (src, dst) composed with itself is itself; only then may it be applied once, at the end."""
    p = pairs.select("src", "dst").distinct()
    twice = p.alias("a").join(p.alias("b"), F.col("a.dst") == F.col("b.src")).select("a.src", "b.dst").distinct()
    return twice.exceptAll(p).isEmpty() and p.exceptAll(twice).isEmpty()


@dataclass(frozen=True)
class NaryRegular:
    """p(X, Y) holds for rows of r0, and where X enters a row of r1 whose tail links to a head of p with tail Y'.

    enter(x, head) links the asked vector to r1, link(tail, head) a tail to the next row (of r1 or r0). exits (src, dst
    over tails) says which Y a tail of p stands for; None: itself.
    """

    r0: DataFrame
    r1: DataFrame
    enter: Condition = equal
    link: Condition = equal
    exits: DataFrame | None = None


def _view(rows: DataFrame, condition: Condition) -> EvaluablePredicate:
    """From a term to the tails of the rows whose head it meets."""

    def go(df: DataFrame, few: bool) -> DataFrame:
        others = [c for c in df.columns if c != "term"]
        held = rows.select(F.col("head").alias("__head"), F.col("tail").alias("__tail"))
        return (F.broadcast(df) if few else df).join(held, condition(F.col("term"), F.col("__head"))).select(*others, F.col("__tail").alias("term"))

    return EvaluablePredicate(go)


def regular_views(spec: NaryRegular) -> Catalog:
    return Catalog({"entry": _view(spec.r1, spec.enter), "step": _view(spec.r1, spec.link), "exit": _view(spec.r0, spec.link), "direct": _view(spec.r0, equal)})


def addressed(rows: DataFrame) -> DataFrame:
    """rows with addr, 0, 1, ... in the order of head and tail: ranks inside ranges of them, on top of the ranges' sizes."""
    ranged = cut(rows.select("head", "tail").repartitionByRange("head", "tail").withColumn("__range", F.spark_partition_id()))
    sizes = ranged.groupBy("__range").agg(F.count(F.lit(1)).alias("__n"))
    sizes = sizes.select("__range", F.coalesce(F.sum("__n").over(Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    own = F.row_number().over(Window.partitionBy("__range").orderBy("head", "tail")) - 1
    return ranged.withColumn("__own", own).join(F.broadcast(sizes), "__range").select("head", "tail", (F.col("__own") + F.col("__before")).alias("addr"))


def _at(df: DataFrame) -> DataFrame:
    """Terms as pairs of a vector and an address; -1: none."""
    return df.withColumn("term", F.struct(F.col("term").alias("v"), F.lit(-1).cast("long").alias("addr")))


def address_chain(rows: DataFrame, condition: Condition, name: str) -> tuple[Expr, dict[str, EvaluablePredicate]]:
    """A view as a chain over the addresses of its relation: the first one, the next ones, and at each of them down to the
    row's tail where its head meets the vector that came along.

    Each of the three relations is as large as the rows, but a node holds a vector and an address, so a walk visits
    vectors times addresses nodes. Where the order of the rows agrees with the condition, `relay` needs far fewer.
    """
    chain = cut(addressed(rows))
    last = chain.agg(F.coalesce(F.max("addr"), F.lit(-1))).first()[0]
    put = lambda df, v, addr: df.withColumn("term", F.struct(v.alias("v"), addr.cast("long").alias("addr")))

    def down(df: DataFrame, few: bool) -> DataFrame:
        others = [c for c in df.columns if c != "term"]
        held = chain.select(F.col("addr").alias("__a"), F.col("head").alias("__head"), F.col("tail").alias("__tail"))
        met = (F.broadcast(df) if few else df).join(held, F.col("term.addr") == F.col("__a")).where(condition(F.col("term.v"), F.col("__head")))
        return put(met, F.col("__tail"), F.lit(-1)).select(*others, "term")

    relations = {
        f"{name}_first": EvaluablePredicate(lambda df, few: put(df.where(F.lit(last >= 0)), F.col("term.v"), F.lit(0))),
        f"{name}_next": EvaluablePredicate(lambda df, few: put(df.where(F.col("term.addr") < last), F.col("term.v"), F.col("term.addr") + 1)),
        f"{name}_down": EvaluablePredicate(down),
    }
    return Rel(f"{name}_first") * Rel(f"{name}_next").star * Rel(f"{name}_down"), relations


def address_plan(spec: NaryRegular | NaryLinear) -> tuple[dict[str, Expr], Catalog]:
    """Every view of a spec as a chain over addresses, entry and exit included: (expressions by view, their relations)."""
    if isinstance(spec, NaryRegular):
        views = {"entry": (spec.r1, spec.enter), "step": (spec.r1, spec.link), "exit": (spec.r0, spec.link)}
    else:
        views = {"entry": (spec.r1, spec.enter), "climb": (spec.r1, spec.link1), "turn": (spec.r0, spec.link1), "out": (spec.r2, spec.link2), "back": (spec.r2, spec.link2)}
    chains, relations = {}, {}
    for name, (rows, condition) in views.items():
        chains[name], own = address_chain(rows, condition, name)
        relations |= own
    return chains, Catalog(relations)


def nary_regular(spark: SparkSession, spec: NaryRegular, heads: DataFrame, stats: RunStats | None = None, access: str = "views") -> DataFrame:
    """Tails (column term) for the asked heads (column term); further columns of heads keep them apart.

    access: 'views' joins rows lazily, 'addresses' follows the chains of address_plan.
    """
    if access == "addresses":
        if spec.exits is not None:
            raise ValueError("exits are applied to the answers of views")
        chains, catalog = address_plan(spec)
        past = reach_regular(spark, chains["entry"] * chains["step"].star * chains["exit"], catalog, _at(heads), stats)
        past = past.withColumn("term", F.col("term.v"))
        direct = _view(spec.r0, equal).step(heads, False, False)
        return direct.select(*heads.columns).union(past.select(*heads.columns)).distinct()
    if spec.exits is not None and not check_exit_predicate(spec.exits):
        raise ValueError("the exit predicate composed with itself differs from itself: applied once it would add answers")
    expr = Rel("direct") | Rel("entry") * Rel("step").star * Rel("exit")
    out = reach_regular(spark, expr, regular_views(spec), heads, stats)
    if spec.exits is None:
        return out
    others = [c for c in out.columns if c != "term"]
    direct = _view(spec.r0, equal).step(heads, False, False)
    past = reach_regular(spark, Rel("entry") * Rel("step").star * Rel("exit"), regular_views(spec), heads)
    past = past.join(spec.exits.select(F.col("src").alias("term"), F.col("dst").alias("__y")), "term").select(*others, F.col("__y").alias("term"))
    return direct.select(*out.columns).union(past.select(*out.columns)).distinct()


def relay(spark: SparkSession, rows: DataFrame, heads: DataFrame, mode: str = "watermark", stats: RunStats | None = None) -> DataFrame:
    """Transitive relays of rows (head: place, time; tail: place, time): leave a place strictly after arriving there.

    heads: struct terms (column term) to start exactly at; further columns keep them apart. Every row is its own answer
    (r0 = r1). 'view' joins lazily; 'watermark' reads the rows of a place in the order of time, once: it holds, for each
    place, the earliest arrival consumed, and fetches only rows that a still earlier one opens; 'aligned' walks the
    place's rows as a chain of addresses; 'per_tail' the same with the tail in each chain node, which is tails times
    addresses nodes. A chain is followed to its end in one join, so that rounds are as many as legs.
    """
    stats = stats if stats is not None else RunStats()
    others = [c for c in heads.columns if c != "term"]
    if mode == "view":
        link = lambda t, h: (t["place"] == h["place"]) & (t["time"] < h["time"])
        return nary_regular(spark, NaryRegular(rows, rows, equal, link), heads, stats)
    first, n = cut_count(_view(rows, equal).step(heads, False, False).distinct())
    found, frontier = [first], first
    if mode == "watermark":
        low = None
        while n:
            stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
            low_now = frontier.groupBy(*others, F.col("term.place").alias("place")).agg(F.min("term.time").alias("now"))
            if low is not None:
                low_now = low_now.join(low, [*others, "place"], "left").where("low is null or now < low")
            else:
                low_now = low_now.withColumn("low", F.lit(None).cast(low_now.schema["now"].dataType))
            low_now, k = cut_count(low_now)
            held = rows.select(F.col("head.place").alias("place"), F.col("head.time").alias("__t"), F.col("tail").alias("term"))
            if k <= FEW:
                met = held.join(F.broadcast(low_now), "place")
            else:  # places are few and hold very many rows: those are dealt out, the bounds go to each part
                parts = F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1)))
                met = held.withColumn("__part", F.pmod(F.xxhash64("term"), F.lit(PARTS)).cast("int")).join(low_now.withColumn("__part", parts), ["place", "__part"])
            opened = met.where("__t > now and (low is null or __t <= low)")
            frontier, n = cut_count(opened.select(*others, "term").distinct())
            found.append(frontier)
            fresh = low_now.select(*others, "place", F.col("now").alias("low"))
            low = fresh if low is None else cut(low.union(fresh).groupBy(*others, "place").agg(F.min("low").alias("low")))
    elif mode in ("aligned", "per_tail"):
        by = Window.partitionBy("head.place").orderBy("head.time", "tail")
        chain = cut(rows.withColumn("addr", F.row_number().over(by)).select(F.col("head.place").alias("place"), F.col("head.time").alias("__t"), F.col("tail").alias("next"), "addr"))
        keys = [*others, "place"] + (["tail"] if mode == "per_tail" else [])
        low = None  # by key: the address from which on its chain was followed
        enter = lambda df: df.withColumn("place", F.col("term.place")).join(chain, "place").where(F.col("term.time") < F.col("__t")).groupBy(*others, "place", F.col("term").alias("tail")).agg(F.min("addr").alias("now")).groupBy(*keys).agg(F.min("now").alias("now"))
        entries, n = cut_count(enter(frontier).withColumn("low", F.lit(None).cast("int")))
        while n:
            met = (F.broadcast(entries) if n <= FEW else entries).join(chain, "place").where("addr >= now and (low is null or addr < low)")
            stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + met.count()
            found.append(cut(met.select(*others, F.col("next").alias("term")).distinct()))
            fresh = entries.select(*keys, F.col("now").alias("low"))
            low = fresh if low is None else cut(low.union(fresh).groupBy(*keys).agg(F.min("low").alias("low")))
            entries, n = cut_count(enter(found[-1]).join(low, keys, "left").where("low is null or now < low"))
    else:
        raise ValueError(f"no mode {mode!r}")
    out = found[0].select(*others, "term")
    for f in found[1:]:
        out = out.union(f.select(*others, "term"))
    return out.distinct()


@dataclass(frozen=True)
class NaryLinear:
    """p(X, Y) holds for rows of r0, and where X enters r1, r1's tail links to a head of p, that p's tail links to r2,
    and r2's tail leaves to Y. Conditions: enter(x, head), link1(tail, head), link2(tail, head)."""

    r0: DataFrame
    r1: DataFrame
    r2: DataFrame
    enter: Condition = equal
    link1: Condition = equal
    link2: Condition = equal


def linear_views(spec: NaryLinear) -> Catalog:
    """Five binary views, each lazy: entry, climb, turn into r0, turn out of it, return."""
    return Catalog({
        "entry": _view(spec.r1, spec.enter), "climb": _view(spec.r1, spec.link1), "turn": _view(spec.r0, spec.link1),
        "out": _view(spec.r2, spec.link2), "back": _view(spec.r2, spec.link2), "direct": _view(spec.r0, spec.enter),
    })


def nary_linear(spark: SparkSession, spec: NaryLinear, heads: DataFrame, stats: RunStats | None = None, cyclic: bool = False, access: str = "views") -> DataFrame:
    """Tails for the asked heads. cyclic: climbs may come back to a tail; then pairs are walked. access: as in nary_regular."""
    views = linear_views(spec)
    direct = views.step(heads, "direct", False, False).distinct()
    base, climb, back = Rel("turn") * Rel("out"), Rel("climb"), Rel("back")
    if access == "addresses":
        chains, catalog = address_plan(spec)
        base, climb, back = chains["turn"] * chains["out"], chains["climb"], chains["back"]
        entered = cut(reach_regular(spark, chains["entry"], catalog, _at(heads)))
        solve = solve_linear_pairs if cyclic else None
        if solve is None:
            past = solve_linear(spark, linear_system("p", base, climb, back), "p", catalog, entered, "no_entry", stats=stats)
        else:
            past = solve(spark, base, climb, back, catalog, entered, stats).drop("depth")
        past = past.withColumn("term", F.col("term.v"))
        return direct.select(*heads.columns).union(past.select(*heads.columns)).distinct()
    entered = cut(views.step(heads, "entry", False, False).distinct())
    if cyclic:
        past = solve_linear_pairs(spark, base, climb, back, views, entered, stats).drop("depth")
    else:
        past = solve_linear(spark, linear_system("p", base, climb, back), "p", views, entered, "no_entry", stats=stats)
    return direct.select(*heads.columns).union(past.select(*heads.columns)).distinct()


@dataclass(frozen=True)
class Shape:
    """A rule of shape (R) or (L): its atoms, and the conditions that link them, as names like 'r1.tail[0]' and an operator."""

    atoms: tuple[str, ...]
    links: tuple[tuple[str, str, str], ...]

    def between(self, left: str, right: str) -> list[tuple[int, str, int]]:
        """Conditions from one vector to another: (place in the left one, operator, place in the right one)."""
        turn, out = {"<": ">", ">": "<", "<=": ">=", ">=": "<=", "=": "="}, []
        for a, op, b in self.links:
            if b.startswith(f"{left}[") and a.startswith(f"{right}["):
                a, op, b = b, turn[op], a
            if a.startswith(f"{left}[") and b.startswith(f"{right}["):
                out.append((int(a.split("[")[1][:-1]), op, int(b.split("[")[1][:-1])))
        return out

    def condition(self, left: str, right: str) -> Condition:
        """The same over two struct columns with fields v0, v1, ...; equalities become join keys."""
        pairs = self.between(left, right)

        def meets(a: Column, b: Column) -> Column:
            out = F.lit(True)
            for i, op, j in pairs:
                x, y = a[f"v{i}"], b[f"v{j}"]
                out = out & {"=": x == y, "<": x < y, ">": x > y, "<=": x <= y, ">=": x >= y}[op]
            return out

        return meets


def normalise_nary(head: tuple[list[str], list[str]], body: list[tuple[str, list[str], list[str]]], compare: Sequence[tuple[str, str, str]] = (), name: str = "p") -> Shape:
    """The shape of a rule over vectors of variables, or a refusal.

    head and each atom (relation, first vector, second vector) name variables; compare holds comparisons of two
    variables, like ("AT1", "<", "DT1"). Accepts a base atom followed by the recursive one (regular), or that between
    two base atoms (linear). Variables that occur twice, and comparisons, become conditions between neighbours; any
    condition that links vectors further apart can't be reduced.
    """
    calls = [i for i, a in enumerate(body) if a[0] == name]
    if calls != [1] or len(body) not in (2, 3):
        raise ValueError("only one call after the first atom, and one atom after it at most, can be reduced")
    labels = ["r1", "p", "r2"][: len(body)]
    vectors = [("x", head[0]), *((f"{n}.{half}", v) for n, (_, a, b) in zip(labels, body, strict=True) for half, v in (("head", a), ("tail", b))), ("y", head[1])]
    near = {("x", "r1.head"), ("r1.tail", "p.head"), ("p.tail", "r2.head"), ("r2.tail", "y"), ("p.tail", "y")} - ({("p.tail", "y")} if len(body) == 3 else set())
    place: dict[str, list[str]] = {}
    for label, vector in vectors:
        for i, v in enumerate(vector):
            place.setdefault(v, []).append(f"{label}[{i}]")
    links = [(a, "=", b) for spots in place.values() for a, b in zip(spots, spots[1:], strict=False)]
    for a, op, b in compare:
        if op not in ("<", ">", "<=", ">=", "="):
            raise ValueError(f"no comparison {op!r}")
        # a variable may stand in several vectors: any two that are neighbours will do
        spots = [(x, y) for x in place.get(a, []) for y in place.get(b, []) if {(x.split("[")[0], y.split("[")[0]), (y.split("[")[0], x.split("[")[0])} & near]
        if not spots:
            raise ValueError(f"{a} {op} {b} links vectors that are no neighbours")
        links.append((spots[0][0], op, spots[0][1]))
    for a, _, b in links:
        ends = (a.split("[")[0], b.split("[")[0])
        if not {ends, ends[::-1]} & near:
            raise ValueError(f"{a} and {b} are linked, but are no neighbours")
    return Shape(tuple(a for a, _, _ in body), tuple(links))


def packed(df: DataFrame, head: Sequence[str], tail: Sequence[str]) -> DataFrame:
    """Columns of a relation as head and tail structs with fields v0, v1, ..., as the conditions of a Shape name them."""
    pack = lambda names: F.struct(*(F.col(c).alias(f"v{i}") for i, c in enumerate(names)))
    return df.select(pack(head).alias("head"), pack(tail).alias("tail")).distinct()


def spec_of(shape: Shape, rows: dict[str, DataFrame], base: DataFrame) -> NaryRegular | NaryLinear:
    """A runnable spec: rows by relation (packed), base: the rows of the rule that doesn't recur."""
    enter, link = shape.condition("x", "r1.head"), shape.condition("r1.tail", "p.head")
    if len(shape.atoms) == 2:
        if any(op != "=" or i != j for i, op, j in shape.between("p.tail", "y")):
            raise ValueError("what the call gives must be the answer itself")
        return NaryRegular(base, rows[shape.atoms[0]], enter, link)
    return NaryLinear(base, rows[shape.atoms[0]], rows[shape.atoms[2]], enter, link, shape.condition("p.tail", "r2.head"))


def _next_arrivals(rows: DataFrame) -> DataFrame:
    """x, at, y, arr: from each tail (place x, time at) the earliest arrival at each place y of a row that leaves later."""
    legs = rows.groupBy(F.col("head.place").alias("x"), F.col("tail.place").alias("y"), F.col("head.time").alias("at")).agg(F.min("tail.time").alias("arr"))
    legs = cut(legs)
    stops = rows.select(F.col("tail.place").alias("x"), F.col("tail.time").alias("at")).distinct()
    asked = stops.join(legs.select("x", "y").distinct(), "x").select("x", "y", "at", F.lit(None).cast(legs.schema["arr"].dataType).alias("arr"), F.lit(0).alias("leg"))
    later = Window.partitionBy("x", "y").orderBy(F.col("at").desc(), "leg").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    met = asked.unionByName(legs.withColumn("leg", F.lit(1))).withColumn("arr", F.min("arr").over(later))
    return cut(met.where("leg = 0 and arr is not null").select("x", "at", "y", "arr"))


def earliest(rows: DataFrame, heads: DataFrame, odd: bool = False, stats: RunStats | None = None) -> DataFrame:
    """The earliest arrival (time) of relays at each place, by the further columns of heads; `even`: whether they have an
    even number of legs, told apart where odd is set (else always true).

    What leaves a place after some arrival leaves it after the earliest one too, so these times say all that relays need:
    a round reads what changed, and rows are as many as heads times places, not as answers.
    """
    stats = stats if stats is not None else RunStats()
    others = [c for c in heads.columns if c != "term"]
    keys = [*others, "place", "even"]
    ways = _next_arrivals(rows)
    first = _view(rows, equal).step(heads, False, False).select(*others, F.col("term.place").alias("place"), F.lit(not odd).alias("even"), F.col("term.time").alias("time"))
    fresh, n = cut_count(first.groupBy(*keys).agg(F.min("time").alias("time")))
    best = fresh
    while n:
        stats.rounds, stats.nodes = stats.rounds + 1, stats.nodes + n
        even = ~F.col("even") if odd else F.col("even")
        to = fresh.join(ways, (F.col("place") == F.col("x")) & (F.col("time") == F.col("at"))).select(*others, F.col("y").alias("place"), even.alias("even"), F.col("arr").alias("now"))
        to = to.groupBy(*keys).agg(F.min("now").alias("now")).join(best, keys, "left").where("time is null or now < time")
        fresh, n = cut_count(to.select(*keys, F.col("now").alias("time")))
        best = cut(best.unionByName(fresh).groupBy(*keys).agg(F.min("time").alias("time"))) if n else best
    return best


def _numbers(a: pa.Array) -> np.ndarray:
    return a.cast(pa.int64()).to_numpy(zero_copy_only=False)


class _Tails:
    """The tails of all rows, each with the latest departures that lead to it, one for each place."""

    def __init__(self, table: pa.Table):
        at = np.repeat(np.arange(table.num_rows), pc.list_value_length(table["times"]).to_numpy())
        times = table["times"].combine_chunks().flatten()
        self.time_type = times.type
        self.ends = pc.unique(table["y"].combine_chunks())
        self.of = np.unique(_numbers(times))
        key = self.key(table["y"].combine_chunks().take(pa.array(at)), _numbers(times))
        order = np.argsort(key, kind="stable")
        self.known, self.start = np.unique(key[order], return_index=True)
        self.dep = _numbers(table["deps"].combine_chunks().flatten())[order]
        self.places = pc.unique(table["x"].combine_chunks())
        self.x = _numbers(pc.index_in(table["x"].combine_chunks(), self.places))[at][order]

    def key(self, place: pa.Array, time: np.ndarray) -> np.ndarray:
        return _numbers(pc.index_in(place, self.ends)) * len(self.of) + np.searchsorted(self.of, time)

    def opened(self, place: pa.Array, time: np.ndarray, direct: np.ndarray) -> np.ndarray:
        """Which tails rows lead to that leave some place after its time; and those whose keys are given."""
        from_ = np.full(len(self.places) + 1, np.iinfo(np.int64).max)
        at = pc.fill_null(pc.index_in(place, self.places), len(self.places))  # places that nothing leaves
        from_[_numbers(at)] = time
        held = np.logical_or.reduceat(self.dep > from_[self.x], self.start)
        held[np.searchsorted(self.known, direct)] = True
        return np.flatnonzero(held)

    def terms(self, at: np.ndarray, kind: pa.StructType) -> pa.Array:
        place, time = np.divmod(self.known[at], len(self.of))
        parts = [self.ends.take(pa.array(place)), pa.array(self.of[time]).cast(self.time_type)]
        return pa.StructArray.from_arrays([p.cast(f.type) for p, f in zip(parts, kind, strict=True)], fields=list(kind))


#: Rows of a result that a task gives at a time, about.
GIVEN = 200_000


def relay_earliest(rows: DataFrame, heads: DataFrame, odd: bool = False, stats: RunStats | None = None) -> DataFrame:
    """What `relay` gives, by the earliest arrivals: a tail is reached where a row to it leaves some place later than that.

    odd: only relays of an odd number of legs. That is the linear rule whose three relations are these rows, linked
    alike: as many legs out as back and one between, and legs of one kind can be counted in pairs.
    Answers are made once, in the task that holds their head, and are never dealt out or compared with each other.
    Places and times are not null.
    """
    others = [c for c in heads.columns if c != "term"]
    rows = rows.select("head", "tail")
    first = _view(rows, equal).step(heads, False, False).groupBy(*others).agg(F.collect_set("term").alias("first"))
    best = earliest(rows, heads, odd, stats).where("even").groupBy(*others).agg(F.collect_list(F.struct("place", "time")).alias("best"))
    asked = first.join(best, others, "left") if others else first.crossJoin(best)
    asked, n = cut_count(asked)
    parts = max(1, min(4 * PARTS, n // 16))
    last = rows.groupBy("tail", F.col("head.place").alias("x")).agg(F.max("head.time").alias("dep"))
    last = last.groupBy(F.col("tail.place").alias("y"), "x").agg(F.sort_array(F.collect_list(F.struct(F.col("tail.time").alias("time"), "dep"))).alias("all"))
    last = cut(last.select("x", "y", F.col("all.time").alias("times"), F.col("all.dep").alias("deps")))
    copies = last.select(F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("__part"), F.struct(*last.columns).alias("__row"))
    mine = asked.select(F.pmod(F.xxhash64(*others) if others else F.lit(0), F.lit(parts)).cast("int").alias("__part"), F.struct(*asked.columns).alias("__ask"))
    both = copies.unionByName(mine, allowMissingColumns=True).repartition(parts, "__part").sortWithinPartitions("__part", F.col("__row").isNull())
    schema = heads.select(*others).schema.add("term", rows.schema["tail"].dataType)
    arrow = to_arrow_schema(schema)

    def go(batches):
        part, held, tails = None, [], None
        for batch in batches:
            of, row = batch.column(0).to_numpy(), batch.column(1).is_valid().to_numpy(zero_copy_only=False)
            cuts = np.flatnonzero(np.r_[True, (of[1:] != of[:-1]) | (row[1:] != row[:-1])]) if len(of) else []
            for a, b in zip(cuts, [*cuts[1:], len(of)], strict=True):
                if of[a] != part:
                    part, held, tails = of[a], [], None
                if row[a]:
                    held.append(pa.Table.from_batches([pa.RecordBatch.from_struct_array(batch.column(1).slice(a, b - a))]))
                    continue
                if tails is None:
                    tails, held = _Tails(pa.concat_tables(held)), []
                asks, given, out = pa.RecordBatch.from_struct_array(batch.column(2).slice(a, b - a)), 0, []
                for i in range(asks.num_rows):
                    best, first = (asks.column(c).slice(i, 1).flatten() for c in ("best", "first"))
                    direct = tails.key(first.field("place"), _numbers(first.field("time")))
                    out.append(tails.opened(best.field("place"), _numbers(best.field("time")), direct))
                    given += len(out[-1])
                    if given >= GIVEN or i == asks.num_rows - 1:
                        at = np.repeat(np.arange(i + 1 - len(out), i + 1), [len(o) for o in out])
                        yield pa.RecordBatch.from_arrays([*(asks.column(c).take(pa.array(at)).cast(arrow.field(c).type) for c in others), tails.terms(np.concatenate(out), arrow.field("term").type)], schema=arrow)
                        given, out = 0, []

    return both.select("__part", "__row", "__ask").mapInArrow(go, schema)


def relay_all(spark: SparkSession, rows: DataFrame) -> DataFrame:
    """head, term: the tails of every head."""
    heads = rows.select(F.col("head").alias("term"), F.col("head")).distinct()
    return relay_earliest(rows, heads)
