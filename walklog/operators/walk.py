"""Walks over (level, state, term) nodes, one join a round.

The frontier's nodes are looked up in the relations that leave their state; what comes out, without repeats and without
nodes seen before, is the next frontier. Only nodes are kept, never arcs. Ordinary arcs keep the level, a call enters a
fresh level, a final state returns to the level below: pure projections.

Walks start at the query's constants. While all nodes together are few (HERE) they stay in the driver and a round is one
job: the frontier's terms are pushed into the relation's scan as a filter, so that files and row groups without them
are skipped. Beyond that, nodes lie in a table in the shared folder, written once a round; a frontier of FEW nodes at
most goes to every task, a larger one meets the relation by key; once more than FEW are visited, the table is bucketed
by a hash of the node, and only the candidates are dealt out. Lost executors cost one round at most.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import IntegerType, StructType

from walklog.operators.stats import RunStats
from walklog.plans.automaton import Frame, Pile, compile_nfa, drop_epsilon, invert_nfa
from walklog.plans.expr import Expr, push_inverse
from walklog.sources.catalog import Catalog
from walklog.sources.store import keep, scratch

#: A frontier, or a visited set, of so many nodes at most goes to every task.
FEW = 50_000
#: So many rows at most, repeats included, are kept in the driver.
HERE = 4_000
#: So many terms at most are pushed into a scan as a filter.
PUSH = 200


def cut(df: DataFrame) -> DataFrame:
    """The rows written once to the shared folder: their lineage ends there."""
    return keep(df, "cut")[0]


def cut_count(df: DataFrame) -> tuple[DataFrame, int]:
    return keep(df, "cut")


def fetch(df: DataFrame, most: int) -> list | None:
    """The rows, if there are at most so many; None otherwise. All partitions are asked at once."""
    got = df.limit(most + 1).coalesce(1).collect()  # each partition gives so many rows at most
    return got if len(got) <= most else None


def local(spark: SparkSession, rows: list, schema: StructType) -> DataFrame:
    """Rows of the driver as a local relation: no job makes them."""
    arrow = to_arrow_schema(schema)
    columns = zip(*rows, strict=True) if rows else [()] * len(arrow)
    return spark.createDataFrame(pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, arrow, strict=True)], schema=arrow), schema)


def metric(seen: Observation, name: str) -> int:
    """An observed count; 0 where the plan was found to be empty and the observation went with it."""
    try:
        return seen.get[name]
    except Py4JJavaError:
        return 0


@dataclass
class Frontier:
    """The newest nodes; `rows` holds them too while they are in the driver."""

    df: DataFrame
    n: int
    rows: list | None = None

    def terms(self, states: set[int]) -> list | None:
        """The terms in some states, where they are at hand and few enough to be part of a plan."""
        if self.rows is None:
            return None
        got = {r[-1] for r in self.rows if r[-2] in states}
        return list(got) if len(got) <= PUSH else None


@dataclass
class NodeStore:
    """All nodes visited, each once, with the round and the iteration that found it."""

    spark: SparkSession
    schema: StructType
    keys: list[str]
    jump: Callable[[int, int], list[tuple[int, int]]] | None = None  # (level, state) to those entered or returned to
    here: int | None = None  # HERE, if not given
    n: int = 0
    rows: list | None = field(default_factory=list)
    root: str | None = None
    parts: int = 0
    table: str | None = None

    def __post_init__(self):
        self.here = HERE if self.here is None else self.here
        self._known: set = set()
        self.schema = StructType([*(self.schema[k] for k in self.keys)]).add("round", IntegerType()).add("iteration", IntegerType())

    def all(self) -> DataFrame:
        if self.rows is not None:
            return local(self.spark, self.rows, self.schema)
        if self.table:
            return self.spark.table(self.table).select(*self.schema.names)
        return self.spark.read.schema(self.schema).parquet(*(f"{self.root}/{k}" for k in range(self.parts)))

    def add(self, candidates: DataFrame, round_: int, iteration: int, stats: RunStats, over: int | None = None) -> Frontier:
        """Keep the candidates not seen before, each once. over: those of higher levels are left out and noticed."""
        candidates = candidates.select(*self.keys)
        if self.rows is not None:
            got = fetch(candidates, self.here)
            if got is not None and len(got) + self.n <= self.here:
                return self._add_here(got, round_, iteration, stats, over)
            self._spill()
        seen = Observation()
        high = F.lit(False) if over is None else F.col("level") > over
        out = candidates.observe(seen, F.count(F.lit(1)).alias("n"), F.count_if(high).alias("high"))
        out = out if over is None else out.where(~high)
        tagged = lambda df: df.select(*self.keys, F.lit(round_).alias("round"), F.lit(iteration).alias("iteration"))
        if self.n <= FEW:
            out = out.distinct()
            out = tagged(out.join(F.broadcast(self.all().select(*self.keys)), self.keys, "left_anti") if self.n else out)
            n, at = self._write(out)
        else:
            buckets = self._bucketed()
            out = out.withColumn("h", F.xxhash64(*self.keys)).repartition(buckets, "h").distinct()
            out = tagged(out.join(self.spark.table(self.table), ["h", *self.keys], "left_anti"))
            n, at = self._write(out)
            self._append(self.spark.read.schema(self.schema).parquet(at), buckets)
        stats.firings += metric(seen, "n")
        stats.partial |= metric(seen, "high") > 0
        self.n += n
        return Frontier(self.spark.read.schema(self.schema).parquet(at).select(*self.keys), n)

    def _add_here(self, got: list, round_: int, iteration: int, stats: RunStats, over: int | None) -> Frontier:
        """In the driver calls and returns are followed at once: they need no data."""
        new, todo = [], [tuple(r) for r in got]
        while todo:
            stats.firings += len(todo)
            if over is not None:
                stats.partial |= any(r[-3] > over for r in todo)
                todo = [r for r in todo if r[-3] <= over]
            fresh = [r for r in dict.fromkeys(todo) if r not in self._known]
            self._known.update(fresh)
            new += fresh
            todo = [(*r[:-3], *to, r[-1]) for r in fresh for to in self.jump(r[-3], r[-2])] if self.jump else []
        self.rows += [(*r, round_, iteration) for r in new]
        self.n += len(new)
        return Frontier(local(self.spark, new, StructType([*(self.schema[k] for k in self.keys)])), len(new), new)

    def _spill(self) -> None:
        """From the driver to the shared folder."""
        rows, self.rows, self.root = self.rows, None, scratch(self.spark, "nodes")
        local(self.spark, rows, self.schema).write.parquet(f"{self.root}/0")
        self.parts, self._known = 1, set()

    def _write(self, out: DataFrame) -> tuple[int, str]:
        seen, at = Observation(), f"{self.root}/{self.parts}"
        out.observe(seen, F.count(F.lit(1)).alias("n")).write.parquet(at)
        self.parts += 1
        return metric(seen, "n"), at

    def _bucketed(self) -> int:
        """The number of buckets of the table, which is made where it isn't there yet."""
        if self.table is None:
            buckets = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
            every, name = self.all(), "walklog_" + self.root.rpartition("-")[2]
            self._buckets = buckets
            self._append(every, buckets, name)
            self.table = name
        return self._buckets

    def _append(self, nodes: DataFrame, buckets: int, name: str | None = None) -> None:
        # one file a bucket and round, co-located with the candidates' hash
        rows = nodes.withColumn("h", F.xxhash64(*self.keys)).repartition(buckets, "h")
        rows.write.mode("append").option("path", f"{self.root}/table").bucketBy(buckets, "h").saveAsTable(name or self.table)


def seeds_of(spark: SparkSession, values: list, kind: str = "bigint") -> DataFrame:
    return spark.createDataFrame([(v,) for v in values], f"term {kind}")


def _targets(pairs: list[tuple[int, int]]):
    """A column: the states that the node's state leads to."""
    by: dict[int, list[int]] = {}
    for q, to in pairs:
        by.setdefault(q, []).append(to)
    out = F.array().cast("array<int>")
    for q, to in sorted(by.items()):
        out = F.when(F.col("q") == q, F.array(*map(F.lit, to))).otherwise(out)
    return out


def step(nodes: DataFrame, frames: tuple[Frame, ...], catalog: Catalog, few: bool, frontier: Frontier | None = None) -> list[DataFrame]:
    """What ordinary arcs make of the nodes, one DataFrame for each relation and direction.

    frontier: where the nodes are its own and in the driver, their terms are pushed into the scan of the relation.
    """
    out = []
    for (label, inverted), pairs in sorted(arcs_by_label(frames).items()):
        states = {q for q, _ in pairs}
        terms = None if frontier is None else frontier.terms(states)
        if terms == []:
            continue
        here = nodes.where(F.col("q").isin(sorted(states)))
        moved = catalog.step(here, label, inverted, few, terms)
        targets = {t for _, t in pairs}
        if len(targets) == 1:
            out.append(moved.withColumn("q", F.lit(next(iter(targets)))))
        else:
            out.append(moved.withColumn("q", F.explode(_targets(pairs))))
    return out


def arcs_by_label(frames: tuple[Frame, ...]) -> dict[tuple[str, bool], list[tuple[int, int]]]:
    """(relation, whether inverted) to the pairs of states that it leads between."""
    by: dict[tuple[str, bool], list[tuple[int, int]]] = {}
    for f in frames:
        for a in f.arcs:
            by.setdefault((a.label, a.inverted), []).append((a.q, a.to))
    return by


def _calls(nodes: DataFrame, p: Pile) -> tuple[list[DataFrame], list[DataFrame]]:
    """(entries into the next level, returns into the one below)."""
    entries, returns, n = [], [], len(p.frames)
    for k, f in enumerate(p.frames):
        if not f.calls:
            continue
        nxt = k + 1 if k + 1 < n else p.loop
        # which frame a level has follows from its states: they are disjoint
        entries.append(nodes.where(F.col("q").isin([q for q, _ in f.calls])).withColumns({"level": F.col("level") + 1, "q": F.lit(p.frames[nxt].start)}))
        below = F.col("level") - 1
        own = below == k if p.loop is None or k < p.loop else (below >= k) & ((below - k) % (n - p.loop) == 0)
        ends = nodes.where((F.col("level") > 0) & own & F.col("q").isin(sorted(p.frames[nxt].final)))
        returns.append(ends.withColumns({"level": below, "q": F.explode(F.array(*(F.lit(t) for t in sorted({t for _, t in f.calls}))))}))
    return entries, returns


def _jumps(p: Pile) -> Callable[[int, int], list[tuple[int, int]]]:
    """What _calls does, for one (level, state)."""
    n, enter, leave = len(p.frames), {}, {}
    for k, f in enumerate(p.frames):
        nxt = k + 1 if k + 1 < n else p.loop
        for q, _ in f.calls:
            enter[q] = p.frames[nxt].start
        for q in p.frames[nxt].final if f.calls else ():
            leave.setdefault(q, []).append((k, sorted({t for _, t in f.calls})))

    def jump(level: int, q: int) -> list[tuple[int, int]]:
        out = [(level + 1, enter[q])] if q in enter else []
        for k, targets in leave.get(q, ()) if level > 0 else ():
            if level - 1 == k if p.loop is None or k < p.loop else level - 1 >= k and (level - 1 - k) % (n - p.loop) == 0:
                out += [(level - 1, t) for t in targets]
        return out

    return jump


def run(p: Pile, catalog: Catalog, seeds: DataFrame, stats: RunStats | None = None, cap: int | None = None, schedule: str = "frontier", stop=None, depth: bool = False) -> DataFrame:
    """All nodes a walk visits: the seeds' extra columns, level, q, term (and round with depth, iteration with schedule='iteration').

    cap: no level above it is entered; stats.partial tells whether one would have been. schedule: 'frontier' lets all
    levels advance together; 'iteration' enters one more level only when nothing else is left, and asks stop(stats so
    far, visited) before each.
    """
    stats = stats if stats is not None else RunStats()
    began = time.time()
    extra = [c for c in seeds.columns if c != "term"]
    keys = [*extra, "level", "q", "term"]
    flat = len(p.frames) == 1 and not p.frames[0].calls
    start = seeds.where("term is not null").select(*extra, F.lit(0).alias("level"), F.lit(p.frames[0].start).alias("q"), "term")
    one_by_one = schedule == "iteration"
    level_cap = 0 if one_by_one else cap
    jumps = None if flat else _jumps(p)
    # one level a time: entries above the cap wait for the next iteration
    jump = jumps if flat or not one_by_one else lambda level, q: [x for x in jumps(level, q) if x[0] <= level_cap]
    store = NodeStore(seeds.sparkSession, start.schema, keys, jump)
    stats.iterations, fired = 1, stats.firings
    at = store.add(start, 1, 1, stats)
    stats.firings = fired  # seeds are no firings
    while True:
        while at.n:
            stats.rounds += 1
            stats.nodes += at.n
            stats.peak = max(stats.peak, at.n)
            made = step(at.df, p.frames, catalog, at.n <= FEW, at)
            if not flat and at.rows is None:
                calls, returns = _calls(at.df, p)
                made += returns + ([c.where(F.col("level") <= level_cap) for c in calls] if one_by_one else calls)
            if not made:
                break
            made = reduce(DataFrame.union, (m.select(*keys) for m in made))
            at = store.add(made, stats.rounds + 1, stats.iterations, stats, None if one_by_one else level_cap)
        if not one_by_one or flat:
            break
        waiting = store.all().where(F.col("level") == level_cap)
        entries = reduce(DataFrame.union, (c.select(*keys) for c in _calls(waiting, p)[0]))
        if cap is not None and level_cap >= cap:
            stats.partial = stats.partial or not entries.isEmpty()
            break
        if stop is not None and stop(stats, store.all()):
            break
        at = store.add(entries, stats.rounds + 1, stats.iterations + 1, stats)
        level_cap += 1
        if not at.n:
            break
        stats.iterations += 1
    if stats.detail:
        _detail(p, catalog, store, stats)
    stats.seconds += time.time() - began
    out = store.all()
    return out if depth else out.drop("round", "iteration")


def _detail(p: Pile, catalog: Catalog, store: NodeStore, stats: RunStats) -> None:
    """Nodes by level, and the distinct facts that the visited nodes meet: each node is looked up by every arc that leaves it."""
    nodes = store.all()
    for r in nodes.groupBy("level").count().collect():
        stats.nodes_by_level[r["level"]] = stats.nodes_by_level.get(r["level"], 0) + r["count"]
    met: dict[str, DataFrame] = {}
    for (label, inverted), pairs in arcs_by_label(p.frames).items():
        asked = nodes.where(F.col("q").isin(sorted({q for q, _ in pairs}))).select("term").distinct().select("term", F.col("term").alias("of"))
        found = catalog.step(asked, label, inverted, False).select(F.col("of").alias("src"), F.col("term").alias("dst"))
        found = found.select(F.col("dst").alias("src"), F.col("src").alias("dst")) if inverted else found
        met[label] = met[label].union(found) if label in met else found
    for found in met.values():
        stats.facts += found.distinct().count()


def answers(p: Pile, nodes: DataFrame) -> DataFrame:
    return nodes.where((F.col("level") == 0) & F.col("q").isin(sorted(p.frames[0].final)))


def flat_pile(expr: Expr, direction: str = "forward") -> Pile:
    n = compile_nfa(push_inverse(expr))
    n = drop_epsilon(invert_nfa(n) if direction == "backward" else n)
    return Pile((Frame(n.arcs, n.start, n.final, ()),), None)


def reach_regular(spark: SparkSession, expr: Expr, catalog: Catalog, seeds: DataFrame, stats: RunStats | None = None, direction: str = "forward", with_depth: bool = False) -> DataFrame:
    """Terms reached from the seeds (column term; further columns travel along and keep the seeds apart)."""
    p = flat_pile(expr, direction)
    out = answers(p, run(p, catalog, seeds, stats, depth=with_depth))
    extra = [c for c in seeds.columns if c != "term"]
    if with_depth:
        return out.groupBy(*extra, "term").agg((F.min("round") - 1).alias("depth"))
    # a term stands once in each final state
    return out.select(*extra, "term") if len(p.frames[0].final) == 1 else out.select(*extra, "term").distinct()


def witness(spark: SparkSession, expr: Expr, catalog: Catalog, seeds: DataFrame, goal: DataFrame) -> DataFrame:
    """place, q, term along one shortest walk from a seed to each goal (column term).

    The walk's depths are kept; from the goal, each place takes the least node one round earlier that leads there.
    """
    p = flat_pile(expr)
    nodes = cut(run(p, catalog, seeds.select("term"), depth=True).select("q", "term", "round"))
    done = answers(p, nodes.withColumn("level", F.lit(0))).join(goal.select("term").distinct(), "term", "left_semi")
    at = cut(done.groupBy("term").agg(F.min(F.struct("round", "q")).alias("m")).select(F.col("term").alias("goal"), "m.q", "term", "m.round"))
    path = at
    last = at.agg(F.max("round")).first()[0] or 0
    for r in range(last, 1, -1):
        earlier = nodes.where(F.col("round") == r - 1).select("q", "term", F.struct("q", "term").alias("before"))
        made = [m.select("before", "q", "term") for m in step(earlier, p.frames, catalog, False)]
        here = at.where(F.col("round") == r).select("goal", "q", "term")
        back = reduce(DataFrame.union, made).join(here, ["q", "term"]).groupBy("goal").agg(F.min("before").alias("b"))
        back = back.select("goal", "b.q", "b.term", F.lit(r - 1).alias("round"))
        at = cut(at.where(F.col("round") < r).select("goal", "q", "term", "round").union(back))
        path = path.union(back)
    return path.select("goal", (F.col("round") - 1).alias("place"), "q", "term").distinct()


def check_pairs(spark: SparkSession, expr: Expr, catalog: Catalog, seeds: DataFrame, others: DataFrame) -> DataFrame:
    """The related pairs (v, w) of a seed and one of `others` (column term)."""
    out = reach_regular(spark, expr, catalog, seeds.select("term", F.col("term").alias("v")))
    return out.join(others.select("term").distinct(), "term", "left_semi").select("v", F.col("term").alias("w"))


def doubling(pairs: DataFrame, seeds: DataFrame, stats: RunStats | None = None) -> DataFrame:
    """term: all that a relation with at most one partner a term leads to, itself included, in a logarithm of its depth's rounds.

    Every round doubles the length of the jumps; the intermediates are binary, unlike a walk's.
    """
    stats = stats if stats is not None else RunStats(state_arity=2)
    reached, jump = cut(seeds.select("term").distinct()), pairs
    while True:
        stats.rounds += 1
        more = reached.join(jump, F.col("term") == F.col("src")).select(F.col("dst").alias("term"))
        new = cut(more.join(reached, "term", "left_anti").distinct())
        if new.isEmpty():
            return reached
        reached = cut(reached.union(new))
        jump = cut(jump.alias("a").join(jump.alias("b"), F.col("a.dst") == F.col("b.src")).select("a.src", "b.dst"))
