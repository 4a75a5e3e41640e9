"""Whole relations without a climb, p = base | p . back, kept as bits: each second term has a row with a bit a first term.

First terms never meet in such a recursion, so a block of them is a task of its own, with the facts of back that its
connected component holds. Every pair is derived and counted; where sets don't agree a pair takes a bit instead of a row.
The largest task holds a component's facts (8 bytes each, twice) and three times BITS bits, or a word for each of its
terms where that is more.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walklog.operators.stats import RunStats
from walklog.operators.walk import cut

#: Bits of a block: its first terms times the terms of their component.
BITS = 1 << 27


@dataclass(frozen=True)
class Net:
    """terms (term, id); own (comp, blk, x, y): base facts by component and block; facts (comp, blk, ...): back as arrays."""

    terms: DataFrame
    own: DataFrame
    facts: DataFrame
    given: int  # base facts, repeats included

    @staticmethod
    def of(base: DataFrame, back: DataFrame) -> Net:
        ends = [d.select(F.col(c).alias("term")) for d in (base, back) for c in ("src", "dst")]
        terms = cut(ends[0].union(ends[1]).union(ends[2]).union(ends[3]).distinct().withColumn("id", F.monotonically_increasing_id()))
        pairs = cut(_numbered(base.select("src", "dst").distinct(), terms))
        arcs = cut(_numbered(back.where("src is not null"), terms))
        comps = _components(terms, pairs.union(arcs))
        of = lambda d: d.join(comps, F.col("a") == F.col("id")).drop("id")
        own, held = of(pairs), comps.groupBy("comp").agg(F.count(F.lit(1)).alias("n"))
        sizes = own.groupBy("comp").agg(F.countDistinct("a").alias("m")).join(held, "comp")
        blocks = cut(sizes.select("comp", F.ceil(F.col("n") * F.col("m") / F.lit(BITS)).cast("long").alias("k")))
        own = own.join(blocks, "comp").select("comp", F.pmod(F.xxhash64("a"), "k").alias("blk"), F.col("a").alias("x"), F.col("b").alias("y"))
        packed = of(arcs).groupBy("comp").applyInArrow(_packed, "comp long, ids binary, degrees binary, sources binary, targets binary, starts binary")
        facts = cut(packed).join(blocks, "comp").withColumn("blk", F.explode(F.sequence(F.lit(0).cast("long"), F.col("k") - 1))).drop("k")
        return Net(terms, cut(own), facts, base.count())


def _numbered(pairs: DataFrame, terms: DataFrame) -> DataFrame:
    for end, as_ in (("src", "a"), ("dst", "b")):
        pairs = pairs.join(terms.select(F.col("term").alias("__term"), F.col("id").alias(as_)), F.col(end).eqNullSafe(F.col("__term"))).drop("__term")
    return pairs.select("a", "b")


def _components(terms: DataFrame, links: DataFrame) -> DataFrame:
    """id, comp: the least id of all that are linked. Each round takes the least of all neighbours and that one's own least."""
    links = cut(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a != b").distinct())
    now, total = terms.select("id", F.col("id").alias("comp")), None
    while True:
        far = [links.select(F.col(x).alias("id"), F.col(y).alias("to")).join(now.select(F.col("id").alias("to"), "comp"), "to").select("id", "comp") for x, y in ("ab", "ba")]
        low = cut(now.union(far[0]).union(far[1]).groupBy("id").agg(F.min("comp").alias("comp")))
        now = cut(low.alias("l").join(low.alias("m"), F.col("l.comp") == F.col("m.id")).select("l.id", "m.comp"))
        got = now.agg(F.sum(F.col("comp").cast("decimal(38,0)"))).first()[0]
        if got == total:  # they only fall
            return now
        total = got


def _packed(key: tuple, arcs: pa.Table) -> pa.Table:
    """The facts of a component, by their targets; degrees count repeated facts."""
    a, b = arcs["a"].to_numpy(), arcs["b"].to_numpy()
    ids = np.union1d(a, b)
    a, b = np.searchsorted(ids, a), np.searchsorted(ids, b)
    degrees = np.bincount(a, minlength=len(ids)).astype(np.int64)
    b, a = np.divmod(np.unique(b * len(ids) + a), len(ids))
    targets, starts = np.unique(b, return_index=True)
    held = (ids, degrees, a.astype(np.int32), targets.astype(np.int32), np.r_[starts, len(a)].astype(np.int64))
    return pa.table([pa.array([key[0].as_py()], pa.int64()), *(pa.array([x.tobytes()], pa.binary()) for x in held)], names=["comp", "ids", "degrees", "sources", "targets", "starts"])


class _Block:
    def __init__(self, own: pa.Table, facts: pa.Table):
        kinds = {"ids": np.int64, "degrees": np.int64, "sources": np.int32, "targets": np.int32, "starts": np.int64}
        got = {c: np.frombuffer(facts[c][0].as_buffer() if len(facts) else b"", t) for c, t in kinds.items()}
        x, y = own["x"].to_numpy(), own["y"].to_numpy()
        self.first, x = np.unique(x, return_inverse=True)
        more = np.setdiff1d(y, got["ids"])  # terms of base facts only
        self.ids = np.r_[got["ids"], more]
        self.degrees = np.r_[got["degrees"], np.zeros(len(more), np.int64)]
        self.sources, self.targets, self.starts = got["sources"], got["targets"], got["starts"]
        order = np.argsort(self.ids)
        y = order[np.searchsorted(self.ids, y, sorter=order)]
        self.base = np.zeros((len(self.ids), -(-len(self.first) // 64)), np.uint64)
        np.bitwise_or.at(self.base, (y, x // 64), np.uint64(1) << (x % 64).astype(np.uint64))

    @staticmethod
    def sizes(bits: np.ndarray) -> np.ndarray:
        return np.bitwise_count(bits).sum(axis=1, dtype=np.int64)

    def step(self, bits: np.ndarray) -> np.ndarray:
        """bits . back: a target's row is what the rows of its sources hold; those that hold nothing are passed over."""
        out, some = np.zeros_like(bits), bits.any(axis=1)[self.sources]
        if not some.any():
            return out
        starts, sources = np.r_[0, np.cumsum(some)][self.starts], self.sources[some]
        for t, i, j in zip(self.targets.tolist(), starts[:-1].tolist(), starts[1:].tolist(), strict=True):
            if i < j:
                np.bitwise_or.reduce(bits[sources[i:j]], axis=0, out=out[t])
        return out

    def naive(self) -> tuple[np.ndarray, list]:
        now, rounds = self.base, []
        n = self.sizes(now).sum()
        while True:
            fired = self.sizes(now) @ self.degrees
            now = self.base | self.step(now)
            m = self.sizes(now).sum()
            rounds.append((int(fired), int(m)))
            if m == n:
                return now, rounds
            n = m

    def semi_naive(self) -> tuple[np.ndarray, list]:
        every, new, rounds = self.base, self.base, []
        while (sizes := self.sizes(new)).any():
            rounds.append((int(sizes @ self.degrees), int(sizes.sum())))
            new = self.step(new) & ~every
            every = every | new
        return every, rounds


def _run(how: str):
    def go(own: pa.Table, facts: pa.Table) -> pa.Table:
        if not len(own):
            return _OUT.empty_table()
        block = _Block(own, facts)
        bits, rounds = getattr(block, how)()
        some = np.flatnonzero(bits.any(axis=1))
        asked = np.zeros(bits.shape[1] * 64, bool)
        asked[: len(block.first)] = np.isin(block.first, own.filter(own["asked"])["x"].to_numpy())
        chosen = np.packbits(asked, bitorder="little").view(np.uint64)
        answers = (bits[some] & chosen).any(axis=1)
        key = [own["comp"][0].as_py(), own["blk"][0].as_py()]
        k, m = len(rounds), len(some)
        columns = [[key[0]] * (k + m), [key[1]] * (k + m), [*range(k), *[None] * m], [*(f for f, _ in rounds), *[None] * m], [*(n for _, n in rounds), *[None] * m]]
        return pa.table([*(pa.array(c, pa.int64()) for c in columns), pa.array([*[None] * k, *block.ids[some].tolist()], pa.int64()), pa.array([*[None] * k, *answers.tolist()], pa.bool_())], schema=_OUT)

    return go


_OUT = pa.schema([("comp", pa.int64()), ("blk", pa.int64()), ("round", pa.int64()), ("fired", pa.int64()), ("n", pa.int64()), ("id", pa.int64()), ("answer", pa.bool_())])


def whole(net: Net, how: str, seeds: DataFrame, stats: RunStats) -> tuple[DataFrame, DataFrame]:
    """All pairs by `how` (naive, semi_naive), block by block; the answers for the seeds, chosen last, and all second
    terms (column term each)."""
    stats.state_arity = 2
    asked = seeds.select("term").distinct().join(net.terms, "term").select(F.col("id").alias("x"), F.lit(True).alias("asked"))
    own = net.own.join(asked, "x", "left").select("comp", "blk", "x", "y", F.coalesce("asked", F.lit(False)).alias("asked"))
    keys = ("comp", "blk")
    out = cut(own.groupBy(*keys).cogroup(net.facts.groupBy(*keys)).applyInArrow(_run(how), "comp long, blk long, round long, fired long, n long, id long, answer boolean"))
    ends = F.max_by(F.struct("fired", "n"), "round").alias("last")
    blocks = out.where("round is not null").groupBy(*keys).agg(F.count(F.lit(1)).alias("rounds"), F.sum("fired").alias("fired"), F.sum("n").alias("n"), ends)
    most, fired, n, last, late, firing = blocks.agg(
        F.max("rounds"), F.sum("fired"), F.sum("n"), F.sum("last.n"), F.sum(F.col("rounds") * F.col("last.fired")), F.sum("last.fired")
    ).first()
    if most is None:  # no base facts: naive looks once
        stats.rounds += how == "naive"
    else:
        stats.rounds += most
        if how == "naive":  # a block that has ended fires the same again until all have
            stats.firings += most * net.given + fired + most * firing - late
            stats.nodes = last
        else:
            stats.firings += net.own.count() + fired
            stats.nodes += n
    found = out.where("id is not null")
    of = lambda d: d.select("id").distinct().join(net.terms, "id").select("term")
    return of(found.where("answer")), of(found)
