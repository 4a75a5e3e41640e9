"""Relations by name: stored pairs, or predicates that compute the partners of given terms."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from walklog.sources.store import kept, scratch


class BaseRelation:
    """Stored pairs (src, dst). Pairs with a null are no facts; repeated pairs are one fact.

    made: the pairs are the result of joins, windows or aggregates; they are written once, at the first use, and read
    from there. Pairs that are a scan with filters and columns are never copied: each round reads them with what it
    pushes down. `index` makes two bucketed and sorted copies, one by either end, for relations that many walks use.
    """

    def __init__(self, pairs: DataFrame, made: bool = False):
        self._pairs, self._made = pairs, made
        self._by: dict[str, DataFrame] = {}

    @property
    def pairs(self) -> DataFrame:
        if self._made:
            self._pairs, self._made = kept(self._pairs, "pairs"), False
        return self._pairs

    @staticmethod
    def of(df: DataFrame, src: Column | str, dst: Column | str, made: bool = False) -> BaseRelation:
        src, dst = (F.col(c) if isinstance(c, str) else c for c in (src, dst))
        pairs = df.select(src.alias("src"), dst.alias("dst")).where(F.col("src").isNotNull() & F.col("dst").isNotNull())
        return BaseRelation(pairs, made)

    def index(self, buckets: int) -> BaseRelation:
        """Bucketed and sorted by either end: a lookup by key reads the buckets of its terms, a large frontier alone is dealt out."""
        spark = self._pairs.sparkSession
        rows = self._pairs.distinct()
        for end in ("src", "dst"):
            at = scratch(spark, f"by_{end}")
            name = "walklog_" + at.rpartition("-")[2]
            rows.repartition(buckets, end).write.option("path", at).bucketBy(buckets, end).sortBy(end).saveAsTable(name)
            self._by[end] = spark.table(name)
        self._pairs, self._made = self._by["src"], False
        return self

    def by(self, end: str) -> DataFrame:
        """The pairs as they are best looked up by one end."""
        return self._by.get(end, self.pairs)

    def step(self, nodes: DataFrame, inverted: bool, few: bool, terms: list | None = None) -> DataFrame:
        """nodes with `term` replaced by each partner. few: the nodes are counted and small enough to go to every task.

        terms: all terms of the nodes, if they are at hand; the scan then skips what holds none of them.
        """
        key, to = ("dst", "src") if inverted else ("src", "dst")
        others = [c for c in nodes.columns if c != "term"]
        pairs = self.by(key)
        if terms is not None and not isinstance(pairs.schema[key].dataType, StructType):
            pairs = pairs.where(F.col(key).isin(terms))
        pairs = pairs.select(F.col(key).alias("__key"), F.col(to).alias("__to"))
        return (F.broadcast(nodes) if few else nodes).join(pairs, F.col("term") == F.col("__key")).select(*others, F.col("__to").alias("term"))


@dataclass(frozen=True)
class EvaluablePredicate:
    """Computed partners: each direction maps a DataFrame with a column `term` to one with `term` replaced.

    The second argument says whether the rows are counted and small enough to go to every task.
    """

    forward: Callable[[DataFrame, bool], DataFrame] | None = None
    backward: Callable[[DataFrame, bool], DataFrame] | None = None

    def step(self, nodes: DataFrame, inverted: bool, few: bool, terms: list | None = None) -> DataFrame:
        f = self.backward if inverted else self.forward
        if f is None:
            raise ValueError("this predicate can't be walked in that direction")
        return f(nodes, few).select(*nodes.columns)


def filtered(condition: Column) -> EvaluablePredicate:
    """The identity on the terms that meet a condition over `term`."""
    f = lambda df, few: df.where(condition)
    return EvaluablePredicate(f, f)


def joined(condition: Callable[[Column, Column], Column], right: DataFrame) -> EvaluablePredicate:
    """Pairs of a term and a row's `value` that meet a condition: equal keys in it are joined by, the rest is tested."""

    def go(df: DataFrame, few: bool) -> DataFrame:
        others = [c for c in df.columns if c != "term"]
        values = right.select(F.col("value").alias("__value"))
        return (F.broadcast(df) if few else df).join(values, condition(F.col("term"), F.col("__value"))).select(*others, F.col("__value").alias("term"))

    return EvaluablePredicate(go)


@dataclass
class Catalog:
    relations: dict[str, BaseRelation | EvaluablePredicate] = field(default_factory=dict)

    def add(self, name: str, relation: BaseRelation | EvaluablePredicate) -> Catalog:
        self.relations[name] = relation
        return self

    def step(self, nodes: DataFrame, label: str, inverted: bool, few: bool, terms: list | None = None) -> DataFrame:
        if label not in self.relations:
            raise KeyError(f"no relation named {label!r}")
        return self.relations[label].step(nodes, inverted, few, terms)

    def pairs(self, label: str, inverted: bool = False) -> DataFrame:
        """All pairs of a stored relation."""
        r = self.relations[label]
        if not isinstance(r, BaseRelation):
            raise ValueError(f"{label!r} is computed and can't be listed")
        return r.pairs.select(F.col("dst").alias("src"), F.col("src").alias("dst")) if inverted else r.pairs
