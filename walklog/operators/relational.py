"""Joins, windows and set operations that users of walks need around them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def compose(a: DataFrame, b: DataFrame, hint: str | None = None) -> DataFrame:
    """Pairs (src, dst) joined end to end."""
    right = b.select(F.col("src").alias("__key"), F.col("dst").alias("__to"))
    right = right.hint(hint) if hint else right
    return a.join(right, F.col("dst") == F.col("__key")).select("src", F.col("__to").alias("dst")).distinct()


def invert(df: DataFrame) -> DataFrame:
    return df.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def range_join(a: DataFrame, b: DataFrame, key: Column, at: Column, lo: Column, hi: Column, width: float, salt: str = "__bin") -> DataFrame:
    """Rows of a and b with `key` and lo <= at <= hi, where at is b's and lo, hi are a's, all numbers.

    Time is cut into bins of `width`: a row of a goes to the bins its range touches, so a hot key is spread over its
    bins instead of meeting in one task.
    """
    left = a.withColumn(salt, F.explode(F.sequence(F.floor(lo / width), F.floor(hi / width))))
    right = b.withColumn(f"{salt}_b", F.floor(at / width))
    return left.join(right, key & (F.col(salt) == F.col(f"{salt}_b")) & at.between(lo, hi)).drop(salt, f"{salt}_b")


def overlap_join(a: DataFrame, b: DataFrame, key: Column, mine: tuple[str, str], other: tuple[str, str], width: float) -> DataFrame:
    """Rows of a and b with `key` whose spans (lowest, end exclusive; columns of numbers) overlap, each pair once.

    Both go to all bins of `width` that their spans touch; a pair is kept in the bin where the later span begins.
    """
    bins = lambda lo, hi: F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor((F.col(hi) - 1e-9) / width)))
    left, right = a.withColumn("__bin", bins(*mine)), b.withColumn("__bin_b", bins(*other))
    met = (F.col(mine[0]) < F.col(other[1])) & (F.col(other[0]) < F.col(mine[1]))
    once = F.col("__bin") == F.floor(F.greatest(F.col(mine[0]), F.col(other[0])) / width)
    return left.join(right, key & (F.col("__bin") == F.col("__bin_b")) & met & once).drop("__bin", "__bin_b")


def as_of(events: DataFrame, key: str, order: list[str], value: Column, is_query: Column, out: str) -> DataFrame:
    """For rows that are queries, the last value before them in their key's order: one sort, no join."""
    w = Window.partitionBy(key).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return events.withColumn(out, F.last(value, ignorenulls=True).over(w)).where(is_query)


def top_per_group(df: DataFrame, key: str, order: list[Column], n: int) -> DataFrame:
    return df.withColumn("__rank", F.row_number().over(Window.partitionBy(key).orderBy(*order))).where(F.col("__rank") <= n).drop("__rank")
