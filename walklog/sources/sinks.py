"""Where arcs and answers go: bucketed tables, partitioned files, files of other kinds."""

from __future__ import annotations

from pyspark.sql import DataFrame

from walklog.sources.catalog import BaseRelation
from walklog.sources.store import scratch


def save_edges(pairs: DataFrame, table: str, buckets: int) -> BaseRelation:
    """Pairs in a table bucketed and sorted by their source: walks then shuffle the frontier only, never the pairs."""
    pairs.select("src", "dst").repartition(buckets, "src").write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(table)
    return BaseRelation(pairs.sparkSession.table(table))


def save_answers(answers: DataFrame, path: str, *by: str) -> None:
    """Answers as parquet, partitioned by source or level."""
    answers.write.mode("overwrite").partitionBy(*by).parquet(path)


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Written as parquet, csv, json or orc, and read again."""
    at = scratch(df.sparkSession, kind)
    df.write.format(kind).options(header=True).save(at)
    return df.sparkSession.read.format(kind).schema(df.schema).options(header=True).load(at)
