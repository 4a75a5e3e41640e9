"""The corpus pipeline: reject toxic documents, keep one of each near-duplicate group, drop contaminated documents,
redact secrets, mix the sources. A stage reads documents and, where it needs them, the tables in sf_dir."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walklog.llm import decontaminate, mixing, neardup, secrets, toxicity
from walklog.llm.common import release, scratch

#: The stages decide on texts, which SQL cannot express for a trained classifier, nor for the mixing's draws.
ORACLE_SQL = None


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The classifier chain learns from the labels of the documents at hand; those it calls toxic go."""
    scored = toxicity.score_toxicity(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return scored.where("not toxic").select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by five-word shingles at 0.8, the one of smallest doc_id stays; rows that repeat its doc_id and text go."""
    marked = neardup.near_duplicates(docs.select("doc_id", "text"), width=5, threshold=0.8)
    kept = marked.where("kept and doc_id is not null").select("doc_id").distinct()
    rows = docs.join(kept, "doc_id", "left_semi").withColumn("_digest", F.sha2("text", 256)).dropDuplicates(["doc_id", "_digest"])
    return rows.select(*docs.columns).unionByName(docs.where("doc_id is null"))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which benchmark windows cover a twentieth of the words or more go."""
    marked = decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return marked.where("not contaminated").select(*docs.columns)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced; every document stays."""
    return secrets.redact(secrets.scan_secrets(docs)).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each draw: documents' columns, pass, shard, place in the shard, words drawn."""
    return mixing.emit(mixing.mix(docs))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", drop_contaminated),
    ("secret_scans", redact_secrets),
    ("mixing", mix_sources),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        at = scratch(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(at)
        docs = spark.read.parquet(at)
        release(spark)  # what a stage planned and collected must not be held through the next one
    return docs
