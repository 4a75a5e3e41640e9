"""Token counts as delta-maintained rollups.

A change names what was counted before and what is counted after: an insert has no before, a delete no after, a revised
count both. Each side becomes a signed delta, and a batch of changes is summed by source, language and tokenizer
version before it is stored. Totals are sums of the stored deltas, so they never depend on the order of batches.

A batch is committed when its folder holds the writer's success mark. Committing a batch again does nothing; a batch
whose write broke off is overwritten by the next try. Executors may be lost at any time: only the mark counts. A batch is
written beside its folder and then renamed into place, so of two drivers that commit one batch the first to finish wins.
`compact` replaces committed batches by one sum and a list of their names, so that totals never read all of history.

Nulls are values of their own in source and lang; a null text has no tokens and still is a document. Repeated rows of
documents count as often as they occur. No changes: an empty batch, which is committed all the same.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from walklog.llm.arrow import add_columns
from walklog.llm.common import words_of

KEYS = ("source", "lang", "tokenizer")
_STORED = "source string, lang string, tokenizer string, n_docs long, n_tokens long"

#: Tokenizer versions that need no vocabulary file.
NATIVE: dict[str, Callable[[Column], Column]] = {
    "words-1": lambda t: F.size(words_of(t)),
    "pieces-1": lambda t: F.regexp_count(F.coalesce(t, F.lit("")), F.lit(r"[A-Za-z]+|[0-9]+|[^A-Za-z0-9\x20\x09-\x0D]")),
    "pieces-2": lambda t: F.regexp_count(F.coalesce(t, F.lit("")), F.lit(r"[A-Za-z]+|[^A-Za-z\x20\x09-\x0D]")),
}


def count_native(docs: DataFrame, tokenizer: str, out: str = "n_tokens") -> DataFrame:
    return docs.withColumn(out, NATIVE[tokenizer](F.col("text")).cast("long"))


def count_bpe(docs: DataFrame, file: str, out: str = "n_tokens") -> DataFrame:
    """Tokens by a byte-level BPE vocabulary file (tokenizers' JSON), whole texts; special tokens are ordinary text."""
    from pyspark.sql.types import LongType, StructField, StructType

    held: dict = {}

    def work(texts: list[str | None]) -> list[pa.Array]:
        if not held:
            import os

            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            from tokenizers import Tokenizer

            held["t"] = Tokenizer.from_file(file)
            held["t"].encode_special_tokens = True
        return [pa.array([len(held["t"].encode(t, add_special_tokens=False).ids) if t else 0 for t in texts], pa.int64())]

    return add_columns(docs, "text", StructType([StructField(out, LongType())]), work)


def side(tokenizer: str, n: str = "n_tokens") -> Column:
    """What a document counts as, from its columns source and lang and a count."""
    return F.struct(
        F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"),
        F.lit(tokenizer).alias("tokenizer"), F.col(n).cast("long").alias("n_tokens"),
    )


def inserts(counted: DataFrame, tokenizer: str, n: str = "n_tokens") -> DataFrame:
    now = side(tokenizer, n)
    return counted.select(F.when(F.lit(False), now).alias("before"), now.alias("after"))


def deletes(counted: DataFrame, tokenizer: str, n: str = "n_tokens") -> DataFrame:
    now = side(tokenizer, n)
    return counted.select(now.alias("before"), F.when(F.lit(False), now).alias("after"))


def revisions(counted: DataFrame, old: tuple[str, str], new: tuple[str, str]) -> DataFrame:
    """Counts replaced: (tokenizer, column) before and after."""
    return counted.select(side(*old).alias("before"), side(*new).alias("after"))


def deltas(changes: DataFrame) -> DataFrame:
    """Signed sums by KEYS of changes (before, after)."""
    sides = F.array(
        F.when(F.col("before").isNotNull(), F.struct(F.lit(-1).alias("sign"), F.col("before").alias("of"))),
        F.when(F.col("after").isNotNull(), F.struct(F.lit(1).alias("sign"), F.col("after").alias("of"))),
    )
    rows = changes.select(F.explode(sides).alias("s")).where("s is not null")
    rows = rows.select("s.of.source", "s.of.lang", "s.of.tokenizer", F.col("s.sign").cast("long").alias("n_docs"), (F.col("s.sign") * F.coalesce(F.col("s.of.n_tokens"), F.lit(0))).alias("n_tokens"))
    return rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))


class TokenRollup:
    """The rollup kept below one folder of a store that driver and executors share."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        jvm = spark.sparkContext._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _at(self, batch: str) -> str:
        if not batch or "/" in batch or batch.startswith((".", "_")):
            raise ValueError(f"not a batch name: {batch!r}")
        return f"{self.root}/{batch}"

    def committed(self, batch: str) -> bool:
        return self._fs.exists(self._path(f"{self._at(batch)}/_SUCCESS")) or batch in self._summed()

    def _summed(self) -> set[str]:
        """Batches that the newest compaction holds."""
        at = self._newest()
        return set() if at is None else {r["batch"] for r in self.spark.read.parquet(f"{at}/names").collect()}  # a name a batch

    def _newest(self) -> str | None:
        at = f"{self.root}/.sums"
        if not self._fs.exists(self._path(at)):
            return None
        done = [s.getPath().toString() for s in self._fs.listStatus(self._path(at)) if self._fs.exists(self._path(f"{s.getPath().toString()}/rows/_SUCCESS"))]
        return max(done, default=None)

    def batches(self) -> Iterator[str]:
        """Committed batches that lie in folders of their own."""
        if self._fs.exists(self._path(self.root)):
            summed = self._summed()
            for s in self._fs.listStatus(self._path(self.root)):
                name = s.getPath().getName()
                if not name.startswith(".") and name not in summed and self._fs.exists(self._path(f"{self._at(name)}/_SUCCESS")):
                    yield name

    def commit(self, batch: str, changes: DataFrame) -> bool:
        """Store a batch's deltas; False if it was committed before, and then nothing is read or written."""
        if self.committed(batch):
            return False
        aside = f"{self.root}/.writing-{batch}-{uuid.uuid4().hex}"
        deltas(changes).coalesce(1).write.option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "true").parquet(aside)
        if not self._fs.exists(self._path(f"{self._at(batch)}/_SUCCESS")):
            self._fs.delete(self._path(self._at(batch)), True)  # what a write broken off in place may have left
        won = not self._fs.exists(self._path(self._at(batch))) and self._fs.rename(self._path(aside), self._path(self._at(batch)))
        self._fs.delete(self._path(aside), True)
        return bool(won)

    def compact(self) -> None:
        """Sum up what is committed. Totals stay as they are; the folders that were summed go last."""
        names, old = sorted({*self.batches(), *self._summed()}), list(self.batches())
        at = f"{self.root}/.sums/{len(names):012d}"
        if not old:
            return
        self.spark.createDataFrame([(n,) for n in names], "batch string").coalesce(1).write.mode("overwrite").parquet(f"{at}/names")
        self._sums().coalesce(1).write.mode("overwrite").option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "true").parquet(f"{at}/rows")
        for name in old:
            self._fs.delete(self._path(self._at(name)), True)

    def _sums(self) -> DataFrame:
        paths = [self._at(b) for b in self.batches()]
        newest = self._newest()
        paths += [f"{newest}/rows"] if newest else []
        rows = self.spark.read.schema(_STORED).parquet(*paths) if paths else self.spark.createDataFrame([], _STORED)
        return rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))

    def totals(self) -> DataFrame:
        """source, lang, tokenizer, n_docs, n_tokens; keys whose documents are all gone have no row."""
        sums = self._sums()
        return sums.where("n_docs != 0 or n_tokens != 0")


def repeated(counted: DataFrame, salts: int = 64) -> DataFrame:
    """Rows whose text digest occurs with a smaller doc_id; rows of the smallest doc_id all stay.

    Only digests of several documents are joined, and the rows of each are dealt to `salts` tasks, so that a text with
    very many copies meets its first document in as many places.
    """
    first = counted.groupBy("digest").agg(F.min("doc_id").alias("_first"), F.max("doc_id").alias("_last")).where("_first < _last").drop("_last")
    first = first.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    rows = counted.withColumn("_salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int"))
    return rows.join(first, ["digest", "_salt"]).where("doc_id > _first").drop("_first", "_salt")
