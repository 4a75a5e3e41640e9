"""What several operators share: word patterns, the shared folder, durable cuts of lineage, byte-level tokens."""

from __future__ import annotations

import gc

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from walklog.sources.store import kept, scratch

__all__ = ["cut", "scratch"]

#: Fixed value: the characters that separate words.
SPACE = r"[\x20\x09-\x0D]+"
SPACE_CHARS = " \t\n\x0b\x0c\r"
_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
#: ASCII letters lower-cased, all that is neither ASCII digit, letter nor beyond ASCII turned to a blank.
_ALNUM = bytes(
    b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256)
)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def space_words(text: str | None) -> list[bytes]:
    """ASCII-lower-cased words between the characters of SPACE."""
    return text.encode("utf-8", "surrogatepass").translate(_LOWER).split() if text else []


def alnum_words(text: str | None) -> list[bytes]:
    """ASCII-lower-cased runs of digits, letters and characters beyond ASCII."""
    return text.encode("utf-8", "surrogatepass").translate(_ALNUM).split() if text else []


def let(value: Column, use) -> Column:
    """use(value) with value worked out once, however often it is used."""
    return F.get(F.transform(F.array(value), use), F.lit(0))


def ascii_lower(c: Column) -> Column:
    return F.translate(c, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words_of(text: Column) -> Column:
    """Array of the words of a text; empty for null and for blank texts."""
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACE_CHARS))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE))


def cut(df: DataFrame) -> DataFrame:
    """The rows of a result written to the shared folder and read back: their lineage ends in files that outlive executors."""
    return kept(df, "cut")


def release(spark: SparkSession) -> None:
    """Let shuffle files go that no plan holds any more: the driver's collector is what notices."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()
