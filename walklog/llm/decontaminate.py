"""Benchmark decontamination as a prefix-filtered join of windows.

Every item's windows (13 consecutive words; a shorter item is one window) must be contained whole, so one necessary
token is enough as prefix: the window's rarest word by document frequency over the whole corpus. A document meets a
window only where it has that word; the word's place in the window says where the window would start (positional
bound) and whether it fits into the text (length bound); what is left is verified word by word.

The index of windows goes to every task in blocks of a checked size; more items mean more blocks, never a larger one.
Null and blank texts have no words, items without words no windows. Repeated rows get a result each; repeated item
ids count as one item. Null item ids are not reported.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StringType, StructField, StructType

from walklog.llm.arrow import add_columns, slices
from walklog.llm.common import alnum_words

WINDOW = 13
#: Bytes of benchmark text that one block of the index may hold.
BLOCK_BYTES = 16_000_000
_SPANS = StructType([
    StructField("_from", ArrayType(LongType())), StructField("_to", ArrayType(LongType())),
    StructField("_items", ArrayType(StringType())), StructField("n_words", LongType()),
])


def windows_of(items: list[tuple[str, str | None]], length: int) -> dict[tuple[bytes, ...], set[str]]:
    """Each distinct window with the items that have it."""
    out: dict[tuple[bytes, ...], set[str]] = {}
    for item, text in items:
        words = tuple(alnum_words(text))
        for i in range(max(1, len(words) - length + 1) if words else 0):
            out.setdefault(words[i : i + length], set()).add(item)
    return out


def _frequencies(docs: DataFrame, vocabulary: frozenset[bytes], text_col: str) -> dict[bytes, int]:
    """Documents that hold each word of the vocabulary, over all documents."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()
        for batch in batches:
            for _, texts in slices(batch, 0):
                for text in texts:
                    seen.update(shared.value.intersection(alnum_words(text)))
        yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.binary()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"])

    rows = docs.select(text_col).mapInArrow(count, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()
    return {bytes(r["word"]): r["n"] for r in rows}  # a row for each word of this block's items at most


def _index(windows: dict, often: dict[bytes, int]) -> dict[bytes, list]:
    """By prefix word: windows that must have it, its first place there, and their items. Ties: the smaller word."""
    out: dict[bytes, list] = {}
    for words, items in windows.items():
        rare = min(words, key=lambda w: (often.get(w, 0), w))
        if often.get(rare, 0):  # else no document has it
            out.setdefault(rare, []).append((words.index(rare), len(words), list(words), sorted(items)))
    return out


def match(words: list[bytes], index: dict[bytes, list], prefixes: frozenset[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
    """(word ranges covered by windows, unmerged; items found) of one text."""
    spans, items = [], set()
    here = prefixes.intersection(words)
    if here:
        n = len(words)
        for i in [i for i, w in enumerate(words) if w in here]:
            for place, length, window, ids in index[words[i]]:
                start = i - place
                if start >= 0 and start + length <= n and words[start : start + length] == window:
                    spans.append((start, start + length))
                    items.update(ids)
    return spans, items


def decontaminate(docs: DataFrame, bench: DataFrame, window: int = WINDOW, text_col: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """docs with n_words, n_hit, n_items, items (ids as strings, sorted) and contaminated."""
    bench = bench.select(F.col("item_id").cast("string").alias("item"), F.col("text").alias("body")).where("item is not null")
    size = bench.agg(F.sum(F.octet_length("body"))).first()[0] or 0
    blocks = -(-size // block_bytes) or 1
    out = docs.withColumns({"_from": F.lit(None).cast("array<long>"), "_to": F.lit(None).cast("array<long>"), "_items": F.lit(None).cast("array<string>")})
    first = True
    for block in range(blocks):
        part = bench.where(F.pmod(F.xxhash64("item", "body"), F.lit(blocks)) == block).collect()  # block_bytes, about
        windows = windows_of([tuple(r) for r in part], window)
        index = _index(windows, _frequencies(docs, frozenset(w for ws in windows for w in ws), text_col))
        shared = docs.sparkSession.sparkContext.broadcast((index, frozenset(index)))

        def work(texts: list[str | None], shared=shared) -> list[pa.Array]:
            lo, hi, ids, count = [], [], [], []
            for text in texts:
                words = alnum_words(text)
                spans, items = match(words, *shared.value)
                spans = sorted(set(spans))
                lo.append([a for a, _ in spans])
                hi.append([b for _, b in spans])
                ids.append(sorted(items))
                count.append(len(words))
            return [pa.array(lo, pa.list_(pa.int64())), pa.array(hi, pa.list_(pa.int64())), pa.array(ids, pa.list_(pa.string())), pa.array(count, pa.int64())]

        before = out.select("*", *(F.col(c).alias(f"_old{c}") for c in ("_from", "_to", "_items"))) if not first else out
        out = add_columns(before, text_col, _SPANS, work)
        if not first:
            out = out.withColumns({c: F.concat(c, f"_old{c}") for c in ("_from", "_to", "_items")}).drop("_old_from", "_old_to", "_old_items")
        first = False
    pairs = F.sort_array(F.arrays_zip(F.col("_from").alias("a"), F.col("_to").alias("b")))
    n_hit = F.aggregate(
        pairs, F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("end")),
        lambda s, p: F.struct((s["n"] + F.greatest(F.lit(0), p["b"] - F.greatest(p["a"], s["end"]))).alias("n"), F.greatest(s["end"], p["b"]).alias("end")),
    )["n"]
    out = out.withColumns({"n_hit": n_hit, "items": F.sort_array(F.array_distinct("_items"))}).drop("_from", "_to", "_items")
    return out.withColumns({
        "n_items": F.size("items").cast("long"),
        "contaminated": (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")),
    })
