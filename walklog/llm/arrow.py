"""Arrow passes over texts, and word hashes for whole batches at once."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

RESULT = "__result__"
#: Bytes of text handled at a time.
SLICE_BYTES = 1_000_000


def slices(batch: pa.RecordBatch, column: int, most: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, list]]:
    """Parts of a batch that hold about so many bytes in a column, or one longer value, with that column as a list."""
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    ends, a = np.cumsum(sizes), 0
    while a < batch.num_rows:
        done = ends[a - 1] if a else 0
        b = max(a + 1, int(np.searchsorted(ends, done + most, "right")))
        part = batch.slice(a, b - a)
        yield part, part.column(column).to_pylist()
        a = b


def add_columns(df: DataFrame, text_col: str, schema: StructType, work: Callable[[list[str | None]], list[pa.Array]]) -> DataFrame:
    """df with the columns of schema, which work makes from the texts of a batch; they replace columns of their names."""
    from pyspark.sql.pandas.types import to_arrow_schema

    kept = [c for c in df.columns if c == text_col or c not in schema.names]
    df = df.select(*kept)
    fields = list(to_arrow_schema(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, texts in slices(batch, batch.schema.get_field_index(text_col)):
                got = work(texts)
                arrays = [x.cast(f.type) for x, f in zip(got, fields, strict=True)]
                struct = pa.StructArray.from_arrays(arrays, fields=fields)
                yield pa.RecordBatch.from_arrays([*part.columns, struct], names=[*part.schema.names, RESULT])

    out = df.mapInArrow(run, StructType([*df.schema.fields, StructField(RESULT, schema)]))
    return out.select(*kept, *(F.col(f"{RESULT}.{n}").alias(n) for n in schema.names))


_RNG = np.random.default_rng(20240)
_BYTE = _RNG.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))
_C1, _C2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    """A well-known finaliser: each bit of the result depends on all of x."""
    x = (x ^ (x >> np.uint64(30))) * _C1
    x = (x ^ (x >> np.uint64(27))) * _C2
    return x ^ (x >> np.uint64(31))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


def word_hashes(words: list[list[bytes]]) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hash of every word, where each text's words start; one more entry at the end).

    A word's hash is a polynomial over its bytes modulo 2 ** 64, finalised with its length: a function of the word.
    """
    counts = np.fromiter(map(len, words), np.int64, len(words))
    flat = [w for ws in words for w in ws]
    offsets = np.concatenate([[0], np.cumsum(counts)])
    if not flat:
        return np.zeros(0, np.uint64), offsets
    lengths = np.fromiter(map(len, flat), np.int64, len(flat))
    data = _BYTE[np.frombuffer(b"".join(flat), np.uint8)]
    ends = np.cumsum(lengths)
    starts = ends - lengths
    # the power inside the word, so that no division is needed
    data *= _powers(_BASE, int(lengths.max()))[np.arange(len(data)) - np.repeat(starts, lengths)]
    return mix(np.add.reduceat(data, starts) + lengths.astype(np.uint64) * _C2), offsets
