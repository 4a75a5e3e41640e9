"""Toxicity by a classifier chain.

Linear models predict one category after another. A later model also sees the probabilities of the earlier categories;
in training these come from folds that did not see the text, in use from the models fitted to all of the sample.
Features are the presence of words and of word beginnings (4 and 5 characters: some languages hide a stem inside
compounds); each model, and so each fold, chooses its own by a likelihood-ratio statistic over the texts it is fitted to.

The sample is bounded: at most `rows` labelled documents, those of least hash of their id; of several texts of one id the
one of least hash. Null labels are left out of their own category's models only; without any labels every probability is
0 and nothing is rejected. Null and blank texts have no features. A text of any length is one row. Repeated rows get a
result each; an empty table gives an empty result. Columns p_<category> and toxic replace columns of those names.
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DoubleType, StructField, StructType

from walklog.llm.arrow import add_columns
from walklog.llm.common import cut

_WORD = re.compile(r"\w+")


def features(text: str | None) -> set[str]:
    words = set(_WORD.findall(text.lower())) if text else set()
    return words | {f"4:{w[:4]}" for w in words} | {f"5:{w[:5]}" for w in words}


class Rows:
    """Sparse rows of present features, some of them chosen."""

    def __init__(self, at: np.ndarray, col: np.ndarray, n: int, width: int):
        self.at, self.col, self.n, self.width = at, col, n, width

    @staticmethod
    def of(rows: list[np.ndarray], width: int) -> Rows:
        at = np.repeat(np.arange(len(rows), dtype=np.int32), [len(r) for r in rows])
        return Rows(at, np.concatenate([*rows, np.zeros(0, np.int32)]).astype(np.int32), len(rows), width)

    def dot(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.at, w[self.col], self.n)

    def back(self, g: np.ndarray) -> np.ndarray:
        return np.bincount(self.col, g[self.at], self.width)

    def take(self, mask: np.ndarray, chosen: np.ndarray) -> Rows:
        """The masked rows with the chosen columns, both numbered anew."""
        held = mask[self.at]
        place = np.full(self.width, -1, np.int32)
        place[chosen] = np.arange(len(chosen), dtype=np.int32)
        held[held] = place[self.col[held]] >= 0
        return Rows((np.cumsum(mask, dtype=np.int32) - 1)[self.at[held]], place[self.col[held]], int(mask.sum()), len(chosen))


def fit_linear(x: Rows, extra: np.ndarray, y: np.ndarray, penalty: float = 0.2, steps: int = 300) -> tuple[np.ndarray, np.ndarray]:
    """(weights of the features, weights of the extra columns and the constant) of a penalised logistic model."""
    w, v = np.zeros(x.width), np.zeros(extra.shape[1] + 1)
    full = np.hstack([extra, np.ones((x.n, 1))])
    moments = [np.zeros_like(w), np.zeros_like(w), np.zeros_like(v), np.zeros_like(v)]
    for t in range(1, steps + 1):
        p = 1 / (1 + np.exp(-np.clip(x.dot(w) + full @ v, -30, 30)))
        g = p - y
        for k, (grad, of) in enumerate(((x.back(g) + penalty * w, w), (full.T @ g + 0.01 * v, v))):
            m, s = moments[2 * k], moments[2 * k + 1]
            m += 0.1 * (grad - m)
            s += 0.01 * (grad * grad - s)
            of -= 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(s / (1 - 0.99**t)) + 1e-6)
    return w, v


def telling(has: np.ndarray, both: np.ndarray, n: float, pos: float) -> np.ndarray:
    """Likelihood-ratio statistic of each feature's presence (in `has` of n texts) against a label (pos texts, `both` with the feature)."""
    g = np.zeros(len(has))
    if 0 < pos < n:
        for seen, row, col in ((both, has, pos), (has - both, has, n - pos), (pos - both, n - has, pos), (n - has - pos + both, n - has, n - pos)):
            with np.errstate(divide="ignore", invalid="ignore"):
                g += np.where(seen > 0, 2 * seen * np.log(seen * n / (row * col)), 0)
    return g


def chance(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit_model(x: Rows, extra: np.ndarray, y: np.ndarray, mask: np.ndarray, evidence: float) -> tuple[np.ndarray, np.ndarray]:
    """A model of the masked rows, with the features that tell something there: (weights of all features, of the rest)."""
    w = np.zeros(x.width)
    if not mask.any():
        return w, np.r_[np.zeros(extra.shape[1]), -30.0]
    label = np.where(mask, y, 0.0)
    chosen = np.flatnonzero(telling(x.back(mask.astype(float)), x.back(label), float(mask.sum()), float(label.sum())) >= evidence)
    own, v = fit_linear(x.take(mask, chosen), extra[mask], y[mask])
    w[chosen] = own
    return w, v


def fit_chain(rows: list[np.ndarray], width: int, labels: np.ndarray, evidence: float = 12.0, folds: int = 4) -> list[tuple[np.ndarray, np.ndarray]]:
    """A model for each column of labels (nan: unknown), each fed with the earlier ones' out-of-fold probabilities."""
    x, out = Rows.of(rows, width), []
    fold = np.arange(len(rows)) % folds
    extra = np.zeros((len(rows), 0))
    for k in range(labels.shape[1]):
        y, known = labels[:, k], ~np.isnan(labels[:, k])
        p = np.zeros(len(rows))
        for f in range(folds) if k < labels.shape[1] - 1 else ():
            w, v = fit_model(x, extra, y, known & (fold != f), evidence)
            p[fold == f] = chance(x.dot(w) + extra @ v[:-1] + v[-1])[fold == f]
        out.append(fit_model(x, extra, y, known, evidence))
        extra = np.hstack([extra, p[:, None]])
    return out


def train(docs: DataFrame, labels: DataFrame, categories: Sequence[str], rows: int = 6000, least: int = 8, evidence: float = 12.0) -> tuple[dict[str, tuple[float, ...]], list[np.ndarray]]:
    """(weights of each feature by category, extra weights by category). At most `rows` documents reach the driver."""
    spark = docs.sparkSession
    ys = [f"_y{i}" for i in range(len(categories))]
    named = labels.select(F.col("doc_id").cast("long").alias("_id"), *(F.col(c).cast("double").alias(y) for y, c in zip(ys, categories, strict=True)))
    named = named.where("_id is not null").groupBy("_id").agg(*(F.max(y).alias(y) for y in ys))
    texts = docs.select(F.col("doc_id").cast("long").alias("id"), "text")
    picked = named.join(texts.select(F.col("id").alias("_id")).distinct(), "_id", "left_semi").orderBy(F.xxhash64("_id"), "_id").limit(rows)
    known = {r[0]: r[1:] for r in (tuple(r) for r in picked.collect())}  # ids and labels: bounded by rows
    shared = spark.sparkContext.broadcast(frozenset(known))

    def read(batches):
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1)
            held = [i for i, d in enumerate(ids) if d in shared.value]
            got = [sorted(features(texts[i].as_py())) for i in held]
            digest = [zlib.crc32((texts[i].as_py() or "").encode("utf-8", "surrogatepass")) for i in held]
            yield pa.RecordBatch.from_arrays([pa.array([ids[i] for i in held], pa.int64()), pa.array(digest, pa.int64()), pa.array(got, pa.list_(pa.string()))], names=["id", "digest", "features"])

    sample = texts.mapInArrow(read, "id long, digest long, features array<string>")
    sample = cut(sample.groupBy("id").agg(F.min(F.struct("digest", "features"))["features"].alias("features")))  # bounded by rows
    often = sample.select(F.explode("features").alias("f")).groupBy("f").count().where(F.col("count") >= least)
    index = {f: i for i, f in enumerate(sorted(r["f"] for r in often.collect()))}  # features of so few documents
    place = spark.sparkContext.broadcast(index)

    def code(batches):
        for batch in batches:
            rows_ = [[place.value[f] for f in fs if f in place.value] for fs in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows_, pa.list_(pa.int32()))], names=["id", "cols"])

    coded = sample.mapInArrow(code, "id long, cols array<int>").toArrow().sort_by("id")
    y = np.array([[math.nan if v is None else v for v in known[i]] for i in coded.column("id").to_pylist()], float).reshape(coded.num_rows, len(categories))
    lists = coded.column("cols").combine_chunks() if coded.num_rows else None
    cols = [] if lists is None else np.split(lists.flatten().to_numpy(), np.cumsum([len(x) for x in lists])[:-1])
    models = fit_chain([np.asarray(c, np.int32) for c in cols], len(index), y, evidence)
    some = np.flatnonzero(np.any([w != 0 for w, _ in models], axis=0))
    names = np.array(sorted(index), object)
    return {str(names[i]): tuple(float(w[i]) for w, _ in models) for i in some}, [v for _, v in models]


def score_toxicity(docs: DataFrame, labels: DataFrame, categories: Sequence[str] = ("quality", "toxic"), reject_from: float = 0.5, **settings) -> DataFrame:
    """docs with p_<category> for each link of the chain and toxic: the last category's probability is at least reject_from."""
    weights, extra = train(docs, labels, categories, **settings)
    shared = docs.sparkSession.sparkContext.broadcast((weights, extra, frozenset(weights)))

    def work(texts: list[str | None]) -> list[pa.Array]:
        weights, extra, names = shared.value
        z = np.zeros((len(texts), len(categories)))
        for i, text in enumerate(texts):
            found = names.intersection(features(text))
            if found:
                z[i] = np.sort(np.array([weights[f] for f in found]), axis=0).sum(axis=0)  # sorted: the sum doesn't hang on the order
        p = np.zeros(z.shape)
        for k, v in enumerate(extra):
            p[:, k] = chance(z[:, k] + p[:, :k] @ v[:-1] + v[-1])
        p = np.round(p, 9)
        return [*(pa.array(p[:, k]) for k in range(len(categories))), pa.array(p[:, -1] >= reject_from)]

    schema = StructType([*(StructField(f"p_{c}", DoubleType()) for c in categories), StructField("toxic", BooleanType())])
    return add_columns(docs, "text", schema, work)
