"""MinHash near-deduplication with sequential Bayesian verification.

1. Every text becomes a set of word shingles (64-bit hashes), a key of the set, and a signature of BANDS * ROWS minima.
   Equal sets form one class, represented by the smallest doc_id.
2. Representatives that agree on a band meet in its bucket. Each bucket proposes pairs of its smallest member with the
   others: never all pairs of a group.
3. Pairs are compared signature batch by signature batch; one goes as soon as the posterior chance that its similarity
   reaches the threshold, given the agreements so far, is below `miss`. Survivors are verified on their full sets.
4. Verified links make components. Buckets that still hold several components go on: members outside the bucket's
   largest component are compared with all others, block by block, so that every pair of a bucket is either in one
   component or has been compared. No candidate is lost, and the pairs inside a large component are never made.

Rows of one doc_id are one document. An empty table gives an empty result, a text of any length is one row, and columns
n_shingles, component_id and kept replace columns of those names. Empty sets (null or blank texts, unless texts of fewer words count as one shingle)
and rows without doc_id are linked with nothing; the latter have a null component. Extra columns pass through.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType, LongType, StructField, StructType

from walklog.llm.arrow import _C1, _C2, add_columns, mix, word_hashes
from walklog.llm.common import cut, scratch, space_words

ROWS, BANDS = 5, 36
BATCH = 30
_rng = np.random.default_rng(7)
_A = (_rng.integers(0, 1 << 31, ROWS * BANDS, dtype=np.uint32) << np.uint32(1)) | np.uint32(1)
_B = _rng.integers(0, 1 << 32, ROWS * BANDS, dtype=np.uint32)


def shingle_sets(texts: list[str | None], width: int) -> list[np.ndarray]:
    """The distinct shingles of each text as sorted 64-bit hashes; fewer words than width: the whole sequence as one."""
    h, at = word_hashes([space_words(t) for t in texts])
    grams = np.zeros(max(0, len(h) - width + 1), np.uint64)
    for k in range(width):
        grams = mix(grams * _C1 + h[k : k + len(grams)])
    out = []
    for a, b in zip(at[:-1], at[1:], strict=True):
        if b - a >= width:
            out.append(np.unique(grams[a : b - width + 1]))
        elif b > a:
            x = np.array([b - a], np.uint64) * _C2
            for v in h[a:b]:
                x = mix(x ^ v)
            out.append(x)
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signature(s: np.ndarray) -> np.ndarray:
    """Minima of ROWS * BANDS hash functions over the set, by blocks of the set."""
    x = (mix(s) >> np.uint64(32)).astype(np.uint32)
    out = np.full(len(_A), 0xFFFFFFFF, np.uint32)
    for i in range(0, len(x), 1024):
        np.minimum(out, (x[i : i + 1024, None] * _A + _B).min(axis=0), out=out)
    return out


def set_key(s: np.ndarray) -> tuple[int, int]:
    i = np.arange(1, len(s) + 1, dtype=np.uint64)
    return int(mix(s * _C1 + i).sum(dtype=np.uint64).view(np.int64)), int(mix(s ^ (i * _C2)).sum(dtype=np.uint64).view(np.int64))


@lru_cache
def bounds(threshold: float, miss: float, total: int = ROWS * BANDS, batch: int = BATCH) -> tuple[tuple[int, int], ...]:
    """(hashes seen, least agreements with which a pair stays), after each batch.

    With an even prior the posterior after m of n agreements is Beta(m + 1, n - m + 1); its mass above the threshold is
    the chance that a binomial of n + 1 trials at the threshold gives m at most.
    """
    out = []
    for n in range(batch, total + 1, batch):
        mass, m = 0.0, -1
        while m < n and mass < miss:
            m += 1
            mass += math.comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        out.append((n, m))
    return tuple(out)


def survivors(a: np.ndarray, b: np.ndarray, threshold: float, miss: float) -> np.ndarray:
    """Which rows of two signature tables stay after all batches."""
    alive, seen, agreed = np.arange(len(a)), 0, np.zeros(len(a), np.int64)
    for n, least in bounds(threshold, miss, a.shape[1]):
        agreed = agreed + (a[alive, seen:n] == b[alive, seen:n]).sum(axis=1)
        held = agreed >= least
        alive, agreed, seen = alive[held], agreed[held], n
    return alive


def similar(x: np.ndarray, y: np.ndarray, threshold: float) -> bool:
    """Whether two sorted sets reach the threshold, in whole numbers."""
    if not len(x) or min(len(x), len(y)) < (threshold - 1e-9) * max(len(x), len(y)):
        return False
    same = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * same >= round(100 * threshold) * (len(x) + len(y) - same)


def _sets_pass(docs: DataFrame, width: int, full: bool, small: bool = False) -> DataFrame:
    """Rows with shingles counted and either (key, signature) or the set itself, in place of the text."""
    if full:
        schema = StructType([StructField("_set", BinaryType())])
        as_bytes = lambda s: (np.unique((s >> np.uint64(32)).astype(np.uint32)) if small else s).tobytes()
        work = lambda texts: [pa.array([as_bytes(s) for s in shingle_sets(texts, width)], pa.binary())]
    else:
        schema = StructType([StructField("n_shingles", LongType()), StructField("_h1", LongType()), StructField("_h2", LongType()), StructField("_sig", BinaryType())])

        def work(texts: list[str | None]) -> list[pa.Array]:
            sets = shingle_sets(texts, width)
            keys = [set_key(s) for s in sets]
            sigs = [signature(s).tobytes() if len(s) else None for s in sets]
            return [pa.array([len(s) for s in sets], pa.int64()), pa.array([k[0] for k in keys], pa.int64()), pa.array([k[1] for k in keys], pa.int64()), pa.array(sigs, pa.binary())]

    return add_columns(docs, "_text", schema, work).drop("_text")


def components(links: DataFrame) -> DataFrame:
    """node, comp: the smallest node reachable, for every node of links (a, b).

    Large stars and small stars alternate until nothing changes; a hub's neighbours are never collected.
    """
    edges = kept(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a != b")).distinct()
    edges = kept(edges, 200_000)
    while True:
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        down = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(down, "a").where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        new = kept(small.union(down.select("a", F.col("m").alias("b"))).where("a != b").distinct(), 200_000)
        # both have no repeats: they are equal where no row of either is alone
        if new.exceptAll(edges).isEmpty() and edges.exceptAll(new).isEmpty():
            return new.groupBy("a").agg(F.min("b").alias("comp")).select(F.col("a").alias("node"), "comp")
        edges = new


#: Rows of a few whole numbers each that may go to every task: some tens of megabytes.
FEW = 500_000


def kept(df: DataFrame, each: int = 50_000) -> DataFrame:
    """A checkpoint that is read in as many partitions as its rows are worth: little data make few shuffle files."""
    df = cut(df)
    return df.coalesce(max(1, -(-df.count() // each)))


def spread(pairs: DataFrame, wide: DataFrame, c: str, other: str, most: int = 200) -> DataFrame:
    """pairs joined with wide rows by column c; a hub's pairs are dealt, `most` to a part, with a copy of its row for each."""
    parts = pairs.groupBy(c).agg(F.ceil(F.count(F.lit(1)) / most).cast("int").alias("_parts"))
    salted = pairs.join(parts.where("_parts > 1"), c, "left").withColumn("_part", F.pmod(F.xxhash64(other), F.coalesce("_parts", F.lit(1))).cast("int")).drop("_parts")
    copies = wide.join(parts, c).withColumn("_part", F.explode(F.sequence(F.lit(0), F.col("_parts") - 1))).drop("_parts")
    return salted.join(copies, [c, "_part"]).drop("_part")


def meet(rows: DataFrame, few: DataFrame, keys: list[str]) -> DataFrame:
    """rows joined with a narrow table; that goes to the rows where it is counted to be small, else both are dealt out."""
    few = kept(few)
    return rows.join(F.broadcast(few) if few.count() <= FEW else few, keys)


class Corpus:
    """Signatures, texts and verified links of one run."""

    def __init__(self, docs: DataFrame, width: int, threshold: float, miss: float):
        self.width, self.threshold, self.miss = width, threshold, miss
        self.texts = docs.select(F.col("doc_id").cast("long").alias("_id"), F.col("text").alias("_text"))
        at = scratch(docs.sparkSession, "signatures")
        _sets_pass(self.texts, width, full=False).write.parquet(at)
        self.rows = docs.sparkSession.read.parquet(at)
        full = self.rows.where("n_shingles > 0 and _id is not null")
        self.classes = full.groupBy("_h1", "_h2").agg(F.min("_id").alias("node"), F.max("_id").alias("_most"))
        # the rows that stand for their class; rows of one doc_id are one node
        lead = self.classes.select(F.col("node").alias("_id"), "_h1", "_h2")
        nodes = meet(full.select("_id", "_h1", "_h2", "_sig"), lead, ["_id", "_h1", "_h2"])
        at = scratch(docs.sparkSession, "nodes")
        nodes.select(F.col("_id").alias("node"), "_sig").write.parquet(at)
        self.nodes = docs.sparkSession.read.parquet(at)

    def buckets(self) -> DataFrame:
        """bucket, node for the buckets of several nodes, with the smallest as lead."""
        rows = ROWS * 4

        def band(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if not batch.num_rows:
                    continue
                sig = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.uint32).reshape(-1, BANDS, ROWS).astype(np.uint64)
                key = np.arange(BANDS, dtype=np.uint64)[None, :] * _C2
                for r in range(ROWS):
                    key = mix(key * _C1 + sig[:, :, r])
                key = key.view(np.int64)
                ids = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), BANDS)
                bands = np.tile(np.arange(BANDS, dtype=np.int32), batch.num_rows)
                for a in range(0, key.size, 50_000):
                    yield pa.RecordBatch.from_arrays([pa.array(key.ravel()[a : a + 50_000]), pa.array(ids[a : a + 50_000]), pa.array(bands[a : a + 50_000])], names=["bucket", "node", "band"])

        banded = self.nodes.mapInArrow(band, "bucket long, node long, band int")
        sizes = banded.select("bucket", "node").groupBy("bucket").agg(F.min("node").alias("lead"), F.max("node").alias("_last"), F.count(F.lit(1)).alias("size")).where("lead < _last").drop("_last")
        return kept(meet(banded, sizes, ["bucket"]))

    def verify(self, pairs: DataFrame) -> DataFrame:
        """Of the distinct pairs (a, b), those whose full sets are similar enough."""
        threshold, miss = self.threshold, self.miss
        pairs = kept(pairs)
        ids = pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node"))).distinct()
        sigs = meet(self.nodes, ids, ["node"])
        named = lambda c: sigs.select(F.col("node").alias(c), F.col("_sig").alias(f"_{c}"))
        both = spread(spread(pairs, named("a"), "a", "b"), named("b"), "b", "a").select("a", "b", "_a", "_b")

        def prune(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if not batch.num_rows:
                    continue
                x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint32).reshape(batch.num_rows, -1) for i in (2, 3))
                held = pa.array(survivors(x, y, threshold, miss))
                yield pa.RecordBatch.from_arrays([batch.column(0).take(held), batch.column(1).take(held)], names=["a", "b"])

        return self._exact(both.mapInArrow(prune, "a long, b long"))

    def _compare(self, open_: DataFrame, most: int = 256) -> DataFrame:
        """Likely pairs of members outside their bucket's main component with members of other components.

        Both sides meet in blocks of about `most`; a task makes the pairs of two blocks and gives survivors only: those
        that no earlier band proposes, whose signatures agree and whose sets, as 32-bit hashes, do.
        """
        threshold, miss = self.threshold, self.miss
        ids = open_.select(F.col("node").alias("_id")).distinct()
        sets = _sets_pass(meet(self.texts, ids, ["_id"]), self.width, full=True, small=True)
        held = meet(self.nodes, ids.withColumnRenamed("_id", "node"), ["node"]).join(sets.dropDuplicates(["_id"]), F.col("node") == F.col("_id")).select("node", F.struct("node", "_sig", "_set").alias("m"))
        blocks = lambda df: df.join(held, "node").groupBy("bucket", F.pmod(F.xxhash64("node"), F.ceil(F.col("size") / most)).alias("block"))
        them = blocks(open_).agg(F.first("band").alias("band"), F.collect_list(F.struct("comp", "m")).alias("them"))
        us = blocks(open_.where("comp != main and node != lead")).agg(F.first("size").alias("size"), F.collect_list(F.struct("comp", "m")).alias("us"))
        # a block of them is compared in one task, whatever the bucket's size
        us = us.select("bucket", "us", F.explode(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("size") / most) - 1)).alias("block"))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            def table(xs):
                sets = [np.frombuffer(x["m"]["_set"], np.uint32) for x in xs]
                return np.array([x["m"]["node"] for x in xs]), np.array([x["comp"] for x in xs]), np.frombuffer(b"".join(x["m"]["_sig"] for x in xs), np.uint32).reshape(len(xs), -1), sets, np.array([len(s) for s in sets], float)

            for batch in batches:
                for i in range(batch.num_rows):
                    band, them, us = batch.column(0)[i].as_py(), table(batch.column(1)[i].as_py()), table(batch.column(2)[i].as_py())
                    a, b = np.nonzero(us[1][:, None] != them[1][None, :])
                    p, q = us[4][a], them[4][b]
                    fits = np.minimum(p, q) >= threshold * np.maximum(p, q)
                    a, b = a[fits], b[fits]
                    for k in range(0, len(a), 20_000):
                        x, y = a[k : k + 20_000], b[k : k + 20_000]
                        kept = survivors(us[2][x], them[2][y], threshold, miss)
                        x, y = x[kept], y[kept]
                        agree = (us[2][x].reshape(-1, BANDS, ROWS) == them[2][y].reshape(-1, BANDS, ROWS)).all(axis=2)
                        own = agree.argmax(axis=1) == band if len(x) else np.zeros(0, bool)
                        found = [(min(p, q), max(p, q)) for m, n in zip(x[own], y[own], strict=True) if similar(us[3][m], them[3][n], threshold - 0.01) for p, q in [(us[0][m], them[0][n])]]
                        if found:
                            yield pa.RecordBatch.from_arrays([pa.array([int(f[j]) for f in found], pa.int64()) for j in (0, 1)], names=["a", "b"])

        return them.join(us, ["bucket", "block"]).select("band", "them", "us").mapInArrow(run, "a long, b long")

    def _exact(self, pairs: DataFrame) -> DataFrame:
        """Pairs whose full sets reach the threshold."""
        threshold = self.threshold
        likely = kept(pairs.distinct())
        ids = likely.select(F.col("a").alias("_id")).union(likely.select(F.col("b").alias("_id"))).distinct()
        sets = _sets_pass(meet(self.texts, ids, ["_id"]), self.width, full=True).dropDuplicates(["_id"])
        of = lambda c: sets.select(F.col("_id").alias(c), F.col("_set").alias(f"_{c}"))
        full = spread(spread(likely, of("a"), "a", "b"), of("b"), "b", "a").select("a", "b", "_a", "_b")

        def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                sets = [[np.frombuffer(x, np.uint64) for x in batch.column(k).to_pylist()] for k in (2, 3)]
                held = [i for i, (x, y) in enumerate(zip(*sets, strict=True)) if similar(x, y, threshold)]
                held = pa.array(held, pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0).take(held), batch.column(1).take(held)], names=["a", "b"])

        return kept(full.mapInArrow(exact, "a long, b long").distinct())

    def links(self) -> DataFrame:
        """node, comp of all nodes that are linked with another."""
        buckets = self.buckets()
        pairs = buckets.where("node != lead").select(F.col("lead").alias("a"), F.col("node").alias("b")).distinct()
        links = self.verify(pairs)
        comps = components(links)
        # buckets whose members are in several components; their largest component needs no more pairs of its own
        named = buckets.join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
        per = named.groupBy("bucket", "comp").agg(F.count(F.lit(1)).alias("n"))
        main = per.groupBy("bucket").agg(F.max(F.struct("n", "comp")).alias("_m"), F.count(F.lit(1)).alias("_k")).where("_k > 1")
        open_ = kept(named.join(main.select("bucket", F.col("_m.comp").alias("main")), "bucket"))
        found = self._exact(self._compare(open_))
        return comps if found.isEmpty() else components(links.union(found))


def near_duplicates(docs: DataFrame, width: int = 2, threshold: float = 0.8, miss: float = 1e-5) -> DataFrame:
    """docs with n_shingles, component_id and kept."""
    corpus = Corpus(docs, width, threshold, miss)
    comps = corpus.links()
    # classes whose members share a component: all rows of a class have its node's
    classes = corpus.classes.join(comps, "node", "left").select("_h1", "_h2", F.coalesce("comp", "node").alias("component_id"))
    rows = corpus.rows.join(classes, ["_h1", "_h2"], "left").select(
        "_id", "n_shingles",
        F.when(F.col("n_shingles") > 0, F.least("component_id", "_id")).otherwise(F.col("_id")).alias("component_id"),
    )
    per = rows.groupBy("_id").agg(F.max("n_shingles").alias("n_shingles"), F.min("component_id").alias("component_id"))
    out = docs.drop("n_shingles", "component_id", "kept")
    per = per.withColumnRenamed("_id", "__near_id")
    out = out.join(per, F.col("doc_id").cast("long").eqNullSafe(F.col("__near_id")), "left").drop("__near_id")
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
