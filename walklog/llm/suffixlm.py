"""Language-model scoring with a probabilistic suffix tree over words.

A context is a run of words. The words seen after it often enough (LEAST, by the context's length) have a discounted
share of its probability; all that is left goes, by one factor, to the distribution of its parent, the longest retained
shorter suffix, and in the end to the smoothed unigram model. So the probabilities of all known words and one unknown
word sum to 1 in every state. A context is retained only if its words' distribution diverges from that of its suffix one
word shorter by more than its description costs: half a logarithm of all tokens for each stated word and one more.
Scoring uses the longest retained suffix of the words read.

Nothing is sent to every task and nothing but two sums reaches the driver, so the tree may grow with the corpus:

1. Texts become blocks of coded tokens, written once, in buckets, so that they are never dealt out again.
2. For n = 1, 2, ... every block sends its distinct n-grams with their counts, packed by ranges of the n-gram's hash; a
   range adds them up and answers each block with the totals of those seen often enough. An n-gram is seen at most as
   often as the two (n - 1)-grams in it, so only where both were seen often enough is it sent: the volume falls with n.
3. One block owns each n-gram and adds what it says about its context; sums by context decide what is retained.
4. The ranges send each block the factors of the contexts that its texts hold; the block scores its texts.

Counts cover every training token. Null and blank texts have the end token only. Rows without doc_id count as held out.
Repeated rows get a result each, and count as often as they occur. An empty table gives an empty result. A text of any
length is one row of one block. Extra columns are ignored, whatever their names.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walklog.llm.arrow import _C1, mix, slices, word_hashes
from walklog.llm.common import cut, release, scratch, space_words

#: How often a next word must be seen to be stated after a context of 1, 2, ... words; the length is the deepest context.
LEAST = (2, 4, 8, 16)
ALPHA, DISCOUNT = 0.1, 0.75
KEY_BITS = 56
END = np.uint64(0xE7D0_0000_0000_0001)
#: Bytes of text of a bucket of blocks, about.
BUCKET_BYTES = 48 << 20
#: Tokens of a block, about; distinct n-grams of a range of hashes, about; ranges at most.
BLOCK_TOKENS, RANGE_GRAMS, MOST_RANGES = 1_000_000, 2_000_000, 4096


def held_out(doc_id: int | None) -> bool:
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % 10 == 0


def tokens(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of all tokens, each text followed by END; where each text starts, one more entry at the end)."""
    h, at = word_hashes([space_words(t) for t in texts])
    out = np.insert(h, at[1:], END)
    return out, at + np.arange(len(at))


def _pack(x: np.ndarray) -> bytes:
    """Numbers with their bytes in planes, compressed."""
    return zstandard.compress(np.ascontiguousarray(x).view(np.uint8).reshape(len(x), x.itemsize).T.tobytes(), 1)


def _unpack(b: bytes, kind: str) -> np.ndarray:
    raw = np.frombuffer(zstandard.decompress(b), np.uint8)
    return np.ascontiguousarray(raw.reshape(np.dtype(kind).itemsize, len(raw) // np.dtype(kind).itemsize).T).view(kind).ravel()


def _pack_rising(x: np.ndarray) -> bytes:
    """Whole numbers below 2 ** 32 in rising order, by their differences."""
    return _pack(np.diff(x, prepend=0).astype(np.uint32))


def _unpack_rising(b: bytes) -> np.ndarray:
    return np.cumsum(_unpack(b, "uint32").astype(np.int64))


_BLOCK = "block long, ids binary, nulls binary, sizes binary, words binary, codes binary, trained long"


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of doc_id and text to blocks of coded tokens."""
    names = [x.split()[0] for x in _BLOCK.split(", ")]
    ids, parts, sizes, held = [], [], [], 0

    def flush() -> pa.RecordBatch:
        words, codes = np.unique(np.concatenate(parts), return_inverse=True)
        size = np.concatenate(sizes)
        known = np.array([i if i is not None else 0 for i in ids], np.int64)
        train = int(size[~np.array([held_out(i) for i in ids], bool)].sum())
        row = [uuid.uuid4().int >> 65, _pack(known), _pack(np.array([i is None for i in ids], np.uint8)), _pack(size.astype(np.uint32)), _pack(words), _pack(codes.astype(np.uint32)), train]
        kinds = [pa.int64(), *[pa.binary()] * 5, pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds, strict=True)], names=names)

    for batch in batches:
        for part, texts in slices(batch, 1):
            h, at = tokens(texts)
            ids += part.column(0).to_pylist()
            parts.append(h)
            sizes.append(np.diff(at))
            held += len(h)
            if held >= BLOCK_TOKENS:
                yield flush()
                ids, parts, sizes, held = [], [], [], 0
    if ids:
        yield flush()


class Block:
    """The tokens of one block and the n-grams that end at each of them."""

    def __init__(self, table: pa.Table):
        row = table.to_pylist()[0]
        self.id = row["block"]
        nulls = _unpack(row["nulls"], "uint8")
        self.ids = [None if n else int(i) for i, n in zip(_unpack(row["ids"], "int64"), nulls, strict=True)]
        self.sizes = _unpack(row["sizes"], "uint32").astype(np.int64)
        self.tokens = _unpack(row["words"], "uint64")[_unpack(row["codes"], "uint32")]
        self.start = np.cumsum(self.sizes) - self.sizes
        self.held = np.array([held_out(i) for i in self.ids], bool)
        self.train = np.repeat(~self.held, self.sizes)
        self.place = np.arange(len(self.tokens)) - np.repeat(self.start, self.sizes)

    def grams(self, order: int) -> Iterator[np.ndarray]:
        """For n = 1 .. order: a hash (56 bits) of the n words that end at each token, whatever stands before the text."""
        key = self.tokens
        for n in range(1, order + 1):
            if n > 1:
                key = mix(np.concatenate([key[:1], key[:-1]]) * _C1 + self.tokens + np.uint64(n))
            yield key >> np.uint64(8)

    def asked(self, order: int, key: np.ndarray, before: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(which tokens end an n-gram that is sent, the distinct ones sorted, the index of each token's one)."""
        at = np.arange(len(key))
        if before is not None:
            fits = (self.place >= order - 1) & before
            fits[1:] &= before[:-1]
            at = at[fits]
        grams, index = np.unique(key[at], return_inverse=True)
        return at, grams, index


def _types(schema: str) -> tuple[list[str], list[pa.DataType]]:
    kinds = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_(), "binary": pa.binary(), "string": pa.string(), "array<long>": pa.list_(pa.int64())}
    parts = [x.split(" ", 1) for x in schema.split(", ")]
    return [n for n, _ in parts], [kinds[t] for _, t in parts]


def _table(schema: str, rows: list[dict]) -> pa.Table:
    names, kinds = _types(schema)
    return pa.table([pa.array([r.get(n) for r in rows], t) for n, t in zip(names, kinds, strict=True)], names=names)


#: Rows by kind. "ask": a block's n-grams of one range with their counts. "answer": which of these (from `first` on, by
#: index) have which totals, which of them the block owns, and as which of the range's contexts those that may be one are
#: known. "known": a range's n-grams that may be contexts, each once. "state": totals by token (where not 0), and sums by context
#: of the n-grams that the block owns; these rows have ranges below 0.
_ROW = "kind string, range int, block long, order int, first long, grams binary, n binary, index binary, total binary, own binary, bits binary, values binary, distinct long, ctx binary, of binary, stated binary, parent binary, gain binary, place binary"
_MESSAGE = "block long, order int, first long, index binary, total binary, own binary, bits binary, values binary, factor binary"


def _answered(got: list[dict], order: int, size: int, name: str, kind: str) -> np.ndarray:
    """What the answers of one order say of each asked n-gram; 0 where they say nothing."""
    out = np.zeros(size, kind)
    for m in got:
        if m["order"] == order and m["index"] is not None and m[name] is not None:
            out[m["first"] + _unpack_rising(m["index"])] = _unpack(m[name], kind)
    return out


class Totals:
    """How often the n-grams that end at each token of a block were seen; 0 where too seldom to be answered."""

    def __init__(self, b: Block, got: list[dict]):
        self.b, self.known = b, {}
        for m in got:
            if m["bits"] is not None:
                full = np.zeros(len(b.tokens), np.int64)
                bits = np.unpackbits(np.frombuffer(zstandard.decompress(m["bits"]), np.uint8), count=len(full)).astype(bool)
                full[bits] = _unpack(m["values"], "uint32")
                self.known[m["order"]] = full
        if any(m["order"] == 1 and m["total"] is not None for m in got):
            self.words = b.asked(1, b.tokens >> np.uint64(8), None)
            self.known[1] = _answered(got, 1, len(self.words[1]), "total", "uint32").astype(np.int64)[self.words[2]]

    def before(self, order: int) -> np.ndarray:
        """Totals of the n-grams that end one token earlier."""
        x = self.known[order]
        return np.concatenate([x[:1], x[:-1]])


def _pass(order: int, ranges: int, deepest: int, least: tuple[int, ...], total: int, distinct: int):
    """A block and the answers about its n-grams of one order, to its questions about the next order and its contexts."""
    shift = np.uint64(KEY_BITS - ranges.bit_length() + 1)

    def ask(b: Block, n: int, key: np.ndarray, before: np.ndarray | None) -> list[dict]:
        at, grams, index = b.asked(n, key, before)
        count = np.bincount(index, b.train[at], len(grams)).astype(np.uint32) if len(at) else np.zeros(0, np.uint32)
        of = (grams >> shift).astype(np.int64)
        cuts = np.searchsorted(of, np.arange(ranges + 1))
        return [
            {"kind": "ask", "range": r, "block": b.id, "order": n, "first": int(x), "grams": _pack(grams[x:y]), "n": _pack(count[x:y])}
            for r, (x, y) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)) if y > x
        ]

    def contexts(b: Block, t: Totals, keys: list[np.ndarray], lead: np.ndarray) -> dict:
        """Sums by context over owned n-grams, given by a token that each ends at."""
        n, of = t.known[order][lead], t.before(order - 1)[lead]
        own = (n - DISCOUNT) / of
        if order == 2:
            parent = (t.known[1][lead] + ALPHA) / (total + ALPHA * (distinct + 1))
        else:
            parent = (t.known[order - 1][lead] - DISCOUNT) / t.before(order - 2)[lead]
        ctx, first, index = np.unique(keys[order - 2][lead - 1], return_index=True, return_inverse=True)
        sums = lambda x: _pack(np.bincount(index, x, len(ctx)))
        return {"ctx": _pack(ctx), "of": _pack(of[first]), "stated": _pack(np.bincount(index, minlength=len(ctx))), "own": sums(own), "parent": sums(parent), "gain": sums(own * np.log(own / parent))}

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return _table(_ROW, [])
        b, got = Block(left), right.to_pylist()
        keys = list(b.grams(min(order + 1, deepest)))
        if order == 0:
            return _table(_ROW, ask(b, 1, keys[0], None))
        t = Totals(b, got)
        if order == 1:
            at, grams, index = t.words
            often = t.known[1] >= least[0]
            rows = [{"kind": "state", "range": -1 - b.id % 61, "block": b.id, "order": 1, "distinct": int((_answered(got, 1, len(grams), "own", "bool") & (_answered(got, 1, len(grams), "total", "uint32") > 0)).sum())}]
        else:
            at, grams, index = b.asked(order, keys[order - 1], t.known[order - 1] >= least[order - 2])
            full = np.zeros(len(b.tokens), np.int64)
            full[at] = _answered(got, order, len(grams), "total", "uint32")[index]
            t.known[order], often = full, full >= least[order - 1] if order < deepest else full > 0
            lead = np.zeros(len(grams), np.int64)
            lead[index[::-1]] = at[::-1]
            lead = lead[_answered(got, order, len(grams), "own", "bool")]
            state = {"kind": "state", "range": -1 - b.id % 61, "block": b.id, "order": order, "bits": zstandard.compress(np.packbits(full > 0).tobytes(), 1), "values": _pack(full[full > 0].astype(np.uint32))}
            rows = [state | (contexts(b, t, keys, lead) if len(lead) else {})]
        if order < deepest and often.any():
            rows += ask(b, order + 1, keys[order], often)
        return _table(_ROW, rows)

    return run


def _merge(least: int, extend: int):
    """The questions of one range: totals of its n-grams, and answers to the blocks about those seen often enough.

    extend: the least count of a context of that length; only of these the hashes are kept, once for all blocks, to find
    them in the tree: answers hold their places among them.
    Other rows pass through: so one pass over the blocks gives both, and neither is written twice.
    """

    def run(table: pa.Table) -> pa.Table:
        if table.column("range")[0].as_py() < 0:
            return table
        rows = table.to_pylist()
        rows.sort(key=lambda r: r["block"])  # the owner doesn't hang on the order of arrival
        grams = [_unpack(r["grams"], "uint64") for r in rows]
        sizes = np.array([len(g) for g in grams])
        every, index = np.unique(np.concatenate(grams), return_inverse=True)
        total = np.bincount(index, np.concatenate([_unpack(r["n"], "uint32") for r in rows]), len(every)).astype(np.int64)
        owner = np.full(len(every), -1)
        owner[index[::-1]] = np.repeat(np.arange(len(rows)), sizes)[::-1]
        known = total >= extend
        place = np.cumsum(known) - 1
        ends, out = np.cumsum(sizes), [{"kind": "known", "range": rows[0]["range"], "order": rows[0]["order"], "grams": _pack(every[known])}]
        for k, r in enumerate(rows):
            of = index[ends[k] - sizes[k] : ends[k]]
            held = np.flatnonzero(total[of] >= least)
            if len(held):
                of = of[held]
                packed = {"total": np.minimum(total[of], 0xFFFFFFFF).astype(np.uint32), "own": owner[of] == k}
                rising = {"index": held, "place": place[of[known[of]]]}
                out.append({"kind": "answer"} | {c: r[c] for c in ("range", "block", "order", "first")} | {c: _pack(v) for c, v in packed.items()} | {c: _pack_rising(v) for c, v in rising.items()})
        return _table(_ROW, out)

    return run


_CONTEXT = "length int, key long, of long, stated long, own double, parent double, gain double"


def _listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The contexts of which blocks give sums, a row each."""
    names, _ = _types(_CONTEXT)
    for batch in batches:
        for r in batch.to_pylist():
            key = _unpack(r["ctx"], "uint64").view(np.int64)
            cols = [np.full(len(key), r["order"] - 1, np.int32), key, *(_unpack(r[c], "int64") for c in ("of", "stated")), *(_unpack(r[c], "float64") for c in ("own", "parent", "gain"))]
            for a in range(0, len(key), 50_000):
                yield pa.RecordBatch.from_arrays([pa.array(c[a : a + 50_000]) for c in cols], names=names)


class Tree:
    """The counted n-grams of a corpus and the contexts that are retained."""

    def __init__(self, docs: DataFrame, least: tuple[int, ...] = LEAST):
        spark = self.spark = docs.sparkSession
        self.least, self.deepest = least, len(least) + 1
        at = scratch(spark, "blocks")
        size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        buckets = max(64, size // BUCKET_BYTES)
        name = "walklog_" + at.rpartition("-")[2]
        rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_blocks, _BLOCK)
        rows.write.option("path", at).bucketBy(buckets, "block").saveAsTable(name)
        self.blocks = spark.table(name)
        self.total = self.blocks.agg(F.coalesce(F.sum("trained"), F.lit(0))).first()[0]
        self.ranges = 1 << min(MOST_RANGES, max(16, self.total // RANGE_GRAMS)).bit_length() - 1
        path = scratch(spark, "rows")
        self.table = "walklog_" + path.rpartition("-")[2]
        self.distinct = 0
        for order in range(self.deepest + 1):
            # the counts of words are looked up by n-grams of two and three words only
            told = self._answers(*({1, order} if order < 4 else {order})).unionByName(self._state(order - 1, order - 2)) if order else spark.createDataFrame([], _MESSAGE)
            run = _pass(order, self.ranges, self.deepest, least, self.total, self.distinct)
            # all words are answered, with their counts; longer n-grams from the least count on
            merge = _merge(0 if not order else least[min(order, self.deepest - 1) - 1], least[min(order, self.deepest - 2)])
            rows = self._with(told).applyInArrow(run, _ROW).groupBy("range").applyInArrow(merge, _ROW)
            rows.write.mode("append").option("path", path).bucketBy(self.ranges, "range").saveAsTable(self.table)
            del told, rows
            release(spark)
            if order == 1:
                self.distinct = spark.table(self.table).where("kind = 'state'").agg(F.coalesce(F.sum("distinct"), F.lit(0))).first()[0]
        contexts = spark.table(self.table).where("kind = 'state' and ctx is not null").select("order", "ctx", "of", "stated", "own", "parent", "gain")
        contexts = contexts.mapInArrow(_listed, _CONTEXT)
        self.scale = self.total + ALPHA * (self.distinct + 1)
        sums = contexts.groupBy("length", "key").agg(F.max("of").alias("of"), *(F.sum(c).alias(c) for c in ("stated", "own", "parent", "gain")))
        rest, rest_parent = (F.greatest(1 - F.col(c), F.lit(1e-9)) for c in ("own", "parent"))
        cost = 0.5 * float(np.log(max(2, self.total)))
        held = F.col("of") * (F.col("gain") + rest * F.log(rest / rest_parent)) > (F.col("stated") + 1) * cost
        self.contexts = sums.where(held).select("length", "key", (1 - F.col("own")).alias("factor"))

    def _with(self, messages: DataFrame):
        return self.blocks.groupBy("block").cogroup(messages.groupBy("block"))

    def _answers(self, *orders: int) -> DataFrame:
        rows = self.spark.table(self.table).where((F.col("kind") == "answer") & F.col("order").isin(*orders))
        return rows.select("block", "order", "first", "index", "total", "own", *(F.lit(None).cast("binary").alias(c) for c in ("bits", "values", "factor")))

    def _state(self, *orders: int) -> DataFrame:
        rows = self.spark.table(self.table).where((F.col("kind") == "state") & F.col("bits").isNotNull() & F.col("order").isin(*orders))
        none = {"first": "long", "index": "binary", "total": "binary", "own": "binary", "factor": "binary"}
        return rows.select("block", "order", "bits", "values", *(F.lit(None).cast(t).alias(c) for c, t in none.items()))

    def for_blocks(self) -> DataFrame:
        """The messages from which blocks score: counts of words, totals by token, factors of the contexts they hold."""
        of = F.shiftrightunsigned("key", KEY_BITS - self.ranges.bit_length() + 1).cast("int")
        asked = self.spark.table(self.table).where(F.col("kind").isin("answer", "known") & (F.col("order") < self.deepest)).select("kind", "range", "block", "order", "first", "index", "total", "grams", "place")
        factors = cut(asked.groupBy("range").cogroup(self.contexts.withColumn("range", of).groupBy("range")).applyInArrow(_tell(self.least), _TOLD))
        release(self.spark)
        return self._answers(1).unionByName(self._state(*range(2, self.deepest + 1))).unionByName(factors, allowMissingColumns=True)


_TOLD = "block long, order int, first long, index binary, factor binary"


def _tell(least: tuple[int, ...]):
    """The factors of one range's contexts, to the blocks that hold them."""

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out, by = [], {}
        if right.num_rows:
            length, key, factor = (right.column(c).to_numpy() for c in ("length", "key", "factor"))
            for n in np.unique(length):
                own = np.flatnonzero(length == n)
                own = own[np.argsort(key[own])]
                by[int(n)] = key[own].view(np.uint64), factor[own]
        rows = left.to_pylist() if by else []
        told = {}
        for r in rows:
            if r["kind"] == "known" and r["order"] in by:
                key, factor = by[r["order"]]
                grams = _unpack(r["grams"], "uint64")
                at = np.minimum(np.searchsorted(key, grams), len(key) - 1)
                told[r["order"]] = key[at] == grams, factor[at]
        for r in rows:
            if r["kind"] == "answer" and r["order"] in told:
                retained, factor = told[r["order"]]
                place = _unpack_rising(r["place"])
                index = _unpack_rising(r["index"])[_unpack(r["total"], "uint32") >= least[r["order"] - 1]]
                held = np.flatnonzero(retained[place])
                if len(held):
                    out.append({c: r[c] for c in ("block", "order", "first")} | {"index": _pack_rising(index[held]), "factor": _pack(factor[place[held]])})
        return _table(_TOLD, out)

    return run


_SCORED = "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double, depths array<long>"


def _score(scale: float, deepest: int, least: tuple[int, ...]):
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows:
            return _table(_SCORED, [])
        b, got = Block(left), right.to_pylist()
        t = Totals(b, got)
        base = (t.known[1] + ALPHA) / scale
        p, depth = base.copy(), np.zeros(len(base), np.int64)
        for n, key in enumerate(b.grams(deepest - 1), 1):  # contexts of n words
            if n == 1:
                at, grams, index = t.words
            elif n in t.known:
                at, grams, index = b.asked(n, key, t.known[n - 1] >= least[n - 2])
            else:
                break
            factor = np.zeros(len(base))
            factor[at] = _answered(got, n, len(grams), "factor", "float64")[index]
            factor = np.concatenate([[0.0], factor[:-1]])
            here = np.flatnonzero((factor > 0) & (b.place >= n))
            seen = t.known[n + 1][here] if n + 1 in t.known else np.zeros(len(here), np.int64)
            own = np.where(seen > 0, (seen - DISCOUNT) / np.maximum(1, t.before(n)[here]), 0.0)
            p[here] = own + factor[here] * p[here]
            depth[here] = n
        sums = lambda x: np.add.reduceat(x, b.start)
        which = np.repeat(np.arange(len(b.ids)), b.sizes)
        depths = np.bincount(which * deepest + depth, minlength=len(b.ids) * deepest).reshape(len(b.ids), deepest)
        names, kinds = _types(_SCORED)
        cols = [b.ids, b.held, b.sizes, sums((t.known[1] > 0).astype(np.int64)), sums(np.log10(base)), sums(np.log10(p)), depths.tolist()]
        return pa.table([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=names)

    return run


def score(docs: DataFrame, least: tuple[int, ...] = LEAST) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score and depths of every row.

    depths: how many tokens were scored in a retained context of 0, 1, 2, ... words.
    """
    tree = Tree(docs, least)
    out = tree._with(tree.for_blocks()).applyInArrow(_score(tree.scale, tree.deepest, least), _SCORED)
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(tree.total).cast("long").alias("train_tokens"), "base_score", "score", "depths")
