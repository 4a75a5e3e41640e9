"""Removal of repeated passages by suffix arrays of shards.

A byte goes if a LENGTH-byte string that covers it also starts in a document of smaller doc_id.

1. Candidates. Of every run of GAP consecutive GRAM-byte strings the ones of least hash are anchors, so that each
   LENGTH-byte string holds one and equal strings hold the same one (LENGTH = GRAM + GAP - 1). What can match around an
   anchor lies inside its window: the GAP - 1 bytes before it and the GRAM + GAP - 1 from it on. Windows that are equal
   as a whole are one: its smallest document keeps it, the others lose it. A block of texts sends each distinct window
   once, so a passage that a third of all documents share stays as many rows as there are blocks.
2. Shards. Where one anchor has several different windows, their texts are needed, once each. They meet by anchor and
   are laid out in shards of bounded size. Each shard gets a suffix array by Larsson-Sadakane refinement (ranks doubled
   in depth, only unsorted groups touched again) up to depth LENGTH, then common prefixes by Kasai's recurrence.
3. Merging. Each shard's distinct LENGTH-byte strings, in suffix order, are looked up by binary search in those of the
   shards before it; the smallest document of a string over all shards decides.
4. The removed ranges meet their documents by id.

Windows that are equal as a whole are known by 88 bits of hash, not compared as bytes.

Null texts are empty; texts under LENGTH bytes stay whole. Rows without doc_id neither lose bytes nor take them from
others. Rows of one doc_id take none from each other; they are told apart by their texts. A text of any length is one
row. An empty table gives an empty result. Only doc_id and text are read, so further columns clash with nothing.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from walklog.llm.arrow import _BASE, _BYTE, _C1, _INVERSE, _powers, mix, slices
from walklog.llm.common import scratch

LENGTH, GRAM = 50, 26
GAP = LENGTH - GRAM + 1
BEFORE, AFTER = GAP - 1, GRAM + GAP - 1
#: Bytes of text that share one bucket of anchors, that a block of a task holds, that a shard's suffix array covers.
BUCKET_BYTES, BLOCK_BYTES, SHARD_BYTES = 12 << 20, 16 << 20, 1 << 19
_TOP = np.uint64(0xFFFFFFFFFFFFFFFF)


def _sliding(x: np.ndarray, width: int, pick) -> np.ndarray:
    """pick (minimum or maximum) over x[i : i + width], for every i that has so many."""
    n, size = len(x) - width + 1, 1
    while size * 2 <= width:
        x = pick(x[:-size], x[size:])
        size *= 2
    return pick(x[:n], x[width - size : width - size + n])


def anchors(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text's index, place in it, hash of the anchor, hash of its window) of all anchors."""
    held = [i for i, t in enumerate(texts) if len(t) >= LENGTH]
    sizes = np.array([len(texts[i]) for i in held], np.int64)
    if not held:
        none = np.zeros(0, np.int64)
        return none, none, none.view(np.uint64), none.view(np.uint64)
    data = np.frombuffer(b"".join(texts[i] for i in held), np.uint8)
    n = len(data)
    ends = np.cumsum(sizes)
    end = np.repeat(ends, sizes)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(_BYTE[data] * _powers(_BASE, n), out=sums[1:])
    back = _powers(_INVERSE, n)
    place = np.arange(n)
    grams = (sums[GRAM:] - sums[:-GRAM]) * back[: n - GRAM + 1]
    grams[place[: len(grams)] + GRAM > end[: len(grams)]] = _TOP
    least = _sliding(grams, GAP, np.minimum)  # by start of a LENGTH-byte string
    least[place[: len(least)] + LENGTH > end[: len(least)]] = 0
    pad = np.zeros(GAP - 1, np.uint64)
    most = _sliding(np.concatenate([pad, least, pad]), GAP, np.maximum)
    at = np.flatnonzero((grams[: len(most)] == most) & (most > 0))
    text = np.searchsorted(ends, at, "right")
    start = ends[text] - sizes[text]
    a, b = np.maximum(start, at - BEFORE), np.minimum(ends[text], at + AFTER)
    window = mix((sums[b] - sums[a]) * back[a] + mix(((at - a) * 128 + (b - a)).astype(np.uint64) * _C1))
    return np.array(held)[text], at - start, mix(grams[at]), window


def _pack(x: np.ndarray) -> bytes:
    """Whole numbers with their bytes in planes, compressed."""
    return zstandard.compress(np.ascontiguousarray(x).view(np.uint8).reshape(len(x), -1).T.tobytes(), 1)


def _unpack(b: bytes, kind: str) -> np.ndarray:
    raw = np.frombuffer(zstandard.decompress(b), np.uint8)
    width = np.dtype(kind).itemsize
    return np.ascontiguousarray(raw.reshape(width, -1).T).view(kind).ravel()


def _bytes(x: np.ndarray, count: int) -> bytes:
    """The low bytes of 64-bit numbers."""
    return x.view(np.uint8).reshape(-1, 8)[:, :count].tobytes()


def _numbers(b: bytes, count: int) -> np.ndarray:
    out = np.zeros((len(b) // count, 8), np.uint8)
    out[:, :count] = np.frombuffer(b, np.uint8).reshape(-1, count)
    return out.view(np.uint64).ravel()


_SENT = "bucket int, docs binary, texts binary, doc binary, place binary, anchor binary, window binary"


def _send(buckets: int):
    """Texts to their distinct windows by bucket. Rows without anchors and windows hold what is removed already."""

    def flush(ids, keys, parts):
        which, place, anchor, window = (np.concatenate(x) for x in zip(*parts, strict=True))
        doc, text = np.array(ids, np.int64), np.array(keys, np.int64)
        order = np.lexsort((doc[which], window, anchor))
        which, place, anchor, window = which[order], place[order], anchor[order], window[order]
        new = np.ones(len(order), bool)
        new[1:] = (anchor[1:] != anchor[:-1]) | (window[1:] != window[:-1])
        first = doc[which[np.flatnonzero(new)]][np.cumsum(new) - 1]
        keep = doc[which] == first

        def rows(part, mask, sent):
            mask = np.flatnonzero(mask)
            mask = mask[np.lexsort((place[mask], which[mask], part[mask]))]
            cuts = np.searchsorted(part[mask], np.arange(buckets + 1))
            for k in range(buckets):
                m = mask[cuts[k] : cuts[k + 1]]
                if len(m):
                    used, index = np.unique(which[m], return_inverse=True)
                    yield [k, _pack(doc[used]), _pack(text[used]), _pack(index.astype(np.uint32)), _pack(place[m].astype(np.uint32)), *((_bytes(anchor[m], 5), _bytes(window[m], 6)) if sent else (None, None))]

        by_anchor = (anchor >> np.uint64(40)) % np.uint64(buckets)
        by_text = (mix(text.view(np.uint64)) % np.uint64(buckets))[which]
        yield from rows(by_anchor.astype(np.int64), keep, True)
        yield from rows(by_text.astype(np.int64), ~keep, False)

    names = [x.split()[0] for x in _SENT.split(", ")]

    def batch_of(rows):
        for row in rows:
            yield pa.RecordBatch.from_arrays([pa.array([row[0]], pa.int32()), *(pa.array([x], pa.binary()) for x in row[1:])], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, keys, parts, held = [], [], [], 0
        for batch in batches:
            for part, texts in slices(batch, 2):
                which, *rest = anchors(texts)
                parts.append((which + len(ids), *rest))
                ids += part.column(0).to_pylist()
                keys += part.column(1).to_pylist()
                held += sum(map(len, texts))
                if held >= BLOCK_BYTES:
                    yield from batch_of(flush(ids, keys, parts))
                    ids, keys, parts, held = [], [], [], 0
        if parts:
            yield from batch_of(flush(ids, keys, parts))

    return run


def _runs(x: np.ndarray, y: np.ndarray) -> list[tuple[int, int]]:
    """Ranges of equal pairs in two sorted columns."""
    if not len(x):
        return []
    cuts = np.flatnonzero(np.r_[True, (x[1:] != x[:-1]) | (y[1:] != y[:-1])]).tolist()
    return list(zip(cuts, [*cuts[1:], len(x)], strict=True))


_DECIDED = "doc_id long, key long, removed binary, asked binary, anchor binary"


def decide(table: pa.Table) -> pa.Table:
    """One bucket: places whose window is in a smaller document; places whose window must be compared with others."""
    doc, text, place, anchor, window = [], [], [], [], []
    gone_doc, gone_text, gone_place = [], [], []
    for r in table.to_pylist():
        index = _unpack(r["doc"], "uint32")
        d, t, p = _unpack(r["docs"], "int64")[index], _unpack(r["texts"], "int64")[index], _unpack(r["place"], "uint32")
        if r["anchor"] is None:
            for x, y in ((gone_doc, d), (gone_text, t), (gone_place, p)):
                x.append(y)
        else:
            for x, y in ((doc, d), (text, t), (place, p), (anchor, _numbers(r["anchor"], 5)), (window, _numbers(r["window"], 6))):
                x.append(y)
    join = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
    doc, text, place, anchor, window = join(doc, "int64"), join(text, "int64"), join(place, "uint32"), join(anchor, "uint64"), join(window, "uint64")
    order = np.lexsort((doc, window, anchor))
    doc, text, place, anchor, window = doc[order], text[order], place[order], anchor[order], window[order]
    n = len(doc)
    new_a = np.ones(n, bool)
    new_a[1:] = anchor[1:] != anchor[:-1]
    new_w = new_a.copy()
    new_w[1:] |= window[1:] != window[:-1]
    w_at, w_of = np.flatnonzero(new_w), np.cumsum(new_w) - 1
    least = doc[w_at]  # of each window: sorted by document
    a_of_w = (np.cumsum(new_a) - 1)[w_at]
    starts = np.flatnonzero(new_a[w_at])
    several = (np.minimum.reduceat(least, starts) != np.maximum.reduceat(least, starts)) if n else np.zeros(0, bool)
    keeps = doc == least[w_of] if n else np.zeros(0, bool)
    asked = keeps & several[a_of_w][w_of] if n else keeps
    gone = ~keeps
    rows = []
    doc_ = np.concatenate([doc[gone], doc[asked], *gone_doc])
    text_ = np.concatenate([text[gone], text[asked], *gone_text])
    place_ = np.concatenate([place[gone], place[asked], *gone_place]).astype(np.int32)
    anchor_ = np.concatenate([np.zeros(gone.sum(), np.uint64), anchor[asked], *(np.zeros(len(x), np.uint64) for x in gone_doc)])
    kind = np.concatenate([np.zeros(gone.sum(), bool), np.ones(asked.sum(), bool), *(np.zeros(len(x), bool) for x in gone_doc)])
    order = np.lexsort((place_, kind, text_, doc_))
    doc_, text_, place_, anchor_, kind = doc_[order], text_[order], place_[order], anchor_[order], kind[order]
    for a, b in _runs(doc_, text_):
        m = a + int((~kind[a:b]).sum())
        rows.append((int(doc_[a]), int(text_[a]), place_[a:m].tobytes() if m > a else None, place_[m:b].tobytes() if b > m else None, anchor_[m:b].tobytes() if b > m else None))
    cols = list(zip(*rows, strict=True)) or [()] * 5
    return pa.table([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), *(pa.array(c, pa.binary()) for c in cols[2:])], names=["doc_id", "key", "removed", "asked", "anchor"])


def suffix_array(data: np.ndarray, depth: int = LENGTH) -> np.ndarray:
    """Places of data in the order of their suffixes' first `depth` bytes, at least.

    Larsson-Sadakane: ranks by the first 7 bytes, then by twice, four times ... as many, where a place's next key is the
    rank of the place so much further on. Only groups of equal rank are sorted again.
    """
    n = len(data)
    wide = np.concatenate([data.astype(np.int64) + 1, np.zeros(8, np.int64)])
    key = np.zeros(n, np.int64)
    for k in range(7):
        key = key * 257 + wide[k : n + k]
    order = np.argsort(key, kind="stable")
    rank = np.zeros(n, np.int64)

    def number(places: np.ndarray, keys: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Ranks of sorted places: the index of the first of their group."""
        new = np.r_[True, keys[1:] != keys[:-1]]
        rank[places] = first[np.flatnonzero(new)][np.cumsum(new) - 1]
        return new

    new = number(order, key[order], np.arange(n))
    h = 7
    while h < depth:
        # members of groups of two or more, by their index in the order
        single = new & np.r_[new[1:], True]
        open_ = np.flatnonzero(~single)
        if not len(open_):
            break
        places = order[open_]
        ahead = np.where(places + h < n, rank[np.minimum(places + h, n - 1)] + 1, 0)
        keys = rank[places] * (n + 1) + ahead
        by = np.argsort(keys, kind="stable")
        order[open_] = places[by]
        new[open_] = number(places[by], keys[by], open_)
        h *= 2
    return order


def common_prefixes(data: np.ndarray, order: np.ndarray, starts: np.ndarray, most: int = LENGTH) -> np.ndarray:
    """For each index in the order, how many bytes its suffix shares with the one before, counted up to `most`.

    Kasai's recurrence: one place further on, at least one byte less is shared, so counting goes on from there. It runs
    along all stretches of the text (beginning at starts) side by side. As the order is only so deep, it may turn two
    equal suffixes round one place on; there counting starts anew.
    """
    n = len(data)
    rank = np.empty(n, np.int64)
    rank[order] = np.arange(n)
    wide = np.concatenate([data.astype(np.int16), [-1]])
    out = np.zeros(n, np.int64)
    ends = np.r_[starts[1:], n]
    have, last, at = np.zeros(len(starts), np.int64), np.full(len(starts), n), starts.copy()
    while True:
        live = np.flatnonzero(at < ends)
        if not len(live):
            return out
        place, r = at[live], rank[at[live]]
        other = np.where(r > 0, order[r - 1], n)
        after = last[live] + 1
        kept = (r > 0) & (after < n) & (rank[np.minimum(after, n - 1)] < r)
        l = np.where(kept, np.maximum(have[live] - 1, 0), 0)  # noqa: E741
        go = np.flatnonzero((r > 0) & (l < most))
        while len(go):
            x, y = place[go] + l[go], other[go] + l[go]
            same = (x < n) & (y < n) & (wide[np.minimum(x, n)] == wide[np.minimum(y, n)])
            go = go[same]
            l[go] += 1
            go = go[l[go] < most]
        out[r] = l
        have[live], last[live] = l, np.where(r > 0, other, n)
        at[live] += 1


def repeated_in_shard(texts: list[bytes], docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(strings of LENGTH bytes in order, their smallest document, place of every such string's start, its string's index)."""
    sizes = np.array([len(t) for t in texts], np.int64)
    starts = np.cumsum(sizes) - sizes
    data = np.frombuffer(b"".join(texts), np.uint8)
    order = suffix_array(data)
    shared = common_prefixes(data, order, starts)
    owner = np.searchsorted(starts, order, "right") - 1
    whole = order + LENGTH <= starts[owner] + sizes[owner]
    # a place that isn't whole may stand between two equal strings; then it agrees with both
    group = np.cumsum(shared < LENGTH)[whole]
    new = np.r_[True, group[1:] != group[:-1]] if len(group) else np.zeros(0, bool)
    index = np.cumsum(new) - 1
    places, owner = order[whole], owner[whole]
    least = np.minimum.reduceat(docs[owner], np.flatnonzero(new)) if len(group) else np.zeros(0, np.int64)
    lead = places[new]
    strings = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(data + 1, LENGTH)[lead]).view(f"S{LENGTH}").ravel() if len(lead) else np.zeros(0, f"S{LENGTH}")
    return strings, least, places, index


_RANGES = "doc_id long, key long, ranges binary"


def merge(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Two shards' strings in order, each with its smallest document, as one: b's are looked up in a's by binary search."""
    (mine, least), (strings, first) = a, b
    least = least.copy()
    at = np.searchsorted(mine, strings)
    known = at < len(mine)
    known[known] = mine[at[known]] == strings[known]
    least[at[known]] = np.minimum(least[at[known]], first[known])
    return np.insert(mine, at[~known], strings[~known]), np.insert(least, at[~known], first[~known])


def settle(table: pa.Table, shard_bytes: int = SHARD_BYTES) -> pa.Table:
    """One bucket of windows: what each must lose to smaller documents."""
    doc, key, place, before = (table.column(c).to_numpy() for c in ("doc_id", "key", "place", "before"))
    order = np.argsort(table.column("anchor").to_numpy(), kind="stable")  # windows of one anchor stand together
    texts = table.column("window").to_pylist()
    shards, size, own = [], 0, []
    for i in order:
        own.append(i)
        size += len(texts[i])
        if size >= shard_bytes:
            shards.append(np.array(own))
            size, own = 0, []
    if own:
        shards.append(np.array(own))
    runs, found = [], []
    for own in shards:
        strings, first, places, index = repeated_in_shard([texts[i] for i in own], doc[own])
        found.append((own, strings, places, index))
        runs.append((strings, first))
        # runs of like sizes merge, so that a string takes part in a logarithm of the shards' number of merges
        while len(runs) > 1 and len(runs[-2][0]) <= 2 * len(runs[-1][0]):
            runs[-2:] = [merge(*runs[-2:])]
    while len(runs) > 1:
        runs[-2:] = [merge(*runs[-2:])]
    merged, least = runs[0] if runs else (np.zeros(0, f"S{LENGTH}"), np.zeros(0, np.int64))
    out_doc, out_key, out_at = [], [], []
    for own, strings, places, index in found:
        smallest = least[np.searchsorted(merged, strings)]
        sizes = np.array([len(texts[i]) for i in own], np.int64)
        starts = np.cumsum(sizes) - sizes
        owner = np.searchsorted(starts, places, "right") - 1
        w = own[owner]
        lost = smallest[index] < doc[w]
        out_doc.append(doc[w[lost]])
        out_key.append(key[w[lost]])
        out_at.append((place[w] - before[w] + places - starts[owner])[lost])
    d, k, at = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (out_doc, out_key, out_at))
    order = np.lexsort((at, k, d))
    d, k, at = d[order], k[order], at[order]
    rows = [(int(d[a]), int(k[a]), np.unique(at[a:b]).astype(np.int32).tobytes()) for a, b in _runs(d, k)]
    cols = list(zip(*rows, strict=True)) or [()] * 3
    return pa.table([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.binary())], names=["doc_id", "key", "ranges"])


def _windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts and the places asked for in them, to windows."""
    for batch in batches:
        out: list[list] = [[], [], [], [], [], []]
        for doc, key, packed, asked, anchor in zip(*(batch.column(i).to_pylist() for i in range(5)), strict=True):
            text = zstandard.decompress(packed)
            for places, hashes in zip(asked, anchor, strict=True):
                for p, a in zip(np.frombuffer(places, np.int32).tolist(), np.frombuffer(hashes, np.int64).tolist(), strict=True):
                    start = max(0, p - BEFORE)
                    for x, v in zip(out, (doc, key, a, p, p - start, text[start : p + AFTER]), strict=True):
                        x.append(v)
        yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.int64()) for x in out[:5]), pa.array(out[5], pa.binary())], names=["doc_id", "key", "anchor", "place", "before", "window"])


def _compress(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        packed = pa.array([zstandard.compress(t, 3) for t in batch.column(2).to_pylist()], pa.binary())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), packed], names=["doc_id", "key", "packed"])


def covered(size: int, windows: list[bytes], strings: list[bytes]) -> np.ndarray:
    """Which bytes of a text go, from places of lost windows and of lost strings."""
    change = np.zeros(size + 1, np.int32)
    for parts, before, after in ((windows, BEFORE, AFTER), (strings, 0, LENGTH)):
        for part in parts:
            p = np.frombuffer(part, np.int32)
            np.add.at(change, np.maximum(0, p - before), 1)
            np.add.at(change, np.minimum(size, p + after), -1)
    return np.cumsum(change[:-1]) > 0


def _finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out: list[list] = [[], [], [], [], [], []]
        for doc, packed, windows, strings in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
            text = zstandard.decompress(packed)
            gone = covered(len(text), windows or [], strings or [])
            edges = np.flatnonzero(np.diff(np.r_[False, gone, False]))
            left = np.frombuffer(text, np.uint8)[~gone].tobytes() if len(edges) else text
            for x, v in zip(out, (doc, len(text), int(gone.sum()), len(edges) // 2, hashlib.sha256(left).hexdigest(), left), strict=True):
                x.append(v)
        yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.int64()) for x in out[:4]), pa.array(out[4], pa.string()), pa.array(out[5], pa.binary())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"])


def remove_repeats(docs: DataFrame, bucket_bytes: int = BUCKET_BYTES, shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 and kept (remaining bytes) for each row of docs."""
    spark = docs.sparkSession
    body = F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("key"), body.alias("body"))
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(64, -(-total // bucket_bytes))
    sent = rows.where("doc_id is not null").mapInArrow(_send(buckets), _SENT)
    at = scratch(spark, "decided")
    sent.groupBy("bucket").applyInArrow(decide, _DECIDED).write.parquet(at)
    decided = spark.read.parquet(at)
    packed = rows.mapInArrow(_compress, "doc_id long, key long, packed binary")
    asked = decided.where("asked is not null").groupBy("doc_id", "key").agg(F.collect_list("asked").alias("asked"), F.collect_list("anchor").alias("anchor"))
    # equal rows have equal windows: one of them is enough
    windows = packed.join(asked, ["doc_id", "key"]).dropDuplicates(["doc_id", "key"]).select("doc_id", "key", "packed", "asked", "anchor")
    windows = windows.mapInArrow(_windows, "doc_id long, key long, anchor long, place long, before long, window binary")
    ranges = windows.groupBy(F.pmod("anchor", F.lit(buckets * 4)).alias("_b")).applyInArrow(lambda t: settle(t, shard_bytes), _RANGES)
    strings = ranges.groupBy("doc_id", "key").agg(F.collect_list("ranges").alias("strings"))
    lost = decided.where("removed is not null").groupBy("doc_id", "key").agg(F.collect_list("removed").alias("windows"))
    every = packed.join(lost, ["doc_id", "key"], "left").join(strings, ["doc_id", "key"], "left").select("doc_id", "packed", "windows", "strings")
    return every.mapInArrow(_finish, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")
