"""The relations that the workloads walk, bound to the given tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walklog.sources.catalog import BaseRelation, EvaluablePredicate


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A parquet table; only the columns a plan names are read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_arcs(spark: SparkSession, kind: str, path: str, schema: str, src: str = "src", dst: str = "dst", **options) -> BaseRelation:
    """Pairs from csv, json, orc, parquet or text files (or jdbc, by options)."""
    reader = spark.read.format(kind).options(**options)
    reader = reader if kind in ("parquet", "orc", "jdbc") else reader.schema(schema)
    return BaseRelation.of(reader.load(path) if path else reader.load(), src, dst)


def term(kind: str, key: str):
    """A tagged term, where key spaces mix."""
    return F.struct(F.lit(kind).alias("kind"), F.col(key).cast("long").alias("key"))


def parent(spark, sf_dir) -> BaseRelation:
    """Customers to nations, nations to regions."""
    c = table(spark, sf_dir, "customer").select(term("C", "c_custkey").alias("src"), term("N", "c_nationkey").alias("dst"))
    n = table(spark, sf_dir, "nation").select(term("N", "n_nationkey").alias("src"), term("R", "n_regionkey").alias("dst"))
    return BaseRelation.of(c.union(n), "src", "dst")


def part_parent(spark, sf_dir) -> EvaluablePredicate:
    """A part key to a third of it, computed; a term without a part has neither parent nor children."""
    keys, t = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("__key")), F.col("term")
    exist = lambda df, few: (F.broadcast(df) if few else df).join(keys, t == F.col("__key")).drop("__key")

    def up(df, few):
        return exist(df.where(t > 0), few).withColumn("term", F.floor(t / 3).cast("long"))

    def down(df, few):
        kids = df.withColumn("term", F.explode(F.filter(F.sequence(3 * t, 3 * t + 2), lambda x: x > 0)))
        return exist(kids, few)

    return EvaluablePredicate(up, down)


def lines(spark, sf_dir, quantity: float = 0, discount: float = 0, tax: float = 0) -> DataFrame:
    l = table(spark, sf_dir, "lineitem")  # noqa: E741
    if quantity:
        l = l.where(F.col("l_quantity") >= quantity)  # noqa: E741
    if discount:
        l = l.where(F.col("l_discount") >= discount)  # noqa: E741
    return l.where(F.col("l_tax") >= tax) if tax else l


def supplied(spark, sf_dir, quantity: float = 50, discount: float = 0.05) -> BaseRelation:
    return BaseRelation.of(lines(spark, sf_dir, quantity, discount), "l_partkey", "l_suppkey")


def placed(spark, sf_dir) -> BaseRelation:
    return BaseRelation.of(table(spark, sf_dir, "orders"), "o_custkey", "o_orderkey")


def ships_from(spark, sf_dir, quantity: float = 0) -> BaseRelation:
    return BaseRelation.of(lines(spark, sf_dir, quantity), "l_orderkey", "l_suppkey")


def sup_nation(spark, sf_dir) -> BaseRelation:
    return BaseRelation.of(table(spark, sf_dir, "supplier"), "s_suppkey", F.col("s_nationkey").cast("long"))


def nation_graph(spark, sf_dir, quantity: float = 0, discount: float = 0, tax: float = 0) -> DataFrame:
    """src, dst: supplier nation to customer nation."""
    l = lines(spark, sf_dir, quantity, discount, tax)  # noqa: E741
    s, o, c = (table(spark, sf_dir, t) for t in ("supplier", "orders", "customer"))
    rows = l.join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    return rows.select(F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst")).distinct()


def successor(df: DataFrame, part: str, order: list[str], key: str) -> DataFrame:
    """src, dst and kept columns: each row's key and that of the next row of its part."""
    w = Window.partitionBy(part).orderBy(*order)
    return df.withColumn("dst", F.lead(key).over(w)).withColumn("src", F.col(key)).where("dst is not null")


def next_event(spark, sf_dir, kind: str | None = None) -> BaseRelation:
    arcs = successor(table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type"), "user_id", ["ts", "event_id"], "event_id")
    return BaseRelation.of(arcs if kind is None else arcs.where(F.col("event_type") == kind), "src", "dst", made=True)


def next_order(spark, sf_dir, below: int | None = None) -> BaseRelation:
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    o = o if below is None else o.where(F.col("o_custkey") < below)
    return BaseRelation.of(successor(o, "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderkey"), "src", "dst", made=True)


def reply(spark, sf_dir, role: str) -> BaseRelation:
    rows = table(spark, sf_dir, "conversations").select(F.struct("conv_id", "turn").alias("node"), "conv_id", "turn", "role")
    return BaseRelation.of(successor(rows, "conv_id", ["turn"], "node").where(F.col("role") == role), "src", "dst", made=True)


def link(spark, sf_dir) -> BaseRelation:
    """Pages to the targets of their anchors; page ids and targets are tagged by kind."""
    p = table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    tagged = lambda kind, key, text: F.struct(F.lit(kind).alias("kind"), key.alias("key"), text.alias("text"))
    none = F.lit(None)
    return BaseRelation.of(p, tagged("P", F.col("page_id"), none.cast("string")), tagged("A", none.cast("long"), F.col("href")), made=True)


def near(spark, sf_dir, least: float = 0.3) -> EvaluablePredicate:
    """A vector to those whose cosine with it is at least so much, itself left out; computed for asked vectors only.

    Asked vectors that agree in all other columns meet a vector once, however many of them are close to it.
    """
    v = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    unit = v.withColumn("e", F.transform("e", lambda x: x / F.sqrt(dot(F.col("e"), F.col("e"))))).where("e is not null and not exists(e, x -> x is null)")

    def go(df, few):
        others = [c for c in df.columns if c != "term"]
        asked = (F.broadcast(df) if few else df).join(unit.select(F.col("vec_id").alias("term"), F.col("e").alias("__e")), "term")
        # blocks of vectors against blocks of asked ones, each pair of blocks in a task of its own; few asked are one block
        n = int(spark.conf.get("spark.sql.shuffle.partitions"))
        us, ks = (n, 1) if few else (max(1, n // 2),) * 2
        block, every = lambda c, k: F.pmod(F.xxhash64(c), F.lit(k)).cast("int"), lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
        left = unit.withColumns({"__u": block("vec_id", us), "__a": every(ks)}).groupBy("__u", "__a")
        right = asked.withColumns({"__a": block("term", ks), "__u": every(us)}).groupBy("__u", "__a")
        return left.cogroup(right).applyInArrow(_met_blocks(others, least), df.schema)

    return EvaluablePredicate(go, go)


def _met_blocks(others: list[str], least: float):
    """From vectors (vec_id, e) and asked ones (term, e and others) to the vectors met: each once for all that agree in others."""

    def by_length(t: pa.Table, e: str):
        sizes = np.array(pc.list_value_length(t[e]))
        for k in np.unique(sizes):
            of = t.filter(pa.array(sizes == k))
            yield int(k), of, pc.list_flatten(of[e].combine_chunks()).to_numpy(zero_copy_only=False).reshape(-1, int(k))

    def go(vectors: pa.Table, asked: pa.Table) -> pa.Table:
        schema = pa.schema([asked.schema.field(c) for c in asked.schema.names if c in (*others, "term")])
        out, held = [], {k: (t["vec_id"].to_numpy(), m) for k, t, m in by_length(vectors, "e")}
        for k, t, mine in by_length(asked, "__e"):
            if k not in held:
                continue
            ids, of = held[k]
            groups: dict[str, int] = {}
            code = np.array([groups.setdefault(repr(r), len(groups)) for r in zip(*(t[c].to_pylist() for c in others), strict=True)] if others else [0] * len(t))
            order = np.argsort(code, kind="stable")
            terms = t["term"].to_numpy()
            for i in range(0, len(order), 1024):
                at = order[i : i + 1024]
                starts = np.flatnonzero(np.r_[True, code[at][1:] != code[at][:-1]])
                for j in range(0, len(ids), 8192):
                    cos = mine[at] @ of[j : j + 8192].T
                    for a, u in zip(*np.nonzero(np.abs(cos - least) < 1e-9), strict=True):  # added up in order, as SQL does
                        cos[a, u] = sum((x * y for x, y in zip(mine[at[a]].tolist(), of[j + u].tolist(), strict=True)), 0.0)
                    close = ~(cos < least) & (terms[at][:, None] != ids[None, j : j + 8192])
                    group, u = np.nonzero(np.logical_or.reduceat(close, starts, axis=0))
                    out.append(t.select(others).take(at[starts[group]]).append_column("term", pa.array(ids[j + u])))
        return pa.concat_tables([schema_first(o, schema) for o in out]) if out else schema.empty_table()

    def schema_first(t: pa.Table, schema: pa.Schema) -> pa.Table:
        return t.select(schema.names).cast(schema)

    return go


def contained_in(spark, sf_dir) -> EvaluablePredicate:
    """A benchmark item to the documents whose text holds the item's text (terms: strings).

    Asked items of some megabytes go to every document; more of them are joined by a word that the text must hold.
    """
    items = table(spark, sf_dir, "benchmark").select(F.col("item_id").cast("string").alias("__item"), F.col("text").alias("__text")).where("__text is not null")
    d = table(spark, sf_dir, "documents").select("doc_id", "text")

    def go(df, few):
        others = [c for c in df.columns if c != "term"]
        asked = (F.broadcast(df) if few else df).join(items, F.col("term") == F.col("__item"))
        holds = F.contains(F.col("text"), F.col("__text"))
        if few and (asked.agg(F.sum(F.octet_length("__text"))).first()[0] or 0) <= 16 << 20:
            met = d.join(F.broadcast(asked), holds)
        else:  # a word between the item's first and last is a whole word of the text; the longest is taken
            inner = lambda c: F.slice(F.split(c, " "), 2, F.greatest(F.size(F.split(c, " ")) - 2, F.lit(0)))
            longest = F.array_max(F.transform(inner(F.col("__text")), lambda w: F.struct(F.length(w), w.alias("w"))))["w"]
            asked = asked.withColumn("__word", longest)
            words = d.select("doc_id", "text", F.explode(F.array_distinct(F.split("text", " "))).alias("__word"))
            met = words.join(asked.where("__word is not null"), "__word").where(holds).drop("__word")
            met = met.unionByName(d.join(asked.where("__word is null").drop("__word"), holds))
        return met.select(*others, F.col("doc_id").cast("string").alias("term"))

    return EvaluablePredicate(go)


def shipment(spark, sf_dir, quantity: float = 0, discount: float = 0) -> DataFrame:
    """head, tail: supplier nation and order date; customer nation and ship date, where that is later."""
    l = lines(spark, sf_dir, quantity, discount)  # noqa: E741
    s, o, c = (table(spark, sf_dir, t) for t in ("supplier", "orders", "customer"))
    rows = l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).where("o_orderdate < l_shipdate")
    rows = rows.join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(c, F.col("o_custkey") == F.col("c_custkey"))
    end = lambda place, time: F.struct(F.col(place).alias("place"), F.col(time).alias("time"))
    return rows.select(end("s_nationkey", "o_orderdate").alias("head"), end("c_nationkey", "l_shipdate").alias("tail")).distinct()


