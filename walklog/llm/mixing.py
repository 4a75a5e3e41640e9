"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Every source owns permuted blocks of documents, fresh in each pass over it. Its target in words says how many blocks
the mix draws, the last one in part. A binary tree over the output shards splits the vector of those block quotas:
each node gives half of its draws to either side, source by source, hypergeometrically, so that the quotas stay exact
and no draw is made twice. A shard then owns a stretch of each source's permuted blocks; `emit` gathers each shard's
documents and shuffles them locally. Only there texts are dealt out.
All of it is DataFrame expressions; randomness comes from hashes, so reruns agree.

Nulls: a null text has size 0, null is a source of its own (the last), null ids are ids like others. Documents without
words are never drawn. Repeated rows count and are drawn as often as they occur. An empty table gives an empty mix. A
text of any length is one row. The columns that `mix` and `emit` add replace columns of their names.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from walklog.llm.common import cut, let, words_of

#: Documents a block holds, about; single documents are blocks in sources of fewer.
BLOCK_DOCS = 1000


def _unit(*parts: Column) -> Column:
    """An even draw from (0, 1) that depends on the parts only."""
    return (F.pmod(F.xxhash64(*parts), F.lit(1 << 40)) + 0.5) / float(1 << 40)


def targets(sized: DataFrame, weights: Sequence[float], share: float, most: float) -> DataFrame:
    """source, source_size, n_docs, target from rows of source and size.

    Sources in code point order take the weights in turn and divide share times all words; where that is above most
    times the source's words, the rest is dealt again by weight. In order of capacity per weight, the first source
    that isn't full fixes the level of all that follow.
    """
    by = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    table = F.array(*(F.lit(float(w)) for w in weights))
    by = by.withColumn("_w", F.element_at(table, (rank % len(weights) + 1).cast("int"))).withColumn("_cap", F.col("source_size") * float(most))
    order = Window.orderBy(F.col("_cap") / F.col("_w"), F.col("source").asc_nulls_last())
    every, rest = Window.partitionBy(), order.rowsBetween(0, Window.unboundedFollowing)
    total = F.sum("source_size").over(every) * float(share)
    before = F.coalesce(F.sum("_cap").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    level = (total - before) / F.sum("_w").over(rest)
    open_ = F.when(F.col("_cap") > level * F.col("_w"), F.struct((F.col("_cap") / F.col("_w")).alias("at"), "source", level.alias("level")))
    by = by.withColumn("_open", open_)
    return by.select(
        "source", "source_size", "n_docs",
        F.coalesce(F.least("_cap", F.min("_open").over(every)["level"] * F.col("_w")), F.col("_cap")).alias("target"),
    )


def _log_factorial(n: Column) -> Column:
    """Stirling's series eight steps up, then down again."""

    def of(n: Column) -> Column:
        x, back = n + 9.0, F.lit(1.0)
        for i in range(1, 9):
            back = back * (n + float(i))
        return (x - 0.5) * F.log(x) - x + 0.9189385332046727 + 1 / (12 * x) - 1 / (360 * F.pow(x, 3)) - F.log(back)

    return let(n, of)


def hypergeometric(all_: Column, marked: Column, drawn: Column, u: Column) -> Column:
    """How many of `drawn` draws without return from `all_` things are among the `marked`; u is even on (0, 1).

    The distribution is inverted exactly: its values are taken from the most likely one outwards, to either side in
    turn, until their chances add up to u. Twelve standard deviations hold all but a vanishing part of it, so the steps
    grow with the root of the numbers. Each intermediate value is bound once, which keeps the plan small.
    """
    choose = lambda n, k: _log_factorial(n) - _log_factorial(k) - _log_factorial(n - k)

    def limits(g: Column) -> Column:
        return F.struct(g.alias("g"), F.greatest(F.lit(0.0), g["drawn"] + g["marked"] - g["all"]).alias("low"), F.least(g["drawn"], g["marked"]).alias("high"))

    def middle(b: Column) -> Column:
        g = b["g"]
        mode = F.least(b["high"], F.greatest(b["low"], F.floor((g["drawn"] + 1) * (g["marked"] + 1) / (g["all"] + 2)).cast("double")))
        many = F.greatest(g["all"], F.lit(1.0))
        spread = F.sqrt(F.greatest(g["drawn"] * g["marked"] / many * (g["all"] - g["marked"]) / many * (g["all"] - g["drawn"]) / F.greatest(g["all"] - 1, F.lit(1.0)), F.lit(0.0)))
        return F.struct(g.alias("g"), b["low"].alias("low"), b["high"].alias("high"), mode.alias("mode"), F.least(b["high"] - b["low"], F.ceil(12 * spread) + 20).cast("int").alias("steps"))

    def invert(c: Column) -> Column:
        g, low, high = c["g"], c["low"], c["high"]
        peak = F.exp(choose(g["marked"], c["mode"]) + choose(g["all"] - g["marked"], g["drawn"] - c["mode"]) - choose(g["all"], g["drawn"]))
        # the chance of x + 1 over that of x
        ratio = lambda x: (g["marked"] - x) * (g["drawn"] - x) / ((x + 1) * F.greatest(g["all"] - g["marked"] - g["drawn"] + x + 1, F.lit(1e-300)))

        def outwards(a: Column, _: Column) -> Column:
            up = F.when(a["hi"] < high, a["p_hi"] * ratio(a["hi"])).otherwise(0.0)
            down = F.when(a["lo"] > low, a["p_lo"] / F.greatest(ratio(a["lo"] - 1), F.lit(1e-300))).otherwise(0.0)

            def take(p: Column) -> Column:
                over = a["sum"] + p["up"]
                both = over + p["down"]
                found = F.when(a["x"].isNotNull(), a["x"]).when((a["hi"] < high) & (over >= g["u"]), a["hi"] + 1).when((a["lo"] > low) & (both >= g["u"]), a["lo"] - 1)
                return F.struct(found.alias("x"), F.least(high, a["hi"] + 1).alias("hi"), F.greatest(low, a["lo"] - 1).alias("lo"), p["up"].alias("p_hi"), p["down"].alias("p_lo"), both.alias("sum"))

            return let(F.struct(up.alias("up"), down.alias("down")), take)

        def walk(p: Column) -> Column:
            start = F.struct(F.when(p >= g["u"], c["mode"]).alias("x"), c["mode"].alias("hi"), c["mode"].alias("lo"), p.alias("p_hi"), p.alias("p_lo"), p.alias("sum"))
            return F.aggregate(F.sequence(F.lit(0), c["steps"]), start, outwards)["x"]

        return F.when(high <= low, low).otherwise(F.coalesce(let(peak, walk), c["mode"]))

    given = F.struct(all_.cast("double").alias("all"), marked.cast("double").alias("marked"), drawn.cast("double").alias("drawn"), u.alias("u"))
    return let(let(let(given, limits), middle), invert)


def split_tree(quotas: DataFrame, levels: int, seed: int) -> DataFrame:
    """source, shard, quota: the quotas of all sources dealt to 2 ** levels shards.

    A node is a row that holds the quota of each source (one number a source, however large the corpus). A level is
    written before the next is planned: the plans of several are more than the driver should hold at once.
    """
    node = quotas.agg(F.sort_array(F.collect_list(F.struct(F.col("source").isNull().alias("last"), "source", "quota"))).alias("_all"))
    node = node.select(F.transform("_all", lambda s: s["source"]).alias("sources"), F.transform("_all", lambda s: s["quota"].cast("double")).alias("q"), F.lit(0).alias("shard"))
    for level in range(levels):
        total = F.aggregate("q", F.lit(0.0), lambda a, x: a + x)
        node = node.withColumn("_u", F.transform("q", lambda _, i: _unit(F.lit(seed), F.lit(level), F.col("shard"), i)))
        left = F.aggregate(
            F.arrays_zip("q", "_u"),
            F.struct(total.alias("all"), F.floor(total / 2).cast("double").alias("left"), F.array().cast("array<double>").alias("out")),
            lambda a, s: F.get(
                F.transform(
                    F.array(hypergeometric(a["all"], s["q"], a["left"], s["_u"])),
                    lambda k: F.struct((a["all"] - s["q"]).alias("all"), (a["left"] - k).alias("left"), F.array_append(a["out"], k).alias("out")),
                ),
                F.lit(0),
            ),
        )["out"]
        node = node.withColumn("_left", left)
        right = F.zip_with("q", "_left", lambda x, y: x - y)
        node = node.select("sources", F.explode(F.array(F.struct((F.col("shard") * 2).alias("n"), F.col("_left").alias("q")), F.struct((F.col("shard") * 2 + 1).alias("n"), right.alias("q")))).alias("c"))
        node = cut(node.select("sources", F.col("c.q").alias("q"), F.col("c.n").alias("shard")))
    return node.select("shard", F.explode(F.arrays_zip(F.col("sources").alias("source"), F.col("q").alias("quota"))).alias("s")).select("s.source", "shard", F.col("s.quota").cast("long").alias("quota"))


def _block(docs: str = "n_docs", seed: int = 0) -> Column:
    """The block of a document: hashed groups of BLOCK_DOCS, or finer where the source is small."""
    n = F.greatest(F.lit(64), F.ceil(F.col(docs) / BLOCK_DOCS))
    return F.pmod(F.xxhash64(F.lit(seed), F.lit(1), F.col("doc_id")), n)


def _key(c: str = "source") -> Column:
    """A source as a value that is never null, so that joins on it are plain."""
    return F.struct(F.col(c).isNull().alias("none"), F.coalesce(F.col(c), F.lit("")).alias("name"))


def prefix_sums(df: DataFrame, keys: list[str], stretch: list[Column], order: list[Column], value: Column) -> Column:
    """df with `before`: the sum of value over earlier rows of its keys, in the order of stretch, then order.

    Sums by stretch come first, so that only the rows of one stretch, not of one key, meet in a task.
    """
    named = df.withColumns({f"__s{i}": c for i, c in enumerate(stretch)})
    marks = [f"__s{i}" for i in range(len(stretch))]
    earlier = Window.partitionBy(*keys).orderBy(*marks).rowsBetween(Window.unboundedPreceding, -1)
    per = named.groupBy(*keys, *marks).agg(F.sum(value).alias("__sum")).withColumn("__base", F.coalesce(F.sum("__sum").over(earlier), F.lit(0))).drop("__sum")
    inside = Window.partitionBy(*keys, *marks).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = named.join(per, [*keys, *marks]).withColumn("before", F.col("__base") + F.coalesce(F.sum(value).over(inside), F.lit(0)))
    return out.drop("__base", *marks)


def plan_mix(sized: DataFrame, weights: Sequence[float] = (5.0, 2.0, 1.0), share: float = 1.5, most: float = 2.0, shard_words: int = 1 << 26, seed: int = 17) -> tuple[DataFrame, DataFrame]:
    """(by source and block: what each pass takes of it and where it goes; by source: its target).

    The first has key (the source), block and draws, an array of pass, shard, place (of the block in its shard's
    stretch) and room (words that the draw may take; null: all of them).
    """
    by = targets(sized, weights, share, most)
    by = by.withColumn("_passes", F.least(F.floor(F.col("target") / F.greatest(F.col("source_size"), F.lit(1)) + 1e-9), F.lit(int(most))))
    by = by.withColumn("_rest", F.greatest(F.lit(0), F.round(F.col("target") - F.col("_passes") * F.col("source_size")).cast("long")))
    by = cut(by.withColumn("key", _key()))  # a row a source
    few = F.broadcast if by.count() <= FEW else lambda x: x
    blocks = sized.withColumn("key", _key()).join(few(by.select("key", "n_docs")), "key").select("key", "size", _block(seed=seed).alias("block"))
    blocks = blocks.groupBy("key", "block").agg(F.sum("size").alias("block_size")).join(few(by), "key")
    passes = F.explode(F.sequence(F.lit(0), F.col("_passes").cast("int")))
    drawn = blocks.select("*", passes.alias("pass")).withColumn("_order", F.xxhash64(F.lit(seed), F.lit(2), "pass", "source", "block"))
    # where a pass is the last, its blocks are drawn in permuted order until the rest of the target is reached
    stretch, order = F.shiftright("_order", 54), [F.col("_order"), F.col("block")]
    drawn = prefix_sums(drawn, ["key", "pass"], [stretch], order, F.col("block_size"))
    room = F.when(F.col("pass") < F.col("_passes"), F.lit(None)).otherwise(F.greatest(F.lit(0), F.col("_rest") - F.col("before")))
    drawn = drawn.withColumn("room", room).where(F.col("room").isNull() | (F.col("room") > 0)).drop("before")
    drawn = cut(drawn.withColumn("room", F.when(F.col("room") < F.col("block_size"), F.col("room"))))
    totals = drawn.groupBy("key").agg(F.first("source").alias("source"), F.count(F.lit(1)).alias("quota"), F.sum(F.coalesce("room", "block_size")).alias("words"))
    words = totals.agg(F.sum("words")).first()[0] or 0
    levels = max(3, (words // shard_words).bit_length())
    tree = split_tree(totals, levels, seed).withColumn("key", _key())
    ends = Window.partitionBy("key").orderBy("shard")
    tree = tree.withColumn("_to", F.sum("quota").over(ends)).withColumn("_from", F.col("_to") - F.col("quota")).where("quota > 0").select("key", "shard", "_from", "_to")
    drawn = prefix_sums(drawn, ["key"], [F.col("pass"), stretch], order, F.lit(1)).withColumnRenamed("before", "_rank")
    placed = drawn.join(tree, (drawn["key"] == tree["key"]) & (F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_to"))).drop(tree["key"])
    draws = F.sort_array(F.collect_list(F.struct("pass", "shard", (F.col("_rank") - F.col("_from")).alias("place"), "room")))
    return cut(placed.groupBy("key", "block").agg(draws.alias("draws"))), by


#: Rows of a few numbers each, once counted, that may go to every task.
FEW = 200_000


def mix(docs: DataFrame, seed: int = 17, **settings) -> DataFrame:
    """All columns of docs with size, source_size, target, taken and draws.

    draws has pass, shard, place and words: a document whose block is drawn whole gives all its words, one in the last
    block of its source what is left of the target, in permuted order; the last of them may give its first words only.
    """
    sized = cut(docs.select("doc_id", "source", F.size(words_of(F.col("text"))).cast("long").alias("size")))
    placed, by = plan_mix(sized, seed=seed, **settings)
    small = lambda df: F.broadcast(df) if df.count() <= FEW else df
    other = small(by.select(F.col("key").alias("__key"), F.col("source_size").alias("__source_size"), F.col("n_docs").alias("__n_docs"), F.col("target").alias("__target")))
    # the pair of keys lets large sources spread over their blocks
    placed = small(placed.select(F.col("key").alias("__key"), F.col("block").alias("__block"), F.col("draws").alias("__draws")))
    named = docs.withColumn("__key", _key()).join(other, "__key").withColumn("__block", _block("__n_docs", seed)).join(placed, ["__key", "__block"], "left")
    partial = F.exists(F.coalesce("__draws", F.array()), lambda d: d["room"].isNotNull())
    size = F.size(words_of(F.col("text"))).cast("long")
    whole = named.where(~partial).withColumns({"__size": size, "__before": F.lit(0).cast("long")})
    # only the block that a source's last pass cuts off needs its documents in order
    order = Window.partitionBy("__key", "__block").orderBy(F.xxhash64(F.lit(seed), F.lit(3), "doc_id"), "doc_id", "__size").rowsBetween(Window.unboundedPreceding, -1)
    cut_off = named.where(partial).withColumn("__size", size).withColumn("__before", F.coalesce(F.sum("__size").over(order), F.lit(0)))
    named = whole.unionByName(cut_off)
    words = lambda d: F.when(d["room"].isNull(), F.col("__size")).otherwise(F.least(F.col("__size"), F.greatest(F.lit(0), d["room"] - F.col("__before"))))
    draws = F.transform("__draws", lambda d: F.struct(d["pass"].alias("pass"), d["shard"].alias("shard"), d["place"].alias("place"), words(d).alias("words")))
    draws = F.coalesce(F.filter(draws, lambda d: d["words"] > 0), F.array())
    made = {"size": F.col("__size"), "source_size": F.col("__source_size"), "target": F.col("__target"), "draws": draws}
    named = named.select(*(c for c in docs.columns if c not in {*made, "taken"}), *(v.alias(k) for k, v in made.items()))
    return named.withColumn("taken", F.aggregate("draws", F.lit(0).cast("long"), lambda a, d: a + d["words"]))


def emit(mixed: DataFrame, text_col: str = "text", seed: int = 17) -> DataFrame:
    """A row for each draw: the columns of documents, pass, shard, place (the order inside the shard) and words.

    The rows of a shard are gathered in one partition and lie there in the order of a hash: the local shuffle. A draw of
    fewer words than the text has keeps the text's first so many words.
    """
    made = ("pass", "shard", "place", "words")
    out = mixed.select("*", F.explode("draws").alias("__d"))
    text = F.when(F.col("__d.words") >= F.col("size"), F.col(text_col)).otherwise(F.array_join(F.slice(words_of(F.col(text_col)), 1, F.col("__d.words").cast("int")), " "))
    local = F.xxhash64(F.lit(seed), F.lit(4), "doc_id", "__d.pass", "__d.place")
    kept = [c for c in mixed.columns if c not in ("size", "source_size", "target", "draws", "taken", text_col, *made)]
    out = out.select(*kept, text.alias(text_col), F.col("__d.pass").alias("pass"), F.col("__d.shard").alias("shard"), local.alias("place"), F.col("__d.words").alias("words"))
    return out.repartition("shard").sortWithinPartitions("shard", "place")
