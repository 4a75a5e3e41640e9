"""Whole relations: a walk for each source in one job, or work shared through strong components."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walklog.operators.walk import answers, cut, cut_count, flat_pile, reach_regular, run, step
from walklog.plans.expr import Expr
from walklog.sources.catalog import Catalog


def _spread(edges: DataFrame, start: DataFrame) -> DataFrame:
    """node, color: the least color that reaches a node along edges (src, dst)."""
    now = cut(start)
    while True:
        sent = edges.join(now, F.col("src") == F.col("node")).select(F.col("dst").alias("node"), "color")
        new, _ = cut_count(now.union(sent).groupBy("node").agg(F.min("color").alias("color")))
        changed = new.alias("n").join(now.alias("o"), (F.col("n.node") == F.col("o.node")) & F.col("n.color").eqNullSafe(F.col("o.color")), "left_anti")
        if changed.isEmpty():
            return new
        now = new


def strong_components(edges: DataFrame) -> DataFrame:
    """node, comp for every node of edges (src, dst); comp is the component's least node.

    Colouring: each node takes the least node that reaches it; what reaches a colour's own node backwards, within the
    colour, is that node's component. Components found are taken out, until nothing is left.
    """
    edges = cut(edges.select("src", "dst").distinct())
    nodes = cut(edges.select(F.col("src").alias("node")).union(edges.select(F.col("dst").alias("node"))).distinct())
    found = None
    while True:
        colors = _spread(edges, nodes.select("node", F.col("node").alias("color")))
        c = lambda end: colors.select(F.col("node").alias(end), F.col("color").alias(f"c_{end}"))  # noqa: E731, B023
        inside = cut(edges.join(c("src"), "src").join(c("dst"), "dst").where("c_src = c_dst").select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("c_src").alias("of")))
        own = cut(colors.where("node = color"))
        while True:
            more = inside.join(own, (F.col("src") == F.col("node")) & (F.col("of") == F.col("color"))).select(F.col("dst").alias("node"), "color")
            more, n = cut_count(more.distinct().join(own, ["node"], "left_anti"))
            if not n:
                break
            own = cut(own.union(more))
        done = own.select("node", F.col("color").alias("comp"))
        found = done if found is None else cut(found.union(done))
        nodes, n = cut_count(nodes.join(done, "node", "left_anti"))
        if not n:
            return found
        edges = cut(edges.join(nodes.withColumnRenamed("node", "src"), "src", "left_semi").join(nodes.withColumnRenamed("node", "dst"), "dst", "left_semi"))


def all_pairs(spark: SparkSession, expr: Expr, catalog: Catalog, domain: DataFrame, mode: str = "per_source") -> DataFrame:
    """src, dst for every source in domain (column term).

    'per_source' walks with the source in every node; 'condensed' walks once without it, finds the strong components of
    the product graph and pushes answers along their order; 'auto' takes the smaller end as the sources' side.
    """
    domain = domain.select("term").where("term is not null").distinct()
    if mode == "auto":
        ends = reach_regular(spark, expr, catalog, domain)
        if ends.agg(F.approx_count_distinct("term")).first()[0] < domain.agg(F.approx_count_distinct("term")).first()[0]:
            out = reach_regular(spark, expr, catalog, ends.select("term", F.col("term").alias("dst")), direction="backward")
            return out.select(F.col("term").alias("src"), "dst").join(domain.withColumnRenamed("term", "src"), "src", "left_semi")
        mode = "per_source"
    if mode == "per_source":
        out = reach_regular(spark, expr, catalog, domain.select("term", F.col("term").alias("src")))
        return out.select("src", F.col("term").alias("dst"))
    if mode != "condensed":
        raise ValueError(f"no mode {mode!r}")
    p = flat_pile(expr)
    nodes = cut(run(p, catalog, domain).select("q", "term"))
    arcs = None
    for part in step(nodes.select("q", "term", F.struct("q", "term").alias("src")), p.frames, catalog, few=False):
        part = part.select("src", F.struct("q", "term").alias("dst"))
        arcs = part if arcs is None else arcs.union(part)
    every = nodes.select(F.struct("q", "term").alias("node"))
    loops = every.select(F.col("node").alias("src"), F.col("node").alias("dst"))
    arcs = cut(loops if arcs is None else arcs.union(loops).distinct())
    comps = strong_components(arcs)
    named = lambda end: comps.select(F.col("node").alias(end), F.col("comp").alias(f"c_{end}"))
    dag = cut(arcs.join(named("src"), "src").join(named("dst"), "dst").where("c_src != c_dst").select(F.col("c_src").alias("src"), F.col("c_dst").alias("dst")).distinct())
    final = answers(p, nodes.withColumn("level", F.lit(0))).select(F.struct("q", "term").alias("node"), "term")
    # answers of a component: its own, and those of the components after it
    reach = cut(final.join(comps, "node").select("comp", F.col("term").alias("dst")).distinct())
    delta = reach
    while True:
        before = dag.select(F.col("src").alias("to"), F.col("dst").alias("comp"))
        more = before.join(delta, "comp").select(F.col("to").alias("comp"), "dst")
        delta, n = cut_count(more.distinct().join(reach, ["comp", "dst"], "left_anti"))
        if not n:
            break
        reach = cut(reach.union(delta))
    start = domain.select("term", F.struct(F.lit(p.frames[0].start).alias("q"), "term").alias("node"))
    return start.join(comps, "node").join(reach, "comp").select(F.col("term").alias("src"), "dst").distinct()
