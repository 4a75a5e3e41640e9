"""Queries for the operators around walks, each with SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from walklog.functions import udfs
from walklog.operators import relational as R
from walklog.operators.walk import cut, reach_regular
from walklog.plans.expr import Rel
from walklog.sources import bindings as B
from walklog.sources.catalog import BaseRelation, Catalog
from walklog.sources.sinks import round_trip, save_answers, save_edges, scratch
from walklog.streaming import streams

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
T = B.table


def add(name: str, sql: str | None, f: Callable[[SparkSession, str], DataFrame]) -> None:
    QUERIES[f"s_{name}"] = f
    if sql:
        SQL[f"s_{name}"] = sql


def _view(sql: str, *tables: str):
    """A query given as SQL that both engines read alike."""

    def go(spark, sf_dir):
        named = {t: T(spark, sf_dir, t) for t in tables}
        return spark.sql(sql.format(**{t: f"{{{t}}}" for t in tables}), **named)

    return go


add("scan_project", "select l_orderkey, l_extendedprice * (1 - l_discount) as net from lineitem",
    lambda s, d: T(s, d, "lineitem").select("l_orderkey", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net")))
add("filter_predicates", "select p_partkey from part where p_size between 5 and 20 and p_name like '%a%' and p_brand is not null and p_type in (select p_type from part where p_size = 7)",
    lambda s, d: T(s, d, "part").where("p_size between 5 and 20 and p_name like '%a%' and p_brand is not null").join(T(s, d, "part").where("p_size = 7").select("p_type").distinct(), "p_type", "left_semi").select("p_partkey"))
for _how, _sql in {"inner": "join", "left": "left join", "full": "full join"}.items():
    add(f"join_{_how}", f"select c_custkey, o_orderkey from customer {_sql} (select * from orders where o_totalprice > 200000) o on c_custkey = o_custkey",
        lambda s, d, how=_how: T(s, d, "customer").join(T(s, d, "orders").where("o_totalprice > 200000"), F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey", "o_orderkey"))
for _how, _sql in {"left_semi": "in", "left_anti": "not in"}.items():
    add(f"join_{_how[5:]}", f"select c_custkey from customer where c_custkey {_sql} (select o_custkey from orders where o_orderdate >= timestamp '1997-01-01')",
        lambda s, d, how=_how: T(s, d, "customer").join(T(s, d, "orders").where("o_orderdate >= '1997-01-01'"), F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey"))
add("join_cross", "select r_name, n_name from region, nation", lambda s, d: T(s, d, "region").crossJoin(F.broadcast(T(s, d, "nation"))).select("r_name", "n_name"))
for _hint in ("broadcast", "merge", "shuffle_hash"):
    add(f"join_{_hint}", "select s_nationkey, count(*) as n from lineitem join supplier on l_suppkey = s_suppkey group by s_nationkey",
        lambda s, d, hint=_hint: T(s, d, "lineitem").join(T(s, d, "supplier").hint(hint), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("n")))
add("join_theta", "select a.p_partkey as dear, b.p_partkey as cheap from part a join part b on a.p_brand = b.p_brand and a.p_size = b.p_size and b.p_retailprice < a.p_retailprice",
    lambda s, d: T(s, d, "part").alias("a").join(T(s, d, "part").alias("b"), (F.col("a.p_brand") == F.col("b.p_brand")) & (F.col("a.p_size") == F.col("b.p_size")) & (F.col("b.p_retailprice") < F.col("a.p_retailprice"))).select(F.col("a.p_partkey").alias("dear"), F.col("b.p_partkey").alias("cheap")))


def _range(s, d):
    e = T(s, d, "events").select("event_id", "user_id", "event_type", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("at"))
    v = e.where("event_type = 'view'").select(F.col("event_id").alias("view"), F.col("user_id").alias("u"), F.col("at").alias("lo"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("buy"), "user_id", "at")
    return R.range_join(v, b, F.col("u") == F.col("user_id"), F.col("at"), F.col("lo"), F.col("lo") + 86400, 86400.0).select("view", "buy")


def _overlap(s, d):
    """Views of one user whose hours overlap."""
    e = T(s, d, "events").where("event_type = 'view'").select("event_id", "user_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("lo"))
    span = lambda x: e.select(F.col("event_id").alias(x), F.col("user_id").alias(f"u_{x}"), F.col("lo").alias(f"lo_{x}"), (F.col("lo") + 3600).alias(f"hi_{x}"))
    met = R.overlap_join(span("a"), span("b"), F.col("u_a") == F.col("u_b"), ("lo_a", "hi_a"), ("lo_b", "hi_b"), 3600.0)
    return met.where("a < b").select("a", "b")


add("join_range", """
select v.event_id as view, b.event_id as buy from events v join events b on v.user_id = b.user_id
where v.event_type = 'view' and b.event_type = 'purchase' and floor(epoch(b.ts)) between floor(epoch(v.ts)) and floor(epoch(v.ts)) + 86400""", _range)
add("join_overlap", """
select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_id < b.event_id
where a.event_type = 'view' and b.event_type = 'view' and floor(epoch(a.ts)) < floor(epoch(b.ts)) + 3600 and floor(epoch(b.ts)) < floor(epoch(a.ts)) + 3600""", _overlap)
add("join_asof", """
select b.event_id, (select arg_max(a.event_id, (a.ts, a.event_id)) from events a where a.user_id = b.user_id and (a.ts, a.event_id) < (b.ts, b.event_id)) as before
from events b where b.event_type = 'purchase'""",
    lambda s, d: R.as_of(T(s, d, "events").select("event_id", "user_id", "ts", "event_type"), "user_id", ["ts", "event_id"], F.col("event_id"), F.col("event_type") == "purchase", "before").select("event_id", "before"))
_GRAPH = "select distinct s_nationkey::bigint as src, c_nationkey::bigint as dst from lineitem join supplier on s_suppkey = l_suppkey join orders on o_orderkey = l_orderkey join customer on c_custkey = o_custkey where l_quantity >= 50 and l_discount >= 0.09"
_graph = lambda s, d, *bars: cut(B.nation_graph(s, d, *(bars or (50, 0.09))))
_ALL_LINES = (0, 0)
_compose = lambda s, d, *bars: R.compose(g := _graph(s, d, *bars), g)
_union = lambda s, d, *bars: (g := _graph(s, d, *bars)).union(R.invert(g)).distinct()
_inverse = lambda s, d, *bars: R.invert(_graph(s, d, *bars))
add("compose", f"with g as ({_GRAPH}) select distinct a.src, b.dst from g a join g b on a.dst = b.src", _compose)
add("union", f"with g as ({_GRAPH}) select src, dst from g union select dst, src from g", _union)
add("inverse", f"with g as ({_GRAPH}) select dst as src, src as dst from g", _inverse)


def _star(s, d, *bars):
    g = _graph(s, d, *bars)
    seeds = g.select(F.col("src").alias("term"), "src").distinct()
    return reach_regular(s, Rel("g").star, Catalog({"g": BaseRelation(g)}), seeds).select("src", F.col("term").alias("dst"))


add("star", f"with recursive g as ({_GRAPH}), r as (select distinct src, src as dst from g union select r.src, g.dst from r join g on r.dst = g.src) select src, dst from r", _star)
add("intersect", "select c_nationkey as k from customer intersect select s_nationkey from supplier", lambda s, d: T(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(T(s, d, "supplier").select("s_nationkey")))
add("except", "select n_nationkey as k from nation except select s_nationkey from supplier", lambda s, d: T(s, d, "nation").select(F.col("n_nationkey").alias("k")).subtract(T(s, d, "supplier").select("s_nationkey")))
add("distinct", "select distinct l_returnflag, l_linestatus from lineitem", lambda s, d: T(s, d, "lineitem").select("l_returnflag", "l_linestatus").distinct())
add("agg", "select l_returnflag, count(*) as n, round(sum(l_quantity), 2) as q, min(l_shipdate) as first from lineitem group by l_returnflag",
    lambda s, d: T(s, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.min("l_shipdate").alias("first")))
add("agg_distinct", "select o_orderstatus, count(distinct o_custkey) as customers from orders group by o_orderstatus", lambda s, d: T(s, d, "orders").groupBy("o_orderstatus").agg(F.countDistinct("o_custkey").alias("customers")))
add("agg_approx", None, lambda s, d: T(s, d, "orders").groupBy("o_orderstatus").agg(F.approx_count_distinct("o_custkey").alias("customers")))
for _f in ("cube", "rollup"):
    add(_f, f"select l_returnflag, l_linestatus, count(*) as n from lineitem group by {_f}(l_returnflag, l_linestatus)",
        lambda s, d, f=_f: getattr(T(s, d, "lineitem"), f)("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n")))
add("grouping_sets", q := "select l_returnflag, l_linestatus, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus))", _view(q.replace("from lineitem", "from {lineitem}"), "lineitem"))
add("pivot", "select user_id, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'view') as view from events group by user_id",
    lambda s, d: T(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0, ["click", "view"]))
_by = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
_ev = lambda s, d: T(s, d, "events").select("event_id", "user_id", "ts", "value", "event_type")
_over = "over (partition by user_id order by ts, event_id)"
add("rank", f"select event_id, row_number() {_over} as n, rank() over (partition by user_id order by event_type) as r, dense_rank() over (partition by user_id order by event_type) as dr from events",
    lambda s, d: _ev(s, d).select("event_id", F.row_number().over(_by()).cast("long").alias("n"), F.rank().over(w := Window.partitionBy("user_id").orderBy("event_type")).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr")))
add("lag_lead", f"select event_id, lag(event_id) {_over} as before, lead(event_id) {_over} as after from events", lambda s, d: _ev(s, d).select("event_id", F.lag("event_id").over(_by()).alias("before"), F.lead("event_id").over(_by()).alias("after")))
add("running_sum", f"select event_id, round(sum(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 4) as total from events",
    lambda s, d: _ev(s, d).select("event_id", F.round(F.sum("value").over(_by().rowsBetween(-2, 0)), 4).alias("total")))
add("range_frame", "select o_orderkey, count(*) over (partition by o_custkey order by o_totalprice range between 10000 preceding and current row) as n from orders",
    lambda s, d: T(s, d, "orders").select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy("o_totalprice").rangeBetween(-10000, 0)).alias("n")))
add("ntile", f"select event_id, ntile(4) {_over} as tile from events", lambda s, d: _ev(s, d).select("event_id", F.ntile(4).over(_by()).cast("long").alias("tile")))
add("sort_limit", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20", lambda s, d: T(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20))
add("topk_per_group", "select o_custkey, o_orderkey from orders qualify row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) <= 2",
    lambda s, d: R.top_per_group(T(s, d, "orders"), "o_custkey", [F.desc("o_totalprice"), F.col("o_orderkey")], 2).select("o_custkey", "o_orderkey"))
add("string", "select p_partkey, upper(p_brand) as b, length(p_name) as n, split_part(p_name, ' ', 1) as first, concat_ws('-', p_brand, p_type) as tag from part",
    lambda s, d: T(s, d, "part").select("p_partkey", F.upper("p_brand").alias("b"), F.length("p_name").cast("long").alias("n"), F.split("p_name", " ")[0].alias("first"), F.concat_ws("-", "p_brand", "p_type").alias("tag")))
add("regex", """select page_id, len(regexp_extract_all(html, 'href="([^"]*)"', 1)) as n, regexp_extract(html, '<title>([^<]*)</title>', 1) as title from pages""",
    lambda s, d: T(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("n"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title")))
add("date", "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, datediff('day', timestamp '1995-01-01', o_orderdate) as days from orders",
    lambda s, d: T(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.datediff("o_orderdate", F.lit("1995-01-01")).cast("long").alias("days")))
add("math", "select p_partkey, p_partkey % 7 as r, round(sqrt(p_retailprice), 6) as root, round(ln(p_retailprice), 6) as l from part",
    lambda s, d: T(s, d, "part").select("p_partkey", F.pmod("p_partkey", F.lit(7)).alias("r"), F.round(F.sqrt("p_retailprice"), 6).alias("root"), F.round(F.log("p_retailprice"), 6).alias("l")))
add("array", "select vec_id, len(embedding) as n, list_max(embedding)::double as most, len(list_filter(embedding, lambda x: x > 0)) as up from embeddings",
    lambda s, d: T(s, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.array_max("embedding").cast("double").alias("most"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up")))
add("map", "select label, count(*) as n from embeddings group by label",
    lambda s, d: T(s, d, "embeddings").groupBy("label").count().agg(F.map_from_entries(F.collect_list(F.struct("label", "count"))).alias("m")).select(F.explode("m").alias("label", "n")))
add("json", "select event_type, sum((props->>'$.k')::bigint)::bigint as k from events group by event_type",
    lambda s, d: T(s, d, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("k")))
for _kind, _slide, _sql in (
    ("tumbling", None, "select time_bucket(interval 1 day, ts) as start, event_type, count(*) as n from events group by all"),
    ("sliding", "12 hours", "select time_bucket(interval 12 hours, ts) - i * interval 12 hours as start, event_type, count(*) as n from events, range(0, 2) t(i) group by all"),
):
    add(_kind, _sql, lambda s, d, k=_kind, slide=_slide: streams.event_windows(T(s, d, "events"), k, "1 day", slide).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n"))
add("session", """
with g as (select *, case when ts - lag(ts) over (partition by event_type order by ts) < interval 10 minutes then 0 else 1 end as new from events),
h as (select *, sum(new) over (partition by event_type order by ts rows unbounded preceding) as k from g)
select event_type, min(ts) as start, count(*) as n from h group by event_type, k""",
    lambda s, d: streams.event_windows(T(s, d, "events"), "session", "10 minutes").select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n"))
add("udf", "select p_partkey, p_partkey // 3 as parent from part", lambda s, d: T(s, d, "part").select("p_partkey", udfs.third("p_partkey").alias("parent")))
add("udaf", "select o_custkey, max(o_totalprice) - min(o_totalprice) as spread from orders group by o_custkey", lambda s, d: T(s, d, "orders").groupBy("o_custkey").agg(udfs.spread("o_totalprice").alias("spread")))


def _udtf(s, d):
    udfs.register_udfs(s)
    return s.sql("select p_partkey, child from {p}, lateral children(p_partkey)", p=T(s, d, "part"))


add("udtf", "select p_partkey, 3 * p_partkey + i as child from part, range(0, 3) t(i) where 3 * p_partkey + i > 0", _udtf)


# ---- sinks and streams ----------------------------------------------------------------------------------------------

for _kind in ("parquet", "csv", "json", "orc"):
    add(f"write_read_{_kind}", "select n_nationkey, n_name, n_regionkey from nation", lambda s, d, kind=_kind: round_trip(T(s, d, "nation").select("n_nationkey", "n_name", "n_regionkey"), kind))


def _bucketed(s, d, *bars):
    g = _graph(s, d, *bars)
    edges = save_edges(g, "walklog_" + scratch(s, "edges").rpartition("-")[2], 4)
    seeds = g.select(F.col("src").alias("term"), "src").distinct()
    return reach_regular(s, Rel("g") * Rel("g"), Catalog({"g": edges}), seeds).select("src", F.col("term").alias("dst"))


add("write_bucketed", SQL["s_compose"], _bucketed)
_FEW_LINES = " where l_quantity >= 50 and l_discount >= 0.09"
for _name, _f in (("compose", _compose), ("union", _union), ("inverse", _inverse), ("star", _star), ("write_bucketed", _bucketed)):
    add(f"{_name}_whole", SQL[f"s_{_name}"].replace(_FEW_LINES, ""), lambda s, d, f=_f: f(s, d, *_ALL_LINES))


def _partitioned(s, d):
    at = scratch(s, "answers")
    save_answers(T(s, d, "orders").select("o_orderkey", "o_orderstatus"), at, "o_orderstatus")
    return s.read.parquet(at).where("o_orderstatus = 'F'").select("o_orderkey")


add("write_partitioned", "select o_orderkey from orders where o_orderstatus = 'F'", _partitioned)


def _streamed(make, mode="append"):
    """A stream over a folder that holds the events, run over what is there; its rows are read back from files."""

    def go(s, d):
        events, source = T(s, d, "events"), scratch(s, "arriving")
        events.write.parquet(source)
        stream = lambda: s.readStream.schema(events.schema).parquet(source)
        out, at = make(stream), scratch(s, "stream")
        # a folder a batch: one that is replayed replaces its own rows; of complete results the newest counts
        put = lambda b, n: b.write.mode("overwrite").parquet(f"{at}/part={0 if mode == 'complete' else n}")
        streams.available_now(out, put, f"{at}-state", mode)
        return s.read.schema(out.schema).option("basePath", at).parquet(f"{at}/part=*").drop("part")

    return go


add("stream_tumbling", SQL["s_tumbling"], lambda s, d: _streamed(lambda e: streams.event_windows(e(), "tumbling"), "complete")(s, d).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n"))
add("stream_dedup", "select event_id from events", lambda s, d: _streamed(lambda e: streams.once(e().union(e()), "1 hour").select("event_id"))(s, d))
def _late(s, d):
    """Events in two files: all of them, then once more the oldest, which by then come after the watermark and are dropped."""
    events, source = T(s, d, "events").select("ts", "event_type", "value"), scratch(s, "arriving")
    events.coalesce(1).write.parquet(source)
    stream = lambda: s.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(source)
    at = scratch(s, "late")
    put = lambda b, n: b.write.mode("overwrite").parquet(f"{at}/part={n}")
    out = lambda: streams.event_windows(stream(), "tumbling", late="1 day")
    streams.available_now(out(), put, f"{at}-state")
    old = events.where(F.col("ts") < events.agg(F.min("ts")).first()[0] + F.expr("interval 2 days"))
    old.coalesce(1).write.mode("append").parquet(source)
    streams.available_now(out(), put, f"{at}-state")
    return s.read.schema(out().schema).option("basePath", at).parquet(f"{at}/part=*")


add("stream_late", """
with w as (select time_bucket(interval 1 day, ts) as start, event_type, count(*) as n from events group by all)
select * from w where start + interval 1 day <= (select max(ts) from events) - interval 1 day""",
    lambda s, d: _late(s, d).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n"))
add("stream_join", """
select v.event_id as v_id, b.event_id as b_id from events v join events b on v.user_id = b.user_id
where v.event_type = 'view' and b.event_type = 'purchase' and b.ts > v.ts and b.ts <= v.ts + interval 1 day""",
    lambda s, d: _streamed(lambda e: streams.viewed_then_bought(e().where("event_type = 'view'"), e().where("event_type = 'purchase'"), "1 day", "1 hour").select("v_id", "b_id"))(s, d))
add("stream_state", "select src, dst from (select event_id as src, lead(event_id) over (partition by user_id order by ts, event_id) as dst from events) where dst is not null",
    lambda s, d: _streamed(lambda e: streams.successors(e()))(s, d))
