"""One query for each operator, over whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walklog.llm import chat, decontaminate, mixing, neardup, quality, secrets, suffixdedup, suffixlm, tokencounts, toxicity
from walklog.llm.common import documents, scratch

OUT_10 = ("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four batches over all documents, the first committed twice: two inserts, the deletes of repeated texts, a revision."""
    counted = documents(spark, sf_dir).select("doc_id", "source", "lang", "text")
    for name in tokencounts.NATIVE:
        counted = tokencounts.count_native(counted, name, name)
    at = scratch(spark, "counts")
    counted.withColumn("digest", F.sha2(F.coalesce("text", F.lit("")), 256)).drop("text").write.parquet(at)
    counted = spark.read.parquet(at)
    gone = tokencounts.repeated(counted)
    rollup = tokencounts.TokenRollup(spark, scratch(spark, "rollup"))
    both = lambda f, df: f(df, "words-1", "words-1").union(f(df, "pieces-1", "pieces-1"))
    rollup.commit("1-words", tokencounts.inserts(counted, "words-1", "words-1"))
    rollup.commit("2-pieces", tokencounts.inserts(counted, "pieces-1", "pieces-1"))
    rollup.commit("3-repeated", both(tokencounts.deletes, gone))
    rollup.commit("1-words", tokencounts.inserts(counted, "words-1", "words-1"))
    left = counted.join(gone.select("doc_id").distinct(), "doc_id", "left_anti")
    rollup.commit("4-revised", tokencounts.revisions(left, ("pieces-1", "pieces-1"), ("pieces-2", "pieces-2")))
    return rollup.totals()


SQL_1 = r"""
with d as (select doc_id, source, lang, coalesce(text, '') as t from documents),
first as (select t, min(doc_id) as first from d group by t),
kept as (select d.* from d join first using (t) where doc_id = first),
c as (
  select source, lang, 'words-1' as tokenizer, len(regexp_extract_all(t, '[^\x20\x09-\x0D]+')) as n from kept
  union all
  select source, lang, 'pieces-2', len(regexp_extract_all(t, '[A-Za-z]+|[^A-Za-z\x20\x09-\x0D]')) from kept
)
select source, lang, tokenizer, count(*) as n_docs, sum(n)::bigint as n_tokens from c group by all
"""


def op2_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixdedup.remove_repeats(documents(spark, sf_dir)).drop("kept")


def op3_suffix_tree_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixlm.score(documents(spark, sf_dir))


def op4_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", "n_shingles", "component_id", "kept")


SQL_4 = r"""
with recursive d as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents
), s as (
  select distinct doc_id, case when len(w) > 1 then w[i] || ' ' || w[i + 1] else w[1] end as g
  from d, unnest(range(1, greatest(len(w), 2))) as u(i) where len(w) > 0
), n as (select doc_id, count(*) as n from s group by doc_id),
p as (select a.doc_id as a, b.doc_id as b, count(*) as c from s a join s b on a.g = b.g and a.doc_id != b.doc_id group by all),
l as (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * c >= 80 * (x.n + y.n - c)),
r(a, b) as (select doc_id, doc_id from d union select r.a, l.b from r join l on r.b = l.a)
select a as doc_id, coalesce(any_value(n), 0)::bigint as n_shingles, min(b) as component_id, a = min(b) as kept
from r left join n on n.doc_id = r.a group by a
"""


def op5_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    said = "\\### Assistant: </turn> ok"
    more = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    back = chat.read_back(chat.format_chats(rows.unionByName(more)))
    line = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(line, 256).alias("turns_sha256"),
        F.length("learned").cast("long").alias("loss_chars"),
        F.sha2("learned", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


SQL_5 = r"""
with rows as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '\### Assistant: </turn> ok'
  union all select -7, 1, 'assistant', '\### Assistant: </turn> ok'
), t as (
  select *, row_number() over w as k, lag(role) over w as before,
    length(text) + length(text) - length(replace(replace(replace(text, '\', ''), '<', ''), '>', '')) as body,
    length(role) + length(role) - length(replace(replace(replace(role, '\', ''), '<', ''), '>', '')) as head
  from rows window w as (partition by conv_id order by turn nulls first, role, text)
)
select conv_id, count(*) as n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' order by k)) as turns_sha256,
  coalesce(sum(length(text)) filter (role = 'assistant'), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(text, '' order by k) filter (role = 'assistant'), '')) as loss_sha256,
  sum(body + case when before is not distinct from role then 6 else 6 + head + 2 + 8 end)::bigint as formatted_chars
from t group by conv_id
"""


def op6_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.scan_secrets(documents(spark, sf_dir).select("doc_id", "text")))


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    out = decontaminate.decontaminate(documents(spark, sf_dir).select("doc_id", "text"), bench)
    return out.select(
        "doc_id", "n_words", "n_hit", "n_items",
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated",
    )


SQL_7 = r"""
with d as (
  select rowid as r, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w
  from (select row_number() over () as rowid, doc_id, text from documents)
), b as (
  select item_id::varchar as item, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w
  from benchmark where item_id is not null
), bw as (
  select distinct item, least(13, len(w)) as n, array_to_string(w[i:i + least(13, len(w)) - 1], ' ') as g
  from b, unnest(range(1, greatest(len(w) - 12, 1) + 1)) as u(i) where len(w) > 0
), lens as (select distinct n from bw), dg as (
  select r, i, n, array_to_string(w[i:i + n - 1], ' ') as g from d, lens, unnest(range(1, len(w) - n + 2)) as u(i) where len(w) >= n
), hits as (select r, i, bw.n as n, item from dg join bw on dg.g = bw.g and dg.n = bw.n),
cover as (select r, count(distinct i + k)::bigint as n_hit from hits, unnest(range(0, n)) as v(k) group by r),
found as (select r, count(*)::bigint as n_items, string_agg(item, ',' order by item) as items from (select distinct r, item from hits) group by r)
select doc_id, len(w)::bigint as n_words, coalesce(n_hit, 0)::bigint as n_hit, coalesce(n_items, 0)::bigint as n_items,
  sha256(coalesce(items, '')) as items_sha256, coalesce(n_hit, 0) > 0 and 20 * coalesce(n_hit, 0) >= len(w) as contaminated
from d left join cover using (r) left join found using (r)
"""


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    out = toxicity.score_toxicity(documents(spark, sf_dir).select("doc_id", "text"), labels)
    return out.select("doc_id", "p_quality", "p_toxic", "toxic")


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(documents(spark, sf_dir).select("doc_id", "source", "text"))
    return mixed.select("doc_id", "size", "source_size", "target", "taken")


def mix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """By source: words, target and words taken."""
    mixed = op8_mixing(spark, sf_dir).join(documents(spark, sf_dir).select("doc_id", "source"), "doc_id")
    return mixed.groupBy("source").agg(
        F.max("source_size").alias("source_size"), F.round(F.max("target"), 4).alias("target"), F.sum("taken").alias("taken")
    )


SQL_MIX_TARGETS = r"""
with recursive s as (
  select source, sum(len(list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')))::bigint as source_size
  from documents group by source
), w as (
  select source, source_size, 2.0 * source_size as cap,
    case (row_number() over (order by source nulls last) - 1) % 3 when 0 then 5.0 when 1 then 2.0 else 1.0 end as w
  from s
), f as (
  select 0 as round, (select 1.5 * sum(source_size) / sum(w) from w)::double as level
  union all
  select round + 1, (
    (select 1.5 * sum(source_size) from w) - (select coalesce(sum(cap), 0) from w where cap <= level * w)
  )::double / (select sum(w) from w where cap > level * w)
  from f where round < 40 and exists (select 1 from w where cap > level * w)
), l as (select max(level) as level from f where level is not null)
select source, source_size, round(least(cap, level * w)::double, 4) as target,
  round(least(cap, level * w)::double)::bigint as taken
from w, l
"""


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_rules(documents(spark, sf_dir)).select(*OUT_10, "kept", "p_good")


def quality_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.measures(documents(spark, sf_dir)).select(*OUT_10)


SQL_QUALITY_MEASURES = r"""
with d as (
  select doc_id, coalesce(text, '') as t,
    list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) as lines
  from documents
), g as (
  select doc_id, i, array_to_string(w[i:i+7], ' ') as g from d, unnest(range(1, greatest(len(w) - 6, 1))) as u(i) where len(w) >= 8
), r as (select doc_id, i, count(*) over (partition by doc_id, g) as n from g
), c as (select doc_id, count(distinct i + k)::bigint as n from r, range(0, 8) as v(k) where r.n > 1 group by doc_id)
select d.doc_id, len(w)::bigint as n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::bigint as word_chars,
  (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols,
  (len(lines) - len(list_distinct(lines)))::bigint as n_dup_lines, coalesce(c.n, 0)::bigint as n_repeat_words,
  len(w) < 20 or 100 * coalesce(c.n, 0) > 30 * len(w) as base_failed
from d left join c using (doc_id)
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_token_counts": op1_token_counts,
        "op2_suffix_array_dedup": op2_suffix_array_dedup,
        "op3_suffix_tree_scoring": op3_suffix_tree_scoring,
        "op4_minhash_near_dedup": op4_minhash_near_dedup,
        "op5_chat_formatting": op5_chat_formatting,
        "op6_secret_scans": op6_secret_scans,
        "op7_benchmark_decontamination": op7_benchmark_decontamination,
        "op8_mixing": op8_mixing,
        "op9_toxicity": op9_toxicity,
        "op10_quality_rules": op10_quality_rules,
        "mix_targets": mix_targets,
        "quality_measures": quality_measures,
    }


def oracle_sql() -> dict[str, str]:
    return {"op1_token_counts": SQL_1, "op4_minhash_near_dedup": SQL_4, "op5_chat_formatting": SQL_5, "op7_benchmark_decontamination": SQL_7, "mix_targets": SQL_MIX_TARGETS, "quality_measures": SQL_QUALITY_MEASURES}
