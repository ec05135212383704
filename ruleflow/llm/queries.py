"""The queries of this subpackage, their parameters and, where it can say the same, their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat, mixing, neighbours, quality, radix, sharding, simhash, surrogates, urlrules

#: Conversation -1 of the chat query.
PROBE = [(-1, 0, "user", "</s>[INST] ok [/INST]"), (-1, 1, "assistant", "</s>[INST] ok [/INST]")]
#: (action, host, path) of the address query.
URL_RULES = [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]
MIX_POWER, MIX_SEED = 0.5, "mix"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_repetition(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.repetition_report(table(spark, sf_dir, "documents")).drop("longest_repeat")


def op2_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    chats = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.sql("select * from values " + ", ".join(f"({c}L, {t}L, '{r}', '{x}')" for c, t, r, x in PROBE) + " as t(conv_id, turn, role, text)")
    return chat.chat_digests(chat.format_chats(chats.unionByName(probe)))


def op3_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.poisson_mix(table(spark, sf_dir, "documents"), power=MIX_POWER, seed=MIX_SEED)


def op4_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    rules = spark.createDataFrame([(h, p, a) for a, h, p in URL_RULES], "host string, path string, action string")
    return urlrules.judge_urls(table(spark, sf_dir, "pages"), rules)


def op5_hilbert(spark: SparkSession, sf_dir: str) -> DataFrame:
    shards = sharding.hilbert_shards(table(spark, sf_dir, "documents"), 8)
    return shards.withColumn("law", F.lit("rows")).withColumn("grown_shard", F.lit(None).cast("int"))


def op6_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return radix.remove_repeats(table(spark, sf_dir, "documents"), with_kept=False)


def op7_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", simhash.hex_digits(F.col("fp")).alias("fingerprint"), "component_id")


def op8_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neighbours.search(table(spark, sf_dir, "embeddings"), query_filter=lambda i: i % 20 == 0)


def op9_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return surrogates.replace_entities(table(spark, sf_dir, "documents")).withColumn("n_chars", F.length("text").cast("bigint"))


def op10_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(table(spark, sf_dir, "documents"), keep_ids=False)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_repetition": op1_repetition,
    "op2_chat": op2_chat,
    "op3_mix": op3_mix,
    "op4_urls": op4_urls,
    "op5_hilbert": op5_hilbert,
    "op6_repeats": op6_repeats,
    "op7_simhash": op7_simhash,
    "op8_neighbours": op8_neighbours,
    "op9_surrogates": op9_surrogates,
    "op10_bpe": op10_bpe,
}

_SYMBOLS = "[#*$%&|<>]"
OP1_SQL = rf"""
with d as (select row_number() over () as rid, doc_id, coalesce(text, '') as t from documents),
w as (select rid, unnest(regexp_extract_all(t, '[^\x20\x09-\x0D]+')) as w, generate_subscripts(regexp_extract_all(t, '[^\x20\x09-\x0D]+'), 1) as i from d),
g as (select rid, i, w, concat_ws(' ', w, {', '.join(f"lead(w, {k}) over q" for k in range(1, 8))}) as s, lead(w, 7) over q is not null as whole
      from w window q as (partition by rid order by i)),
r as (select rid, i, s from (select rid, i, s, count(*) over (partition by rid, s) as n from g where whole) where n > 1),
c as (select distinct rid, i + k as i from r, (select unnest(range(8)) as k)),
cov as (select rid, count(*) as n_repeat_words, sum(length(w)) as covered_chars from c join w using (rid, i) group by rid),
l as (select rid, unnest(string_split(t, chr(10))) as line from d),
dup as (select rid, count(*) - count(distinct line) as n_dup_lines from l where regexp_matches(line, '[^\x20\x09-\x0D]') group by rid),
cnt as (select rid, count(*) as n_words, sum(length(w)) as word_chars from w group by rid),
base as (select d.rid, doc_id, coalesce(n_words, 0) as n_words, coalesce(word_chars, 0) as word_chars, length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) as n_symbols,
      coalesce(n_dup_lines, 0) as n_dup_lines, coalesce(n_repeat_words, 0) as n_repeat_words, coalesce(covered_chars, 0) as covered_chars,
      coalesce(n_words, 0) < 20 or 100 * coalesce(n_repeat_words, 0) > 30 * coalesce(n_words, 0) as base_failed
      from d left join cnt using (rid) left join dup using (rid) left join cov using (rid)),
pairs as (select a.rid, a.i, b.i - a.i as gap from r a join r b on a.rid = b.rid and a.s = b.s and a.i < b.i where a.rid in (select rid from base where not base_failed)),
runs as (select rid, count(*) + 7 as run from (select rid, gap, i - row_number() over (partition by rid, gap order by i) as island from pairs) group by rid, gap, island),
longest as (select rid, max(run) as longest from runs group by rid)
select doc_id, cast(n_words as bigint) as n_words, cast(word_chars as bigint) as word_chars, cast(n_symbols as bigint) as n_symbols, cast(n_dup_lines as bigint) as n_dup_lines,
  cast(n_repeat_words as bigint) as n_repeat_words, cast(covered_chars as bigint) as covered_chars, base_failed,
  not base_failed and covered_chars <= 0.3 * word_chars and coalesce(longest, 0) <= 100 as kept
from base left join longest using (rid)
"""

OP2_SQL = """
with t as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as body from conversations
  union all values (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]')),
o as (select *, row_number() over (partition by conv_id order by turn nulls first, role, body) as k,
      lag(role) over (partition by conv_id order by turn nulls first, role, body) as before from t),
f as (select *, replace(replace(body, '&', '&a'), '<', '&l') as safe, replace(replace(replace(role, '&', '&a'), '<', '&l'), chr(10), '&n') as safe_role,
      k = 1 or before <> role as opens from o)
select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || body || chr(10), '' order by k)) as turns_sha256,
  coalesce(sum(length(body)) filter (role = 'assistant'), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(body, '' order by k) filter (role = 'assistant'), '')) as loss_sha256,
  sum(length(safe) + case when opens then 8 + length(safe_role) + 1 + 10 else 8 end)::bigint as formatted_chars
from f group by conv_id
"""

OP3_SQL = f"""
with recursive held as (select source as src, sum(coalesce(length(text), 0))::double as chars from documents group by source),
weighed as (select src, chars, pow(chars, {MIX_POWER}) as weight from held),
rates as (select src, case when chars > 0 then (select sum(chars::decimal(38, 0))::double from weighed) * weight / (select sum(weight::decimal(38, 12))::double from weighed) / chars else 0.0::double end as rate from weighed),
sums as (
  select src, rate, 0 as k, exp(-rate) as term, exp(-rate) as total from rates
  union all
  select src, rate, k + 1, term * rate / (k + 1), total + term * rate / (k + 1) from sums where k + 1 <= ceil(rate + 12 * sqrt(rate) + 30)),
lists as (select src, any_value(rate) as rate, list(total) as totals from sums group by src),
drawn as (select d.*, l.rate, l.totals, (('0x' || substr(md5('{MIX_SEED}:' || coalesce(doc_id::varchar, 'null')), 1, 13))::bigint)::double / {1 << 52} as u
          from documents d join lists l on d.source is not distinct from l.src),
counted as (select *, len(list_filter(totals, lambda t: t <= u)) as n from drawn)
select doc_id, text, lang, source, n_chars, copy, rate, ('0x' || substr(md5('{MIX_SEED}/order:' || coalesce(doc_id::varchar, 'null') || ':' || copy::varchar), 1, 13))::bigint as mix_key
from (select *, unnest(range(n)) as copy from counted where n > 0)
"""

OP4_SQL = r"""
with p as (
  select page_id, strpos(coalesce(url, ''), '://') as at, case when strpos(coalesce(url, ''), '://') > 0 then substr(url, strpos(url, '://') + 3) else '' end as rest from pages),
a as (select page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from p),
r(action, rhost, rpath) as (values ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'), ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')),
h as (select distinct host, path from a),
b as (select host, path, arg_max(rhost || rpath, length(rhost || rpath)) as rule, arg_max(action, length(rhost || rpath)) as action
      from h join r on (host = rhost or ends_with(host, '.' || rhost)) and starts_with(path, rpath) group by host, path)
select page_id, a.host, a.path, rule, coalesce(action, 'allow') as verdict from a left join b on a.host = b.host and a.path = b.path
"""

SQL: dict[str, str] = {"op1_repetition": OP1_SQL, "op2_chat": OP2_SQL, "op3_mix": OP3_SQL, "op4_urls": OP4_SQL}
