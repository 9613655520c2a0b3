"""The operators' queries over the given tables, and the SQL that DuckDB checks them with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import backoff, decontam, hostrules, neardup, packing, secrets, suffixdedup, surrogates, toxicity, warc
from .common import table


def op1_benchmark_leaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontam.matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return surrogates.replace_in_documents(table(spark, sf_dir, "documents")).select("doc_id", "n_replaced", "text")


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


def op4_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_and_read(table(spark, sf_dir, "pages"))


def op5_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"))


def op6_backoff_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = backoff.score_documents(table(spark, sf_dir, "documents"))
    return scored.withColumn("score", F.round("score", 6))


def op7_host_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = hostrules.host_rules(table(spark, sf_dir, "documents")).drop("source")
    return judged.withColumn("host_rate", F.round("host_rate", 9))


def op8_repeated_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixdedup.remove_repeats(table(spark, sf_dir, "documents")).drop("kept")


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_secret_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan_secrets(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_benchmark_leaks": op1_benchmark_leaks,
    "op2_surrogates": op2_surrogates,
    "op3_packing": op3_packing,
    "op4_warc_revisits": op4_warc_revisits,
    "op5_near_duplicates": op5_near_duplicates,
    "op6_backoff_scores": op6_backoff_scores,
    "op7_host_rules": op7_host_rules,
    "op8_repeated_bytes": op8_repeated_bytes,
    "op9_toxicity": op9_toxicity,
    "op10_secret_links": op10_secret_links,
}

# Words of the contract: runs of anything but ASCII white space.
WORDS = "list_filter(regexp_split_to_array({}, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '')"

OP4 = """
with p as (select page_id, encode(coalesce(html, '')) as payload from pages),
d as (select page_id, octet_length(payload) as payload_bytes, sha256(payload) as payload_digest from p),
o as (select payload_digest, min(page_id) as original from d where payload_bytes >= 100 group by 1)
select page_id, payload_bytes, payload_digest,
  case when original is null or original = page_id then 'response' else 'revisit' end as record_type,
  case when original <> page_id then original end as refers_to, true as intact
from d left join o using (payload_digest)
"""

OP5 = f"""
with recursive w as (
  select doc_id, {WORDS.format("translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} as words
  from documents),
s as (
  select distinct doc_id, unnest(case when len(words) = 0 then []
    when len(words) < 5 then [words]
    else list_transform(range(1, len(words) - 3), lambda i: words[i:i + 4]) end) as shingle
  from w),
n as (select doc_id, count(*) as n from s group by 1),
common as (select a.doc_id as a, b.doc_id as b, count(*) as k from s a join s b on a.shingle = b.shingle and a.doc_id < b.doc_id group by 1, 2),
link as (
  select a, b from common join n x on x.doc_id = a join n y on y.doc_id = b where 100 * k >= 75 * (x.n + y.n - k)),
sym as (select a, b from link union all select b, a from link),
reach(doc_id, seen) as (select doc_id, doc_id from documents union select r.doc_id, y.b from reach r join sym y on y.a = r.seen),
c as (select doc_id, min(seen) as component_id from reach group by 1)
select d.doc_id, coalesce(n.n, 0) as n_shingles, c.component_id, d.doc_id = c.component_id as kept
from documents d join c using (doc_id) left join n using (doc_id)
"""

OP6 = f"""
with w as (select row_number() over () as r, doc_id, {WORDS.format("coalesce(text, '')")} as words from documents),
u as (select r, unnest(words) as word, generate_subscripts(words, 1) as i from w),
g as (select r, i, word, lag(word) over p as before, lag(word, 2) over p as first from u window p as (partition by r order by i)),
one as (select word, count(*) as c from u group by 1),
two as (select before, word, count(*) as c from g where before is not null group by 1, 2),
three as (select first, before, word, count(*) as c from g where first is not null group by 1, 2, 3),
n as (select count(*) as n from u),
s as (
  select g.r, coalesce(t.c, b.c, o.c) as c, g.before is null as alone,
    case when t.c is not null then ln(t.c / h.c) when b.c is not null then ln(b.c / f.c) else ln(o.c / n) end as v
  from g join one o on o.word = g.word
    left join one f on f.word = g.before
    left join two b on b.before = g.before and b.word = g.word
    left join two h on h.before = g.first and h.word = g.before
    left join three t on t.first = g.first and t.before = g.before and t.word = g.word, n),
p as (select r, count(*) as n_words, count(*) filter (alone) as n_backoff, count(*) filter (c = 1) as n_single, sum(v) / count(*) as score from s group by 1)
select doc_id, coalesce(n_words, 0) as n_words, coalesce(n_backoff, 0) as n_backoff, coalesce(n_single, 0) as n_single, round(score, 6) as score
from w left join p using (r)
"""

_RULES7 = ("base", "symbols", "lines", "lengths")
_PRIOR7 = """m_RULE as (select sum(f_RULE) / sum(n) as mean, avg(1.0::double / n) as inv_n, avg((f_RULE / n) * (f_RULE / n)) as square, avg(f_RULE / n) as plain from h),
s_RULE as (select *, square - 2 * plain * mean + mean * mean as spread, mean * (1 - mean) as noise from m_RULE),
k_RULE as (select mean as mean_RULE, case when noise > 0 then greatest(noise / greatest(spread - noise * inv_n, noise / 1e6) - 1, 1e-3) else 1.0 end as strength_RULE from s_RULE),
"""

OP7 = f"""
with d as (select doc_id, source, coalesce(text, '') as t from documents),
w as (select doc_id, {WORDS.format("t")} as words from d),
u as (select doc_id, unnest(words) as word, generate_subscripts(words, 1) as i from w),
g as (select doc_id, i, lead(i, 2) over p as has, (word, lead(word) over p, lead(word, 2) over p) as gram from u window p as (partition by doc_id order by i)),
r as (select doc_id, i, count(*) over (partition by doc_id, gram) as n from g where has is not null),
covered as (select doc_id, count(distinct i + k) as n_repeat_words from r, (values (0), (1), (2)) v(k) where n > 1 group by 1),
lines as (select doc_id, unnest(string_split(t, chr(10))) as line from d),
dup as (select doc_id, count(*) - count(distinct line) as n_dup_lines from lines where regexp_matches(line, '[^\\x20\\x09-\\x0D]') group by 1),
base as (
  select d.doc_id, source, len(words) as n_words, coalesce(list_sum(list_transform(words, lambda x: length(x))), 0)::bigint as word_chars,
    length(t) - length(translate(t, '#*$%&|<>', '')) as n_symbols,
    coalesce(n_dup_lines, 0) as n_dup_lines, coalesce(n_repeat_words, 0) as n_repeat_words
  from d join w using (doc_id) left join covered using (doc_id) left join dup using (doc_id)),
judged as (select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed, 10 * n_symbols > n_words as symbols_failed,
  100 * n_dup_lines > 3 * n_words as lines_failed, word_chars < 2 * n_words or word_chars > 30 * n_words as lengths_failed from base),
h as (select source, count(*) as n, {", ".join(f"count(*) filter ({r}_failed) as f_{r}" for r in _RULES7)} from judged group by 1),
{"".join(_PRIOR7.replace("RULE", r) for r in _RULES7)}
v as (select source, n + strength_base as total, {", ".join(f"(f_{r} + mean_{r} * strength_{r}) / (n + strength_{r}) as {r}_rate" for r in _RULES7)}
  from h, {", ".join(f"k_{r}" for r in _RULES7)}),
verdict as (select *, base_rate - 3.0 * sqrt(base_rate * (1 - base_rate) / (total + 1)) > 0.5 as host_failed from v),
final as (select *, {" or ".join(f"{r}_failed and {r}_rate > 0.05" for r in _RULES7[1:])} as rule_failed from judged join verdict on judged.source is not distinct from verdict.source)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, symbols_failed, lines_failed, lengths_failed,
  round(base_rate, 9) as host_rate, host_failed, rule_failed, not base_failed and not host_failed and not rule_failed as kept
from final
"""

_KINDS10 = [(k, pattern, role, rank) for k, (pattern, role, rank) in secrets.KINDS.items()]


def _sql(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


OP10 = f"""
with d as (select doc_id, coalesce(text, '') as t from documents),
m as ({" union all ".join(f"select doc_id, '{k}' as kind, '{role}' as role, {rank} as rank, regexp_extract_all(t, {_sql(p)}) as ms, regexp_split_to_array(t, {_sql(p)}) as gaps from d where regexp_matches(t, {_sql(p)})" for k, p, role, rank in _KINDS10)}),
u as (select doc_id, kind, role, rank, unnest(ms) as f, generate_subscripts(ms, 1) as i, gaps from m),
s as (select doc_id, kind, role, rank, f, i, sum(length(gaps[i]) + length(f)) over (partition by doc_id, kind order by i) as e from u),
parts as (
  select doc_id, kind, role, rank, (e - length(f))::bigint as b, e::bigint as e from s
  where case kind when 'assign' then length(regexp_replace(f, {_sql("^" + secrets.ASSIGN)}, '')) >= 8
    when 'access' then length(f) >= 16 when 'hex' then length(f) >= 32 else true end),
near as (
  select w.doc_id, w.kind, w.role, w.rank, w.b, w.e, bool_or(o.role = 'id') as i, bool_or(o.role = 'secret') as s,
    bool_or(o.rank <= 2 and o.b < w.e and o.e > w.b) as known
  from parts w join parts o on o.doc_id = w.doc_id and o.b <= w.e + {secrets.SCOPE} and o.e >= w.b - {secrets.SCOPE}
  where w.rank > 2 group by all),
spans as (
  select doc_id, kind, rank, b, e from parts where rank <= 2 union all
  select doc_id, kind, rank, b, e from near where not known and case role when 'id' then s when 'secret' then i else i and s end),
per as (
  select doc_id, count(*) filter (kind = 'assign') as n_assign, count(*) filter (kind = 'access') as n_access, count(*) filter (kind = 'hex') as n_hex,
    string_agg(concat_ws(':', kind, b, e), ',' order by b, rank) filter (rank <= 2) as base, string_agg(concat_ws(':', kind, b, e), ',' order by b, rank) as spans
  from spans group by 1)
select doc_id, coalesce(n_assign, 0) as n_assign, coalesce(n_access, 0) as n_access, coalesce(n_hex, 0) as n_hex,
  sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans
from d left join per using (doc_id)
"""

ORACLE: dict[str, str] = {"op4_warc_revisits": OP4, "op5_near_duplicates": OP5, "op6_backoff_scores": OP6, "op7_host_rules": OP7, "op10_secret_links": OP10}
