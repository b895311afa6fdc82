"""The opN queries, each over its whole table, and their SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from edgelane.llm import (
    decontamination,
    line_dedup,
    mixing,
    pii,
    quality,
    secrets,
    sharding,
    simhash,
    toxicity,
    url_filter,
)
from edgelane.llm.common import table


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(table(spark, sf_dir, "pages"))


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.filter_urls(table(spark, sf_dir, "pages"))


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, items = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    return decontamination.find_leaks(docs, items)


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard_documents(table(spark, sf_dir, "documents"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.scan_documents(table(spark, sf_dir, "documents"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.group_documents(table(spark, sf_dir, "documents"))


def op7_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.scan_documents(table(spark, sf_dir, "documents"))


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return toxicity.score_documents(docs, labels)


def op9_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_documents(table(spark, sf_dir, "documents"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_line_dedup": op1_line_dedup,
        "op2_url_filter": op2_url_filter,
        "op3_decontamination": op3_decontamination,
        "op4_sharding": op4_sharding,
        "op5_secret_scan": op5_secret_scan,
        "op6_simhash": op6_simhash,
        "op7_personal_data": op7_personal_data,
        "op8_toxicity": op8_toxicity,
        "op9_source_mix": op9_source_mix,
        "op10_quality_rules": op10_quality_rules,
    }


_OP1 = rf"""
with p as (
  select page_id, lower(regexp_extract(coalesce(url, ''), '://([^/?#]*)', 1)) as host,
         list_filter(list_transform(
           regexp_split_to_array(regexp_replace(coalesce(html, ''), '{line_dedup.HIDDEN}', ' ', 'g'), '{line_dedup.BLOCK}'),
           lambda x: trim(regexp_replace(regexp_replace(x, '{line_dedup.TAG}', '', 'g'), '{line_dedup.BLANK}', ' ', 'g'))),
           lambda x: x <> '') as lines
  from pages),
t as (select host, count(*) as n_pages from p group by host),
b as (
  select l.host, l.line from (select page_id, host, unnest(list_distinct(lines)) as line from p) l join t using (host)
  group by l.host, l.line, t.n_pages having count(*) >= {line_dedup.MIN_PAGES} and count(*) > t.n_pages * {line_dedup.BOILERPLATE_RATIO}::double),
d as (select host, list(line) as gone from b group by host)
select page_id, p.host, len(lines)::bigint as n_lines,
       len(list_filter(lines, lambda x: list_contains(coalesce(gone, []), x)))::bigint as n_dropped,
       coalesce(array_to_string(list_filter(lines, lambda x: not list_contains(coalesce(gone, []), x)), chr(10)), '') as text
from p left join d on p.host = d.host
"""

_OP2 = r"""
with rules(verdict, rhost, rpath) as (values
  ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'),
  ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')),
u as (
  select page_id,
         translate(regexp_extract(coalesce(url, ''), '://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
         regexp_extract(coalesce(url, ''), '://[^/?#]*([^?#]*)', 1) as path
  from pages),
m as (
  select page_id, host, path, rhost || rpath as rule, verdict,
         row_number() over (partition by page_id order by length(rhost || rpath) desc, length(rhost) desc) as r
  from u join rules on (host = rhost or ends_with(host, '.' || rhost)) and starts_with(path, rpath))
select u.page_id, u.host, u.path, m.rule, coalesce(m.verdict, 'allow') as verdict
from u left join m on u.page_id = m.page_id and m.r = 1
"""

_OP9 = r"""
with d as (
  select doc_id, source,
         cast(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) as bigint) as size,
         md5('7:' || cast(doc_id as varchar)) as place
  from documents),
s as (
  select source, sum(size)::bigint as source_size,
         [3.0::double, 1.0, 2.0][((row_number() over (order by source nulls last) - 1) % 3 + 1)::int] as w
  from d group by source),
s2 as (select *, source_size * 2.0::double as cap, source_size * 2.0::double / w as stop,
              (sum(source_size) over ())::double * 1.5::double as total from s),
s3 as (
  select *, (total - sum(cap) over u) >= stop * (sum(w) over () - sum(w) over u) as is_full
  from s2 window u as (order by stop, source nulls last rows between unbounded preceding and current row)),
s4 as (
  select source, source_size, w, cap, is_full, total,
         (total - sum(case when is_full then cap else 0.0::double end) over ())
         / nullif(sum(case when is_full then 0.0::double else w end) over (), 0) as level from s3),
s5 as (select source, source_size, total, case when is_full then cap else least(cap, level * w) end as target from s4),
sq as (
  select source, count(*) as blocks from (
    select source, row_number() over (order by target / (2 * k + 1) desc, source nulls last) as r,
           floor(total / 32 + 0.5) as seats
    from (select *, unnest(range(0, (target / 32)::bigint + 60)) as k from s5) where target > 0)
  where r <= seats group by source),
c as (select source, substr(place, 32, 1) as shard, sum(size)::bigint as words from d group by all),
cq as (
  select source, shard, count(*) as quota from (
    select source, shard, blocks,
           row_number() over (partition by source order by words::double / (2 * k + 1) desc, shard) as r
    from (select c.source, c.shard, c.words, sq.blocks,
                 unnest(range(0, (c.words * sq.blocks / s5.source_size)::bigint + 60)) as k
          from c join s5 on c.source is not distinct from s5.source
                 join sq on c.source is not distinct from sq.source where c.words > 0))
  where r <= blocks group by source, shard),
k as (
  select c.source, c.shard, c.words, least(coalesce(quota, 0) * 32, c.words * 2) as q,
         ('0x' || substr(md5('7:block:' || c.source || ':' || c.shard), 1, 12))::bigint
           % greatest(1, (c.words + 31) // 32) * 32 as p
  from c left join cq on c.source is not distinct from cq.source and c.shard = cq.shard),
e as (
  select d.*, k.words, k.p, case when words > 0 then q // words else 0 end as rounds,
         case when words > 0 then q % words else 0 end as rest,
         (sum(size) over (partition by d.source, shard order by place, doc_id rows between unbounded preceding and current row)
          - size)::bigint as a
  from d join k on d.source is not distinct from k.source and substr(d.place, 32, 1) = k.shard)
select e.doc_id, e.size, s5.source_size, s5.target,
       (rounds * size + greatest(0, least(a + size, p + rest, words) - greatest(a, p))
        + greatest(0, least(a + size, p + rest - words) - a))::bigint as taken,
       e.source
from e join s5 on e.source is not distinct from s5.source
"""


#: Kind, pattern and, where it takes more, the condition on a match m. Fixed values.
_SECRETS = (
    ("assign", r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", "length(regexp_extract(m, P, 2)) >= 6"),
    ("access", "AKIA[A-Z0-9]+", "length(m) >= 20"),
    ("hex", "[0-9a-f]+", "length(m) >= 24"),
    ("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----[A-Za-z0-9+/=\s]+(-----END [A-Z ]*PRIVATE KEY-----)?", "true"),
    ("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", "true"),
    ("prefixed", r"(gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,}|sk_live_[A-Za-z0-9]{16,})", "true"),
)


def _secrets_sql() -> str:
    """Matches of each kind; where one starts is the length of all that is before it."""
    found = []
    for k, (kind, pattern, keep) in enumerate(_SECRETS):
        p = "'" + pattern.replace("'", "''") + "'"
        found.append(f"""
  select r, {k} as k, '{kind}' as kind, s, s + len(m) as e from (
    select r, ms[i] as m, list_sum(list_transform(ps[1:i], lambda x: len(x)))
           + coalesce(list_sum(list_transform(ms[1:i - 1], lambda x: len(x))), 0) as s
    from (select r, ms, ps, unnest(range(1, len(ms) + 1)) as i
          from (select r, regexp_extract_all(t, {p}) as ms, string_split_regex(t, {p}) as ps from t)))
  where {keep.replace("P", p)}""")
    return f"""
with t as (select doc_id, coalesce(text, '') as t, row_number() over () as r from documents),
f as ({" union all ".join(found)}),
g as (
  select r, count(*) filter (k = 0) as n_assign, count(*) filter (k = 1) as n_access, count(*) filter (k = 2) as n_hex,
         string_agg(kind || ':' || s::bigint || ':' || e::bigint, ',' order by s, k, e) filter (k < 3) as base,
         string_agg(kind || ':' || s::bigint || ':' || e::bigint, ',' order by s, k, e) as spans
  from f group by r)
select doc_id, coalesce(n_assign, 0)::bigint as n_assign, coalesce(n_access, 0)::bigint as n_access,
       coalesce(n_hex, 0)::bigint as n_hex, sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans
from t left join g using (r)
"""


_OP10 = rf"""
with t as (
  select doc_id, source, coalesce(text, '') as t, row_number() over () as r,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as w from documents),
wins as (
  select r, i, count(*) over (partition by r, win) as n
  from (select r, i, array_to_string(w[i:i + {quality.WINDOW - 1}], ' ') as win
        from (select r, w, unnest(range(1, len(w) - {quality.WINDOW - 2})) as i from t))),
rep as (
  select r, count(distinct place) as n_repeat_words
  from (select r, unnest(range(i, i + {quality.WINDOW})) as place from wins where n > 1) group by r),
l as (
  select r, source, line, regexp_extract_all(line, '[^\x20\x09-\x0D]+') as lw
  from (select r, source, t, unnest(string_split(t, chr(10))) as line from t)),
l2 as (select *, lower(array_to_string(lw, ' ')) as norm from l where len(lw) > 0),
dup as (select r, count(*) - count(distinct line) as n_dup_lines from l2 group by r),
texts as (select source, count(*) as n from t group by source),
often as (
  select s.source, norm from (select source, norm, count(distinct r) as c from l2 group by all) s
  join texts on s.source is not distinct from texts.source
  where c >= {quality.LINE_MIN_TEXTS} and (c > n * {quality.LINE_MAX_SHARE}::double or c >= {quality.LINE_MAX_TEXTS})),
shares as (
  select r, sum(case when often.norm is null then 0 else len(lw) end) / greatest(sum(len(lw)), 1) as s
  from l2 left join often on l2.source is not distinct from often.source and l2.norm = often.norm group by r),
kept_lines as (
  select often.source, often.norm from often
  join (select distinct r, source, norm from l2) x on x.source is not distinct from often.source and x.norm = often.norm
  join shares on shares.r = x.r
  group by often.source, often.norm having avg(s) <= {quality.COPIES_SHARE}::double),
gone as (
  select r, sum(len(lw)) as n_removed_words from l2 join kept_lines k on l2.source is not distinct from k.source and l2.norm = k.norm
  group by r),
m as (
  select doc_id, len(w)::bigint as n_words,
         coalesce(list_sum(list_transform(w, lambda x: len(x))), 0)::bigint as word_chars,
         len(regexp_extract_all(t, '[#*$%&|<>]'))::bigint as n_symbols,
         coalesce(n_dup_lines, 0)::bigint as n_dup_lines, coalesce(n_repeat_words, 0)::bigint as n_repeat_words,
         coalesce(n_removed_words, 0)::bigint as n_removed_words
  from t left join rep using (r) left join dup using (r) left join gone using (r))
select *, (n_words < {quality.MIN_WORDS} or 100 * n_repeat_words > {quality.MAX_REPEAT_PERCENT} * n_words) as base_failed,
       not (n_words < {quality.MIN_WORDS} or 100 * n_repeat_words > {quality.MAX_REPEAT_PERCENT} * n_words)
       and n_words - n_removed_words >= n_words * {quality.MIN_KEPT_SHARE}::double as kept
from m
"""


def oracle_sql() -> dict[str, str]:
    return {
        "op1_line_dedup": _OP1,
        "op2_url_filter": _OP2,
        "op5_secret_scan": _secrets_sql(),
        "op9_source_mix": _OP9,
        "op10_quality_rules": _OP10,
    }
