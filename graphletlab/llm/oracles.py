"""DuckDB SQL of the queries that SQL can express over whole tables."""

from __future__ import annotations

_SPACE = r"[^\x20\x09-\x0D]"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

ORACLES: dict[str, str] = {
    "op4_exact_top_k": """
with v as (select distinct vec_id, list_transform(embedding, lambda x: floor(256 * x::double)::bigint) as x from embeddings
  where embedding is not null and len(embedding) > 0 and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select a.vec_id as query_id, a.x as query, b.vec_id, list_sum(list_transform(list_zip(a.x, b.x), lambda p: p[1] * p[2]))::bigint as score
  from v a join v b on a.vec_id % 50 = 0 and a.vec_id <> b.vec_id and len(a.x) = len(b.x))
select query_id, rank::int as rank, vec_id, score from (select *, row_number() over (partition by query_id, query order by score desc, vec_id) as rank from s) where rank <= 5""",
    "op7_line_dedup": f"""
with split as (select doc_id, string_split(coalesce(text, ''), chr(10)) as ls from documents),
lines as (select doc_id, unnest(ls) as line, unnest(range(1, len(ls) + 1)) as pos from split),
keyed as (select *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{_UPPER}', '{_LOWER}') as key from lines),
held as (select key, min(doc_id) as first from keyed where length(key) >= 10 group by key having count(distinct doc_id) >= 2),
judged as (select k.*, h.first is null or h.first = k.doc_id as stays from keyed k left join held h on h.key = k.key)
select doc_id, count(*)::bigint as n_lines, count(*) filter (not stays)::bigint as n_dropped,
  sha256(coalesce(string_agg(line, chr(10) order by pos) filter (stays), '')) as kept_sha256 from judged group by doc_id""",
    "op8_quality_rules": rf"""
with w as (select doc_id, source, coalesce(text, '') as text, regexp_extract_all(coalesce(text, ''), '{_SPACE}+') as ws from documents),
win as (select doc_id, pos, ws[pos] || chr(10) || ws[pos + 1] || chr(10) || ws[pos + 2] as g from (select doc_id, ws, unnest(range(1, len(ws) - 1)) as pos from w where len(ws) >= 3)),
twice as (select doc_id, g from win group by doc_id, g having count(*) >= 2),
covered as (select doc_id, count(distinct p)::bigint as n from (select doc_id, pos + unnest([0, 1, 2]) as p from win join twice using (doc_id, g)) group by doc_id),
lines as (select doc_id, list_filter(string_split(text, chr(10)), lambda l: regexp_matches(l, '{_SPACE}')) as ls from w),
base as (select w.doc_id, source, len(ws)::bigint as n_words, coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0)::bigint as word_chars,
  (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::bigint as n_symbols, (len(ls) - len(list_distinct(ls)))::bigint as n_dup_lines, coalesce(c.n, 0)::bigint as n_repeat_words
  from w join lines using (doc_id) left join covered c using (doc_id)),
judged as (select *, n_words < 50 as few, 100 * n_repeat_words > 50 * n_words as repeats, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed from base),
hosts as (select source, count(*) as n, count(*) filter (few) as few, count(*) filter (repeats) as repeats from judged group by source),
failures as (select source, n, 'few' as rule, few as failed, few / n::double as rate from hosts union all select source, n, 'repeats', repeats, repeats / n::double from hosts),
m as (select rule, least(greatest(avg(rate), 1e-6), 1 - 1e-6) as mean, coalesce(var_samp(rate), 0) as var, avg(1.0 / n) as inv_n from failures group by rule),
prior as (select rule, mean, greatest(mean * (1 - mean) / greatest(var - mean * (1 - mean) * inv_n, mean * (1 - mean) * 1e-4) - 1, 1e-3) as strength from m),
limits as (select *, least(greatest(0.5, mean + 3 * sqrt(mean * (1 - mean) / (strength + 1))), 0.8) as most from prior),
verdict as (select source, bool_and((failed + mean * strength) / (n + strength) < most) as host_kept from failures join limits using (rule) group by source)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and host_kept as kept from judged j join verdict v on j.source is not distinct from v.source""",
}
