"""DuckDB SQL of the operators that SQL can express on whole tables."""

from __future__ import annotations

from .quality import CLASSES, COMMON_WORDS, SYMBOLS

_RULES = "(values ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'), ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')) r(verdict, host, path)"
_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def _hit(table: str) -> str:
    """Nodes of ``table`` (url) with host, path and their longest rule."""
    host = _LOWER.format("coalesce(regexp_extract(url, '^(?s:.*?)://([^/?#]*)', 1), '')")
    return f"""(select u.*, arg_max({{'rule': r.host || r.path, 'verdict': r.verdict}}, length(r.host || r.path)) as hit
from (select url, {host} as host, coalesce(regexp_extract(url, '^(?s:.*?)://[^/?#]*([^?#]*)', 1), '') as path from (select distinct url from {table})) u
left join {_RULES} on (u.host = r.host or ends_with(u.host, '.' || r.host)) and starts_with(u.path, r.path) group by all)"""


URLS = f"""with recursive tags as (select url as src, unnest(regexp_extract_all(html, '(?i)<(?:link|meta)\\b[^>]*>')) as tag from pages),
refs as (select src, trim(case when regexp_matches(tag, '(?i)\\brel\\s*=\\s*["'']?canonical\\b') then regexp_extract(tag, '(?i)\\bhref\\s*=\\s*["'']?([^"''\\s>]+)', 1)
when regexp_matches(tag, '(?i)\\bhttp-equiv\\s*=\\s*["'']?refresh\\b') then regexp_extract(tag, '(?i)\\burl\\s*=\\s*[''"]?([^''">\\s]+)', 1) end) as ref from tags),
linked as (select src, case when contains(ref, '://') then ref when starts_with(ref, '//') then regexp_extract(src, '^((?s:.*?):)//', 1) || ref when starts_with(ref, '/') then regexp_extract(src, '^((?s:.*?)://[^/?#]*)', 1) || ref end as dst from refs),
edges as (select distinct src, dst from (select src, dst from linked union all select url, split_part(url, '#', 1) from pages where contains(url, '#')) where dst <> '' and src <> dst),
both_ways as (select src, dst from edges union select dst, src from edges),
reach as (select src as a, src as b from both_ways union select reach.a, both_ways.dst from reach join both_ways on reach.b = both_ways.src),
judged as {_hit('(select src as url from both_ways union all select url from pages)')},
bad as (select distinct reach.a from reach join judged on judged.url = reach.b where judged.hit.verdict = 'block')
select page_id, coalesce(j.host, '') as host, coalesce(j.path, '') as path, j.hit.rule as rule, coalesce(j.hit.verdict, case when bad.a is not null then 'block' else 'allow' end) as verdict
from pages left join judged j on j.url = pages.url left join bad on bad.a = pages.url"""


def _js(p: str, q: str) -> str:
    m = f"(({p} + {q}) / 2)"
    return f"(case when {p} > 0 then {p} * log2({p} / {m}) else 0 end + case when {q} > 0 then {q} * log2({q} / {m}) else 0 end)"


_CLASS_TERMS = " + ".join(_js(f"(f.{c}::double / f.classes)", f"(r.{c}::double / r.classes)") for c in CLASSES)
_ALL = " + ".join(CLASSES)

QUALITY = f"""with t as (select doc_id, coalesce('=' || lang, 'null') as lang, coalesce(text, '') as text from documents),
w as (select *, list_filter(regexp_split_to_array(text, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') as words, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) as lines from t),
b as (select doc_id, lang, text, words, len(words) as n_words, length(array_to_string(words, '')) as word_chars, length(text) - length(regexp_replace(text, '[{SYMBOLS}]', '', 'g')) as n_symbols,
len(lines) - len(list_distinct(lines)) as n_dup_lines, length(text) as n_chars, strlen(text) - length(text) as wide,
length(text) - length(regexp_replace(text, '\\p{{Lu}}+', '', 'g')) as upper, length(text) - length(regexp_replace(text, '[0-9]+', '', 'g')) as digit,
length(text) - length(regexp_replace(text, '\\p{{P}}+', '', 'g')) as punctuation, length(text) - length(regexp_replace(text, '\\p{{S}}+', '', 'g')) as symbol from w),
k as (select *, n_chars - word_chars as space, greatest(0, word_chars - upper - digit - punctuation - symbol) as other from b),
f as (select *, {_ALL} as classes from k),
grams as (select doc_id, unnest(range(1, n_words - 3)) as i, words from f where n_words >= 5),
windows as (select doc_id, i, array_to_string(words[i:i + 4], ' ') as gram from grams),
again as (select doc_id, i from (select *, count(*) over (partition by doc_id, gram) as n from windows) where n > 1),
covered as (select doc_id, count(distinct i + j) as n_repeat_words from again, range(5) r(j) group by doc_id),
hits as (select doc_id, lang, word, count(*) as n from (select doc_id, lang, lower(unnest(words)) as word from f) where word in ({', '.join(repr(x) for x in COMMON_WORDS)}) group by all),
sums as (select lang, word, sum(n) as n, sum(sum(n)) over (partition by lang) as total from hits group by lang, word),
own as (select *, sum(n) over (partition by doc_id) as total from hits),
wd as (select own.doc_id, max(own.total) as n_common, sum({_js('(own.n::double / own.total)', '(sums.n::double / sums.total)')}) + greatest(0, 1 - sum(sums.n::double / sums.total)) as twice from own join sums using (lang, word) group by own.doc_id),
r as (select lang, {', '.join(f'sum({c}) as {c}' for c in CLASSES)}, sum(classes) as classes from f group by lang),
d as (select f.doc_id, f.n_words, f.word_chars, f.n_symbols, f.n_dup_lines, coalesce(covered.n_repeat_words, 0) as n_repeat_words, coalesce(wd.n_common, 0) as n_common,
case when f.classes > 0 then sqrt(greatest(0, ({_CLASS_TERMS}) / 2)) end as class_distance, case when wd.n_common > 0 then sqrt(greatest(0, wd.twice / 2)) end as word_distance
from f join r on f.lang = r.lang left join covered on covered.doc_id = f.doc_id left join wd on wd.doc_id = f.doc_id),
v as (select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from d)
select doc_id, n_words::bigint as n_words, word_chars::bigint as word_chars, n_symbols::bigint as n_symbols, n_dup_lines::bigint as n_dup_lines, n_repeat_words::bigint as n_repeat_words, n_common::bigint as n_common,
round(class_distance, 6) as class_distance, round(word_distance, 6) as word_distance, base_failed,
not base_failed and not (n_words >= 50 and coalesce(class_distance, 0) > 0.25) and not (n_common >= 30 and coalesce(word_distance, 0) > 0.75) as kept from v"""

#: The checksum is taken byte by byte, with the usual table built from its polynomial.
SHARD = """with crc as materialized (select list(v order by b) as tab from (select b, list_reduce(list_prepend(b::bigint, range(8)), lambda c, i: case when c & 1 = 1 then xor(c >> 1, 3988292384) else c >> 1 end) as v from range(256) t(b))),
h as materialized (select doc_id, encode(coalesce(text, '')) as body, list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda x: ('0x' || x)::bigint) as bytes from documents),
s as (select doc_id, (octet_length(body) + 1)::bigint as size, xor(list_reduce(list_prepend(4294967295::bigint, bytes), lambda c, x: xor(c >> 8, tab[(xor(c, x) & 255) + 1])), 4294967295)::bigint as text_crc32 from h, crc),
p as (select *, sum(size) over (order by doc_id nulls first rows unbounded preceding) - size as start, sum(size) over () as total from s),
c as (select *, least(7, ((2 * start + size) * 8) // (2 * total))::int as shard from p)
select doc_id, size, text_crc32, 'bytes' as law, shard, row_number() over (partition by shard order by doc_id nulls first) - 1 as slot, null::int as grown_shard from c"""
