"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

from .line_dedup import LOWER, UPPER
from .quality_rules import BOILERPLATE

ORACLES: dict[str, str] = {}
SPACE = "' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)"
WORD = r"'[^\x20\x09-\x0D]+'"
LOWERED = f"translate({{}}, '{UPPER}', '{LOWER}')"

ORACLES["op1_line_dedup"] = f"""
with l as materialized (select doc_id, unnest(string_split(coalesce(text, ''), chr(10))) as line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) as pos from documents),
k as materialized (select doc_id, pos, line, {LOWERED.format(f'trim(line, {SPACE})')} as key from l),
common as (select key from k where key <> '' group by key having count(distinct doc_id) >= 10),
m as (select doc_id, pos, line, key in (select key from common) as gone from k)
select doc_id, count(*) as n_lines, count(*) filter (gone) as n_dropped, sha256(coalesce(string_agg(line, chr(10) order by pos) filter (not gone), '')) as kept_sha256 from m group by doc_id"""

ORACLES["op4_ngram_jaccard_join"] = f"""
with recursive w as materialized (select doc_id, regexp_extract_all({LOWERED.format("coalesce(text, '')")}, {WORD}) as words from documents),
s as materialized (
  select distinct doc_id, array_to_string(words[i + 1 : i + 5], ' ') as shingle from (select doc_id, words, unnest(range(greatest(len(words) - 4, 1))) as i from w where len(words) > 0)),
n as materialized (select doc_id, count(shingle) as n_shingles from documents left join s using (doc_id) group by doc_id),
common as materialized (select x.doc_id as a, y.doc_id as b, count(*) as c from s x join s y on x.shingle = y.shingle and x.doc_id <> y.doc_id group by 1, 2),
linked as materialized (select a, b from common join n x on x.doc_id = a join n y on y.doc_id = b where 100 * c >= 75 * (x.n_shingles + y.n_shingles - c)),
reach as (select doc_id as a, doc_id as b from documents union select reach.a, linked.b from reach join linked on linked.a = reach.b)
select doc_id, n_shingles, component_id from n join (select a as doc_id, min(b) as component_id from reach group by a) using (doc_id)"""

_SYMBOL = "[#*$%&|<>]"
ORACLES["op5_quality_rules"] = f"""
with d as materialized (select doc_id, coalesce(text, '') as text from documents),
l as materialized (select doc_id, unnest(string_split(text, chr(10))) as line, unnest(range(len(string_split(text, chr(10))))) as pos from d),
w as materialized (select doc_id, pos, line, regexp_extract_all(line, {WORD}) as ws from l),
j as materialized (
  select doc_id, len(ws) as n, row_number() over (partition by doc_id, line order by pos) > 1 as again,
    100 * len(list_filter(ws, lambda x: regexp_matches(x, '{_SYMBOL}'))) > 20 * len(ws)
    or 100 * len(list_filter(ws, lambda x: regexp_matches(x, '[A-Z]') and not regexp_matches(x, '[a-z]'))) > 50 * len(ws)
    or (len(ws) <= 2 and not regexp_matches(ws[len(ws)], '[.!?:;"'')]$'))
    or (len(ws) >= 6 and 3 * len(list_distinct(ws)) < len(ws))
    or regexp_matches({LOWERED.format('line')}, '{"|".join(BOILERPLATE)}') as fails
  from w where len(ws) > 0),
lines as (select doc_id, count(*) filter (again) as n_dup_lines, cast(sum(n) filter (again or fails) as bigint) as n_lost_words from j group by doc_id),
t as materialized (select doc_id, text, regexp_extract_all(text, {WORD}) as ws from d),
g as materialized (select doc_id, i, ws[i + 1] || ' ' || ws[i + 2] || ' ' || ws[i + 3] as k from (select doc_id, ws, unnest(range(len(ws) - 2)) as i from t where len(ws) > 2)),
twice as (select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, k) as c from g) where c > 1),
rep as (select doc_id, count(distinct p) as n_repeat_words from (select doc_id, unnest([i, i + 1, i + 2]) as p from twice) group by doc_id),
b as (
  select doc_id, len(ws) as n_words, length(array_to_string(ws, '')) as word_chars, length(text) - length(regexp_replace(text, '{_SYMBOL}', '', 'g')) as n_symbols,
    coalesce(n_dup_lines, 0) as n_dup_lines, coalesce(n_repeat_words, 0) as n_repeat_words, coalesce(n_lost_words, 0) as n_lost_words
  from t left join lines using (doc_id) left join rep using (doc_id))
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lost_words, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed,
  not (n_words < 50 or 100 * n_repeat_words > 50 * n_words) and 100 * n_lost_words <= 30 * n_words as kept
from b"""

#: crc32 by a table of 256 entries, each made from its rule; bytes are read from the text's hexadecimal form.
_CRC_TABLE = """select list(v order by n) as crcs from (select n, list_reduce([n] || list_transform(range(8), lambda x: 0::bigint), lambda c, x: xor(c >> 1, case when c & 1 = 1 then 3988292384 else 0 end)) as v from (select unnest(range(256))::bigint as n))"""
_CRC = "xor(list_reduce([4294967295::bigint] || list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda p: cast('0x' || p as bigint)), lambda c, b: xor(c >> 8, crcs[(xor(c, b) & 255) + 1])), 4294967295)"
ORACLES["op10_sharding"] = f"""
with d as materialized (select doc_id, source, coalesce(octet_length(encode(text)), 0) + 1 as size, {_CRC} as crc, md5('7:' || doc_id) as mix from documents, ({_CRC_TABLE})),
r as (select *, row_number() over (partition by source order by mix, doc_id, crc) - 1 as rank, count(*) over (partition by source) as n from d),
p as (select *, row_number() over (order by (rank + 0.5::double) / n, mix, doc_id, crc) - 1 as place, count(*) over () as total from r),
s as (select *, place * 8 // total as part from p)
select doc_id, cast(size as bigint) as size, crc as text_crc32, 'rows' as law, cast(part as int) as shard, place - (part * total + 7) // 8 as slot, cast(null as int) as grown_shard from s"""
