"""DuckDB SQL for the operators that SQL can express."""

from tagscope.llm import pii

_WORD = r"[^\x20\x09-\x0D]"
_LOWER = "'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'"

NEAR_DUPLICATES = rf"""
with recursive words as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), {_LOWER}), '{_WORD}+') as w from documents
), grams as (
  select doc_id, unnest(case when len(w) = 0 then [] when len(w) < 2 then [array_to_string(w, ' ')]
    else list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) end) as g from words
), numbered as (
  select doc_id, hash(g) as g from grams
), sizes as (
  select doc_id, count(*) as n from numbered group by doc_id
), common as (
  select a.doc_id as a, b.doc_id as b, count(*) as k from numbered a join numbered b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2
), links as (
  select a, b from common join sizes x on a = x.doc_id join sizes y on b = y.doc_id where 100 * k >= 80 * (x.n + y.n - k)
), both_ways as (
  select a, b from links union select b, a from links
), reach(node, root) as (
  select doc_id, doc_id from documents
  union
  select e.b, r.root from reach r join both_ways e on e.a = r.node where r.root < e.b
), classes as (
  select node, min(root) as root from reach group by node
)
select d.doc_id, coalesce(n, 0)::bigint as n_shingles, root as component_id, d.doc_id = root as kept
from documents d left join sizes using (doc_id) join classes on node = d.doc_id
"""

URL_RULES = rf"""
with rules(rule, rhost, rpath, verdict) as (values ('net/', 'net', '/', 'block'), ('example.net/en/', 'example.net', '/en/', 'allow'),
  ('example.com/de/', 'example.com', '/de/', 'block'), ('org/fr/', 'org', '/fr/', 'allow')),
rests as (select page_id, case when instr(url, '://') > 0 then substring(url, instr(url, '://') + 3) else '' end as rest from pages),
parts as (select page_id, translate(regexp_extract(rest, '^[^/?#]*'), {_LOWER}) as host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from rests),
hits as (select page_id, arg_max(rule, length(rule)) as rule, arg_max(verdict, length(rule)) as verdict from parts join rules
  on (host = rhost or ends_with(host, '.' || rhost)) and starts_with(path, rpath) group by page_id)
select page_id, host, path, rule, coalesce(verdict, 'allow') as verdict from parts left join hits using (page_id)
"""

CHAT_FORMAT = r"""
with turns as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all values (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')
), shown as (
  select *, length(regexp_replace(role, '<(\\*)\|', '<\\\1|', 'g')) + length(regexp_replace(text, '<(\\*)\|', '<\\\1|', 'g')) + 8 + 8 + 7 as n from turns
)
select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
  coalesce(sum(length(text)) filter (where role = 'assistant'), 0)::bigint as loss_chars,
  sha256(coalesce(string_agg(text, '' order by turn, role, text) filter (where role = 'assistant'), '')) as loss_sha256, sum(n)::bigint as formatted_chars
from shown group by conv_id
"""

LINE_DEDUP = rf"""
with lines as (
  select doc_id, unnest(string_split(text, chr(10))) as line, generate_subscripts(string_split(text, chr(10)), 1) as pos from documents
), own as (
  select *, row_number() over d as k, lead(line, 1) over d as l1, lead(line, 2) over d as l2, lead(pos, 2) over d as at2
  from lines where regexp_matches(line, '{_WORD}') window d as (partition by doc_id order by pos)
), places as (
  select doc_id, pos as lo, at2 as hi, row_number() over (partition by line, l1, l2 order by doc_id, pos) as nth from own where at2 is not null
), later as (select * from places where nth > 1),
covered as (
  select distinct l.doc_id, l.pos from lines l join later p on l.doc_id = p.doc_id and l.pos between p.lo and p.hi
), rest as (
  select l.doc_id, count(c.pos) as gone, coalesce(string_agg(l.line, chr(10) order by l.pos) filter (where c.pos is null), '') as text
  from lines l left join covered c on l.doc_id = c.doc_id and l.pos = c.pos group by 1
)
select doc_id, coalesce(gone, 0)::bigint as n_removed, case when gone is null or gone = 0 then d.text else rest.text end as text
from documents d left join rest using (doc_id)
"""


BASE_STATISTICS = rf"""
with own as (
  select doc_id, coalesce(text, '') as t, regexp_extract_all(coalesce(text, ''), '{_WORD}+') as w from documents
), lines as (
  select doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{_WORD}')) as l from own
), windows as (
  select doc_id, unnest(range(1, len(w) - 3)) as place, unnest(list_transform(range(1, len(w) - 3), lambda i: w[i:i + 4])) as g from own where len(w) >= 5
), twice as (
  select doc_id, place from windows qualify count(*) over (partition by doc_id, g) > 1
), covered as (
  select doc_id, count(distinct place + k) as n from twice, (select unnest(range(0, 5)) as k) group by doc_id
)
select doc_id, len(w)::bigint as n_words, length(array_to_string(w, ''))::bigint as word_chars, len(regexp_extract_all(t, '[#*$%&|<>]'))::bigint as n_symbols,
  (len(l) - len(list_distinct(l)))::bigint as n_dup_lines, coalesce(n, 0)::bigint as n_repeat_words, len(w) < 10 or 100 * coalesce(n, 0) > 20 * len(w) as base_failed
from own join lines using (doc_id) left join covered using (doc_id)
"""

#: crc32 of a decimal number, bit by bit.
_BIT = "lambda x, y: xor(x >> 1, case when x & 1 = 1 then 3988292384 else 0 end)"
_CRC = f"""xor(list_reduce(list_prepend(4294967295::bigint, list_transform(string_split(doc_id::varchar, ''), lambda x: ascii(x)::bigint)),
  lambda c, b: list_reduce(list_prepend(xor(c, b), [0, 0, 0, 0, 0, 0, 0, 0]::bigint[]), {_BIT})), 4294967295)"""

BASE_LM_SCORE = rf"""
with own as (
  select doc_id, {_CRC} % 5 = 1 as held_out, list_append(regexp_extract_all(translate(coalesce(text, ''), {_LOWER}), '{_WORD}+'), chr(10)) as w from documents
), tokens as (
  select doc_id, held_out, unnest(w) as t from own
), seen as (
  select t, count(*) as c from tokens where not held_out group by t
), sizes as (
  select sum(c)::bigint as n, count(*) as v from seen
)
select doc_id, held_out, count(*) as n_tokens, count(c) as n_known, any_value(n) as train_tokens, round(sum(log10((coalesce(c, 0) + 0.5) / (n + 0.5 * (v + 1)))), 4) as base_score
from tokens left join seen using (t), sizes group by doc_id, held_out
"""


def _spans(kind: str, order: int, pattern: str, test: str) -> str:
    return rf"""select doc_id, '{kind}' as kind, {order} as k, s.start as lo, s.start + length(s.m) as hi, s.m from (
  select doc_id, text, unnest(list_transform(range(1, len(m) + 1), lambda i: {{'m': m[i], 'start':
    list_sum(list_transform(p[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda x: length(x))), 0)}})) as s
  from (select doc_id, text, regexp_extract_all(text, '{pattern}') as m, regexp_split_to_array(text, '{pattern}') as p from documents where text is not null)) where {test}"""


def _near(kind: pii.Kind) -> str:
    """What the score of a match is."""
    before = f"lower(substring(text, greatest(1, s.start + 1 - {pii.NEAR})::int, least(s.start, {pii.NEAR})::int))"
    word = lambda words: f"case when regexp_matches({before}, '\\b(?:{words})\\b') then {pii.WEIGHT} else 0 end"
    return f"{kind.prior + kind.checked} + {word(kind.context)} - {word(kind.against)} >= {pii.THRESHOLD}"


def _iban_spans(kind: pii.Kind, order: int) -> str:
    """IBANs from their first characters on; those of countries without a known length by the longest that holds."""
    known = "|".join(f"{c}[0-9]{{2}}(?:\\x20?[A-Z0-9]){{{n - 4}}}" for c, n in pii.IBAN_LENGTHS.items())
    codes = ", ".join(f"'{c}'" for c in pii.IBAN_LENGTHS)
    whole = [f"regexp_extract(rest, '^({known})(?:[^A-Za-z0-9]|$)', 1)"]
    whole += [f"case when rest[1:2] in ({codes}) then '' else regexp_extract(rest, '^([A-Z]{{2}}[0-9]{{2}}(?:\\x20?[A-Z0-9]){{{n - 4}}})(?:[^A-Za-z0-9]|$)', 1) end" for n in range(34, 14, -1)]
    value = "case when c between '0' and '9' then c::int else ascii(c) - 55 end"
    turned = "string_split(replace(x, ' ', '')[5:] || replace(x, ' ', '')[1:4], '')"
    holds = f"x <> '' and list_reduce(list_transform({turned}, lambda c: {value}), lambda a, v: (a * case when v > 9 then 100 else 10 end + v) % 97) = 1"
    heads = _spans(kind.name, order, "(?:^|[^A-Za-z0-9])[A-Z]{2}[0-9]{2}", "true").replace("s.start as lo, s.start + length(s.m) as hi, s.m", "s.start + length(s.m) - 4 as head, text")
    rests = f"select *, substring(text, head::int + 1, 68) as rest from ({heads})"
    found = f"select doc_id, kind, k, text, head, list_filter([{', '.join(whole)}], lambda x: {holds})[1] as m from ({rests})"
    return f"select doc_id, kind, k, head as lo, head + length(m) as hi, m from (select *, {{'start': head}} as s from ({found})) where m is not null and {_near(kind)}"


_DIGITS = "regexp_replace(s.m, '[^0-9]', '', 'g')"
_LUHN = f"(length({_DIGITS}) between 12 and 19) and list_sum(list_transform(range(1, length({_DIGITS}) + 1), lambda i: case when i % 2 = 1 then reverse({_DIGITS})[i]::int when reverse({_DIGITS})[i]::int > 4 then reverse({_DIGITS})[i]::int * 2 - 9 else reverse({_DIGITS})[i]::int * 2 end)) % 10 = 0"
_IP = "list_max(list_transform(string_split(s.m, '.'), lambda x: x::hugeint)) <= 255"

PERSONAL_DATA = rf"""
with found as (
  {_spans("email", 0, r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "true")}
  union all {_spans("ip", 1, r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", _IP)}
  union all {_spans("card", 2, r"[0-9](?:[\x20-]?[0-9])+", _LUHN)}
  union all {_spans("phone", 3, r"\+[0-9][\x20().0-9-]+[0-9]", f"length({_DIGITS}) between 9 and 15")}
  union all {_iban_spans(pii.KINDS[4], 4)}
  union all {_spans("ssn", 5, "[0-9-]+", "regexp_full_match(s.m, '[0-9]{3}-[0-9]{2}-[0-9]{4}') and not regexp_matches(s.m, '^(?:000|666|9)|-00-|-0000$') and " + _near(pii.KINDS[5]))}
  union all {_spans("secret", 6, "[A-Za-z0-9_-]{20,}", "regexp_matches(s.m, '[0-9]') and regexp_matches(s.m, '[A-Za-z]') and length(s.m) <= 512 and " + _near(pii.KINDS[6]))}
), told as (
  select doc_id, count(*) filter (where k = 0) as n_email, count(*) filter (where k = 1) as n_ip, count(*) filter (where k = 2) as n_card, count(*) filter (where k = 3) as n_phone,
    count(*) filter (where k = 4) as n_iban, count(*) filter (where k = 5) as n_ssn, count(*) filter (where k = 6) as n_secret,
    string_agg(kind || ':' || lo::bigint || ':' || hi::bigint, ',' order by lo, k) filter (where k < 4) as base,
    string_agg(kind || ':' || lo::bigint || ':' || hi::bigint, ',' order by lo, k) as spans from found group by doc_id
)
select doc_id, coalesce(n_email, 0) as n_email, coalesce(n_ip, 0) as n_ip, coalesce(n_card, 0) as n_card, coalesce(n_phone, 0) as n_phone,
  sha256(coalesce(base, '')) as base_sha256, coalesce(spans, '') as spans, coalesce(n_iban, 0) as n_iban, coalesce(n_ssn, 0) as n_ssn, coalesce(n_secret, 0) as n_secret,
  spans is not null as flagged from documents left join told using (doc_id)
"""
