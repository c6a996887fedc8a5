"""DuckDB SQL that parses ``pages`` independently of the engine: a fold over tokens.

Relations: tok (tokens), fold (path and position after each token), elem
(elements), inst (word instances) and ctx (contexts with text); settings are
repair none and no attributes.
"""

_VOID = "'area','base','br','col','embed','hr','img','input','link','meta','param','source','track','wbr'"

PAGES = rf"""
with recursive raw as (
  select page_id as doc_id, regexp_extract_all(html, '(?s)<!--.*?-->|<![^>]*>|(?i:<script[^>]*>.*?</script>|<style[^>]*>.*?</style>)|<[^>]*>|[^<]+') as t from pages
), tok as (
  select doc_id, i, t[i] as body, lower(regexp_extract(t[i], '^</?([a-zA-Z0-9]+)', 1)) as tag,
    case when t[i][1] <> '<' then 't' when t[i][2] = '!' then 'n' when t[i][2] = '/' then 'c'
      when regexp_matches(t[i], '(?i)^<(script|style)') or lower(regexp_extract(t[i], '^<([a-zA-Z0-9]+)', 1)) in ({_VOID}) then 'v' else 'o' end as kind
  from (select doc_id, t, unnest(range(1, len(t) + 1)) as i from raw)
), said as (
  select *, case when kind = 't' then regexp_extract_all(lower(regexp_replace(body, '&(#[0-9]+|#x[0-9a-f]+|amp|lt|gt|quot|apos|nbsp|copy|middot);?', ' ', 'g')), '[\p{{L}}\p{{N}}]+') else [] end as w from tok
), fold as (
  select doc_id, 0::bigint as i, '' as path, 0::bigint as pos, 0::bigint as depth from raw
  union all
  select s.doc_id, s.i,
    case s.kind when 'o' then f.path || '/' || s.tag
      when 'c' then case when contains(f.path || '/', '/' || s.tag || '/') then regexp_extract(f.path, '^(.*)/' || s.tag || '(/.*)?$', 1) else f.path end else f.path end,
    f.pos + case s.kind when 'o' then 1 when 'v' then 2 when 't' then len(s.w) when 'c' then case when contains(f.path || '/', '/' || s.tag || '/') then 1 else 0 end else 0 end,
    case s.kind when 'o' then f.depth + 1
      when 'c' then case when contains(f.path || '/', '/' || s.tag || '/') then len(string_split(regexp_extract(f.path, '^(.*)/' || s.tag || '(/.*)?$', 1), '/')) - 1 else f.depth end else f.depth end
  from fold f join said s on s.doc_id = f.doc_id and s.i = f.i + 1
), step as (
  select f.*, s.kind, s.tag, s.w, lag(f.pos) over d as before, lag(f.path) over d as above from fold f join said s using (doc_id, i) window d as (partition by doc_id order by i)
), inst as (
  select doc_id, unnest(w) as word, path, coalesce(before, 0) + generate_subscripts(w, 1) as pos, depth from step where kind = 't' and depth > 0 and len(w) > 0
), opened as (
  select doc_id, i, path, tag, depth, pos as start from step where kind = 'o'
), closing as (
  select doc_id, i, depth, pos from fold where i > 0
), lastly as (
  select doc_id, max(pos) + 1 as pos from fold group by doc_id
), closed as (
  select o.doc_id, o.i, min_by(c.pos, c.i) as pos from opened o join closing c on c.doc_id = o.doc_id and c.i > o.i and c.depth < o.depth group by 1, 2
), elem as (
  select o.doc_id, o.path, o.tag, o.depth, o.start, coalesce(c.pos, l.pos) as "end"
  from opened o join lastly l on l.doc_id = o.doc_id left join closed c on c.doc_id = o.doc_id and c.i = o.i
  union all
  select doc_id, coalesce(above, '') || '/' || tag, tag, depth + 1, coalesce(before, 0) + 1, coalesce(before, 0) + 2 from step where kind = 'v'
), ctx as (
  select distinct path from inst
)
"""

STAR = r"""
with place as (select n_nationkey, n_name, r_name from nation join region on n_regionkey = r_regionkey),
leaf as (
  select o_orderkey as doc_id, unnest([{'path': '/order/status', 'text': o_orderstatus}, {'path': '/order/priority', 'text': o_orderpriority}, {'path': '/order/customer/name', 'text': c_name},
    {'path': '/order/customer/segment', 'text': c_mktsegment}, {'path': '/order/customer/nation/name', 'text': n_name}, {'path': '/order/customer/nation/region/name', 'text': r_name}]) as l
  from orders join customer on o_custkey = c_custkey join place on c_nationkey = n_nationkey
  union all
  select l_orderkey, unnest([{'path': root || '/part/name', 'text': p_name}, {'path': root || '/part/brand', 'text': p_brand}, {'path': root || '/part/type', 'text': p_type},
    {'path': root || '/supplier/name', 'text': s_name}, {'path': root || '/supplier/nation/name', 'text': n_name}])
  from (select *, case when l_returnflag = 'R' then '/order/returned/lineitem' else '/order/lineitem' end as root from lineitem) join part on l_partkey = p_partkey
    join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey where l_orderkey in (select o_orderkey from orders)
), inst as (
  select doc_id, l.path as path, unnest(regexp_extract_all(lower(l.text), '[\p{L}\p{N}]+')) as word from leaf
), ctx as (select distinct path from inst)
"""


def found_sql(terms: list[tuple[list[str], str | None]]) -> str:
    """Relation found (term, doc_id, path, pos) over inst; a term is its words and a pattern for contexts, or None."""
    parts = []
    for n, (words, pattern) in enumerate(terms, 1):
        joins = "".join(f" join inst w{k} on w{k}.doc_id = w0.doc_id and w{k}.path = w0.path and w{k}.pos = w0.pos + {k} and w{k}.word = '{w}'" for k, w in enumerate(words) if k)
        limit = f" and regexp_matches(w0.path, '{pattern}')" if pattern else ""
        parts.append(f"select {n} as term, w0.doc_id, w0.path, w0.pos from inst w0{joins} where w0.word = '{words[0]}'{limit}")
    return ", found as (" + " union all ".join(parts) + ")"


def answer_sql(terms: list[tuple[list[str], str | None]], having: str) -> str:
    """found, kept (the documents) and hits (found in them); ``having`` is over t1, t2, ..."""
    flags = ", ".join(f"bool_or(term = {n}) as t{n}" for n in range(1, len(terms) + 1))
    return f"{found_sql(terms)}, kept as (select doc_id from (select doc_id, {flags} from found group by doc_id) where {having}), hits as (select * from found where doc_id in (select doc_id from kept)), pairs as (select distinct doc_id, path from hits)"


SIZES = "select (select count(distinct path) from pairs) as span, (select count(*) from pairs) as pairs, (select count(*) from kept) as docs, (select count(*) from hits) as instances"

#: Tree of the relation ``pairs``: relation ``tree`` with nodes, labels, counts and preorder.
TREE = r"""
, spans as (select distinct path, list_filter(string_split(path, '/'), lambda x: x <> '') as tags from pairs),
pre as (select path, tags, list_slice(tags, 1, n) as prefix from (select *, unnest(range(0, len(tags) + 1)) as n from spans)),
node as (select prefix, count(*) as n_contexts, max(len(prefix) = len(tags)) as is_context, count(distinct tags[len(prefix) + 1]) as kids from pre group by prefix having is_context or kids > 1),
tree as (
  select n.prefix, is_context, n_contexts, (select count(*) from node a where len(a.prefix) < len(n.prefix) and list_slice(n.prefix, 1, len(a.prefix)) = a.prefix) + 1 as depth,
    (select coalesce(max(len(a.prefix)), 0) from node a where len(a.prefix) < len(n.prefix) and list_slice(n.prefix, 1, len(a.prefix)) = a.prefix) as above,
    (select count(distinct doc_id) from pairs p join pre on pre.path = p.path where pre.prefix = n.prefix) as n_docs, row_number() over (order by n.prefix) as preorder
  from node n
), told as (select preorder, depth, case when len(prefix) = 0 then '' else '/' || array_to_string(list_slice(prefix, above + 1, len(prefix)), '/') end as label, '/' || array_to_string(prefix, '/') as prefix, is_context, n_contexts, n_docs from tree)
"""
