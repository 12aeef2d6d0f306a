"""SQL of the virtual tables on the given tables: common parts of the twins."""

from __future__ import annotations


def score(text: str) -> str:
    p = f"(length({text}) - length(replace({text}, 'ing', ''))) / 3"
    q = f"(length({text}) - length(replace({text}, 'tion', ''))) / 4"
    return f"(({p} - {q}) / greatest(1.0, {p} + {q}) + 1) / 2"


def unit(key: str, seed: int) -> str:
    """The portable hash below 2**32 of a key expression."""
    return f"('0x' || substr(md5('{seed}:' || {key}), 1, 8))::bigint"


OBJECTS = """objects as (
  select l_orderkey as blob_id, row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate)::int as object_id,
         p_type as kind, l_quantity as x, l_extendedprice as y, l_tax as w, l_discount as h, 1 - l_discount as conf, p_name, p_brand
  from lineitem join part on l_partkey = p_partkey where l_orderkey in (select o_orderkey from orders))"""
COLOURS = "colours as (select blob_id, object_id, split_part(p_name, ' ', 1) as colour from objects where kind <> 'PROMO')"
MAKERS = "makers as (select blob_id, object_id, p_brand as brand from objects where kind <> 'PROMO')"
SCENE = "scene as (select o_orderkey as blob_id, o_orderpriority as weather, o_orderstatus as light from orders)"
LINES = f"""lines as (
  select doc_id, lang, n_chars, line_no::int as line_no, text, {score('text')} as score, contains(text, 'un') as has_un from (
    select doc_id, lang, n_chars, unnest(string_split(text, chr(10))) as text, generate_subscripts(string_split(text, chr(10)), 1) as line_no from documents))"""
BLOCKS = f"""blocks as (
  select page_id, url, block_no::int as block_no, text, {score('text')} as score from (
    select page_id, url, generate_subscripts(string_split(html, '<p>'), 1) - 1 as block_no, trim(regexp_replace(unnest(string_split(html, '<p>')), '<[^>]*>', '', 'g')) as text from pages)
  where block_no > 0)"""
ENTITIES = """block_entities as (
  select page_id, block_no, generate_subscripts(e, 1)::int as entity_no, unnest(e) as entity from (select page_id, block_no, regexp_extract_all(text, '[A-Z][a-z]+') as e from blocks))"""


def sample(base: str, key: str, n: int, seed: int) -> str:
    """CTE ``picked``: the n blobs with the smallest hashes."""
    return f"picked as (select {key} as b from {base} order by {unit(key, seed)}, {key} limit {n})"


def stats(rows: str, key: str, value: str, where: str = "true") -> str:
    """CTE ``stats``: k, z, w of each picked blob, those without rows included."""
    return f"""stats as (
  select p.b, count(r.{key}) as k, coalesce(sum(case when ({where}) then ({value})::double else 0 end) filter (where r.{key} is not null), 0)::double as z,
         coalesce(sum(case when ({where}) then 1.0 else 0 end) filter (where r.{key} is not null), 0)::double as w
  from picked p left join {rows} r on r.{key} = p.b group by p.b)"""
