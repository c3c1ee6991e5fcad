"""SQL twins, written from the contracts alone, of the queries that SQL can state: all pairs are compared, so they are for small tables."""

#: Classes of a relation `links(a, b)` (both directions) over `things(id)`: the least id that links reach.
_REACHED = "reach(id, low) as (select id, id from things union select l.b, r.low from reach r join links l on l.a = r.id), least_of as (select id, min(low) component_id from reach group by id)"

WARC = """
with payloads as materialized (select page_id, encode(coalesce(html, '')) payload from pages),
digested as (select page_id, payload, sha1(payload) hex, max(page_id) over (partition by payload) latest from payloads),
bits as (select *, array_to_string(list_transform(string_split(hex, ''), lambda h: substr('0000000100100011010001010110011110001001101010111100110111101111', 4 * instr('0123456789abcdef', h)::int - 3, 4)), '') b from digested)
select page_id, octet_length(payload)::bigint payload_bytes,
  array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + list_sum(list_transform(range(5), lambda k: (substr(b, (5 * i + k + 1)::int, 1) = '1')::int * (16 >> k::int)))::int, 1)), '') payload_digest,
  case when page_id = latest then 'response' else 'revisit' end record_type, case when page_id <> latest then latest end refers_to
from bits
"""

JACCARD = f"""
with recursive worded as materialized (select doc_id id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') w from documents),
shingled as materialized (select id, list_distinct(case when len(w) = 0 then [] when len(w) < 4 then [array_to_string(w, ' ')] else list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i:i + 3], ' ')) end) s from worded),
things as (select id from shingled),
sized as materialized (select id, len(s)::bigint n from shingled),
elements as materialized (select id, unnest(s) e from shingled),
shared as materialized (select x.id a, y.id b, count(*) both_have from elements x join elements y on x.e = y.e and x.id <> y.id group by x.id, y.id),
links as materialized (select a, b from shared join sized p on p.id = a join sized q on q.id = b where 100 * both_have >= 85 * (p.n + q.n - both_have)),
{_REACHED}
select id doc_id, n n_shingles, component_id from sized join least_of using (id)
"""

NEAR_VECTORS = f"""
with recursive things as materialized (select vec_id id, embedding::double[] v from embeddings),
usable as materialized (select id, v, sqrt(list_sum(list_transform(v, lambda x: x * x))) len from things where v is not null and len(list_filter(v, lambda x: x is null or not isfinite(x))) = 0),
links as materialized (select p.id a, q.id b from usable p join usable q on p.id <> q.id and p.len > 0 and q.len > 0 and len(p.v) = len(q.v) where list_dot_product(p.v, q.v) / (p.len * q.len) >= 0.9),
{_REACHED}
select id vec_id, (select count(*) from links where a = id) n_links, component_id, id = component_id kept from things join least_of using (id)
"""

ORACLES = {"op6_warc": WARC, "op7_ngram_jaccard_join": JACCARD, "op10_embedding_near_dedup": NEAR_VECTORS}
