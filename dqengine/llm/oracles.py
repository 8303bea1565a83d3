"""DuckDB counterparts of the corpus queries that SQL can express."""

from __future__ import annotations

from .host_rules import CLEANER
from .sharding import Leaf, _levels, spread

SPACE = r"[\x20\x09-\x0D]+"
VISIBLE = r"[^\x20\x09-\x0D]"


def _unit(key: str, name: str) -> str:
    return f"((('0x' || substr(md5({key} || '|' || {name}), 1, 12))::bigint)::double + 0.5) / 281474976710656.0"


def _shard(leaves: list[Leaf], key: str = "k") -> str:
    """Nested choices: for each node the child of the smallest draw."""

    def choose(depth: int, node: int) -> str:
        kids = sorted(_levels(leaves)[depth][node].items())
        if depth == 2:
            inner = {c: str(c) for c, _ in kids}
        else:
            inner = {c: choose(depth + 1, c) for c, _ in kids}
        draws = ", ".join(f"-ln({_unit(key, repr(f'{depth}:{c}'))}) / {float(w)}" for c, w in kids)
        if len(kids) == 1:
            return inner[kids[0][0]]
        place = f"list_position([{draws}], list_min([{draws}]))"
        return f"case {place} " + " ".join(f"when {i + 1} then {inner[c]}" for i, (c, _) in enumerate(kids)) + " end"

    return choose(0, 0)


# the reflected polynomial 0xEDB88320, eight steps a byte
_STEP = "list_reduce([i, 0, 0, 0, 0, 0, 0, 0, 0], lambda c, z: xor(c >> 1, case when c & 1 = 1 then 3988292384 else 0 end))"
CRC = f"with tab as materialized (select list({_STEP} order by i) as t from range(0, 256) r(i)), "
_BYTES = "list_transform(range(0, octet_length(encode(b))), lambda i: ('0x' || substr(hx, 2 * i + 1, 2))::bigint)"

OP1 = (
    CRC
    + f"""d as (select doc_id, coalesce(doc_id::varchar, '') as k, coalesce(text, '') as b, hex(encode(coalesce(text, ''))) as hx from documents),
c as (select doc_id, k, octet_length(encode(b)) + 1 as size, xor(list_reduce(list_prepend(4294967295::bigint, {_BYTES}), lambda c, x: xor(c >> 8, t[(xor(c, x) & 255) + 1])), 4294967295) as text_crc32 from d, tab),
p as (select *, {_shard(spread(16))} as shard, {_shard(spread(17))} as grown_shard, floor({_unit("(k || '|' || text_crc32 || '|' || size)", "'slot'")} * greatest(16, ((select count(*) from documents) + 131071) // 131072))::int as cell from c)
select doc_id, size, text_crc32, 'key' as law, shard, row_number() over (partition by shard order by cell, doc_id, text_crc32, size) - 1 as slot, grown_shard from p"""
)

OP2 = f"""with d as (select doc_id, source, coalesce(text, '') as t from documents),
w as (select doc_id, w, pos from (select doc_id, unnest(ws) as w, generate_subscripts(ws, 1) as pos from (select doc_id, list_filter(regexp_split_to_array(t, '{SPACE}'), lambda x: x <> '') as ws from d))),
g as (select doc_id, pos, w, lead(w) over o as w1, lead(w, 2) over o as w2 from w window o as (partition by doc_id order by pos)),
m as (select doc_id, pos, count(*) over (partition by doc_id, w, w1, w2) as c from g where w2 is not null),
r as (select doc_id, count(distinct pos + o) as n_repeat_words from m, range(0, 3) z(o) where c > 1 group by doc_id),
n as (select doc_id, count(*) as n_words, sum(length(w))::bigint as word_chars from w group by doc_id),
l as (select doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '{VISIBLE}')) as ls from d),
k as (select d.doc_id, d.source, coalesce(n_words, 0) as n_words, coalesce(word_chars, 0) as word_chars, length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::bigint as n_symbols,
 len(ls)::bigint as n_lines, (len(ls) - len(list_distinct(ls)))::bigint as n_dup_lines, coalesce(n_repeat_words, 0) as n_repeat_words from d left join n on d.doc_id = n.doc_id left join r on d.doc_id = r.doc_id join l on d.doc_id = l.doc_id),
f as (select *, n_words < 50 or 100 * n_repeat_words > 50 * n_words as base_failed from k),
q as (select *, base_failed or 10 * n_symbols > n_words or 10 * n_dup_lines > 3 * n_lines as rule_failed from f),
h as (select source, count(*) as host_docs, count(*) filter (where rule_failed) as host_failed from q where source is not null group by source),
s as (select count(*)::double as hh, sum(host_docs)::double as n, sum(host_failed)::double as kk, sum(host_docs::double * host_docs) as nn, sum(host_failed::double * host_failed / host_docs) as sq from h),
v as (select *, kk / n as p, n - nn / n - (hh - 1) as room from s),
z as (select p, case when p * (1 - p) > 0 and room > 0 then (sq - n * p * p - (hh - 1) * p * (1 - p)) / (p * (1 - p) * room) else 0 end as rho from v),
a as (select p, case when rho <= 1e-6 then 1e6 else greatest(1e-3, least(1e6, (1 - rho) / rho)) end as m from z),
y as (select source, host_docs, host_failed, (host_failed + p * m) / (host_docs + m) as rate from h, a),
b as (select coalesce(p, 0.5) as mean, coalesce(p, 0.5) - {CLEANER} * sqrt(coalesce(p * (1 - p) / (m + 1), 0.25 / 3)) as clean from a)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and not coalesce(rate > 0.75, false) and not (rule_failed and coalesce(rate, mean) >= clean) as kept, q.source as source, rule_failed, host_docs, host_failed, round(rate, 6) as host_rate
from q left join y on q.source = y.source, b"""

OP8 = """with v as (select vec_id, list_transform(embedding, lambda x: floor(1024 * x::double)) as p, row_number() over () as ask from embeddings where vec_id is not null and len(embedding) > 0 and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
s as (select q.ask, q.vec_id as query_id, v.vec_id as vec_id, list_inner_product(q.p, v.p)::bigint as score from v q join v on q.vec_id % 100 = 0 and q.vec_id <> v.vec_id and len(q.p) = len(v.p))
select query_id, rank::int as rank, vec_id, score from (select *, row_number() over (partition by ask order by score desc, vec_id) as rank from s) where rank <= 10"""

ORACLES = {"op1_hash_tree": OP1, "op2_host_rules": OP2, "op8_kd_trees": OP8}
