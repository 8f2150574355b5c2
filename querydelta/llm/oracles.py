"""The results of the operators that SQL can express, for engines with lists and recursive queries."""

from __future__ import annotations

from . import secret_scan as ss

#: Smallest id reachable from each `id` of `nodes` over the symmetric pairs a, b of `links`.
_REACH = (
    "reach(id, c) as (select id, id from nodes union select links.b, reach.c from reach join links on links.a = reach.id), "
    "label as (select id, min(c) as component_id from reach group by id)"
)


def ngram_join() -> str:
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return (
        "with recursive words as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), "
        f"'{upper}', '{lower}'), '[^\\x20\\x09-\\x0D]+') as w from documents), "
        "sets as (select doc_id, list_distinct(case when len(w) >= 5 then [array_to_string(w[i : i + 4], ' ') for i in range(1, len(w) - 3)] when len(w) > 0 then [array_to_string(w, ' ')] else [] end) as s from words), "
        "items as (select doc_id, unnest(s) as x from sets), sizes as (select doc_id, len(s) as n from sets), "
        "shared as (select a.doc_id as a, b.doc_id as b, count(*) as k from items a join items b on a.x = b.x and a.doc_id <> b.doc_id group by 1, 2), "
        "links as (select a, b from shared join sizes p on p.doc_id = a join sizes q on q.doc_id = b where 100 * k >= 80 * (p.n + q.n - k)), "
        f"nodes as (select doc_id as id from documents), {_REACH}, degree as (select a, count(*) as n from links group by a) "
        "select doc_id, cast(sizes.n as bigint) as n_shingles, component_id, cast(coalesce(degree.n, 0) as bigint) as n_links from sizes join label on id = doc_id left join degree on a = doc_id"
    )


def vector_dedup() -> str:
    return (
        "with recursive v as (select vec_id, cast(embedding as double[]) as e from embeddings), "
        "u as (select vec_id, e, sqrt(list_dot_product(e, e)) as n from v where e is not null and len(e) > 0 and len(list_filter(e, lambda x: x is null or not isfinite(x))) = 0), "
        "ok as (select * from u where n > 0), "
        "links as (select p.vec_id as a, q.vec_id as b from ok p join ok q on p.vec_id <> q.vec_id and len(p.e) = len(q.e) and list_dot_product(p.e, q.e) / (p.n * q.n) >= 0.9), "
        f"nodes as (select vec_id as id from embeddings), {_REACH}, degree as (select a, count(*) as n from links group by a) "
        "select id as vec_id, cast(coalesce(degree.n, 0) as bigint) as n_links, component_id, id = component_id as kept from label left join degree on a = id"
    )


def warc() -> str:
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
    # 20 bits, five hexadecimal digits, are four digits of base 32
    digits = " || ".join(f"substr('{alphabet}', cast((cast('0x' || substr(d, {5 * g + 1}, 5) as bigint) >> {15 - 5 * k}) & 31 as integer) + 1, 1)" for g in range(8) for k in range(4))
    return (
        "with p as (select page_id, coalesce(html, '') as h from pages), g as (select h, max(page_id) as keeper, sha1(h) as d from p group by h) "
        f"select page_id, cast(octet_length(encode(h)) as bigint) as payload_bytes, {digits} as payload_digest, case when page_id = keeper then 'response' else 'revisit' end as record_type, case when page_id <> keeper then keeper end as refers_to from p join g using (h)"
    )


def secret_scan() -> str:
    def kind(k: int) -> str:
        _, pattern, group, least = ss.RULES[k]
        p = pattern.replace("'", "''")
        return (
            f"list_filter([{{'s': list_sum([length(x) for x in g{k}[1 : i]]) + coalesce(list_sum([length(x) for x in m{k}[1 : i - 1]]), 0), 'k': {k}, 'n': length(m{k}[i]), 'v': length(v{k}[i])}} for i in range(1, len(m{k}) + 1)], lambda x: x.v >= {least})"
            f" as f{k}"
        ), f"regexp_extract_all(t, '{p}', 0) as m{k}, regexp_extract_all(t, '{p}', {group}) as v{k}, string_split_regex(t, '{p}') as g{k}"

    parts = [kind(k) for k in range(len(ss.RULES))]
    names = "[" + ", ".join(f"'{n}'" for n, *_ in ss.RULES) + "]"
    base = len(ss.BASE)
    text = lambda of: f"array_to_string([{names}[x.k + 1] || ':' || cast(x.s as bigint) || ':' || cast(x.s + x.n as bigint) for x in {of}], ',')"
    joined = lambda n: " || ".join(f"f{k}" for k in range(n))
    counts = ", ".join(f"cast(len(f{k}) as bigint) as n_{n}" for k, n in enumerate(ss.BASE))
    return (
        f"with d as (select doc_id, coalesce(text, '') as t from documents), m as (select doc_id, {', '.join(b for _, b in parts)} from d), f as (select doc_id, {', '.join(a for a, _ in parts)} from m) "
        f"select doc_id, {counts}, sha256({text(f'list_sort({joined(base)})')}) as base_sha256, {text(f'list_sort({joined(len(parts))})')} as spans from f"
    )


ORACLES: dict[str, str] = {"op1_ngram_join": ngram_join(), "op3_vector_dedup": vector_dedup(), "op8_warc": warc(), "op9_secret_scan": secret_scan()}
