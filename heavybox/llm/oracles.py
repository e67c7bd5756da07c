"""DuckDB SQL for the registered queries that SQL can express."""

ORACLES = {
    "op5_topk": """
        with v as (
            select vec_id, list_transform(embedding, lambda x: cast(floor(256 * cast(x as double)) as bigint)) as v from embeddings
            where embedding is not null and len(embedding) > 0
              and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0
        ), s as (
            select q.vec_id as query_id, c.vec_id,
                   list_sum(list_transform(range(1, least(len(q.v), len(c.v)) + 1), lambda i: q.v[i] * c.v[i])) as score
            from v q join v c on c.vec_id <> q.vec_id where q.vec_id % 50 = 0
        ), r as (
            select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from s
        )
        select query_id, cast(rank as integer) as rank, vec_id, cast(score as bigint) as score from r where rank <= 5
    """,
    "url_rules": """
        with u as (
            select page_id, case when contains(url, '://') then substr(url, instr(url, '://') + 3) else '' end as rest from pages
        ), s as (
            select page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
                   regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path
            from u
        )
        select page_id, host, path, (
            select r from (values ('com/en/'), ('example.com/en/7'), ('net/de/'), ('example.net/de/8'), ('org/es/')) t(r)
            where ('.' || host).ends_with('.' || split_part(r, '/', 1)) and starts_with(path, substr(r, instr(r, '/')))
            order by length(r) desc limit 1
        ) as rule
        from s
    """,
    "op7_warc": """
        with p as (
            select page_id, strlen(coalesce(html, '')) as n, sha1(coalesce(html, '')) as h from pages
        ), g as (
            select *, max(page_id) over (partition by h) as top from p
        )
        select page_id, cast(n as bigint) as payload_bytes,
               array_to_string(list_transform(range(0, 32), lambda i:
                   substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
                          1 + cast((cast('0x' || substr(h, 1 + 5 * (i // 4), 5) as bigint) >> (15 - 5 * (i % 4))) & 31 as integer), 1)), '') as payload_digest,
               case when page_id = top then 'response' else 'revisit' end as record_type,
               case when page_id = top then null else top end as refers_to
        from g
    """,
    "op6_near_duplicates": r"""
        with recursive w as (
            select doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w
            from documents
        ), s as (
            select doc_id, case when len(w) = 0 then [] when len(w) < 3 then [array_to_string(w, ' ')]
                else list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' '))) end as s
            from w
        ), e as (
            select doc_id, len(s) as n, unnest(s) as x from s
        ), c as (
            select a.doc_id as a, b.doc_id as b, a.n as na, b.n as nb, count(*) as i
            from e a join e b on a.x = b.x and a.doc_id < b.doc_id and 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n)
            group by all
        ), l as (
            select a, b from c where 100 * i >= 85 * (na + nb - i)
            union select b, a from c where 100 * i >= 85 * (na + nb - i)
        ), r as (
            select doc_id as a, doc_id as b from documents
            union select r.a, l.b from r join l on r.b = l.a
        ), m as (
            select a as doc_id, min(b) as component_id from r group by a
        )
        select s.doc_id, cast(len(s) as bigint) as n_shingles, component_id, s.doc_id = component_id as kept from s join m using (doc_id)
    """,
    "op10_line_dedup": r"""
        with d as (
            select doc_id, string_split(coalesce(text, ''), chr(10)) as lines from documents
        ), l as (
            select doc_id, unnest(range(1, len(lines) + 1)) as i, unnest(lines) as line from d
        ), k as (
            select *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as key from l
        ), r as (
            select key, max(doc_id) as last from k where length(key) >= 20 group by key having count(distinct doc_id) >= 3
        ), m as (
            select k.*, r.last is not null and doc_id < r.last as gone from k left join r using (key)
        )
        select doc_id, count(*) as n_lines, count(*) filter (gone) as n_dropped,
               sha256(coalesce(string_agg(line, chr(10) order by i) filter (not gone), '')) as kept_sha256
        from m group by doc_id
    """,
}
