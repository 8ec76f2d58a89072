"""DuckDB text of the fixtures, and of step one, for the SQL twins."""

from __future__ import annotations


def _jx(i: str, s: int = 3000) -> str:
    return f"(({i} * 7919) % {s} + ({i} * 104729) % {s})"


def _jy(i: str, s: int = 3000) -> str:
    return f"(({i} * 611953) % {s} + ({i} * 1299709) % {s})"


def _bx(i: str) -> str:
    return f"(({i} * 7919 + 101) % 300000)"


def _by(i: str) -> str:
    return f"(({i} * 15485863 + 977) % 300000)"


_ROWS = {
    "E": f"""select event_id as post_id, event_type || ' k' || json_extract_string(props, '$.k') || ' u' || (user_id % 50) as content,
      (case when event_id % 5 = 0 then 147000 + {_jx('event_id')}
            when event_id % 5 <= 2 then 27000 + 60000 * (list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type) - 1) + {_jx('event_id')}
            else {_bx('event_id')} end)::int as x,
      (case when event_id % 5 = 0 then 147000 + {_jy('event_id')} when event_id % 5 <= 2 then 237000 + {_jy('event_id')} else {_by('event_id')} end)::int as y, ts
    from events""",
    "D": f"""select doc_id as post_id, text as content,
      (case when doc_id % 4 <> 0 then 45000 + 60000 * (case lang when 'en' then 0 when 'de' then 1 when 'fr' then 2 else 3 end) + {_jx('doc_id')} else {_bx('doc_id')} end)::int as x,
      (case when doc_id % 4 <> 0 then 60000 + 120000 * (substr(source, 4)::int % 2) + {_jy('doc_id')} else {_by('doc_id')} end)::int as y, ts
    from documents left join events on doc_id = event_id""",
    "O": """select post_id, content, x, y, ts from (
      select *, row_number() over (partition by post_id order by ts) as nth from (
        select ((l_orderkey * 8 + l_linenumber) * 20000 + l_partkey) * 1000 + l_suppkey as post_id,
          p_name || ' ' || lower(p_type) || ' brand' || substr(p_brand, 7)::bigint || ' nation' || c_nationkey as content,
          (20000 + 60000 * (h % 5) + (l_suppkey * 31 + l_orderkey * 7919) % 9000 + (l_orderkey * 104729) % 9000)::int as x,
          (20000 + 60000 * (h // 5) + (l_orderkey * 611953) % 9000 + (l_orderkey * 1299709 + l_partkey) % 9000)::int as y, l_shipdate as ts
        from (select *, case when l_orderkey % 4 = 0 then substr(p_brand, 7)::bigint - 1 else c_nationkey end as h
              from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join part on l_partkey = p_partkey)))
    where nth = 1""",
}

TERMS = r"list_distinct(list_filter(string_split_regex(lower(coalesce(content, '')), '[^\p{L}\p{N}]+'), lambda t: t <> ''))"


def posts(kind: str, name: str = "p", terms: bool = True) -> str:
    """CTE with the posts of a fixture, their cell, segment, minute of the week and terms."""
    extra = f", {TERMS} as terms" if terms else ""
    return f"""{name} as (select *, ((y // 3000) * 100 + x // 3000 + 1)::int as cell, coalesce(date_diff('day', date '1970-01-01', ts::date), 0)::int as seg,
      coalesce((isodow(ts) - 1) * 1440 + hour(ts) * 60 + minute(ts), -1)::int as mow{extra} from ({_ROWS[kind]}))"""


def has(*words: str) -> str:
    return " and ".join(f"list_contains(terms, '{w}')" for w in words) or "true"


SCORES = {
    "gr": "case when tot > 0 then k::double / tot else 0.0 end",
    "lr": "case when n > 0 then k::double / n else 0.0 end",
    "hm": "case when k > 0 and n > 0 and tot > 0 then 2.0 * k / (n + tot) else 0.0 end",
    "bt": """case when k <= 0 or n <= 0 or tot <= 0 or tot >= total then 0.0 else round(1 - tail, 9) end""",
}
TAIL = """list_sum(list_transform(range(k::bigint, n::bigint + 1), lambda j: exp(lgamma(n + 1.0) - case when j + 1 <= 2 then 0.0 else lgamma(j + 1.0) end
   - case when n - j + 1 <= 2 then 0.0 else lgamma(n - j + 1.0) end + j * ln(tot / total) + (n - j) * ln(1 - tot / total))))"""


def scored(measure: str, hit: str, base: str = "p", least: int = 1, where: str = "true") -> str:
    """CTEs c (counts), s (cell, k, n, score, tie) for one measure; ``where`` restricts all posts, ``hit`` the relevant."""
    tail = f"case when k <= 0 or tot <= 0 or tot >= total then 1.0 else {TAIL} end" if measure == "bt" else "1.0"
    return f"""c as (select cell, count(*) filter (where {hit}) as k, count(*) as n from {base} where {where} group by cell),
    t as (select sum(k)::double as tot, sum(n)::double as total from c),
    s0 as (select cell, k, n, tot, total, {tail} as tail from c, t where k >= {least}),
    s as (select cell, k, n, {SCORES[measure]} as score, {'round(-ln(greatest(tail, 1e-300)), 6)' if measure == 'bt' else '0.0'} as tie from s0)"""


def kept(k: int = 50, mass: float = 0.8) -> str:
    """CTE r: the best cells of s and the mass rule's sums; rows with ahead < mass * whole stay."""
    return f"""top as (select * from s order by score desc, tie desc, cell limit {k}),
    r0 as (select *, sum(score) over (order by score desc, tie desc, cell rows unbounded preceding) as running,
      coalesce(sum(score) over (order by score desc, tie desc, cell rows between unbounded preceding and 1 preceding), 0) as ahead, sum(score) over () as whole from top),
    r as (select * from r0 where ahead < {mass} * whole - 1e-12)"""


def search(kind: str, hit: str, measure: str = "hm", least: int = 5, k: int = 50, mass: float = 0.8) -> str:
    """All CTEs of step one; the result is r."""
    return f"{posts(kind)}, {scored(measure, hit, least=least)}, {kept(k, mass)}"


GOLD = """gold as (
    select event_type as query_id, 0::int as poly_id, 27000 + 60000 * i as x0, 237000 as y0, 33000 + 60000 * i as x1, 243000 as y1
      from (values ('click', 0), ('error', 1), ('purchase', 2), ('signup', 3), ('view', 4)) as v(event_type, i)
    union all select w, j::int, 45000 + 60000 * i, 60000 + 120000 * j, 51000 + 60000 * i, 66000 + 120000 * j
      from (values ('the', 0), ('und', 1), ('les', 2), ('los', 3)) as v(w, i), range(2) as q(j)
    union all select k || (h + f), 0::int, 20000 + 60000 * (h % 5), 20000 + 60000 * (h // 5), 38000 + 60000 * (h % 5), 38000 + 60000 * (h // 5)
      from (values ('nation', 0), ('brand', 1)) as v(k, f), range(25) as q(h))"""

BOXES = """boxes as (
    select split_part(content, ' ', 1) as query_id, cell as poly_id, min(x) as x0, min(y) as y0, max(x) + 1 as x1, max(y) + 1 as y1
    from p where content is not null and cell is not null group by all)"""

POI = """poi as (
    select row_number() over () - 1 as poi_id, name, 29000 + 60000 * (h % 5) as x, 29000 + 60000 * (h // 5) as y
    from (select 'nation' || h as name, h, h as place from range(25) as q(h) union all select 'brand' || (h + 1), h, 25 + h from range(16) as q(h) order by place))"""
