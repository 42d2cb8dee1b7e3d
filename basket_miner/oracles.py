"""DuckDB SQL for the registered queries, put together from a view's rows."""

from __future__ import annotations

LINES = "lineitem join part on l_partkey = p_partkey"
WORDS = "regexp_extract_all(lower({}), '[a-z]+')"
PLAIN = "regexp_replace(html, '<[^>]*>', ' ', 'g')"
#: Distinct (b, i) of each view.
VIEWS = {
    "b1": "select distinct l_orderkey b, l_suppkey i from lineitem",
    "b2": f"select distinct l_orderkey b, p_brand i from {LINES}",
    "b3": "select distinct l_orderkey b, l_partkey i from lineitem",
    "b4": f"select distinct o_custkey b, p_brand i from {LINES} join orders on l_orderkey = o_orderkey",
    "b5": "select distinct o_custkey b, l_suppkey i from lineitem join orders on l_orderkey = o_orderkey",
    "b6": "select distinct user_id || '-' || cast(cast(ts as date) as varchar) b, event_type i from events",
    "b7": f"select distinct doc_id || '-' || p b, w i from (select doc_id, p, unnest({WORDS.format('sentences[p + 1]')}) w from (select doc_id, sentences, unnest(range(len(sentences))) p from (select doc_id, regexp_split_to_array(text, '[.\\n]') sentences from documents where lang = 'en')))",
    "b8": f"select distinct doc_id b, unnest({WORDS.format('text')}) i from documents where lang = 'en'",
    "b9": f"select distinct conv_id b, unnest({WORDS.format('text')}) i from conversations",
    "b10": f"select distinct page_id b, unnest({WORDS.format(PLAIN)}) i from pages",
    "b11": f"select distinct l_orderkey b, p_brand || '|' || p_type i from {LINES}",
    "b12": f"select distinct l_orderkey b, p_brand || '|' || p_size i from {LINES}",
    "b13": f"select distinct l_orderkey b, p_type i from {LINES}",
    "b14": "select distinct user_id b, event_type || '@' || hour(ts) i from events",
}


def share(support: str) -> tuple[int, int]:
    """A decimal string as a fraction."""
    digits = support.partition(".")[2]
    return int(digits), 10 ** len(digits)


def base(view: str, support: str | None = None) -> str:
    """WITH v (b, i), rk (r, i), e (b, r), t (n baskets, items, s)."""
    num, den = share(support) if support else (1, 1)
    return f"""with v as materialized ({VIEWS[view]}),
rk as materialized (select i, row_number() over (order by i) - 1 as r, count(*) as c from v group by i),
e as materialized (select b, r from v join rk using (i)),
t as (select count(distinct b) as n, (select count(*) from rk) as items, (count(distinct b) * {num} + {den} - 1) // {den} as s from v)"""


def cols(k: int, of: str = "") -> str:
    return ", ".join(f"{of}r{j}" for j in range(1, k + 1))


def levels(view: str, support: str, k: int) -> str:
    """base with f1..fk (r1.., c) of frequent sets and ef, the rows of frequent items."""
    q = base(view, support) + """,
f1 as materialized (select r as r1, count(*) as c from e group by r having count(*) >= (select s from t)),
ef as materialized (select b, r from e where r in (select r1 from f1)),
m1 as (select b, r as r1 from ef)"""
    for j in range(2, k + 1):
        q += f""",
x{j} as materialized (select m.b, {cols(j - 1, 'm.')}, y.r as r{j} from m{j - 1} m join ef y on m.b = y.b and y.r > m.r{j - 1}),
f{j} as materialized (select {cols(j)}, count(*) as c from x{j} group by {cols(j)} having count(*) >= (select s from t)),
m{j} as materialized (select b, {cols(j)} from x{j} where ({cols(j)}) in (select {cols(j)} from f{j}))"""
    return q


def named(source: str, k: int, rest: str = "c as support") -> str:
    """Rows of source with r1..rk as the string itemset."""
    names = " || '|' || ".join(f"cast(n{j}.i as varchar)" for j in range(1, k + 1))
    joins = " ".join(f"join rk n{j} on n{j}.r = z.r{j}" for j in range(1, k + 1))
    return f"select {names} as itemset{', ' + rest if rest else ''} from {source} z {joins}"


def frequent(view: str, support: str, k: int) -> str:
    return levels(view, support, k) + "\n" + named(f"f{k}", k, "z.c as support")


def all_levels(view: str, support: str, k: int) -> str:
    return levels(view, support, k) + "\n" + "\nunion all ".join(f"select {j} as k, itemset, support from ({named(f'f{j}', j, 'z.c as support')})" for j in range(1, k + 1))


def buckets(m: int, name: str = "h") -> str:
    return f"{name} as materialized (select (x.r * (select items from t) + y.r) % {m} as bucket, count(*) as hits from e x join e y on x.b = y.b and x.r < y.r group by 1)"


def pairs(view: str, support: str, m: int) -> str:
    """base with f1, h, c2 (candidates in live buckets)."""
    return base(view, support) + f""",
f1 as materialized (select r as r1, count(*) as c from e group by r having count(*) >= (select s from t)),
{buckets(m)},
live as (select bucket from h where hits >= (select s from t)),
c2 as materialized (select x.r1 as r1, y.r1 as r2 from f1 x join f1 y on x.r1 < y.r1 where (x.r1 * (select items from t) + y.r1) % {m} in (select bucket from live))"""


def reduced(view: str, support: str, m: int, coverage: bool = True) -> str:
    """pairs with hits (b, r1, r2), weak (b, r) and d3 (b, r)."""
    q = pairs(view, support, m) + """,
hits as materialized (select x.b, x.r as r1, y.r as r2 from e x join e y on x.b = y.b and x.r < y.r where (x.r, y.r) in (select r1, r2 from c2)),
occ as (select b, r from (select b, r1 as r from hits union all select b, r2 from hits) group by b, r having count(*) >= 2),
weak as materialized (select b, r from occ where b in (select b from occ group by b having count(*) > 2))"""
    if not coverage:
        return q + ",\nd3 as materialized (select b, r from weak)"
    return q + """,
inside as materialized (select h.* from hits h join weak x on x.b = h.b and x.r = h.r1 join weak y on y.b = h.b and y.r = h.r2),
three as materialized (select p.b, p.r1, p.r2, q.r2 as r3 from inside p join inside q on p.b = q.b and p.r1 = q.r1 and p.r2 < q.r2 join inside s on s.b = p.b and s.r1 = p.r2 and s.r2 = q.r2),
kept as (select distinct b, unnest([r1, r2, r3]) as r from three),
d3 as materialized (select b, r from kept where b in (select b from kept group by b having count(*) > 2))"""


def d3_rows(view: str, support: str, m: int, coverage: bool = True) -> str:
    return reduced(view, support, m, coverage) + "\nselect cast(b as varchar) as basket_id, string_agg(cast(i as varchar), '|' order by r) as items from d3 join rk using (r) group by b"


def sweep(view: str, support: str, sizes: list[int]) -> str:
    def one(m: int) -> str:
        return f"""select * from ({reduced(view, support, m)}
select {m} as m, (select count(*) from f1) as n_f1, (select count(*) from live) as n_live, (select count(*) from c2) as n_c2,
(select count(*) from (select r1, r2 from hits group by r1, r2 having count(*) >= (select s from t))) as n_f2,
(select cast(coalesce(sum(hits), 0) as bigint) from h where bucket in (select bucket from live)) as live_hits, (select cast(sum(hits) as bigint) from h) as all_hits,
(select count(distinct b) from d3) as d3_baskets, (select cast(8 * count(distinct b) + 4 * count(*) as bigint) from d3) as d3_bytes)"""

    return "\nunion all\n".join(one(m) for m in sizes)


def candidate_ctes(k: int) -> str:
    """ck<k>: joined and pruned candidates from f(k-1); needs levels() to k-1."""
    if k == 2:
        return "ck2 as materialized (select x.r1, y.r1 as r2 from f1 x join f1 y on x.r1 < y.r1)"
    same = " and ".join(f"x.r{j} = y.r{j}" for j in range(1, k - 1))
    tests = [", ".join(f"r{j}" for j in range(1, k + 1) if j != gone) for gone in range(1, k - 1)]
    where = " and ".join(f"({x}) in (select {cols(k - 1)} from f{k - 1})" for x in tests)
    return f"ck{k} as materialized (select * from (select {cols(k - 1, 'x.')}, y.r{k - 1} as r{k} from f{k - 1} x join f{k - 1} y on {same} and x.r{k - 1} < y.r{k - 1}) where {where})"
