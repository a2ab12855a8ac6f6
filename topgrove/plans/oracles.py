"""SQL for the same results: every subset of every basket, counted.

Written for DuckDB; feasible because the oracle tables are small and their baskets short.
"""

from __future__ import annotations

VIEWS = {
    "order_part": "select distinct l_orderkey as tid, cast(l_partkey as varchar) as item from lineitem",
    "order_supp": "select distinct l_orderkey as tid, cast(l_suppkey as varchar) as item from lineitem",
    "order_brand": "select distinct l_orderkey as tid, p_brand as item from lineitem join part on l_partkey = p_partkey",
    "order_type": "select distinct l_orderkey as tid, p_type as item from lineitem join part on l_partkey = p_partkey",
    "cust_brand": "select distinct o_custkey as tid, p_brand as item from lineitem join part on l_partkey = p_partkey join orders on l_orderkey = o_orderkey",
    "user_day": "select distinct user_id || '/' || cast(ts as date) as tid, event_type as item from events where event_type is not null",
    "line_attr": """select distinct tid, item from (select l_orderkey || '/' || l_linenumber as tid, unnest(['b=' || p_brand, 't=' || p_type, 'f=' || l_returnflag, 's=' || l_linestatus,
      'q=' || cast(cast(floor(l_quantity) as integer) as varchar)]) as item from lineitem join part on l_partkey = p_partkey)""",
}


def _halves(since: str) -> str:
    return f"""select o_orderkey as tid, case when cast(o_orderdate as date) >= date '{since}' then strftime(o_orderdate, '%Y-%m-%d')
      when cast(o_orderdate as date) < date '1998-07-01' then 'A' else 'B' end as part_id from orders"""


PARTS = {
    "year": "select o_orderkey as tid, cast(year(o_orderdate) as varchar) as part_id from orders",
    "nation": "select o_orderkey as tid, n_name as part_id from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey",
    "region": "select o_orderkey as tid, r_name as part_id from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
    "segment": "select o_orderkey as tid, c_mktsegment as part_id from orders join customer on o_custkey = c_custkey",
    "skew22": _halves("2001-07-13"),
    "skew5": _halves("2001-07-30"),
    "len2": "select l_orderkey as tid, case when count(distinct l_partkey) <= 4 then 'short' else 'long' end as part_id from lineitem group by 1",
}


def part_sql(split: str) -> str:
    if split.startswith("mod"):
        return f"select distinct tid, cast(tid % {int(split[3:])} as varchar) as part_id from base"
    return PARTS[split]


def enum(view: str, split: str | None = None, max_len: int | None = None, where: str = "true") -> str:
    """CTEs base, tx (tid, item, part_id), subs (a row for each subset of each basket)."""
    depth = f" and e.pattern_len < {max_len}" if max_len else ""
    part = "select tid, item, '' as part_id from base" if split is None else "select base.tid, item, k.part_id from base join keys k on k.tid = base.tid"
    keys = "" if split is None else f", keys as ({part_sql(split)})"
    return f"""with recursive base as (select * from ({VIEWS[view]}) where {where}){keys}, tx as ({part}),
    subs as (select tid, part_id, item as pattern, 1 as pattern_len, item as last from tx
      union all select e.tid, e.part_id, e.pattern || '|' || t.item, e.pattern_len + 1, t.item
      from subs e join tx t on t.tid = e.tid and t.item > e.last{depth})"""


COUNTS = "counts as (select pattern, pattern_len, count(*) as support from subs group by 1, 2)"


def top_of(counts: str, n: int, min_len: int = 2, extra: str = "") -> str:
    """CTE nth and the tie-inclusive top n of a counted CTE."""
    return f"""nth as (select coalesce((select support from {counts} where pattern_len >= {min_len} order by support desc limit 1 offset {n - 1}), 0) as nth)
    select pattern, cast(pattern_len as integer) as pattern_len, cast(support as bigint) as support{extra} from {counts}, nth where support >= nth"""


def topn(view: str, n: int, min_len: int = 2, where: str = "true", scale: int = 1, max_len: int | None = None) -> str:
    counts = COUNTS if scale == 1 else f"counts as (select pattern, pattern_len, count(*) * {scale} as support from subs group by 1, 2)"
    return f"{enum(view, where=where, max_len=max_len)}, {counts}, {top_of('counts', n, min_len)}"


def frequent(view: str, min_abs: int, max_len: int | None = None) -> str:
    return f"{enum(view, max_len=max_len)}, {COUNTS} select pattern, cast(pattern_len as integer) as pattern_len, cast(support as bigint) as support from counts where support >= {min_abs}"


def strict_topn(view: str, n: int, min_len: int = 2) -> str:
    return f"""{enum(view)}, {COUNTS}, nth as (select coalesce((select support from counts where pattern_len >= {min_len} order by support desc limit 1 offset {n - 1}), 0) as nth)
    select pattern, cast(pattern_len as integer) as pattern_len, cast(support as bigint) as support from counts, nth where support > nth or (pattern_len >= {min_len} and support = nth)"""


def premine_lb(view: str, n: int, length: int, min_len: int = 2) -> str:
    return f"""{enum(view, max_len=length)}, {COUNTS}
    select '' as part_id, cast(coalesce((select support from counts where pattern_len between {min_len} and {length} order by support desc limit 1 offset {n - 1}), 1) as bigint) as start"""


def local_ctes(view: str, split: str, n: int, min_len: int = 2, floor: int = 1, max_len: int | None = None, min_rows: int = 0) -> str:
    """CTEs loc (all local supports from floor), edges (part_id, nth), local (local top n), sizes."""
    skipped = f"case when s.size < {min_rows} then s.size + 1 else " if min_rows else ""
    return f"""{enum(view, split, max_len)}, {COUNTS},
    loc as (select part_id, pattern, pattern_len, count(*) as support from subs group by 1, 2, 3 having count(*) >= {floor}),
    placed as (select *, row_number() over (partition by part_id order by support desc) as place from loc where pattern_len >= {min_len}),
    sizes as (select part_id, count(distinct tid) as size from tx group by 1),
    edges as (select s.part_id, s.size, p.support as nth, {skipped}greatest(coalesce(p.support, {floor}), {floor}){" end" if min_rows else ""} as edge from sizes s left join placed p on p.part_id = s.part_id and p.place = {n}),
    local as (select l.* from loc l join edges e using (part_id) where l.support >= coalesce(e.nth, 0) and e.size >= {min_rows}),
    bound as (select cast(sum(edge - 1) as bigint) as miss_bound from edges)"""


def guarded(view: str, split: str, n: int, min_len: int = 2, floor: int = 1, fetch: int | None = None, max_len: int | None = None, min_rows: int = 0) -> str:
    return f"""{local_ctes(view, split, fetch or n, min_len, floor, max_len, min_rows)},
    merged as (select c.pattern, c.pattern_len, c.support, count(distinct l.part_id) as parts_seen from counts c join local l on l.pattern = c.pattern group by 1, 2, 3),
    {top_of("merged", n, min_len, ", cast(rank() over (order by support desc) as integer) as rank, support > (select miss_bound from bound) as guaranteed, (select miss_bound from bound) as miss_bound, cast(parts_seen as integer) as parts_seen")}"""


def naive(view: str, split: str, n: int, min_len: int = 2) -> str:
    return f"""{local_ctes(view, split, n, min_len)},
    merged as (select pattern, pattern_len, sum(support) as support from local group by 1, 2), {top_of("merged", n, min_len)}"""


def bounds(view: str, split: str, n: int, min_len: int = 2, floor: int = 1) -> str:
    return f"""{local_ctes(view, split, n, min_len, floor)}
    select part_id, cast(size as bigint) as size, cast(edge as bigint) as edge, cast(edge - 1 as bigint) as share from edges"""


def round_two(view: str, split: str, n: int, min_len: int = 2) -> str:
    return f"""{local_ctes(view, split, n, min_len)},
    merged as (select * from counts where pattern in (select pattern from local)),
    lb as (select coalesce((select support from merged where pattern_len >= {min_len} order by support desc limit 1 offset {n - 1}), 1) as lb)
    select part_id, cast(size as bigint) as size, cast(lb as bigint) as round1_lb, cast(greatest(1, (lb * size + (select sum(size) from sizes) - 1) // (select sum(size) from sizes)) as bigint) as least from sizes, lb"""


def safe_factors(view: str, split: str, n: int, factors: list[tuple[str, int]], min_len: int = 2, floor: int = 1) -> str:
    values = ", ".join(f"('{a}', {f})" for a, f in factors)
    return f"""{local_ctes(view, split, factors[-1][1], min_len, floor)},
    f as (select * from (values {values}) f(alpha, wanted)),
    each as (select f.alpha, f.wanted, s.part_id, greatest(coalesce(p.support, {floor}), {floor}) as edge from f cross join sizes s left join placed p on p.part_id = s.part_id and p.place = f.wanted),
    merged as (select * from counts where pattern in (select pattern from local)),
    last as (select coalesce((select support from merged where pattern_len >= {min_len} order by support desc limit 1 offset {n - 1}), 0) as nth)
    select alpha, cast(wanted as integer) as wanted, cast(sum(edge - 1) as bigint) as miss_bound, cast(any_value(nth) as bigint) as nth_support, any_value(nth) > sum(edge - 1) as safe from each, last group by alpha, wanted"""


def quality(view: str, split: str, n: int, min_len: int = 2, floor: int = 1, max_len: int | None = None) -> str:
    return f"""{local_ctes(view, split, n, min_len, floor, max_len)},
    merged as (select * from counts where pattern in (select pattern from local)),
    m_nth as (select coalesce((select support from merged where pattern_len >= {min_len} order by support desc limit 1 offset {n - 1}), 0) as nth),
    top as (select merged.* from merged, m_nth where support >= nth),
    e_nth as (select coalesce((select support from counts where pattern_len >= {min_len} order by support desc limit 1 offset {n - 1}), 0) as nth),
    exact as (select counts.* from counts, e_nth where support >= nth)
    select (select miss_bound from bound) as miss_bound, cast(nullif((select nth from m_nth), 0) as bigint) as nth_support,
      cast((select count(*) from top where support <= (select miss_bound from bound)) as bigint) as uncertain, (select count(*) from top) as overall,
      (select count(*) from top where pattern not in (select pattern from exact)) as wrong, (select count(*) from exact where pattern not in (select pattern from top)) as missed,
      (select count(*) from merged) as candidates, (select count(*) from local) as local_rows,
      cast((select count(*) from merged) * (select count(*) from sizes) - (select count(*) from local) as bigint) as missing"""


def partition_minsup(view: str, split: str, share: str, floor: int = 1, min_rows: int = 0) -> str:
    return f"""{enum(view, split)}, {COUNTS},
    sizes as (select part_id, count(distinct tid) as size from tx group by 1),
    loc as (select part_id, pattern, count(*) as support from subs group by 1, 2),
    local as (select distinct pattern from loc join sizes using (part_id) where size >= {min_rows} and support >= greatest(ceil(cast({share} as decimal(20,10)) * size), {floor}))
    select pattern, cast(pattern_len as integer) as pattern_len, cast(support as bigint) as support from counts
    where pattern in (select pattern from local) and support >= (select ceil(cast({share} as decimal(20,10)) * sum(size)) from sizes)"""


def longer(view: str, min_abs: int, same_support: bool) -> str:
    """Frequent patterns without a longer frequent one (of the same support)."""
    same = "and p.support = c.support" if same_support else ""
    return f"""{enum(view)}, {COUNTS}, f as (select *, string_split(pattern, '|') as ids from counts where support >= {min_abs})
    select pattern, cast(pattern_len as integer) as pattern_len, cast(support as bigint) as support from f c
    where not exists (select 1 from f p where p.pattern_len = c.pattern_len + 1 {same} and list_has_all(p.ids, c.ids))"""


def rules(view: str, min_abs: int, min_confidence: float) -> str:
    return f"""{enum(view, max_len=3)}, {COUNTS}, f as (select pattern, pattern_len, support, string_split(pattern, '|') as ids from counts where support >= {min_abs}),
    n as (select count(distinct tid) as n from tx),
    r as (select array_to_string(list_filter(ids, lambda x: x <> item), '|') as antecedent, item as consequent, support
      from (select ids, support, unnest(ids) as item from f where pattern_len > 1)),
    j as (select antecedent, consequent, r.support, r.support / a.support as conf, a.support as a, c.support as c, n from r join f a on a.pattern = antecedent join f c on c.pattern = consequent, n)
    select antecedent, consequent, cast(support as bigint) as support, round(conf, 6) as confidence, round(conf / (c / n), 6) as lift,
      round(support / n - (a / n) * (c / n), 6) as leverage, case when conf < 1 then round((1 - c / n) / (1 - conf), 6) end as conviction from j where round(conf, 6) >= {min_confidence}"""
