"""Pieces of DuckDB SQL for the oracles.

They take another way than the Spark plans: tails and areas are dense, one row for each tick, and depths come
from a range join.
"""

from __future__ import annotations

LINE = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey"
TRACES = {
    "T1": "select row_number() over (order by ts, event_id) - 1 as t, user_id as block from events",
    "T2": "select row_number() over (order by ts, event_id) - 1 as t, (props->>'$.k')::bigint as block from events",
    "T3": "select row_number() over (order by o_orderdate, o_orderkey) - 1 as t, o_custkey as block from orders",
    "T4": f"select row_number() over (order by {LINE}) - 1 as t, l_partkey as block from lineitem",
    "T5": f"select row_number() over (order by {LINE}) - 1 as t, l_suppkey as block from lineitem",
    "T6": f"select row_number() over (order by {LINE}) - 1 as t, l_orderkey as block from lineitem",
    "T7": "select row_number() over (order by l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 as t, l_partkey // 16 as block from lineitem",
    "example": "select * from (values (0,1),(1,2),(2,3),(3,4),(4,1),(5,4),(6,1),(7,2),(8,1),(9,3),(10,5),(11,4)) x(t, block)",
}


def trace(name: str) -> str:
    return f"tr as ({TRACES.get(name, name)})"


def times(name: str) -> str:
    return trace(name) + """,
rt as (select t, block, t - lag(t) over (partition by block order by t) as rt, lead(t) over (partition by block order by t) - t as frt from tr)"""


def hist(name: str, column: str = "rt") -> str:
    return times(name) + f""",
h as (select {column} as rt, count(*) as cnt from rt group by 1)"""


#: from h (rt, cnt): a (t, survivors, n, area_n) for t = 0 .. largest reuse time
DENSE = """nn as (select sum(cnt) as n from h),
fin as (select rt, sum(cnt) as cnt from h where rt is not null group by rt),
d as (select r.t from range(0, (select coalesce(max(rt), 0) + 1 from fin)) r(t)),
s as (select d.t, n - coalesce(sum(fin.cnt) over (order by d.t), 0) as survivors, n from d left join fin on fin.rt = d.t cross join nn),
a as (select t, survivors, n, coalesce(sum(survivors) over (order by t rows between unbounded preceding and 1 preceding), 0) as area_n from s)"""


#: the working set of the trace tr
WSS = "(select count(distinct block) from tr)"


def sizes(most: str | int) -> str:
    return f"sz as (select r.c from range(0, {most} + 1) r(c))"


EVICT = """e as (
  select x.c, a.survivors, a.n, a.t + case when a.survivors > 0 then (x.cn - a.area_n)::double / a.survivors when x.cn = a.area_n then 0.0 end as evict_time
  from (select c, c * n as cn from sz cross join nn) x asof join a on x.cn >= a.area_n)"""
EVICT_INTEGER = """e as (
  select c, survivors, n, t as evict_time from (
    select x.c, min(a.t) as et from (select c, c * n as cn from sz cross join nn) x join a on a.area_n >= x.cn group by x.c) y
  join a on a.t = y.et)"""
CURVE = "k as (select c, case when evict_time is null then 0 else survivors end::bigint as misses, n::bigint as n, case when evict_time is null then 0 else survivors end::double / n as miss_ratio from e)"
#: from tr: depth of each access by a range join
DEPTHS = """us as (select t, block, lag(t) over (partition by block order by t) as prev, lead(t) over (partition by block order by t) as nxt from tr),
dp as (select a.t, a.block, case when a.prev is not null then count(b.t) + 1 end as depth from us a left join us b on b.t > a.prev and b.t < a.t and (b.nxt is null or b.nxt > a.t) group by a.t, a.block, a.prev)"""
EXACT = "ex as (select c, (select count(*) from dp) - (select count(*) from dp where depth <= sz.c) as misses, (select count(*) from dp) as n from sz)"


def select(*parts: str) -> str:
    return "with " + ",\n".join(parts[:-1]) + "\n" + parts[-1]
