"""Queries of the samplers and of phases."""

from __future__ import annotations

from pyspark.sql import functions as F

from misscurve.functions.windows import below, draw_sql
from misscurve.operators import histogram as H
from misscurve.operators import sampling as P
from misscurve.operators import solver as V
from misscurve.plans import sql as Q
from misscurve.plans.methods import longs, rounded
from misscurve.registry import query
from misscurve.sources import traces as TR

RATE = 0.1
N_EVENTS = "(select count(*) from events)"
GRID = [0, 1, 5, 10, 20, 40, 80, 120, 150]
IN_GRID = "(0, 1, 5, 10, 20, 40, 80, 120, 150)"
_HIST = "select frt as rt, count(*) as cnt from smp group by 1"


def points_sql(rate: float, seed: int, n: str = N_EVENTS) -> str:
    """points() in SQL."""
    length, widest = int(P.CHUNK_POINTS / rate), max(1, int(2 / rate) - 1)
    gap = f"1 + {draw_sql(seed, "(chunk || '/' || i)")} % {widest}"
    return f"""gp as (select chunk, i, {gap} as gap from (select c as chunk from range(0, ({n} + {length - 1}) // {length}) r(c)) cross join range(0, {2 * P.CHUNK_POINTS}) g(i)),
pt as (select chunk * {length} + inside as t from (select chunk, sum(gap) over (partition by chunk order by i) - 1 as inside from gp) where inside < {length} and chunk * {length} + inside < {n})"""


def sampled(where: str, name: str = "T1") -> tuple[str, str]:
    return Q.times(name), f"smp as (select * from rt where {where})"


@query("samp_address", Q.select(*sampled(f"{draw_sql(1, 'block')} < {below(RATE)}", "T3"), _HIST))
def samp_address(spark, d):
    return P.sample_histogram(P.sample_addresses(TR.orders(spark, d), RATE)).drop("program")


@query("samp_fixed", Q.select(*sampled("t % 10 = 3"), _HIST))
def samp_fixed(spark, d):
    return P.sample_histogram(P.sample_fixed(TR.events(spark, d), 10, 3)).drop("program")


_RANDOM = (points_sql(RATE, 1), *sampled("t in (select t from pt)"))


@query("samp_random", Q.select(*_RANDOM, _HIST))
def samp_random(spark, d):
    return P.sample_histogram(P.sample_random(TR.events(spark, d), RATE)).drop("program")


@query("samp_coin", Q.select(*sampled(f"{draw_sql(1, 't')} < {below(RATE)}"), _HIST))
def samp_coin(spark, d):
    return P.sample_histogram(P.sample_random(TR.events(spark, d), RATE, mode="coin")).drop("program")


@query("samp_reservoir", Q.select(*_RANDOM, f"res as (select * from smp order by {draw_sql(1_000_004, 't')}, t limit 256)", "select frt as rt, count(*) as cnt from res group by 1"))
def samp_reservoir(spark, d):
    return P.sample_histogram(P.sample_reservoir(TR.events(spark, d), RATE, 256)).drop("program")


@query("samp_cold", Q.select(*_RANDOM, "select count(*) as samples, count(*) filter (where frt is null) as cold from smp"))
def samp_cold(spark, d):
    s = P.sample_random(TR.events(spark, d), RATE)
    return s.agg(F.count("*").alias("samples"), F.count_if(F.col("rt").isNull()).alias("cold"))


@query("samp_cold_first", Q.select(*_RANDOM, "x as (select frt as rt from smp where frt is not null union all select null from smp where rt is null)", "select rt, count(*) as cnt from x group by rt"))
def samp_cold_first(spark, d):
    trace = TR.events(spark, d)
    return P.first_use_histogram(trace, P.sample_random(trace, RATE)).drop("program")


def _run_curves(by, kind):
    """Curves of the histograms h (by, seed, rt, cnt) of many runs."""
    return f"""nn as (select {by}, seed, sum(cnt) as n, max(rt) as top from h group by all),
d as (select {by}, seed, n, unnest(range(0, coalesce(top, 0) + 1)) as t from nn),
s as (select d.{by}, d.seed, d.t, n, n - coalesce(sum(h.cnt) over (partition by d.{by}, d.seed order by d.t), 0) as survivors from d left join h on h.{by} = d.{by} and h.seed = d.seed and h.rt = d.t),
a as (select *, coalesce(sum(survivors) over (partition by {by}, seed order by t rows between unbounded preceding and 1 preceding), 0) as area_n from s),
z as (select {by}, seed, c, c * n as cn from nn cross join (select unnest({GRID}) as c))
select z.{by}::{kind} as {by}, z.seed::int as seed, z.c::bigint as c, case when a.survivors = 0 and z.cn > a.area_n then 0 else a.survivors end::bigint as misses, a.n::bigint as n
from z asof join a on a.{by} = z.{by} and a.seed = z.seed and z.cn >= a.area_n"""


def _runs(rates, seeds, name="T1"):
    """Coin samples of all rates and seeds and their curves, by dense tails for each run."""
    runs = ", ".join(f"({r}, {below(r)}, {s})" for r in rates for s in seeds)
    return f"""with {Q.times(name)},
runs(rate, bound, seed) as (values {runs}),
h as (select rate, seed, frt as rt, count(*) as cnt from rt cross join runs where {draw_sql('seed', 't')} < bound group by all),
{_run_curves("rate", "double")}"""


@query("samp_sweep", _runs((0.1, 0.01), (1, 2)))
def samp_sweep(spark, d):
    return longs(P.sweep(TR.events(spark, d), (0.1, 0.01), (1, 2), GRID)).select("rate", "seed", "c", "misses", "n")


def _reservoirs(rate, ks, seeds, name="T1"):
    """Coin samples of all seeds ranked by priority; a reservoir holds the first k."""
    return f"""with {Q.times(name)},
seeds(seed) as (values {", ".join(f"({x})" for x in seeds)}),
ks(k) as (values {", ".join(f"({k})" for k in ks)}),
pk as (select seed, t, frt, row_number() over (partition by seed order by {draw_sql('(seed + 1000003)', 't')}, t) as place from rt cross join seeds where {draw_sql('seed', 't')} < {below(rate)}),
h as (select k, seed, frt as rt, count(*) as cnt from pk join ks on place <= k group by all),
{_run_curves("k", "int")}"""


@query("samp_sweep_sizes", _reservoirs(0.5, (64, 256, 1024), (1, 2)))
def samp_sweep_sizes(spark, d):
    return longs(P.sweep_reservoirs(TR.events(spark, d), 0.5, (64, 256, 1024), (1, 2), GRID)).select("k", "seed", "c", "misses", "n")


@query("samp_repeat", _runs((0.1,), range(10)))
def samp_repeat(spark, d):
    return longs(P.sweep(TR.events(spark, d), (0.1,), range(10), GRID)).select("rate", "seed", "c", "misses", "n")


_PEAK = f"ch as (select moment, sum(x) as x from (select t as moment, 1 as x from smp union all select t + coalesce(frt, {N_EVENTS}), -1 from smp) group by moment)"


@query("monitor_peak", Q.select(*_RANDOM, _PEAK, "select max(live)::bigint as peak from (select sum(x) over (order by moment) as live from ch)"))
def monitor_peak(spark, d):
    trace = TR.events(spark, d)
    return P.monitor_size(P.sample_random(trace, RATE), trace.count()).drop("program")


def phase_sql(start: str, phase: str, column: str, where: str = "true") -> str:
    n = N_EVENTS
    return f"""with {start},
h as (select floor(({phase}) * 10.0 / {n})::int as phase, {column} as rt, count(*) as cnt from {'smp' if 'smp as' in start else 'rt'} where {where} group by all),
nn as (select phase, sum(cnt) as n, max(rt) as top from h group by phase),
d as (select phase, n, unnest(range(0, coalesce(top, 0) + 1)) as t from nn),
s as (select d.phase, d.t, n, n - coalesce(sum(h.cnt) over (partition by d.phase order by d.t), 0) as survivors from d left join h on h.phase = d.phase and h.rt = d.t),
a as (select *, coalesce(sum(survivors) over (partition by phase order by t rows between unbounded preceding and 1 preceding), 0) as area_n from s),
z as (select phase, c, c * n as cn from nn cross join (select unnest({GRID}) as c)),
k as (select z.c, case when a.survivors = 0 and z.cn > a.area_n then 0 else a.survivors end::double / a.n as r from z asof join a on a.phase = z.phase and z.cn >= a.area_n)
select c::bigint as c, round(avg(r), 6) as miss_ratio from k group by c"""


@query("phase_full", phase_sql(Q.times("T1"), "t", "rt"))
def phase_full(spark, d):
    trace = TR.events(spark, d)
    return rounded(P.phase_curve(trace, 10, trace.count(), GRID), "miss_ratio").drop("program")


@query("phase_forward", phase_sql(Q.times("T1"), "t", "frt"))
def phase_forward(spark, d):
    trace = TR.events(spark, d)
    return rounded(P.phase_curve(trace, 10, trace.count(), GRID, credit="start"), "miss_ratio").drop("program")


@query("phase_sampled", phase_sql(",\n".join(_RANDOM), "t + coalesce(frt, 0)", "frt"))
def phase_sampled(spark, d):
    trace = TR.events(spark, d)
    return rounded(P.sample_phases(trace, 10, trace.count(), RATE, 1, GRID), "miss_ratio").drop("program")


@query("sampled_curve", Q.select(*_RANDOM, f"h as ({_HIST})", Q.DENSE, "sz as (select unnest([0, 1, 5, 10, 20, 40, 80, 120, 150]) as c)", Q.EVICT, Q.CURVE, "select c::bigint as c, misses, n from k"))
def sampled_curve(spark, d):
    return longs(V.miss_curve(P.sample_histogram(P.sample_random(TR.events(spark, d), RATE)), GRID)).select("c", "misses", "n")


@query("binned_curve", Q.select(Q.times("T6"), "b as (select case when rt < 256 then rt else (rt >> (length(bin(rt)) - 9)::int) << (length(bin(rt)) - 9)::int end as rt from rt)", "h as (select rt, count(*) as cnt from b group by rt)", Q.DENSE, Q.sizes(2000), Q.EVICT, Q.CURVE, "select c, misses, n from k"))
def binned_curve(spark, d):
    binned = H.bin_histogram(H.reuse_times(TR.lineitem(spark, d, "l_orderkey")))
    return longs(V.miss_curve(H.unbin(binned), "all", most=2000)).select("c", "misses", "n")
