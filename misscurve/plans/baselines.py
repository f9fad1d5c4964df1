"""Queries of the baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from misscurve.functions.windows import below, draw_sql
from misscurve.operators import baselines as B
from misscurve.operators import exact as X
from misscurve.operators import histogram as H
from misscurve.operators import measures as M
from misscurve.operators import sampling as P
from misscurve.plans import sql as Q
from misscurve.plans.methods import rounded, sized
from misscurve.plans.samplers import points_sql
from misscurve.registry import query
from misscurve.sources import traces as TR

_FORWARD = (
    "h as (select frt as rt, count(*) as cnt from {src} where frt is not null group by 1)",
    Q.DENSE,
    Q.sizes(Q.WSS),
    "kp as (select count(distinct block)::double / count(*) as kappa from tr)",
    "select sz.c, round((1 - kappa) * (n - coalesce((select sum(fin.cnt) from fin join a on a.t = fin.rt where a.area_n <= sz.c * nn.n), 0))::double / n + kappa, 9) as miss_ratio from sz cross join nn cross join kp",
)


def forward_sql(*start: str, src: str) -> str:
    return Q.select(*start, *[x.replace("{src}", src) for x in _FORWARD])


@query("forward_curve", forward_sql(Q.times("T1"), src="rt"))
def forward_curve(spark, d):
    trace = TR.events(spark, d)
    return rounded(B.forward_reuse_curve(H.reuse_times(trace, "forward"), sized(trace), B.cold_share(trace)), "miss_ratio", digits=9).select("c", "miss_ratio")


@query("forward_sampled", forward_sql(points_sql(0.1, 1), Q.times("T1"), "smp as (select * from rt where t in (select t from pt))", src="smp"))
def forward_sampled(spark, d):
    trace = TR.events(spark, d)
    return rounded(B.forward_reuse_curve(P.sample_random(trace, 0.1), sized(trace), B.cold_share(trace)), "miss_ratio", digits=9).select("c", "miss_ratio")


# -- counter ladder -----------------------------------------------------------------------------

_LADDER = (
    Q.trace("T1"),
    "b as (select *, (t // greatest(1, (select count(*) from tr) // 200))::int as batch from tr)",
    "g as (select s.batch as start, e.batch as batch from (select distinct batch from b) s join (select distinct batch from b) e on e.batch >= s.batch)",
    "v as (select g.start, g.batch, count(distinct b.block)::double as value from g join b on b.batch between g.start and g.batch group by all)",
)


def laddered(spark, d):
    """T1 and the accesses between two counters: 200 batches, whatever the length."""
    trace = TR.events(spark, d)
    return trace, max(1, trace.count() // 200)


@query("ladder_values", Q.select(*_LADDER, "select start, batch, value from v"))
def ladder_values(spark, d):
    return B.ladder_values(B.batches(*laddered(spark, d)))


@query(
    "ladder_exact",
    Q.select(
        *_LADDER,
        "gr as (select start, batch, value, value - coalesce(lag(value) over (partition by start order by batch), 0) as growth from v)",
        "ln as (select batch, count(*) as length from b group by batch)",
        "x as (select gr.*, length, lead(growth) over (partition by batch order by start) as younger, row_number() over (partition by batch order by start) = 1 as first from gr join ln using (batch))",
        "hh as (select value::bigint as depth, coalesce(younger, length) - growth as cnt from x union all select null, growth from x where first)",
        Q.sizes(Q.WSS),
        "select c, round(1 - coalesce((select sum(cnt) from hh where depth <= sz.c), 0) / (select sum(cnt) from hh), 9) as miss_ratio from sz",
    ),
)
def ladder_exact(spark, d):
    trace, step = laddered(spark, d)
    return rounded(B.counter_ladder(trace, step, sized(trace)), "miss_ratio", digits=9)


@query("ladder_hll")
def ladder_hll(spark, d):
    trace, step = laddered(spark, d)
    return B.counter_ladder(trace, step, sized(trace), counter="hll")


@query("ladder_pruned")
def ladder_pruned(spark, d):
    return B.prune(B.ladder_values(B.batches(*laddered(spark, d))), 0.02)


def _preset(spark, d, preset):
    """Sketches, started by accesses (200 or 500 of them over the trace) and by time, pruned."""
    share, seconds, delta = B.PRESETS[preset]
    events = TR.table(spark, d, "events").select("event_id", F.col("ts"))
    trace = TR.events(spark, d).join(events, F.col("t") == F.col("event_id")).drop("event_id")
    return B.counter_ladder(trace, max(1, trace.count() // (10 * share)), sized(trace), counter="hll", delta=delta, seconds=seconds)


@query("ladder_high")
def ladder_high(spark, d):
    return _preset(spark, d, "high")


@query("ladder_low")
def ladder_low(spark, d):
    return _preset(spark, d, "low")


# -- hashed spatial sampling --------------------------------------------------------------------


def spatial_sql(keep: str, share: str, extra: str = "") -> str:
    return Q.select(
        f"tr0 as ({Q.TRACES['T3']})",
        keep,
        Q.DEPTHS,
        f"hh as (select depth, count(*)::double as cnt from dp group by depth{extra})",
        Q.sizes(1500),
        f"select c, round(1 - coalesce((select sum(cnt) from hh where depth <= floor(sz.c * {share})), 0) / (select sum(cnt) from hh), 9) as miss_ratio from sz",
    )


_KEEP = f"tr as (select * from tr0 where {draw_sql(7, 'block')} < {below(0.25)})"


@query("spatial_rate", spatial_sql(_KEEP, "0.25::double"))
def spatial_rate(spark, d):
    trace = TR.orders(spark, d)
    return rounded(B.spatial_curve(trace, sized(trace, 1500), rate=0.25), "miss_ratio", digits=9).drop("program")


@query("spatial_size", spatial_sql(f"bound as (select max(h) as b from (select distinct {draw_sql(7, 'block')} as h from tr0 order by h limit 129))" + f",\ntr as (select tr0.* from tr0, bound where {draw_sql(7, 'block')} < b)", "((select b from bound) / 4294967296.0::double)"))
def spatial_size(spark, d):
    trace = TR.orders(spark, d)
    return rounded(B.spatial_curve(trace, sized(trace, 1500), size=128), "miss_ratio", digits=9).drop("program")


@query("spatial_adj", spatial_sql(_KEEP, "0.25::double", " union all select 1, (select count(*) from tr0) * 0.25::double - (select count(*) from tr)"))
def spatial_adj(spark, d):
    trace = TR.orders(spark, d)
    return rounded(B.spatial_curve(trace, sized(trace, 1500), rate=0.25, adjust=True), "miss_ratio", digits=9).drop("program")


@query("mini_sim")
def mini_sim(spark, d):
    return B.mini_sim(TR.orders(spark, d), 0.25, [100, 400, 800, 1200], "fifo").drop("program")


@query("mini_sim_adaptive")
def mini_sim_adaptive(spark, d):
    """Adaptive replacement, scaled down and in full size."""
    trace, sizes = TR.orders(spark, d), [100, 400, 800, 1200]
    full = X.simulate(trace, sizes, "adaptive").select("program", "c", F.expr("misses / n").alias("full_size"))
    return B.mini_sim(trace, 0.25, sizes, "adaptive").join(full, ["program", "c"]).drop("program")


# -- footprints ---------------------------------------------------------------------------------

_GAPS = """gp as (select t - lag(t) over (partition by block order by t) as gap from tr union all select min(t) + 1 from tr group by block union all select (select max(t) from tr) - max(t) + 1 from tr group by block),
sc as (select count(*) as n, count(distinct block) as m from tr)"""
_FP = "fp as (select w, (m * (n - w + 1) - coalesce((select sum(gap - w) from gp where gap > w), 0))::bigint as total, (n - w + 1)::bigint as windows from (select r.w from range(1, 301) r(w)) cross join sc)"


def _windows(trace, most):
    return trace.select("program").distinct().select("program", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(most).cast("long"))).alias("w"))


@query("footprint", Q.select(Q.trace("T1"), _GAPS, _FP, "select w, total, windows, round(total::double / windows, 6) as fp from fp"))
def footprint(spark, d):
    trace = TR.events(spark, d)
    return rounded(B.footprint(trace, _windows(trace, 300)), "fp").drop("program")


@query("footprint_windows", Q.select(Q.trace("T1"), "u as (select t, lag(t) over (partition by block order by t) as prev from tr)", "sc as (select count(*) as n from tr)", "select w.w, count(*)::bigint as total, any_value(n) - w.w + 1 as windows from range(1, 13) w(w) join range(0, 12) k(k) on k.k < w.w cross join sc join u on u.t - k.k >= 0 and u.t - k.k + w.w <= n and (prev is null or prev < u.t - k.k) group by w.w"))
def footprint_windows(spark, d):
    """The closed form against the count of every window of the user trace: a block counts in a window at its first use there."""
    trace = TR.events(spark, d)
    return B.footprint(trace, _windows(trace, 12)).select("w", "total", "windows")


@query("footprint_curve", Q.select(Q.trace("T1"), _GAPS, _FP, "select w, round(total::double / windows, 6) as c, round(nx - total::double / windows, 6) as miss_ratio from (select w, total, windows, lead(total::double / windows) over (order by w) as nx from fp) where nx is not null"))
def footprint_curve(spark, d):
    trace = TR.events(spark, d)
    return rounded(B.footprint_curve(B.footprint(trace, _windows(trace, 300))), "c", "miss_ratio").drop("program")


BURST, HIBERNATION = 300, 9
_BURST = f"""bt as (select t // {BURST * (1 + HIBERNATION)} as b, t, block from tr where t % {BURST * (1 + HIBERNATION)} < {BURST}),
wh as (select b, min(t) as lo, max(t) as hi, count(distinct block) as m from bt group by b having count(*) = {BURST}),
gp as (select b, t - lag(t) over (partition by b, block order by t) as gap from bt union all select b, min(t) - any_value(lo) + 1 from bt join wh using (b) group by b, block union all select b, any_value(hi) - max(t) + 1 from bt join wh using (b) group by b, block)"""


@query("burst_footprint", Q.select(Q.trace("T1"), _BURST, f"f as (select wh.b, w.w, wh.m - coalesce((select sum(gap - w.w) from gp where gp.b = wh.b and gap > w.w), 0)::double / ({BURST} - w.w + 1) as fp from wh cross join (select unnest([1, 10, 50, 100, 300])::bigint as w) w)", "select w, round(avg(fp), 6) as fp from f group by w"))
def burst_footprint(spark, d):
    return rounded(B.burst_footprint(TR.events(spark, d), BURST, HIBERNATION, [1, 10, 50, 100, 300, 400]), "fp").drop("program")


@query("burst_length", Q.select(Q.trace("T1"), "select (count(distinct block) * 100)::bigint as accesses from tr"))
def burst_length(spark, d):
    """Accesses that a burst needs to fill a cache of the user trace's working set at a miss ratio of 1 %."""
    m = TR.table(spark, d, "events").agg(F.count_distinct("user_id").alias("m"))
    return m.select(B.burst_accesses(F.col("m"), 0.01).alias("accesses"))


@query("curve_reach", Q.select(Q.trace("T1"), _BURST, f"f as (select wh.b, wh.m - coalesce((select sum(gap - {BURST}) from gp where gp.b = wh.b and gap > {BURST}), 0)::double as fp from wh)", "select round(avg(fp), 6) as burst_reach, (select count(distinct block) from tr) as sampled_reach from f"))
def curve_reach(spark, d):
    """The largest size that a burst's footprint covers, and that of the whole trace."""
    trace = TR.events(spark, d)
    burst = B.burst_footprint(trace, BURST, HIBERNATION, [1, BURST]).select("program", F.col("fp").alias("c"))
    whole = X.working_set_size(trace).select("program", F.col("m").alias("sampled_reach"))
    return rounded(M.reach(burst).join(whole, "program").select(F.col("reach").alias("burst_reach"), "sampled_reach"), "burst_reach")
