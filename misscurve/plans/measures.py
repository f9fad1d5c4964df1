"""Queries of the accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from misscurve.functions.windows import below, draw_sql
from misscurve.operators import baselines as B
from misscurve.operators import exact as X
from misscurve.operators import histogram as H
from misscurve.operators import measures as M
from misscurve.operators import sampling as P
from misscurve.operators import solver as V
from misscurve.plans import sql as Q
from misscurve.plans.baselines import _LADDER, laddered
from misscurve.plans.methods import rounded, sized, wss_of
from misscurve.plans.samplers import _PEAK, _RANDOM
from misscurve.registry import query
from misscurve.sources import traces as TR

_SIZES = Q.sizes(Q.WSS)
_ERR = (Q.hist("T1"), Q.DENSE, Q.DEPTHS, _SIZES, Q.EVICT, Q.CURVE, Q.EXACT, "er as (select k.c, abs(k.miss_ratio - ex.misses / ex.n) as abs_err from k join ex on ex.c = k.c)")


def errors(spark, d):
    trace = TR.events(spark, d)
    model = V.miss_curve(H.histogram_of(trace), "all", most=wss_of(trace))
    return M.absolute_errors(model, X.exact_curve(X.stack_depths(trace), sized(trace)))


def forward_errors(spark, d):
    trace = TR.events(spark, d)
    curve = B.forward_reuse_curve(H.reuse_times(trace, "forward"), sized(trace), B.cold_share(trace))
    return M.absolute_errors(curve, X.exact_curve(X.stack_depths(trace), sized(trace)))


@query("err_abs", Q.select(*_ERR, "select c, round(abs_err, 9) as abs_err from er"))
def err_abs(spark, d):
    return rounded(errors(spark, d), "abs_err", digits=9).drop("program")


@query("err_mae", Q.select(*_ERR, "select round(avg(abs_err), 9) as mae, round(max(abs_err), 9) as max_err from er"))
def err_mae(spark, d):
    return rounded(M.mean_error(errors(spark, d)), "mae", "max_err", digits=9).drop("program")


def own_sizes(traces):
    """(program, c) for all sizes up to each program's working set."""
    return X.working_set_size(traces).select("program", F.explode(F.sequence(F.lit(0).cast("long"), "m")).alias("c"))


def log_sizes(traces, parts=32):
    """(program, c): the whole sizes on a log grid, so many to each doubling, up to each program's working set."""
    m = X.working_set_size(traces).select("program", "m")
    steps = F.sequence(F.lit(0), F.ceil(F.log2(F.col("m").cast("double")) * parts).cast("int"))
    c = F.least(F.floor(F.pow(F.lit(2.0), F.col("_i") / parts)).cast("long"), F.col("m"))
    rows = m.select("program", "m", F.explode(steps).alias("_i")).select("program", c.alias("c"))
    return rows.unionByName(m.select("program", F.lit(0).cast("long").alias("c"))).distinct()


def _two(spark, d):
    """Errors of two traces, T1 and T5, each over its own sizes."""
    traces = TR.all_of([TR.events(spark, d), TR.lineitem(spark, d, "l_suppkey", program="T5")])
    sizes = own_sizes(traces)
    return traces, M.mean_error(M.absolute_errors(V.miss_curve(H.histogram_of(traces), sizes), X.exact_curve(X.stack_depths(traces), sizes)))


@query("err_mean")
def err_mean(spark, d):
    return M.arithmetic_mean(_two(spark, d)[1])


@query("err_weighted")
def err_weighted(spark, d):
    traces, maes = _two(spark, d)
    return M.weighted_mean(maes, X.working_set_size(traces))


@query("err_cdf", Q.select(*_ERR, "select bin::bigint as bin, round(max(share), 9) as share from (select ceil(round(abs_err / 0.001, 6)) as bin, cume_dist() over (order by ceil(round(abs_err / 0.001, 6))) as share from er) group by bin"))
def err_cdf(spark, d):
    return rounded(M.error_cdf(errors(spark, d)), "share", digits=9)


@query("err_quantile", Q.select(*_ERR, "select round(quantile_cont(abs_err, 0.9), 9) as quantile, round(avg((abs_err < 0.005)::int), 9) as share from er"))
def err_quantile(spark, d):
    e = errors(spark, d)
    return rounded(M.error_quantile(e).crossJoin(M.share_below(e, 0.005)), "quantile", "share", digits=9)


@query("err_gain")
def err_gain(spark, d):
    return M.accuracy_gain(errors(spark, d), forward_errors(spark, d))


@query("space_monitor", Q.select(*_RANDOM, _PEAK, "select max(live)::bigint as peak, max(live)::bigint * 24 as bytes from (select sum(x) over (order by moment) as live from ch)"))
def space_monitor(spark, d):
    trace = TR.events(spark, d)
    return M.monitor_bytes(P.monitor_size(P.sample_random(trace, 0.1), trace.count())).drop("program")


@query("space_ladder", Q.select(*_LADDER, "select max(live) as peak, max(live) * 4096 as bytes from (select batch, count(*) as live from v group by batch)"))
def space_ladder(spark, d):
    return M.ladder_bytes(B.ladder_values(B.batches(*laddered(spark, d))), 4096)


@query("space_ladder_pruned")
def space_ladder_pruned(spark, d):
    return M.ladder_bytes(B.prune(B.ladder_values(B.batches(*laddered(spark, d))), 0.1), 4096)


@query("space_hist", Q.select(Q.times("T6"), "b as (select case when rt < 256 then rt else (rt >> (length(bin(rt)) - 9)::int) << (length(bin(rt)) - 9)::int end as rt from rt)", "select count(*) as bins, count(*) * 8 as bytes from (select distinct rt from b)"))
def space_hist(spark, d):
    return M.histogram_bytes(H.bin_histogram(H.reuse_times(TR.lineitem(spark, d, "l_orderkey")))).drop("program")


_SUM = ", ".join(f"x{k} as (select {k} as k, t, lead(t) over (partition by block order by t) - t as frt from ({Q.TRACES[p]})), s{k} as (select *, (select count(*) from x{k}) as n from x{k} where {draw_sql(1, 't')} < {below(0.1)}), c{k} as (select moment, sum(x) as x from (select t as moment, 1 as x from s{k} union all select t + coalesce(frt, n), -1 from s{k}) group by moment), p{k} as (select max(live) as peak from (select sum(x) over (order by moment) as live from c{k}))" for k, p in enumerate(("T1", "T3")))


@query("space_sum", f"with {_SUM} select ((select peak from p0) + (select peak from p1))::bigint * 24 as bytes")
def space_sum(spark, d):
    """Bytes of the monitoring sets of all traces together, without the histograms; coin samples of T1 and T3."""
    out = None
    for trace in (TR.events(spark, d), TR.orders(spark, d)):
        part = M.monitor_bytes(P.monitor_size(P.sample_random(trace, 0.1, mode="coin"), trace.count()))
        out = part if out is None else out.unionByName(part)
    return out.agg(F.sum("bytes").alias("bytes"))


@query("wss_ratio", Q.select(Q.trace("T6"), "select round(count(distinct block)::double / count(*), 9) as ratio from tr"))
def wss_ratio(spark, d):
    return rounded(B.cold_share(TR.lineitem(spark, d, "l_orderkey")).select(F.col("kappa").alias("ratio")), "ratio", digits=9)


@query("curve_knee", Q.select(Q.hist("T1"), Q.DENSE, _SIZES, Q.EVICT, Q.CURVE, "x as (select c, round(lag(miss_ratio) over (order by c) - miss_ratio, 12) as d from k)", "select c, round(d, 9) as fall from x where d = (select max(d) from x) order by c limit 1"))
def curve_knee(spark, d):
    return rounded(M.knee(V.miss_curve(H.histogram_of(TR.events(spark, d)), "all", most=wss_of(TR.events(spark, d)))).withColumnRenamed("drop", "fall"), "fall", digits=9).drop("program")
