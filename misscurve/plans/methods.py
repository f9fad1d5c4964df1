"""Queries of the core methods, exact depths and shared caches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from misscurve.operators import corun as S
from misscurve.operators import exact as X
from misscurve.operators import histogram as H
from misscurve.operators import solver as V
from misscurve.plans import sql as Q
from misscurve.registry import query
from misscurve.sources import traces as TR
from misscurve.sources.store import kept

LONG = ("cnt", "survivors", "n", "area_n", "misses", "part_n")


def longs(df: DataFrame, *drop: str) -> DataFrame:
    """Wide decimals as BIGINT, as the tables here are small; without `program`."""
    return df.select(*[F.col(c).cast("long").alias(c) if c in LONG else F.col(c) for c in df.columns if c not in ("program", *drop)])


def rounded(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(F.col(c).cast("double"), digits) for c in columns})


def wss_of(trace: DataFrame) -> int:
    """The largest working set of the trace's programs, the length of their curves."""
    return X.working_set_size(trace).agg(F.max("m")).first()[0] or 0


def sized(df: DataFrame, most: int | None = None) -> DataFrame:
    """(program, c) for c = 0 .. most, or up to the working set of a trace."""
    most = wss_of(df) if most is None else most
    return df.select("program").distinct().select("program", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(most).cast("long"))).alias("c"))


def hist1(spark: SparkSession, d: str) -> DataFrame:
    return H.histogram_of(TR.events(spark, d))


def tail1(spark: SparkSession, d: str) -> DataFrame:
    return V.tail_probability(hist1(spark, d))


H1 = (Q.hist("T1"), Q.DENSE)


@query("trace_events", Q.select(Q.trace("T1"), "select * from tr"))
def trace_events(spark, d):
    return TR.events(spark, d).drop("program")


@query("trace_reads", Q.select(Q.trace("select row_number() over (order by ts, event_id) - 1 as t, user_id as block from events where event_type = 'view'"), "select * from tr"))
def trace_reads(spark, d):
    return TR.events(spark, d, where=F.col("event_type") == "view").drop("program")


@query("clock_lineitem", Q.select(Q.trace("T6"), "select * from tr"))
def clock_lineitem(spark, d):
    return TR.lineitem(spark, d, "l_orderkey").drop("program")


@query("rt_backward", Q.select(Q.times("T3"), "select t, block, rt from rt"))
def rt_backward(spark, d):
    return H.reuse_times(TR.orders(spark, d)).drop("program")


@query("rt_forward", Q.select(Q.times("T3"), "select t, block, frt as rt from rt"))
def rt_forward(spark, d):
    return H.reuse_times(TR.orders(spark, d), "forward").drop("program")


@query("rt_salted", Q.select(Q.times("T5"), "select t, block, rt from rt"))
def rt_salted(spark, d):
    return H.reuse_times(TR.lineitem(spark, d, "l_suppkey"), salt=5000).drop("program")


@query("rth_full", Q.select(Q.hist("T4"), "select rt, cnt from h"))
def rth_full(spark, d):
    return H.histogram_of(TR.lineitem(spark, d)).drop("program")


@query("rth_share", Q.select(Q.hist("T1"), "select rt, cnt, round(cnt / sum(cnt) over (), 9) as share from h"))
def rth_share(spark, d):
    return rounded(H.proportions(hist1(spark, d)), "share", digits=9).drop("program")


_SHIFT = "greatest(length(bin(rt)) - 1 - 8, 0)::int"


@query("rth_binned", Q.select(Q.hist("T6"), f"select (rt >> {_SHIFT}) << {_SHIFT} as bin_lo, (1::bigint << {_SHIFT}) as bin_width, sum(cnt)::bigint as cnt from h group by 1, 2"))
def rth_binned(spark, d):
    return H.bin_histogram(H.reuse_times(TR.lineitem(spark, d, "l_orderkey"))).drop("program")


@query("tail_prob", Q.select(*H1, "select t as t_from, survivors::bigint as survivors, n::bigint as n from a where t = 0 or t in (select rt from fin)"))
def tail_prob(spark, d):
    return longs(tail1(spark, d)).select("t_from", "survivors", "n")


@query("tail_prob_two_level", Q.select(Q.hist("T6"), Q.DENSE, "select t as t_from, survivors::bigint as survivors, area_n::bigint as area_n from a where t = 0 or t in (select rt from fin)"))
def tail_prob_two_level(spark, d):
    return longs(V.tail_probability(H.histogram_of(TR.lineitem(spark, d, "l_orderkey")), width=1000)).select("t_from", "survivors", "area_n")


@query("travel_area", Q.select(*H1, "select t, area_n::bigint as area_n from a where t % 10 = 0"))
def travel_area(spark, d):
    tail = tail1(spark, d)
    most = tail.agg(F.max("t_from")).first()[0]
    ticks = spark.range(0, most + 1, 10).select(F.lit("T1").alias("program"), F.col("id").alias("t"))
    return longs(V.area_at(tail, ticks)).select("t", "area_n")


@query("deceleration", Q.select(*H1, "p as (select r.t as T, 25 as dT from range(0, 200, 5) r(t))", "select p.T::bigint as T, p.dT::bigint as dT, (x.survivors - y.survivors)::bigint as lost, round((x.survivors - y.survivors)::double / x.n, 9) as v from p join a x on x.t = p.T join a y on y.t = p.T + p.dT"))
def deceleration(spark, d):
    pairs = spark.range(0, 200, 5).select(F.lit("T1").alias("program"), F.col("id").alias("T"), F.lit(25).cast("long").alias("dT"))
    return rounded(V.deceleration(tail1(spark, d), pairs), "v", digits=9).drop("program")


@query("area_by_position", Q.select(*H1, Q.sizes(100), Q.EVICT_INTEGER, "select c::bigint as m, (lead(area_n) over (order by c) - area_n)::bigint as part_n from (select e.c, a.area_n from e join a on a.t = e.evict_time) qualify lead(area_n) over (order by c) is not null"))
def area_by_position(spark, d):
    return longs(V.area_by_position(tail1(spark, d), 100))


@query("evict_time", Q.select(*H1, Q.sizes(Q.WSS), Q.EVICT, "select c, round(evict_time, 6) as evict_time from e"))
def evict_time(spark, d):
    tail = tail1(spark, d)
    return rounded(V.eviction_times(tail, V.size_rows(tail, "all", most=wss_of(TR.events(spark, d)))), "evict_time").select("c", "evict_time")


@query("evict_time_integer", Q.select(*H1, Q.sizes(100), Q.EVICT_INTEGER, "select c, evict_time::bigint as evict_time from e"))
def evict_time_integer(spark, d):
    tail = tail1(spark, d)
    return V.eviction_times(tail, V.size_rows(tail, "all", most=100), form="integer").select("c", "evict_time")


_CURVE1 = Q.select(*H1, Q.sizes(Q.WSS), Q.EVICT, Q.CURVE, "select c, misses, n, round(miss_ratio, 9) as miss_ratio from k")


@query("miss_curve", _CURVE1)
def miss_curve(spark, d):
    return longs(rounded(V.miss_curve(hist1(spark, d), "all", most=wss_of(TR.events(spark, d))), "miss_ratio", digits=9))


@query("miss_curve_orders", Q.select(Q.hist("T3"), Q.DENSE, Q.sizes(Q.WSS), Q.EVICT, Q.CURVE, "select c, misses, n, round(miss_ratio, 9) as miss_ratio from k"))
def miss_curve_orders(spark, d):
    return longs(rounded(V.miss_curve(H.histogram_of(TR.orders(spark, d)), "all", most=wss_of(TR.orders(spark, d))), "miss_ratio", digits=9))


@query("miss_curve_integer", Q.select(*H1, Q.sizes(100), Q.EVICT_INTEGER, Q.CURVE, "select c, misses, n from k"))
def miss_curve_integer(spark, d):
    return longs(V.miss_curve(hist1(spark, d), "all", most=100, form="integer")).select("c", "misses", "n")


@query("miss_curve_steps", Q.select(*H1, "select t as t_from, round(area_n::double / n, 6) as c_from, round(survivors::double / n, 9) as miss_ratio from a where t = 0 or t in (select rt from fin)"))
def miss_curve_steps(spark, d):
    return rounded(rounded(V.curve_steps(tail1(spark, d)), "c_from"), "miss_ratio", digits=9).select("t_from", "c_from", "miss_ratio")


@query("cold_ablation", Q.select(Q.times("T6"), "h as (select rt, count(*) as cnt from rt where rt is not null group by rt)", Q.DENSE, Q.sizes(400), Q.EVICT, Q.CURVE, "select c, misses, n from k"))
def cold_ablation(spark, d):
    return longs(V.miss_curve(H.histogram_of(TR.lineitem(spark, d, "l_orderkey")), "all", most=400, cold="drop")).select("c", "misses", "n")


@query("est_depth", Q.select(*H1, "select fin.rt, fin.cnt::bigint as cnt, a.area_n::bigint as area_n from fin join a on a.t = fin.rt"))
def est_depth(spark, d):
    hist = hist1(spark, d)
    return longs(V.estimated_depth(V.tail_probability(hist), hist.where("rt is not null"))).select("rt", "cnt", "area_n")


@query("curve_via_depth", Q.select(*H1, Q.sizes(Q.WSS), "select c, (select sum(cnt) from h)::bigint - coalesce((select sum(fin.cnt) from fin join a on a.t = fin.rt where a.area_n <= sz.c * nn.n), 0)::bigint as misses from sz cross join nn"))
def curve_via_depth(spark, d):
    hist = hist1(spark, d)
    return longs(V.curve_from_estimated_depth(hist, sized(TR.events(spark, d)))).select("c", "misses")


@query("correctness_gap", Q.select(Q.hist("T1"), Q.DENSE, Q.DEPTHS, "est as (select ceil(a.area_n::double / a.n)::bigint as depth, sum(fin.cnt) as cnt from fin join a on a.t = fin.rt group by 1)", "act as (select depth, count(*) as cnt from dp where depth is not null group by 1)", "select coalesce(est.depth, act.depth)::bigint as depth, coalesce(est.cnt, 0)::bigint as estimated, coalesce(act.cnt, 0)::bigint as actual from est full join act on est.depth = act.depth"))
def correctness_gap(spark, d):
    """Accesses by estimated depth (rounded up) and by actual depth: the model is exact where the two agree."""
    trace = TR.events(spark, d)
    hist = H.histogram_of(trace)
    est = V.estimated_depth(V.tail_probability(hist), hist.where("rt is not null")).groupBy(F.ceil(V.ratio(F.col("area_n"), F.col("n"))).alias("depth")).agg(F.sum("cnt").alias("estimated"))
    act = X.stack_depths(trace).where("depth is not null").groupBy("depth").agg(F.count("*").alias("actual"))
    return est.join(act, "depth", "full").select("depth", F.coalesce("estimated", F.lit(0)).cast("long").alias("estimated"), F.coalesce("actual", F.lit(0)).alias("actual"))


@query("unit_check", Q.select(*H1, Q.sizes(100), Q.EVICT_INTEGER, "select c, evict_time::bigint as evict_time, nx::bigint as next_time from (select c, evict_time, lead(evict_time) over (order by c) as nx from e) where nx < evict_time + 1"))
def unit_check(spark, d):
    tail = tail1(spark, d)
    return V.check_units(V.eviction_times(tail, V.size_rows(tail, "all", most=100), form="integer")).drop("program")


@query("size_for_ratio", Q.select(*H1, Q.sizes(Q.WSS), Q.EVICT, Q.CURVE, "select min(c) as c, min(c) * 4096 as bytes from k where miss_ratio <= 0.5"))
def size_for_ratio(spark, d):
    return V.size_for_ratio(V.miss_curve(hist1(spark, d), "all", most=wss_of(TR.events(spark, d))), 0.5).drop("program")


@query("rth_merge", Q.select(Q.trace("T4"), "p as (select *, t // 20000 as part from tr)", "x as (select part, t - lag(t) over (partition by part, block order by t) as rt from p)", "select rt, count(*) as cnt from x group by rt"))
def rth_merge(spark, d):
    parts = TR.lineitem(spark, d).withColumn("part", F.expr("t div 20000"))
    hists = H.reuse_histogram(H.reuse_times(parts, keys=["part"]), ["part"])
    return H.merge_histograms(*[hists.where(F.col("part") == k).select(F.lit("T4").alias("program"), "rt", "cnt") for k in range(3)], hists.where("part > 2").select(F.lit("T4").alias("program"), "rt", "cnt")).drop("program")


_EX = (Q.trace("example"), Q.DEPTHS)


@query("descent_elapsed", Q.select(Q.trace("T1"), "u as (select t, lag(t) over (partition by block order by t) as prev, block from tr)", "own as (select block from tr where t = 5000)", "s as (select u.t, count(*) filter (where u.t > 5000 and (prev is null or prev < 5000)) over (order by u.t) as position, count(*) filter (where u.t > 5000 and u.block = own.block) over (order by u.t) as back from u cross join own where u.t >= 5000)", "z as (select min(t) as z from s where back = 0 and position >= 20)", "select t, position, position >= 20 as evicted from s cross join z where back = 0 and (z is null or t <= z)"))
def descent_elapsed(spark, d):
    n = TR.events(spark, d).count() // 2
    return X.descent(TR.events(spark, d), 5000 if n >= 5000 else n, 20).drop("program")


@query("descent_arrival")
def descent_arrival(spark, d):
    n = TR.events(spark, d).count() // 2
    return X.descent(TR.events(spark, d), n, 20, rule="arrival").drop("program")


EVICT_SIZE = 20


@query("observed_evict", Q.select(Q.trace("T1"), "u as (select t, block, lag(t) over (partition by block order by t) as prev, lead(t) over (partition by block order by t) as nxt from tr)", f"f as (select a.block, a.t as last_use, b.t as moment, row_number() over (partition by a.t order by b.t) as nth from u a join u b on b.t > a.t and (b.prev is null or b.prev < a.t) and b.t < coalesce(a.nxt, {1 << 60}))", f"select block::bigint as block, last_use::bigint as last_use, moment::bigint as evicted_at, (moment - last_use)::bigint as duration from f where nth = {EVICT_SIZE}"))
def observed_evict(spark, d):
    return X.observed_evictions(TR.events(spark, d), EVICT_SIZE).drop("program")


@query("lru_hits", Q.select(Q.trace("T1"), Q.DEPTHS, "select t, block, coalesce(depth <= 50, false) as hit from dp"))
def lru_hits(spark, d):
    return X.lru_hits(X.stack_depths(TR.events(spark, d)), 50).select("t", "block", "hit")


@query("residences", Q.select(Q.trace("T1"), Q.DEPTHS, "r as (select *, sum(case when coalesce(depth <= 50, false) then 0 else 1 end) over (partition by block order by t) as stay from dp)", "select block, min(t) as loaded_at, count(*) - 1 as hits, max(t) as last_use from r group by block, stay"))
def residences(spark, d):
    return X.residences(X.stack_depths(TR.events(spark, d)), 50).drop("program")


@query("speed_by_pos")
def speed_by_pos(spark, d):
    trace = TR.events(spark, d)
    n = trace.count()
    return X.speed_by_position(trace, 20, [n // 5, n // 4, n // 3, n // 2]).drop("program")


@query("depth_rangejoin", Q.select(Q.trace("T1"), Q.DEPTHS, "select t, block, depth from dp"))
def depth_rangejoin(spark, d):
    return X.stack_depths(TR.events(spark, d), "rangejoin", span=256).drop("program")


@query("depth_dominance", Q.select(Q.trace("T3"), Q.DEPTHS, "select t, block, depth from dp"))
def depth_dominance(spark, d):
    return X.stack_depths(TR.orders(spark, d)).drop("program")


@query("depth_tree")
def depth_tree(spark, d):
    return X.stack_depths(TR.lineitem(spark, d), "tree").drop("program")


@query("exact_curve", Q.select(Q.trace("T1"), Q.DEPTHS, Q.sizes(Q.WSS), Q.EXACT, "select c, misses, n, round(misses / n, 9) as miss_ratio from ex"))
def exact_curve(spark, d):
    trace = TR.events(spark, d)
    return longs(rounded(X.exact_curve(X.stack_depths(trace), sized(trace)), "miss_ratio", digits=9))


@query("lru_sim", Q.select(Q.trace("T1"), Q.DEPTHS, Q.sizes(150), Q.EXACT, "select c, misses, n from ex where c in (0, 1, 10, 50, 100, 150)"))
def lru_sim(spark, d):
    return X.simulate(TR.events(spark, d), [0, 1, 10, 50, 100, 150]).drop("program")


@query("wss", Q.select(Q.trace("T6"), "select count(distinct block) as m, count(*) as n from tr"))
def wss(spark, d):
    return X.working_set_size(TR.lineitem(spark, d, "l_orderkey")).drop("program")


@query("wss_window", Q.select(Q.times("T1"), "x as (select t, t - rt as prev from rt)", "select a.t, count(*) as wss from x a join x b on b.t > a.t - 100 and b.t <= a.t and (b.prev is null or b.prev <= a.t - 100) where a.t >= 99 group by a.t"))
def wss_window(spark, d):
    return X.windowed_wss(TR.events(spark, d), 100).drop("program")


# -- shared caches ------------------------------------------------------------------------------


def four(spark, d, length=None) -> list[DataFrame]:
    """T1, T3, T4 and T5, cut to the shortest."""
    length = length or TR.table(spark, d, "events").count()
    return [t.where(F.col("t") < length) for t in (TR.events(spark, d), TR.orders(spark, d), TR.lineitem(spark, d), TR.lineitem(spark, d, "l_suppkey", program="T5"))]


EQUAL = {"T1": 1, "T3": 1, "T4": 1, "T5": 1}
RATES = {"T1": 1, "T3": 2, "T4": 3, "T5": 4}


def hists4(spark, d) -> DataFrame:
    return H.histogram_of(TR.all_of(four(spark, d)))


def _group(rates: dict[str, int]) -> str:
    total = sum(rates.values())
    cut = "(select count(*) from events)"
    parts = " union all ".join(f"select '{p}' as program, {w} as w, t, block from ({Q.TRACES[p]}) where t < {cut}" for p, w in rates.items())
    return f"""p4 as ({parts}),
r4 as (select program, w, t - lag(t) over (partition by program, block order by t) as rt from p4),
h4 as (select program, w, rt, count(*) as cnt from r4 group by all),
st as (select program, w, (rt * {total} + w - 1) // w as rt, cnt from h4),
h as (select rt, sum(w * cnt) as cnt from st group by rt)"""


@query("corun_sym", Q.select(Q.hist("T1").replace("\nh as", "\nh0 as"), "h as (select rt * 4 as rt, cnt * 4 as cnt from h0)", Q.DENSE, Q.sizes(640), Q.EVICT, Q.CURVE, "select c, misses, n from k"))
def corun_sym(spark, d):
    return longs(V.miss_curve(S.corun_symmetric(hist1(spark, d), 4), "all", most=640)).select("c", "misses", "n")


def group_sizes(spark, most: int) -> DataFrame:
    return spark.range(0, most + 1).select(F.lit(S.GROUP).alias("program"), F.col("id").alias("c"))


@query("corun_general", Q.select(_group(EQUAL), Q.DENSE, Q.sizes(3000), Q.EVICT, Q.CURVE, "select c, misses, n from k"))
def corun_general(spark, d):
    return longs(S.group_curve(S.compose(hists4(spark, d), EQUAL, True), group_sizes(spark, 3000), True)).select("c", "misses", "n")


@query("corun_rates", Q.select(_group(RATES), Q.DENSE, Q.sizes(1500), Q.EVICT, Q.CURVE, "select c, misses, n from k"))
def corun_rates(spark, d):
    return longs(S.group_curve(S.compose(hists4(spark, d), RATES, True), group_sizes(spark, 1500), True)).select("c", "misses", "n")


@query("corun_doubles")
def corun_doubles(spark, d):
    """Programs of different lengths: mass in doubles."""
    return S.group_curve(S.compose(H.histogram_of(TR.all_of([TR.events(spark, d), TR.orders(spark, d)])), {"T1": 1, "T3": 2}), group_sizes(spark, 500)).select("c", "miss_ratio")


@query("corun_evict", Q.select(_group(RATES), Q.DENSE, Q.sizes(1500), Q.EVICT, "select c, round(evict_time, 5) as evict_time from e"))
def corun_evict(spark, d):
    ev = S.corun_eviction(S.compose(hists4(spark, d), RATES, True), group_sizes(spark, 1500), True)
    return rounded(ev, "evict_time", digits=5).select("c", "evict_time")


_SHARES = (_group(RATES), Q.DENSE, Q.sizes(400), Q.EVICT, "sh as (select e.c, x.program, x.w, coalesce(sum(st.cnt) filter (where st.rt is null or st.rt > e.evict_time), 0)::double / sum(st.cnt) as own from e cross join (select distinct program, w from st) x join st on st.program = x.program group by all)")


def shares4(spark, d, most=400):
    hists = hists4(spark, d)
    group = S.compose(hists, RATES, True)
    ev = S.corun_eviction(group, group_sizes(spark, most), True)
    return group, ev, S.corun_shares(hists, RATES, ev)


@query("corun_shares", Q.select(*_SHARES, "select c, program, round(own * w / 10, 6) as share from sh"))
def corun_shares(spark, d):
    return rounded(shares4(spark, d)[2], "share").select("c", "program", "share")


@query("corun_conventional", Q.select(*_SHARES, "select c, program, round(own, 6) as miss_ratio from sh"))
def corun_conventional(spark, d):
    return rounded(S.corun_conventional(shares4(spark, d)[2], RATES), "miss_ratio")


@query("corun_invariance", Q.select(*_SHARES, Q.CURVE, "select k.c, round(k.miss_ratio, 6) as group_ratio, round(s.own, 6) as sum_shares from k join (select c, sum(own * w / 10) as own from sh group by c) s on s.c = k.c"))
def corun_invariance(spark, d):
    _, ev, shares = shares4(spark, d)
    return rounded(S.composition_gap(V.miss_ratio_at(ev), shares), "group_ratio", "sum_shares")


@query("corun_unique", Q.select(_group(EQUAL), Q.DENSE, "select min(survivors)::bigint as least_survivors, min(survivors) > 0 as unique from a"))
def corun_unique(spark, d):
    return V.check_unique(V.tail_probability(S.compose(hists4(spark, d), EQUAL, True))).drop("program")


_MIX = "select t * 4 + k as t, block * 16 + k as block from (" + " union all ".join(f"select t, block, {k} as k from ({Q.TRACES[p]}) where t < (select count(*) from events)" for k, p in enumerate(EQUAL)) + ")"


@query("corun_trace", Q.select(Q.trace(_MIX), "select * from tr"))
def corun_trace(spark, d):
    return TR.interleave(four(spark, d), TR.table(spark, d, "events").count()).drop("program")


@query("corun_trace_rates", "with x as (" + " union all ".join(f"select (t + 1) * {24 // w} as moment, {k} as k, block * 16 + {k} as block from ({Q.TRACES[p]}) where t < (select count(*) // 4 from events) * {w}" for k, (p, w) in enumerate(RATES.items())) + ") select row_number() over (order by moment, k) - 1 as t, block from x")
def corun_trace_rates(spark, d):
    return TR.interleave_rates(four(spark, d, 10**9), list(RATES.values()), TR.table(spark, d, "events").count() // 4).drop("program")


SIZES = range(0, 400, 5)


def _footprints(spark, d, rates):
    from misscurve.operators.baselines import footprint

    n = TR.table(spark, d, "events").count()
    traces = kept(TR.all_of(four(spark, d, n)))
    return footprint(traces, S.partition_windows(traces, rates, max(SIZES), n))


@query("corun_partition")
def corun_partition(spark, d):
    return S.compose_natural_partition(_footprints(spark, d, EQUAL), EQUAL, SIZES).select("c", "w", "group_ratio")


@query("corun_partition_gap")
def corun_partition_gap(spark, d):
    out = S.compose_natural_partition(_footprints(spark, d, RATES), RATES, SIZES)
    return out.select("c", "group_ratio", "sum_ratio", F.abs(F.col("group_ratio") - F.col("sum_ratio")).alias("gap"))


@query("corun_best")
def corun_best(spark, d):
    return S.best_groups(hists4(spark, d), list(EQUAL), 100, 2)
