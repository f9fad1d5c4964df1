"""The experiment workloads on the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from misscurve.operators import baselines as B
from misscurve.operators import corun as S
from misscurve.operators import exact as X
from misscurve.operators import histogram as H
from misscurve.operators import measures as M
from misscurve.operators import sampling as P
from misscurve.operators import solver as V
from misscurve.operators.ranged import ranged
from misscurve.plans import sql as Q
from misscurve.plans.measures import log_sizes, own_sizes
from misscurve.plans.methods import EQUAL, RATES, _group, four, group_sizes, hists4, longs, rounded, sized
from misscurve.registry import query
from misscurve.sources import traces as TR
from misscurve.sources.store import kept


@query("wl_example", Q.select(Q.hist("T1"), Q.DENSE, Q.sizes(50), Q.EVICT, Q.DEPTHS, Q.EXACT, "select e.c, round(e.evict_time, 5) as evict_time, e.survivors::bigint as misses, ex.misses as exact from e join ex on ex.c = e.c"))
def wl_example(spark, d):
    """The worked example's columns on the user trace: eviction time, the model's misses and the exact ones."""
    trace = TR.events(spark, d)
    tail = V.tail_probability(H.histogram_of(trace))
    model = V.eviction_times(tail, V.size_rows(tail, "all", most=50))
    exact = X.exact_curve(X.stack_depths(trace), sized(trace, 50)).select("program", "c", F.col("misses").alias("exact"))
    return rounded(longs(model.withColumnRenamed("survivors", "misses").join(exact, ["program", "c"]), "n"), "evict_time", digits=5)


def chosen(spark, d, names):
    traces = TR.catalogue(spark, d)
    return TR.all_of([traces[k] for k in names])


def compared(curves, exact):
    """(program, method, c, abs_err) of the curves by method, all against one exact curve."""
    every = None
    for method, curve in curves.items():
        part = kept(curve.select("program", F.lit(method).alias("method"), "c", "miss_ratio"))
        every = part if every is None else every.unionByName(part)
    right = exact.select("program", "c", F.col("miss_ratio").alias("_exact"))
    return every.join(right, ["program", "c"]).select("program", "method", "c", F.abs(F.col("miss_ratio") - F.col("_exact")).alias("abs_err"))


def _curve_sql(name):
    return Q.select(Q.hist(name), Q.DENSE, Q.sizes(Q.WSS), Q.EVICT, Q.CURVE, "select c, misses, n from k")


@query("wl_storage_model", " union all ".join(f"select '{k}' as program, * from ({_curve_sql(k)})" for k in ("T1", "T2", "T3", "T5", "T7")))
def wl_storage_model(spark, d):
    """The whole curve of five traces in one plan."""
    traces = chosen(spark, d, ("T1", "T2", "T3", "T5", "T7"))
    return V.miss_curve(H.histogram_of(traces), own_sizes(traces)).select("program", "c", F.col("misses").cast("long").alias("misses"), F.col("n").cast("long").alias("n"))


@query("wl_storage_table")
def wl_storage_table(spark, d):
    """Working set, length and mean error of each method for each trace of the catalogue, over the whole trace and all its sizes: full model,
    random and reservoir samples, ladders of sketches with high and low settings, forward reuse."""
    catalogue = TR.catalogue(spark, d)
    traces = kept(TR.all_of([*catalogue.values()]))
    found = kept(X.working_set_size(traces))
    lengths = {r.program: r.n for r in found.collect()}
    if not lengths:
        return spark.createDataFrame([], "program string, method string, mae double, m long, n long")
    longest = max(lengths.values())
    sizes = kept(own_sizes(traces))
    exact = kept(X.exact_curve(X.stack_depths(traces), sizes))
    share_of = lambda k: F.create_map(*[F.lit(x) for p, n in lengths.items() for x in (p, max(1, n // k))])[F.col("program")]
    curves = {
        "model": V.miss_curve(H.histogram_of(traces), sizes),
        "random": V.miss_curve(P.sample_histogram(P.sample_random(traces, 0.1, n=longest)), sizes),
        "reservoir": V.miss_curve(P.sample_histogram(P.sample_reservoir(traces, 0.1, share_of(40), n=longest)), sizes),
        "forward": B.forward_reuse_curve(H.reuse_times(traces, "forward"), sizes, B.cold_share(traces)),
    }
    for preset, (share, _, delta) in B.PRESETS.items():
        curves[f"ladder_{preset}"] = B.counter_ladder(traces.withColumn("_d", share_of(4 * share)), "_d", sizes, counter="hll", delta=delta, keys=["program"])
    out = compared(curves, exact).groupBy("program", "method").agg(F.avg("abs_err").alias("mae"))
    return out.join(F.broadcast(found.select("program", "m", "n")), "program")


def merged_sql() -> str:
    return """with span as (select min(o_orderdate::date) as lo, max(o_orderdate::date) - min(o_orderdate::date) as days from orders),
e as (select lo + ((row_number() over (order by ts, event_id) - 1) * days // (select count(*) from events))::int as day, 2 as k, row_number() over (order by ts, event_id) - 1 as a, 0::hugeint as b, user_id as block from events cross join span),
x as (select o_orderdate::date as day, 0 as k, o_orderkey as a, 0::hugeint as b, o_custkey as block from orders union all
select l_shipdate::date, 1, l_orderkey, l_linenumber * 1000000000000::hugeint + l_partkey * 1000000 + l_suppkey, l_partkey from lineitem union all select day::date, k, a, b, block from e)
select row_number() over (order by day, k, a, b) - 1 as t, block * 16 + k as block from x"""


@query("wl_master", merged_sql())
def wl_master(spark, d):
    return TR.merged(spark, d).drop("program")


@query("wl_master_errors")
def wl_master_errors(spark, d):
    """Random samples and fixed-size hashed sampling against the exact curve on the merged trace."""
    trace = kept(TR.merged(spark, d))
    sizes = trace.select("program").distinct().select("program", F.explode(F.array(*[F.lit(c).cast("long") for c in range(0, 3601, 40)])).alias("c"))
    exact = kept(X.exact_curve(X.stack_depths(trace), sizes))
    random = V.miss_curve(P.sample_histogram(P.sample_random(trace, 0.1)), sizes)
    hashed = B.spatial_curve(trace, sizes, size=1024)
    parts = [kept(M.mean_error(M.absolute_errors(c, exact)).select(F.lit(k).alias("method"), "mae")) for k, c in (("random", random), ("hashed", hashed))]
    return parts[0].unionByName(parts[1])


REPEATS, CDF_RATES = range(1, 11), (0.1, 0.01)


def spoken(spark, d):
    """W4, in ranges: one word trace for each language and each source of the documents and each role of the conversations."""
    documents = TR.table(spark, d, "documents").where("text is not null")
    said = TR.table(spark, d, "conversations").where("text is not null")
    named = lambda kind: F.concat(F.lit(f"{kind} "), F.coalesce(kind, F.lit("none")))
    parts = [
        documents.select(named("lang").alias("one"), named("source").alias("two"), F.col("doc_id").alias("at"), F.lit(None).cast("long").alias("turn"), "text"),
        said.select(named("role").alias("one"), F.lit(None).cast("string").alias("two"), F.col("conv_id").alias("at"), F.col("turn").cast("long").alias("turn"), "text"),
    ]
    return ranged(parts[0].unionByName(parts[1]), ["one", "two"], ["at", "turn"], F.expr("at div 1024"))


@query("wl_cdf")
def wl_cdf(spark, d):
    """Errors of the full model, of ten runs at each of two sampling rates (all errors kept) and of the forward baseline, over word traces
    of unequal length: share of errors under a level, their 0.9 quantile, and the mean gain of the method over the baseline.

    Sizes are a log grid up to each trace's working set.
    """
    traces = spoken(spark, d)
    sizes = kept(log_sizes(traces))
    exact = kept(X.exact_curve(X.stack_depths(traces), sizes).select("program", "c", F.col("miss_ratio").alias("_exact")))
    runs = F.array(*[F.struct(F.lit(float(r)).alias("rate"), F.lit(s).alias("seed")) for r in CDF_RATES for s in REPEATS])
    every = sizes.select("*", F.explode(runs).alias("x")).select("program", "c", "x.*")
    one = lambda curve, name: kept(curve).select("program", F.lit(name).alias("method"), F.lit(0).alias("seed"), "c", "miss_ratio")
    curves = [
        one(V.miss_curve(H.histogram_of(traces), sizes, lists=True), "full"),
        one(B.forward_reuse_curve(H.reuse_times(traces, "forward"), sizes, B.cold_share(traces), lists=True), "forward"),
        kept(P.sweep(traces, CDF_RATES, REPEATS, every)).select("program", F.concat(F.lit("rate_"), F.col("rate").cast("string")).alias("method"), "seed", "c", "miss_ratio"),
    ]
    errors = kept(TR.all_of(curves).join(exact, ["program", "c"]).withColumn("abs_err", F.abs(F.col("miss_ratio") - F.col("_exact"))))
    maes = errors.groupBy("program", "method").agg(F.avg("abs_err").alias("mae"))
    base = maes.where("method = 'forward'").select("program", F.col("mae").alias("_base"))
    gains = maes.join(base, "program").groupBy("method").agg(F.avg(F.when(F.col("_base") > 0, 1 - F.col("mae") / F.col("_base"))).alias("gain"))
    shares = errors.groupBy("method").agg(F.count("*").alias("errors"), F.avg((F.col("abs_err") < 0.005).cast("double")).alias("share_below_0005"), F.percentile("abs_err", 0.9).alias("q90"))
    return shares.join(gains, "method")


def three_phases(spark, d):
    """T11: T3, then as much of T5, then T1."""
    n3, n1 = TR.table(spark, d, "orders").count(), TR.table(spark, d, "events").count()
    return TR.concat([(TR.orders(spark, d), n3), (TR.lineitem(spark, d, "l_suppkey"), n3), (TR.events(spark, d), n1)], "T11"), 2 * n3 + n1


@query("wl_phases")
def wl_phases(spark, d):
    """Mean error of the whole-trace model and of 10 phases on a trace that changes its behaviour twice."""
    trace, n = three_phases(spark, d)
    sizes = list(range(0, 1800, 25))
    rows = trace.select("program").distinct().select("program", F.explode(F.array(*[F.lit(c).cast("long") for c in sizes])).alias("c"))
    exact = X.exact_curve(X.stack_depths(trace), rows)
    out = None
    for k in (1, 10):
        curve = P.phase_curve(trace, k, n, sizes)
        part = M.mean_error(M.absolute_errors(curve, exact)).select(F.lit(k).alias("phases"), "mae")
        out = part if out is None else out.unionByName(part)
    return out


@query("wl_bursts")
def wl_bursts(spark, d):
    """At equal sampling rates (1 in 10), for four traces: the largest size that bursts and samples cover, and their errors there.

    A burst fills a hundredth of the working set at a miss ratio of 1 %, by the rule of burst_length(), and takes a twentieth of the trace at most.
    """
    out = None
    for trace in (TR.orders(spark, d), TR.lineitem(spark, d), TR.word_trace(spark, d), TR.word_trace(spark, d, "conversations", "T9")):
        trace = kept(trace)
        size = X.working_set_size(trace).first()
        if size is None:
            continue
        burst = max(1, min(B.burst_length(max(1, size.m // 100), 0.01), size.n // 20))
        windows = sorted({w + k for w in range(1, burst, max(1, burst // 100)) for k in (0, 1)})
        fp = B.footprint_curve(B.burst_footprint(trace, burst, 9, windows))
        near = fp.select("program", F.round("c").cast("long").alias("c"), "miss_ratio").groupBy("program", "c").agg(F.avg("miss_ratio").alias("miss_ratio"))
        near = kept(near.where("c <= %d and miss_ratio is not null" % size.m))
        grid = kept(log_sizes(trace).unionByName(near.select("program", "c")).distinct())
        exact = kept(X.exact_curve(X.stack_depths(trace), grid))
        random = kept(V.miss_curve(kept(P.sample_histogram(P.sample_random(trace, 0.1, n=size.n))), grid))
        for k, c in (("bursts", near), ("random", random)):
            part = M.reach(c).join(M.mean_error(M.absolute_errors(c, exact)), "program").select("program", F.lit(k).alias("method"), F.lit(burst).alias("burst"), F.col("reach").cast("long").alias("reach"), "mae")
            out = part if out is None else out.unionByName(part)
    return out if out is not None else spark.createDataFrame([], "program string, method string, burst int, reach long, mae double")


@query("wl_corun", Q.select(_group(EQUAL), Q.DENSE, "sz as (select r.c from range(0, 4001, 50) r(c))", Q.EVICT, Q.CURVE, "select c, misses, n, round(miss_ratio, 9) as miss_ratio from k"))
def wl_corun(spark, d):
    sizes = group_sizes(spark, 4000).where("c % 50 = 0")
    return longs(rounded(S.group_curve(S.compose(hists4(spark, d), EQUAL, True), sizes, True), "miss_ratio", digits=9))


@query("wl_corun_errors")
def wl_corun_errors(spark, d):
    """The composed curve and the model run on the real interleaved trace, both against its exact curve."""
    n = TR.table(spark, d, "events").count()
    trace = TR.interleave(four(spark, d), n, S.GROUP)
    sizes = group_sizes(spark, 4000).where("c % 50 = 0")
    exact = X.exact_curve(X.stack_depths(trace), sizes)
    curves = {"composed": S.group_curve(S.compose(hists4(spark, d), EQUAL, True), sizes, True), "model": V.miss_curve(H.histogram_of(trace), sizes)}
    parts = [M.mean_error(M.absolute_errors(c, exact)).select(F.lit(k).alias("method"), "mae") for k, c in curves.items()]
    return parts[0].unionByName(parts[1])


@query("wl_corun_rates", Q.select(_group(RATES), Q.DENSE, "sz as (select r.c from range(0, 3001, 50) r(c))", Q.EVICT, Q.CURVE, "select c, misses, n from k"))
def wl_corun_rates(spark, d):
    return longs(S.group_curve(S.compose(hists4(spark, d), RATES, True), group_sizes(spark, 3000).where("c % 50 = 0"), True)).select("c", "misses", "n")


def _cold(where: str) -> str:
    return Q.select(Q.times("T6"), f"h as (select rt, count(*) as cnt from rt where {where} group by rt)", Q.DENSE, "sz as (select r.c from range(0, 12001, 200) r(c))", Q.EVICT, Q.CURVE, "select c, misses, n from k")


@query("wl_cold", _cold("true"))
def wl_cold(spark, d):
    return longs(V.miss_curve(H.histogram_of(TR.lineitem(spark, d, "l_orderkey")), range(0, 12001, 200))).select("c", "misses", "n")


@query("wl_cold_dropped", _cold("rt is not null"))
def wl_cold_dropped(spark, d):
    return longs(V.miss_curve(H.histogram_of(TR.lineitem(spark, d, "l_orderkey")), range(0, 12001, 200), cold="drop")).select("c", "misses", "n")


@query("wl_fixed_bias", f"with x as (" + " union all ".join(f"select t * 4 + {k} as t, {k} as k from ({Q.TRACES[p]}) where t < (select count(*) from events)" for k, p in enumerate(EQUAL)) + ") select k::int as k, count(*) as samples from x where t % 4 = 1 group by k")
def wl_fixed_bias(spark, d):
    """Every fourth access of four programs in turn: only one of them is ever sampled."""
    trace = TR.interleave(four(spark, d), TR.table(spark, d, "events").count())
    return P.sample_fixed(trace, 4, 1).groupBy((F.col("block") % 16).cast("int").alias("k")).agg(F.count("*").alias("samples"))


@query("wl_addr_bias")
def wl_addr_bias(spark, d):
    """Address against random sampling on the skewed word trace and on the even order trace."""
    out = None
    for trace in (TR.word_trace(spark, d), TR.orders(spark, d)):
        trace = kept(trace)
        n = trace.count()
        sizes = kept(own_sizes(trace))
        exact = kept(X.exact_curve(X.stack_depths(trace), sizes))
        samples = {"address": P.sample_addresses(trace, 0.1), "random": P.sample_random(trace, 0.1, n=n)}
        part = compared({k: V.miss_curve(kept(P.sample_histogram(s)), sizes) for k, s in samples.items()}, exact).groupBy("program", "method").agg(F.avg("abs_err").alias("mae"))
        out = part if out is None else out.unionByName(part)
    return out


@query("wl_reservoir")
def wl_reservoir(spark, d):
    """Entries and mean error of reservoirs of three sizes and of random sampling."""
    trace = kept(TR.lineitem(spark, d))
    n = trace.count()
    sizes = trace.select("program").distinct().select("program", F.explode(F.array(*[F.lit(c).cast("long") for c in range(0, 2001, 25)])).alias("c"))
    exact = kept(X.exact_curve(X.stack_depths(trace), sizes))
    runs = {f"reservoir_{k}": P.sample_reservoir(trace, 0.1, k) for k in (128, 512, 1024)} | {"random": P.sample_random(trace, 0.1, n=n)}
    out = None
    for method, s in runs.items():
        s = kept(s)
        mae = M.mean_error(M.absolute_errors(V.miss_curve(P.sample_histogram(s), sizes), exact))
        part = mae.join(s.groupBy("program").agg(F.count("*").alias("entries")), "program").select(F.lit(method).alias("method"), "entries", "mae")
        out = part if out is None else out.unionByName(part)
    return out


@query("wl_words", Q.select(Q.times("select row_number() over (order by doc_id, pos) - 1 as t, word as block from (select doc_id, unnest(string_split(text, ' ')) as word, generate_subscripts(string_split(text, ' '), 1) as pos from documents where text is not null)"), "select rt, count(*) as cnt from rt group by rt"))
def wl_words(spark, d):
    return H.histogram_of(TR.word_trace(spark, d)).drop("program")


@query("wl_extents", Q.select(Q.times("select row_number() over (order by doc_id, block) - 1 as t, block from (select doc_id, unnest(range((upto - n_chars) // 4096, greatest(upto - 1, upto - n_chars) // 4096 + 1)) as block from (select doc_id, n_chars, sum(n_chars) over (order by doc_id)::bigint as upto from documents))"), "select rt, count(*) as cnt from rt group by rt"))
def wl_extents(spark, d):
    return H.histogram_of(TR.extents(spark, d)).drop("program")
