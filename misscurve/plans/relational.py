"""The relational operators around the methods, on needs of theirs."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from misscurve.functions.windows import asof
from misscurve.operators import histogram as H
from misscurve.operators import solver as V
from misscurve.plans import sql as Q
from misscurve.registry import query
from misscurve.sources import traces as TR


def T(spark, d, name):
    return TR.table(spark, d, name)


@query("scan_prune", "select l_partkey, strftime(l_shipdate, '%Y-%m-%d') as day from lineitem where l_returnflag = 'R' and l_quantity > 40")
def scan_prune(spark, d):
    return T(spark, d, "lineitem").where("l_returnflag = 'R' and l_quantity > 40").select("l_partkey", F.date_format("l_shipdate", "yyyy-MM-dd").alias("day"))


def powers_upto(m):
    """1, 2, 4 ... up to a column of counts."""
    return F.filter(F.array(*[F.lit(1 << k).cast("long") for k in range(62)]), lambda c: c <= m)


@query("size_grid", "select (1::bigint << k)::bigint as c from (select count(distinct user_id) as m from events), range(0, 62) r(k) where (1::bigint << k) <= m")
def size_grid(spark, d):
    """Powers of two up to the working set of the user trace."""
    return T(spark, d, "events").agg(F.count_distinct("user_id").alias("m")).select(F.explode(powers_upto(F.col("m"))).alias("c"))


@query("proj_block", "select l_orderkey * 4096 // 65536 as block, l_orderkey as k from lineitem where l_linenumber = 1")
def proj_block(spark, d):
    return T(spark, d, "lineitem").where("l_linenumber = 1").select(F.expr("l_orderkey * 4096 div 65536").alias("block"), F.col("l_orderkey").alias("k"))


@query("filter_reads", "select event_id, user_id from events where event_type in ('view', 'click') and user_id between 10 and 60 and props is not null")
def filter_reads(spark, d):
    return T(spark, d, "events").where(F.col("event_type").isin("view", "click") & F.col("user_id").between(10, 60) & F.col("props").isNotNull()).select("event_id", "user_id")


@query("join_offsets", "select n.n_name, count(*) as n from customer c join nation n on c.c_nationkey = n.n_nationkey group by n.n_name")
def join_offsets(spark, d):
    return T(spark, d, "customer").join(F.broadcast(T(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("join_pairs", "select o_custkey as block, count(*) as uses from orders join lineitem on o_orderkey = l_orderkey group by o_custkey")
def join_pairs(spark, d):
    return T(spark, d, "orders").join(T(spark, d, "lineitem").hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_custkey").alias("block")).agg(F.count("*").alias("uses"))


@query("join_range", Q.select(Q.times("T1"), "b as (select r.lo, r.lo + 50 as hi from range(0, 500, 50) r(lo))", "select b.lo, count(*) as n from rt join b on rt.rt >= b.lo and rt.rt < b.hi group by b.lo"))
def join_range(spark, d):
    bands = spark.range(0, 500, 50).select(F.col("id").alias("lo"), (F.col("id") + 50).alias("hi"))
    times = H.reuse_times(TR.events(spark, d))
    return times.join(F.broadcast(bands), (F.col("rt") >= F.col("lo")) & (F.col("rt") < F.col("hi"))).groupBy("lo").agg(F.count("*").alias("n"))


@query("join_asof", "select e.event_id, o.o_orderkey from events e asof join (select min(o_orderkey) as o_orderkey, o_custkey from orders group by o_custkey) o on e.user_id >= o.o_custkey where e.event_id < 500")
def join_asof(spark, d):
    first = T(spark, d, "orders").groupBy("o_custkey").agg(F.min("o_orderkey").alias("o_orderkey"))
    left = T(spark, d, "events").where("event_id < 500").select("event_id", "user_id")
    return asof(left, first, "user_id", "o_custkey", ["o_orderkey"]).where("o_orderkey is not null").select("event_id", "o_orderkey")


@query("join_semi", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 100000)")
def join_semi(spark, d):
    return T(spark, d, "customer").join(T(spark, d, "orders").where("o_totalprice > 100000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("join_anti", "select c_custkey from customer where not exists (select 1 from orders where o_custkey = c_custkey)")
def join_anti(spark, d):
    return T(spark, d, "customer").join(T(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("join_full", "with a as (select user_id as block, count(*) as n_a from events group by 1), b as (select o_custkey as block, count(*) as n_b from orders group by 1) select coalesce(a.block, b.block) as block, coalesce(n_a, 0) as n_a, coalesce(n_b, 0) as n_b from a full join b on a.block = b.block")
def join_full(spark, d):
    a = T(spark, d, "events").groupBy(F.col("user_id").alias("block")).agg(F.count("*").alias("n_a"))
    b = T(spark, d, "orders").groupBy(F.col("o_custkey").alias("block")).agg(F.count("*").alias("n_b"))
    return a.join(b, "block", "full").select("block", F.coalesce("n_a", F.lit(0)).alias("n_a"), F.coalesce("n_b", F.lit(0)).alias("n_b"))


@query("agg_distinct", "select event_type, count(distinct user_id) as blocks, count(*) filter (where value > 50) as large, max_by(user_id, event_id) as last_block from events group by event_type")
def agg_distinct(spark, d):
    return T(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("blocks"), F.count_if(F.col("value") > 50).alias("large"), F.max_by("user_id", "event_id").alias("last_block"))


@query("agg_rollup", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by rollup (l_returnflag, l_linestatus)")
def agg_rollup(spark, d):
    return T(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("agg_cube", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")
def agg_cube(spark, d):
    return T(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("agg_percentile", "select event_type, round(quantile_cont(value, 0.9), 6) as p90 from events group by event_type")
def agg_percentile(spark, d):
    return T(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.9), 6).alias("p90"))


@query("agg_pivot", "select user_id, count(*) filter (where event_type = 'view') as view, count(*) filter (where event_type = 'click') as click from events group by user_id")
def agg_pivot(spark, d):
    return T(spark, d, "events").groupBy("user_id").pivot("event_type", ["view", "click"]).agg(F.count(F.lit(1))).na.fill(0)


@query("sketch_distinct")
def sketch_distinct(spark, d):
    return T(spark, d, "events").groupBy("event_type").agg(F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("estimate"))


@query("win_rank", "select user_id, event_id, rank() over (partition by user_id order by value desc) as place, ntile(4) over (partition by user_id order by event_id) as quarter from events")
def win_rank(spark, d):
    w = Window.partitionBy("user_id")
    return T(spark, d, "events").select("user_id", "event_id", F.rank().over(w.orderBy(F.desc("value"))).cast("long").alias("place"), F.ntile(4).over(w.orderBy("event_id")).cast("long").alias("quarter"))


@query("win_range", "select event_id, count(*) over (partition by user_id order by event_id range between 200 preceding and current row) as near from events")
def win_range(spark, d):
    return T(spark, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-200, 0)).alias("near"))


@query("topk_blocks", "select l_partkey as block, count(*) as uses from lineitem group by 1 order by uses desc, block limit 10")
def topk_blocks(spark, d):
    return T(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("block")).agg(F.count("*").alias("uses")).orderBy(F.desc("uses"), "block").limit(10)


@query("topk_group", "select event_type, user_id, n from (select event_type, user_id, count(*) as n, row_number() over (partition by event_type order by count(*) desc, user_id) as k from events group by 1, 2) where k <= 3")
def topk_group(spark, d):
    n = T(spark, d, "events").groupBy("event_type", "user_id").agg(F.count("*").alias("n"))
    return n.withColumn("k", F.row_number().over(Window.partitionBy("event_type").orderBy(F.desc("n"), "user_id"))).where("k <= 3").drop("k")


@query("set_intersect", "select user_id as block from events intersect select o_custkey from orders")
def set_intersect(spark, d):
    return T(spark, d, "events").select(F.col("user_id").alias("block")).intersect(T(spark, d, "orders").select("o_custkey"))


@query("set_except", "select o_custkey as block from orders except select user_id from events")
def set_except(spark, d):
    return T(spark, d, "orders").select(F.col("o_custkey").alias("block")).exceptAll(T(spark, d, "events").select("user_id")).distinct().join(T(spark, d, "events").select(F.col("user_id").alias("block")).distinct(), "block", "left_anti")


@query("fn_json", "select (props->>'$.k')::bigint as block, count(*) as uses from events group by 1")
def fn_json(spark, d):
    return T(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("block")).agg(F.count("*").alias("uses"))


@query("fn_time", "select strftime(ts, '%Y-%m-%d') as day, count(*) as n from events group by 1")
def fn_time(spark, d):
    return T(spark, d, "events").groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"))


@query("fn_array", Q.select(Q.hist("T1"), "select sum(cnt)::bigint as n, sum(rt * cnt)::bigint as mass from h where rt is not null"))
def fn_array(spark, d):
    """A compact histogram of one row, folded in place."""
    one = H.histogram_of(TR.events(spark, d)).where("rt is not null").groupBy("program").agg(F.collect_list(F.struct("rt", "cnt")).alias("h"))
    fold = lambda f: F.aggregate("h", F.lit(0).cast("long"), lambda a, x: a + f(x))
    return one.select(fold(lambda x: x["cnt"]).alias("n"), fold(lambda x: x["rt"] * x["cnt"]).alias("mass"))


@query("fn_map", Q.select(Q.hist("T1"), "select rt, cnt from h where rt < 50"))
def fn_map(spark, d):
    one = H.histogram_of(TR.events(spark, d)).where("rt is not null").groupBy("program").agg(F.map_from_entries(F.collect_list(F.struct("rt", "cnt"))).alias("h"))
    return one.select(F.explode(F.map_filter("h", lambda k, v: k < 50)).alias("rt", "cnt"))


@query("sql_curve", Q.select(Q.hist("T1"), Q.DENSE, "select t as t_from, survivors::bigint as survivors from a where t = 0 or t in (select rt from fin)"))
def sql_curve(spark, d):
    """The tail from a temporary view, in Spark SQL."""
    V.tail_probability(H.histogram_of(TR.events(spark, d))).createOrReplaceTempView("misscurve_tail")
    return spark.sql("select t_from, cast(survivors as bigint) as survivors from misscurve_tail")


@query("io_hist_store")
def io_hist_store(spark, d):
    """Histograms kept by program and read again through partition pruning."""
    from misscurve.sources.store import load_histograms, save_histograms

    path = save_histograms(TR_hists(spark, d), spark)
    return load_histograms(spark, path, ["T3"])


def TR_hists(spark, d):
    return H.histogram_of(TR.all_of([TR.events(spark, d), TR.orders(spark, d)]))


@query("agg_hash", Q.select(Q.times("T5"), "select block, count(*) as uses, min(rt) as shortest, max(rt) as longest from rt group by block"))
def agg_hash(spark, d):
    times = H.reuse_times(TR.lineitem(spark, d, "l_suppkey", program="T5"))
    return times.groupBy("block").agg(F.count("*").alias("uses"), F.min("rt").alias("shortest"), F.max("rt").alias("longest"))


@query("agg_approx")
def agg_approx(spark, d):
    """Working sets by event type from a sketch, beside the exact ones."""
    return T(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("about"), F.count_distinct("user_id").alias("exact"))


@query("agg_sets", "select event_type, user_id % 10 as shard, count(*) as n from events group by grouping sets ((event_type), (user_id % 10), ())")
def agg_sets(spark, d):
    rows = T(spark, d, "events").withColumn("shard", F.col("user_id") % 10)
    return rows.groupingSets([["event_type"], ["shard"], []], "event_type", "shard").agg(F.count("*").alias("n"))


@query("join_grid", "select p.program, (1::bigint << k)::bigint as c, r.rate from (select event_type as program, count(distinct user_id) as m from events group by 1) p join range(0, 62) s(k) on (1::bigint << k) <= m cross join (select unnest([0.1, 0.01]::double[]) as rate) r")
def join_grid(spark, d):
    """All runs of an experiment: programs x sizes x rates; the event types, powers of two up to each one's working set, a list of parameters."""
    sets = T(spark, d, "events").groupBy(F.col("event_type").alias("program")).agg(F.count_distinct("user_id").alias("m"))
    runs = sets.select("program", F.explode(powers_upto(F.col("m"))).alias("c"))
    return runs.crossJoin(spark.createDataFrame([(0.1,), (0.01,)], "rate double"))


@query("join_interval", Q.select(Q.times("T1"), "iv as (select t - rt as lo, t as hi from rt where rt is not null)", "select p.p::bigint as p, count(*) as open from range(0, (select count(*) from events), 500) p(p) join iv on iv.lo <= p.p and iv.hi > p.p group by p.p"))
def join_interval(spark, d):
    """Reuse intervals that are open at given times: a join by time ranges, then by the interval."""
    n, step = T(spark, d, "events").count(), 500
    times = H.reuse_times(TR.events(spark, d)).where("rt is not null").select((F.col("t") - F.col("rt")).alias("lo"), F.col("t").alias("hi"))
    spread = times.select("lo", "hi", F.explode(F.sequence(F.expr(f"lo div {step}"), F.expr(f"hi div {step}"))).alias("r"))
    moments = spark.range(0, n, step).select(F.col("id").alias("p"), F.expr(f"id div {step}").alias("r"))
    return spread.join(moments, "r").where("lo <= p and hi > p").groupBy("p").agg(F.count("*").alias("open"))


@query("join_lateral", "select n.n_name, x.c_custkey from nation n, lateral (select c_custkey from customer where c_nationkey = n.n_nationkey order by c_acctbal desc, c_custkey limit 2) x")
def join_lateral(spark, d):
    top = T(spark, d, "customer").where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(2).select("c_custkey")
    return T(spark, d, "nation").lateralJoin(top).select("n_name", "c_custkey")


@query("win_ntile", "select o_orderkey, ntile(10) over (partition by o_orderpriority order by o_orderdate, o_orderkey) as phase from orders")
def win_ntile(spark, d):
    w = Window.partitionBy("o_orderpriority").orderBy("o_orderdate", "o_orderkey")
    return T(spark, d, "orders").select("o_orderkey", F.ntile(10).over(w).cast("long").alias("phase"))


@query("win_running", Q.select(Q.hist("T1"), "select rt, sum(cnt) over (order by rt)::bigint as upto, sum(cnt) over (order by rt desc)::bigint as from_here from h where rt is not null"))
def win_running(spark, d):
    hist = H.histogram_of(TR.events(spark, d)).where("rt is not null")
    w = Window.partitionBy("program")
    return hist.select("rt", F.sum("cnt").over(w.orderBy("rt")).alias("upto"), F.sum("cnt").over(w.orderBy(F.desc("rt"))).alias("from_here"))


@query("set_union", "select user_id as block from events union select o_custkey from orders")
def set_union(spark, d):
    return T(spark, d, "events").select(F.col("user_id").alias("block")).unionByName(T(spark, d, "orders").select(F.col("o_custkey").alias("block"))).distinct()


@query("fn_string", "select p_partkey, lower(p_brand) as brand, md5(p_partkey::varchar) as h, substr(p_name, 1, 5) as head, length(p_type) as n, string_split(p_type, ' ')[1] as kind from part")
def fn_string(spark, d):
    return T(spark, d, "part").select("p_partkey", F.lower("p_brand").alias("brand"), F.md5(F.col("p_partkey").cast("string").cast("binary")).alias("h"), F.substring("p_name", 1, 5).alias("head"), F.length("p_type").cast("long").alias("n"), F.split("p_type", " ")[0].alias("kind"))


@query("fn_math", "select l_partkey, l_partkey // 16 as block, (l_partkey << 4) as wide, l_partkey % 7 as r, greatest(l_partkey, l_suppkey) as hi, (case when l_partkey = 0 then 0 else floor(log2(l_partkey)) end)::bigint as k from lineitem where l_linenumber = 1")
def fn_math(spark, d):
    return T(spark, d, "lineitem").where("l_linenumber = 1").select("l_partkey", F.expr("l_partkey div 16").alias("block"), F.shiftleft("l_partkey", 4).alias("wide"), F.pmod("l_partkey", F.lit(7)).alias("r"), F.greatest("l_partkey", "l_suppkey").alias("hi"), (F.length(F.bin("l_partkey")) - 1).cast("long").alias("k"))


@query("fn_null", Q.select(Q.times("T3"), "select t, coalesce(rt, -1) as rt, nullif(rt, 1) as longer, rt is not distinct from null as cold from rt"))
def fn_null(spark, d):
    return H.reuse_times(TR.orders(spark, d)).select("t", F.coalesce("rt", F.lit(-1)).alias("rt"), F.nullif("rt", F.lit(1)).alias("longer"), F.col("rt").eqNullSafe(F.lit(None).cast("long")).alias("cold"))


def _roundtrip(form: str):
    def run(spark, d):
        """Writes a trace in this form and reads it again by its schema."""
        import uuid

        from misscurve.sources.store import read_trace, shared_folder, write_trace

        path = f"{shared_folder(spark)}/trace-{uuid.uuid4().hex}"
        write_trace(TR.events(spark, d), path, form)
        return read_trace(spark, path, form).select("t", "block")

    return run


for _form in ("csv", "json", "orc", "parquet"):
    query(f"io_roundtrip_{_form}", Q.select(Q.trace("T1"), "select t, block from tr"))(_roundtrip(_form))


@query("udf_bin", Q.select(Q.times("T3"), "select t, case when rt < 256 then rt else (rt >> (length(bin(rt)) - 9)::int) << (length(bin(rt)) - 9)::int end as bin_lo from rt where rt is not null"))
def udf_bin(spark, d):
    """The bin of a reuse time as a function that users call from SQL."""
    spark.sql("create or replace temporary function misscurve_bin(rt bigint) returns bigint return shiftleft(shiftright(rt, greatest(length(bin(rt)) - 9, 0)), greatest(length(bin(rt)) - 9, 0))")
    H.reuse_times(TR.orders(spark, d)).where("rt is not null").createOrReplaceTempView("misscurve_times")
    return spark.sql("select t, misscurve_bin(rt) as bin_lo from misscurve_times")


@query("udtf_curve", Q.select(Q.hist("T1"), Q.DENSE, Q.sizes(Q.WSS), Q.EVICT, Q.CURVE, "select c, misses from k"))
def udtf_curve(spark, d):
    """The curve of a compact histogram, one row for a program, as a table function."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="c: bigint, misses: bigint")
    class Curve:
        def eval(self, times: list, counts: list, cold: int, most: int):
            n = sum(counts) + cold
            left, area, at, k = n, 0, 0, 0
            steps = sorted(zip(times, counts, strict=True))
            for c in range(most + 1):
                while k < len(steps) and area + (steps[k][0] - at) * left <= c * n:
                    area += (steps[k][0] - at) * left
                    at, left, k = steps[k][0], left - steps[k][1], k + 1
                yield c, left if left or area == c * n else 0

    spark.udtf.register("misscurve_curve", Curve)
    hist = H.histogram_of(TR.events(spark, d))
    warm = F.col("rt").isNotNull()
    one = hist.groupBy("program").agg(F.collect_list(F.when(warm, F.struct("rt", "cnt"))).alias("h"), F.sum(F.when(~warm, F.col("cnt"))).alias("cold"))
    one.select(F.transform("h", lambda x: x["rt"]).alias("times"), F.transform("h", lambda x: x["cnt"]).alias("counts"), "cold", "program").createOrReplaceTempView("misscurve_compact")
    return spark.sql("select x.c, x.misses from misscurve_compact h, lateral misscurve_curve(h.times, h.counts, h.cold, h.cold) x")

