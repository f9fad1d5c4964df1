"""The worked example, identities of the model, and agreement of independent paths."""

from __future__ import annotations

from pyspark.sql import functions as F

from misscurve.functions import windows as W
from misscurve.operators import baselines as B
from misscurve.operators import corun as S
from misscurve.operators import exact as X
from misscurve.operators import histogram as H
from misscurve.operators import measures as M
from misscurve.operators import sampling as P
from misscurve.operators import solver as V
from misscurve.sources import traces as TR


def made(spark, blocks, program="x"):
    return spark.createDataFrame([(program, t, b) for t, b in enumerate(blocks)], TR.TRACE)


def curve(spark, blocks, most, **how):
    return {r.c: (int(r.misses), r.n) for r in V.miss_curve(H.histogram_of(made(spark, blocks)), "all", most=most, **how).collect()}


def test_worked_example(spark):
    times = [r.rt for r in H.reuse_times(TR.example(spark)).orderBy("t").collect()]
    assert times == [None, None, None, None, 4, 2, 2, 6, 2, 7, None, 6]
    tail = V.tail_probability(H.histogram_of(TR.example(spark)))
    sizes = V.size_rows(tail, "all", most=5)
    whole = V.eviction_times(tail, sizes, form="integer").orderBy("c").collect()
    assert [r.evict_time for r in whole] == [0, 1, 2, 4, 5, 7]
    assert [int(r.survivors) for r in whole] == [12, 12, 9, 8, 8, 5]
    exact = V.eviction_times(tail, sizes).orderBy("c").collect()
    assert [round(r.evict_time, 4) for r in exact] == [0, 1, 2, 3.3333, 4.75, 6.3333]
    depths = [r.depth for r in X.stack_depths(TR.example(spark)).orderBy("t").collect()]
    assert depths == [None, None, None, None, 4, 2, 2, 4, 2, 4, None, 5]
    steps = X.descent(TR.example(spark), 5, 4).orderBy("t").collect()
    assert [(r.t, r.position) for r in steps] == [(5, 0), (6, 1), (7, 2), (8, 2), (9, 3), (10, 4)]
    assert {(r.block, r.last_use, r.evicted_at) for r in X.observed_evictions(TR.example(spark), 4).collect()} == {(4, 5, 10), (2, 7, 11)}


def test_rules_of_descent_differ(spark):
    trace = made(spark, [1, 2, 3, 2, 2, 3])
    last = lambda rule: max(r.position for r in X.descent(trace, 0, 9, rule=rule).collect())
    assert (last("elapsed"), last("arrival")) == (2, 3)


def test_special_traces(spark):
    loop = curve(spark, [t % 5 for t in range(50)], 6)
    assert [loop[c][0] for c in (0, 4, 5, 6)] == [50, 50, 5, 5]
    assert [curve(spark, [1] * 10, 2)[c][0] for c in (0, 1, 2)] == [10, 1, 1]
    assert {v[0] for v in curve(spark, range(8), 9).values()} == {8}
    assert curve(spark, [], 3) == {}
    dropped = V.eviction_times(V.tail_probability(H.histogram_of(made(spark, [1, 1, 1])), cold="drop"), V.size_rows(V.tail_probability(H.histogram_of(made(spark, [1, 1, 1]))), [0, 1, 5])).orderBy("c").collect()
    assert dropped[2].evict_time is None and int(dropped[2].survivors) == 0


def test_wide_counts_stay_exact(spark):
    n = 10**12
    hist = spark.createDataFrame([("x", 10, n // 2), ("x", None, n - n // 2)], "program string, rt long, cnt long")
    c = 10**10
    r = V.eviction_times(V.tail_probability(hist), V.size_rows(V.tail_probability(hist), [c])).first()
    assert r.evict_time == 10 + (c - 10) * 2 and int(r.survivors) == n - n // 2


def test_depths_agree(spark):
    trace = made(spark, [(t * t + t // 3) % 17 for t in range(400)])
    runs = [sorted((r.t, r.depth) for r in X.stack_depths(trace, how, span=32).collect()) for how in ("rangejoin", "dominance", "tree")]
    assert runs[0] == runs[1] == runs[2]
    sizes = [0, 1, 4, 9, 17]
    rows = trace.select("program").distinct().select("program", F.explode(F.array(*[F.lit(c).cast("long") for c in sizes])).alias("c"))
    a = {r.c: r.misses for r in X.exact_curve(X.stack_depths(trace), rows).collect()}
    assert a == {r.c: r.misses for r in X.simulate(trace, sizes).collect()}


def test_salted_and_plain_reuse_times(spark):
    trace = made(spark, [0 if t % 10 else t for t in range(300)])
    for way in ("backward", "forward"):
        a = sorted((r.t, r.rt) for r in H.reuse_times(trace, way).collect())
        assert a == sorted((r.t, r.rt) for r in H.reuse_times(trace, way, salt=37).collect())


def test_symmetric_group_is_the_solo_curve(spark):
    hist = H.histogram_of(made(spark, [(t * 7) % 11 for t in range(120)]))
    solo = {r.c: r.miss_ratio for r in V.miss_curve(hist, "all", most=11).collect()}
    group = {r.c: r.miss_ratio for r in V.miss_curve(S.corun_symmetric(hist, 3), "all", most=33).collect()}
    assert all(group[3 * c] == solo[c] for c in solo)


def test_fixed_interval_sees_one_program(spark):
    traces = [made(spark, [k * 100 + t % 9 for t in range(60)]) for k in range(4)]
    kept = P.sample_fixed(TR.interleave(traces, 60), 4, 1).select(F.col("block") % 16).distinct().count()
    assert kept == 1


def test_footprint_counts_every_window(spark):
    trace = TR.example(spark)
    windows = trace.select("program").distinct().select("program", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(12).cast("long"))).alias("w"))
    got = [r.total for r in B.footprint(trace, windows).orderBy("w").collect()]
    assert got == [12, 22, 27, 30, 30, 29, 26, 22, 18, 14, 10, 5]


def test_pruning_lowers_counters(spark):
    trace = made(spark, [(t * t) % 23 for t in range(400)])
    values = B.ladder_values(B.batches(trace, 20))
    assert B.prune(values, 0.1).count() < values.count()
    assert B.burst_length(131_072, 0.01) == 13_107_200


def test_registry_has_sql_for_known_queries():
    from misscurve import registry

    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_dominance_plan_does_not_grow_with_the_clock(spark):
    def joins(n):
        plan = X.stack_depths(made(spark, [t % 7 for t in range(n)]))._jdf.queryExecution().optimizedPlan().toString()
        return plan.count("Join ")

    assert joins(20) == joins(3000) <= 3


def test_two_levels_equal_one(spark):
    hist = H.histogram_of(made(spark, [(t * t + t // 5) % 41 for t in range(900)]))
    key = lambda df: sorted(map(tuple, df.select("t_from", "t_to", "survivors", "area_n").collect()))
    assert key(V.tail_probability(hist)) == key(V.tail_probability(hist, width=16))
    left = spark.createDataFrame([("x", k) for k in range(0, 200, 3)], "program string, q long")
    right = spark.createDataFrame([("x", k, k * 2) for k in (5, 6, 40, 41, 170)], "program string, r long, v long")
    rows = lambda width: sorted(map(tuple, W.asof(left, right, "q", "r", ["v"], ["program"], width).collect()))
    assert rows(None) == rows(10)


def test_no_window_without_keys_or_ranges_in_the_two_level_tail(spark):
    import re

    hist = H.histogram_of(made(spark, [t % 9 for t in range(50)]))
    plan = V.tail_probability(hist, width=16)._jdf.queryExecution().optimizedPlan().toString()
    specs = re.findall(r"windowspecdefinition\(([^)]*)", plan)
    assert specs and all("_range" in s or "block" in s for s in specs)


def test_sketched_ladder_is_near_the_exact_one(spark):
    trace = made(spark, [(t * t + t // 3) % 211 for t in range(2000)])
    rows = B.batches(trace, 50)
    exact = {(r.start, r.batch): r.value for r in B.ladder_values(rows).collect()}
    sketch = {(r.start, r.batch): r.value for r in B.ladder_values(rows, "hll").collect()}
    assert exact.keys() == sketch.keys()
    assert max(abs(sketch[k] - v) / v for k, v in exact.items()) < 0.05
    values = B.prune(B.ladder_values(rows, "hll"), 0.1)
    assert values.where("start = 0").count() == 40  # the oldest counter stays


def test_speed_by_position_is_the_mean_of_descents(spark):
    trace = made(spark, [(t * 5 + t // 4) % 13 for t in range(300)])
    want = {}
    for u in (50, 60):
        for r in X.descent(trace, u, 5).collect():
            if r.position < 5:
                want.setdefault(r.position, {}).setdefault(u, 0)
                want[r.position][u] += 1
    got = {r.position: r.mean_steps for r in X.speed_by_position(trace, 5, [50, 60]).collect()}
    assert got == {p: sum(x.values()) / len(x) for p, x in want.items()}


def test_scaled_down_fifo_on_all_blocks_is_fifo(spark):
    blocks = [(t * t + t // 7) % 29 for t in range(400)]
    cache, line, misses = set(), [], 0
    for b in blocks:
        if b not in cache:
            misses += 1
            cache.add(b)
            line.append(b)
            if len(line) > 10:
                cache.discard(line.pop(0))
    assert [r.miss_ratio for r in B.mini_sim(made(spark, blocks), 1.0, [10], "fifo").collect()] == [misses / 400]


def test_means_and_gain(spark):
    maes = spark.createDataFrame([("a", 0.2), ("b", 0.4)], "program string, mae double")
    sizes = spark.createDataFrame([("a", 1), ("b", 3)], "program string, m long")
    assert M.arithmetic_mean(maes).first()[0] == 0.30000000000000004 and abs(M.weighted_mean(maes, sizes).first()[0] - 0.35) < 1e-12
    errors = lambda x: spark.createDataFrame([("a", 1, x)], "program string, c long, abs_err double")
    assert abs(M.accuracy_gain(errors(0.1), errors(0.4)).first()[0] - 0.75) < 1e-12


def test_best_group_is_the_best_of_all(spark):
    hists = [H.histogram_of(made(spark, [(t * k + t // 3) % m for t in range(200)], p)) for p, k, m in (("p", 1, 40), ("q", 3, 11), ("r", 7, 23))]
    every = hists[0].unionByName(hists[1]).unionByName(hists[2])
    got = {r.members: r.miss_ratio for r in S.best_groups(every, ["p", "q", "r"], 20, 2).collect()}
    for pair in ("p+q", "p+r", "q+r"):
        a, b = pair.split("+")
        sizes = spark.createDataFrame([(S.GROUP, 20)], "program string, c long")
        want = S.group_curve(S.compose(every.where(F.col("program").isin(a, b)), {a: 1, b: 1}), sizes).first().miss_ratio
        assert abs(got[pair] - want) < 1e-9


def test_bitmap_passes_what_is_wanted(spark):
    """The two-pass filter keeps the same rows by broadcast and by bitmap, and the trace is not shuffled before the bitmap."""
    from misscurve.operators import sampling as P

    rows = spark.range(20_000).selectExpr("'a' as program", "id as t", "id * 7 % 5000 as block")
    wanted = rows.where("block % 10 = 3").select("program", "block").distinct()
    few, many = (P.marked(rows, wanted, ["program", "block"], most) for most in (100_000, 10))
    assert sorted(few.collect()) == sorted(many.collect()) and few.count() == 2_000
    assert "Filter" in many._jdf.queryExecution().toString() and "bitmap_construct_agg" in many._jdf.queryExecution().toString()


def test_reservoirs_by_program_and_by_size(spark):
    from misscurve.operators import sampling as P

    rows = spark.range(4_000).selectExpr("if(id % 4 = 0, 'a', 'b') as program", "id as t", "id * 7 % 501 as block")
    per = {r.program: r["count"] for r in P.sample_reservoir(rows, 0.5, 40).groupBy("program").count().collect()}
    assert per == {"a": 40, "b": 40}
    out = P.sweep_reservoirs(rows, 0.5, (10, 40, 100_000), (1, 2), (1, 50, 200)).collect()
    n = {(r.program, r.k, r.seed): r.n for r in out}
    assert all(n["a", k, s] == k == n["b", k, s] for k in (10, 40) for s in (1, 2))
    whole = {(r.program, r.seed, r.c): r.misses for r in P.sweep(rows, (0.5,), (1, 2), (1, 50, 200)).collect()}
    assert {(r.program, r.seed, r.c): r.misses for r in out if r.k == 100_000} == whole


def test_scaled_down_adaptive_resists_scans(spark):
    """Full sizes: never more than c blocks, every block once if all fit, fewer misses than LRU where scans pass a hot set."""
    from misscurve.operators.policies import Adaptive, Lru

    blocks = []
    for k in range(200):
        blocks += [0, 1, 2, 3, 0, 1, 2, 3, *range(1000 + 8 * k, 1008 + 8 * k)]
    for c in (1, 2, 6, 50):
        cache = Adaptive(c)
        for b in blocks:
            cache.use(b)
            held = len(cache.once) + len(cache.again)
            assert held <= c and len(cache.once) + len(cache.lost_once) <= c and held + len(cache.lost_once) + len(cache.lost_again) <= 2 * c
    misses = {k: sum(not x.use(b) for b in blocks) for k, x in (("adaptive", Adaptive(6)), ("lru", Lru(6)))}
    assert misses["adaptive"] < 0.8 * misses["lru"]
    got = {(r.c, r.miss_ratio) for r in B.mini_sim(made(spark, blocks), 1.0, [6, 5000], "adaptive").collect()}
    assert got == {(6, misses["adaptive"] / len(blocks)), (5000, len(set(blocks)) / len(blocks))}
    lru = {r.c: r.misses for r in X.simulate(made(spark, blocks), [6, 5]).collect()}
    assert lru[6] == misses["lru"] and set(lru) == {5, 6}


EVENT = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def arrived(spark, folder, parts):
    """Files of (t, block, hour) that a stream reads one by one."""
    from datetime import datetime, timedelta

    for part in parts:
        rows = [(t, datetime(2024, 1, 1) + timedelta(hours=h), b, None, None, None) for t, b, h in part]
        spark.createDataFrame(rows, EVENT).coalesce(1).write.mode("append").parquet(f"{folder}/in")


def streamed(spark, frame, writer, folder, mode="append"):
    frame.writeStream.outputMode(mode).foreachBatch(writer).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()


def one_by_one(spark, folder):
    rows = spark.readStream.schema(EVENT).option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")
    return rows.select(F.col("event_id").alias("t"), F.col("user_id").alias("block"), F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", "1 hour")


def test_state_expires_by_event_time(spark, tmp_path):
    from misscurve.streaming import online as O

    parts = [[(0, 1, 0), (1, 2, 0), (2, 1, 1)], [(3, 3, 100)], [(4, 3, 101), (5, 2, 101)], [(6, 1, 300), (7, 3, 300)]]
    for rate in (1.0, 0.9999):
        folder = f"{tmp_path}/{rate}"
        arrived(spark, folder, parts)
        streamed(spark, O.reuse_stream(one_by_one(spark, folder), rate, expire_ms=50 * 3_600_000), O.store_histogram(f"{folder}/out"), folder)
        got = {r.rt: r.cnt for r in O.stored_histogram(spark, f"{folder}/out").collect()}
        if rate == 1.0:
            assert got == {None: 6, 1: 1, 2: 1}
        else:  # sampled uses come out when they are reused or forgotten; the last ones still wait
            assert got == {None: 4, 1: 1, 2: 1} or got == {None: 5, 1: 1, 2: 1}


def test_online_reservoir_is_the_batch_choice(spark, tmp_path):
    from misscurve.functions.windows import below, draw
    from misscurve.streaming import online as O

    rows = [(t, (t * t + t // 7) % 41, t) for t in range(900)]
    arrived(spark, tmp_path, [rows[:300], rows[300:600], rows[600:]])
    k = 60
    streamed(spark, O.reservoir_stream(one_by_one(spark, tmp_path), 0.5, k, shards=4), O.store_reservoir(f"{tmp_path}/out"), tmp_path, "update")
    assert spark.read.parquet(f"{tmp_path}/out").groupBy("shard", "batch").count().agg(F.max("count")).first()[0] <= k
    uses = H.reuse_times(made(spark, [b for _, b, _ in rows]), "forward").where(draw(1, F.col("t")) < below(0.5))
    want = uses.orderBy(draw(1_000_004, F.col("t")), "t").limit(k).select("t", "block", "rt").collect()
    assert sorted(map(str, O.reservoir(spark, f"{tmp_path}/out", k).select("t", "block", "rt").collect())) == sorted(map(str, want))


def test_depths_by_ranges_equal_brute_force(spark):
    rows, want = [], set()
    for program, step in (("a", 7), ("b", 3)):
        stack = []
        for t in range(1500):
            b = (t * t * step + t // 5) % 97 if t % 3 else t % 11
            want.add((program, t, b, len(stack) - stack.index(b) if b in stack else None))
            stack = [x for x in stack if x != b] + [b]
            rows.append((program, t, b))
    trace = spark.createDataFrame(rows, TR.TRACE)
    for how in ("rangejoin", "dominance", "tree"):
        depths = X.stack_depths(trace, how, span=8)
        assert {tuple(r) for r in depths.select("program", "t", "block", "depth").collect()} == want
        # every way deals its rows out by ranges of both axes and makes no row for each bit, and no pair
        plan = depths._jdf.queryExecution().optimizedPlan().toString()
        assert "_rx" in plan and "_ry" in plan and "_bit" not in plan and "_between" not in plan
    # a clock with gaps
    gaps = {(r.t, r.depth) for r in X.stack_depths(trace.withColumn("t", F.col("t") * 3), "rangejoin").where("program = 'a'").collect()}
    assert gaps == {(3 * t, d) for p, t, _, d in want if p == "a"}


def test_partition_takes_only_the_windows_that_sizes_need(spark):
    traces = made(spark, [(t * t + t // 3) % 61 for t in range(3000)], "p").unionByName(made(spark, [t % 37 if t % 2 else t % 5 for t in range(3000)], "q"))
    rates, sizes = {"p": 1, "q": 3}, range(0, 20, 3)
    windows = S.partition_windows(traces, rates, max(sizes), 3000)
    every = spark.range(1, 3001).selectExpr("id as w").crossJoin(traces.select("program").distinct()).select("program", "w")
    got, want = (sorted(map(tuple, S.compose_natural_partition(B.footprint(traces, x), rates, sizes).collect())) for x in (windows, every))
    assert got == want and len(got) == len(sizes) and windows.count() < 600
    # sizes that no window fills need them all
    assert S.partition_windows(traces, rates, 10**6, 3000).count() == 6000


def test_partition_query_has_no_list_of_windows_in_its_plan(spark):
    from conftest import DATA

    from misscurve.plans import methods

    plan = methods.corun_partition(spark, DATA)._jdf.queryExecution().optimizedPlan().toString()
    assert "explode([" not in plan and len(plan) < 200_000


def test_kept_rows_leave_no_shuffle_files(spark, tmp_path):
    from misscurve.sources import store

    before = spark.conf.get(store.CLEANUP)
    rows = made(spark, [t % 9 for t in range(100)]).groupBy("block").count()
    assert sorted(store.kept(rows).collect()) == sorted(rows.collect())
    assert spark.conf.get(store.CLEANUP) == before


def test_small_queries_read_a_table(spark):
    from conftest import DATA

    from misscurve import registry

    for name in ("burst_length", "footprint_windows", "join_grid", "observed_evict", "size_grid", "wl_example"):
        assert any("events.parquet" in f for f in registry.queries()[name](spark, DATA).inputFiles()), name
    assert B.burst_length(17, 0.03) == spark.range(17, 18).select(B.burst_accesses(F.col("id"), 0.03)).first()[0]


def test_observed_evictions_of_several_programs(spark):
    trace = made(spark, [(t * t) % 13 for t in range(300)], "p").unionByName(made(spark, [t % 5 for t in range(40)], "q"))
    both = {tuple(r) for r in X.observed_evictions(trace, 4).collect()}
    alone = {tuple(r) for p in "pq" for r in X.observed_evictions(trace.where(F.col("program") == p), 4).collect()}
    assert both == alone and {r[0] for r in both} == {"p", "q"}
    assert "MapInPandas" in X.observed_evictions(trace, 4)._jdf.queryExecution().optimizedPlan().toString()  # batches, not one frame a program


DATA = "/root/testdata/sf0.001"


def planned(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_exact_curve_makes_its_depths_once(spark):
    trace = TR.orders(spark, DATA)
    sizes = trace.select("program").distinct().select("program", F.explode(F.array(*[F.lit(c).cast("long") for c in (0, 3, 10, 40, 10**9)])).alias("c"))
    depths = X.stack_depths(trace)
    curve = X.exact_curve(depths, sizes)
    assert planned(curve).count("FlatMapCoGroupsInArrow") == 1
    every = [r.depth for r in depths.collect()]
    assert {(r.c, r.misses, r.n) for r in curve.collect()} == {(c, sum(x is None or x > c for x in every), len(every)) for c in (0, 3, 10, 40, 10**9)}


def test_samples_find_their_next_use_in_one_shuffle(spark):
    trace = TR.orders(spark, DATA)
    drawn = P.sample_random(trace, 0.3, n=trace.count())
    assert planned(drawn).count("LeftSemi") <= 1
    uses = {}
    for r in trace.collect():
        uses.setdefault(r.block, []).append(r.t)
    after = {t: nxt - t for ts in map(sorted, uses.values()) for t, nxt in zip(ts, ts[1:], strict=False)}
    passing, exact = P.sieved(trace, trace.where("t % 50 = 0").select("program", "block").distinct(), ["program", "block"], 5)
    assert not exact and {r.block for r in trace.where("t % 50 = 0").collect()} <= {r.block for r in passing.collect()}
    wanted = {r.t for r in P.points(spark, trace.count(), 0.3, 1).collect()}
    assert wanted and {(r.t, r.rt) for r in drawn.collect()} == {(t, after.get(t)) for t in wanted}


def test_digits_of_draws_are_compared_like_numbers(spark):
    rows = spark.range(2000).withColumn("few", W.drawn(3, F.col("id"), 0.1)).withColumn("all", W.drawn(3, F.col("id"), 1.0))
    assert rows.where((F.col("few") != (W.draw(3, F.col("id")) < W.below(0.1))) | ~F.col("all")).count() == 0


def test_footprint_makes_its_gaps_once(spark):
    trace = made(spark, [1, 2, 1, 3, 2, 2])
    found = B.footprint(trace, spark.createDataFrame([("x", 2)], "program string, w long"))
    assert "Generate" not in planned(found)
    assert [(r.total, r.windows) for r in found.collect()] == [(9, 5)]


def test_ladders_of_several_programs_are_those_of_each_alone(spark):
    one, two = made(spark, [(t * t + t // 3) % 211 for t in range(2000)], "a"), made(spark, [t * 7 % 30 for t in range(900)], "b")
    both = one.unionByName(two).withColumn("_d", F.expr("if(program = 'a', 50, 30)"))
    sizes = spark.range(0, 220, 5).select(F.explode(F.array(F.lit("a"), F.lit("b"))).alias("program"), F.col("id").alias("c"))
    for how in ({}, {"counter": "hll", "delta": 0.1}):
        found = {(r.program, r.c): r.miss_ratio for r in B.counter_ladder(both, "_d", sizes, keys=["program"], **how).collect()}
        alone = {(k, r.c): r.miss_ratio for k, trace, d in (("a", one, 50), ("b", two, 30)) for r in B.counter_ladder(trace, d, sizes.where(f"program = '{k}'"), **how).collect()}
        assert found.keys() == alone.keys() and len(found) == 88
        assert max(abs(found[k] - v) for k, v in alone.items()) < 1e-9


def test_storage_table_has_every_method_for_every_trace(spark):
    from misscurve.plans.workloads import wl_storage_table

    rows = wl_storage_table(spark, "/root/testdata/sf0.001").collect()
    methods = {"model", "random", "reservoir", "forward", "ladder_high", "ladder_low"}
    assert {(r.program, r.method) for r in rows} == {(f"T{k}", m) for k in range(1, 8) for m in methods} and len(rows) == 42
    assert all(0 <= r.mae < 0.5 for r in rows)


def test_ranges_of_texts_equal_rows_of_words(spark, monkeypatch):
    """Links, depths, sizes and sampled curves over many small ranges are those of the trace as rows."""
    from misscurve.operators import ranged as R
    from misscurve.plans.measures import log_sizes
    from misscurve.plans.workloads import spoken

    monkeypatch.setattr(R, "SPAN", 1500)
    monkeypatch.setattr(R, "WIDTH", 64)
    texts = [(k, [None, 3, 7, 7][k % 4], "ab"[k % 2], "x" if k % 5 else None, " ".join(str((k * j * j + j // 3) % (7 + 40 * (k % 3))) for j in range(k % 90))) for k in range(300)]
    rows = spark.createDataFrame([(k * 40, turn, one, two, text) for k, turn, one, two, text in texts], "at long, turn long, one string, two string, text string")
    small = R.ranged(rows, ["one", "two"], ["at", "turn"], F.expr("at div 1024"))
    assert small.texts.select("part").distinct().count() > 4
    each = rows.select(F.explode(F.array("one", "two")).alias("program"), "at", F.posexplode(F.split("text", " ")).alias("pos", "word")).where("program is not null")
    plain = W.assign_clock(each, ["at", "pos"], F.col("at"), ["program"]).select("program", "t", F.xxhash64("word").alias("block")).localCheckpoint()
    for way in ("backward", "forward"):
        assert sorted(map(tuple, small.times(way).select("program", "t", "block", F.coalesce("rt", F.lit(0))).collect())) == sorted(map(tuple, H.reuse_times(plain, way).select("program", "t", "block", F.coalesce("rt", F.lit(0))).collect()))
    found, right = (sorted((r.program, r.t, r.block, r.depth or 0) for r in X.stack_depths(t).collect()) for t in (small, plain))
    assert found == right and len(found) > 10_000
    sizes = log_sizes(plain).localCheckpoint()
    assert sorted(log_sizes(small).collect()) == sorted(sizes.collect())
    assert sorted(B.cold_share(small).collect()) == sorted(B.cold_share(plain).collect())
    runs = F.array(*[F.struct(F.lit(r).alias("rate"), F.lit(s).alias("seed")) for r in (0.3, 0.01) for s in (1, 12)])
    every = sizes.select("*", F.explode(runs).alias("x")).select("program", "c", "x.*")
    curves = [sorted((r.program, r.rate, r.seed, r.c, int(r.misses), int(r.n), r.miss_ratio) for r in P.sweep(t, (0.3, 0.01), (1, 12), every).collect()) for t in (small, plain)]
    assert curves[0] == curves[1] and len(curves[0]) > 900
    for hist in (H.histogram_of(plain), H.reuse_histogram(H.reuse_times(plain, "forward").where("rt is not null"))):
        for solve in (V.miss_curve, V.curve_from_estimated_depth):
            both = [sorted((r.program, r.c, int(r.misses), r.miss_ratio) for r in solve(hist, sizes, **how).collect()) for how in ({}, {"lists": True})]
            assert both[0] == both[1]
    ids = spoken(spark, "/root/testdata/sf0.001").texts
    assert ids.select(F.explode("places.program").alias("p")).distinct().count() > 5


def test_draws_by_arrays_are_those_of_md5(spark):
    from misscurve.operators.levels import draws

    for seed, start in ((1, 0), (10, 99_990), (3, 10**12 - 40)):
        right = [r.x for r in spark.range(start, start + 80).orderBy("id").select(W.draw(seed, F.col("id")).alias("x")).collect()]
        assert draws(seed, start, 80).tolist() == right


def test_words_in_ranges_are_not_shuffled_one_by_one(spark):
    from misscurve.plans.workloads import spoken

    assert "Generate" not in planned(X.stack_depths(spoken(spark, "/root/testdata/sf0.001")))
