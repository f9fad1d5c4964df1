"""The methods that the model is compared with: forward reuse, counter ladder, hashed spatial sampling, footprints, bursts."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from misscurve.functions.windows import asof, assign_clock, below, draw
from misscurve.operators.exact import exact_curve, simulate, stack_depths
from misscurve.operators.histogram import KEYS, reuse_histogram, reuse_times
from misscurve.operators.ranged import Ranged
from misscurve.operators.solver import curve_from_estimated_depth, ratio
from misscurve.session import ship
from misscurve.sources.store import kept

# -- forward reuse ------------------------------------------------------------------------------


def forward_reuse_curve(samples: DataFrame, sizes: DataFrame, cold: DataFrame, combine: str = "share", keys: Sequence[str] = KEYS, lists: bool = False) -> DataFrame:
    """(keys, c, miss_ratio) from forward reuse times without last uses; `cold` has (keys, kappa), the share of first uses.

    The expected depth of a reuse is the area under the tail of the reuses alone. 'share' counts capacity misses among the reuses
    and adds the cold ones; 'add' adds the two ratios as they are.
    """
    hist = reuse_histogram(samples.where(F.col("rt").isNotNull()), keys)
    capacity = curve_from_estimated_depth(hist, sizes, keys, lists).join(cold, list(keys))
    k, m = F.col("kappa"), F.col("miss_ratio")
    total = (1 - k) * m + k if combine == "share" else F.least(m + k, F.lit(1.0))
    return capacity.select(*keys, "c", total.alias("miss_ratio"))


def cold_share(trace: DataFrame | Ranged, keys: Sequence[str] = KEYS) -> DataFrame:
    if isinstance(trace, Ranged):
        return trace.working_set_size().select("program", (F.col("m") / F.col("n")).alias("kappa"))
    return trace.groupBy(*keys).agg((F.count_distinct("block") / F.count("*")).alias("kappa"))


# -- counter ladder -----------------------------------------------------------------------------


def batches(trace: DataFrame, d: int | str, seconds: int | None = None) -> DataFrame:
    """Adds the batch of each access: a new counter starts with each, every `d` accesses or as many as the column of that name has. With
    `seconds` (one program), one also starts when so much time (column ts) has passed since the first access."""
    batch = F.expr(f"t div {d}")
    if seconds is None:
        return trace.withColumn("batch", batch.cast("int"))
    start = trace.agg(F.min("ts")).first()[0]
    tick = F.floor((F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lit(start).cast("timestamp"))) / (seconds * 1_000_000))
    steps = trace.withColumn("_g", F.struct(batch.alias("a"), tick.alias("b")))
    order = steps.groupBy("_g").agg(F.min("t").alias("_t0")).withColumn("batch", (F.row_number().over(Window.orderBy("_t0")) - 1).cast("int"))
    return steps.join(order.select("_g", "batch"), "_g").drop("_g")


def ladder_values(rows: DataFrame, counter: str = "exact", lgk: int = 12, keys: Sequence[str] = ()) -> DataFrame:
    """(keys, start, batch, value): what the counter started at `start` reads after `batch`.

    'exact' counts distinct blocks over the triangle of batches; 'hll' makes one sketch a batch and unites them, as many
    unions as there are readings.
    """
    if counter == "hll":
        sketch = kept(rows.groupBy(*keys, "batch").agg(F.hll_sketch_agg("block", F.lit(lgk)).alias("s")))
        # after each batch, one union grows from the youngest counter to the oldest: as many unions as readings
        known = sketch.select(*keys, "batch")
        read = sketch.select(*keys, F.col("batch").alias("start"), "s").join(known.groupBy(*keys).agg(F.max("batch").alias("_last")), [*keys]) if keys else sketch.select(F.col("batch").alias("start"), "s").crossJoin(known.agg(F.max("batch").alias("_last")))
        united = read.select(*keys, "start", "s", F.explode(F.sequence("start", "_last")).alias("batch")).join(known, [*keys, "batch"], "left_semi")
        w = Window.partitionBy(*keys, "batch").orderBy(F.desc("start")).rowsBetween(Window.unboundedPreceding, 0)
        return united.withColumn("u", F.hll_union_agg("s").over(w)).select(*keys, "start", "batch", F.hll_sketch_estimate("u").cast("double").alias("value"))
    # the first use of a block at or after a start: one row for each start between the block's batches
    once = rows.groupBy(*keys, "block", "batch").agg(F.lit(1).alias("x")).withColumn("before", F.lag("batch").over(Window.partitionBy(*keys, "block").orderBy("batch")))
    # in batch j the block is new to the counters started in (before, j]
    new = once.select(*keys, F.col("batch").alias("j"), F.explode(F.sequence(F.coalesce(F.col("before") + 1, F.lit(0)), "batch")).alias("start")).groupBy(*keys, "start", "j").agg(F.count("*").alias("growth"))
    known = rows.select(*keys, "batch").distinct()
    later = known.withColumnRenamed("batch", "start").alias("a").join(known.alias("b"), F.expr(" and ".join(["b.batch >= a.start", *(f"a.{k} <=> b.{k}" for k in keys)])))
    grid = later.select(*[F.col(f"a.{k}") for k in keys], "a.start", "b.batch")
    grown = grid.join(new.withColumnRenamed("j", "batch"), [*keys, "start", "batch"], "left")
    w = Window.partitionBy(*keys, "start").orderBy("batch")
    return grown.select(*keys, "start", "batch", F.sum(F.coalesce("growth", F.lit(0))).over(w).cast("double").alias("value"))


def prune(values: DataFrame, delta: float, keys: Sequence[str] = ()) -> DataFrame:
    """The readings that are left when, after each batch in turn, a younger counter goes as soon as it reads at least
    (1 - delta) times its older living neighbour. Sequential over the batches, on the ladder's own small table of each key."""
    ship(values.sparkSession)
    names = [*keys, "start", "batch", "value"]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        alive: list[int] = []
        out = []
        for batch, part in pdf.sort_values(["batch", "start"]).groupby("batch"):
            value = dict(zip(part["start"], part["value"], strict=True))
            alive.append(int(batch))
            out += [(s, int(batch), value[s]) for s in alive]
            kept = alive[:1]
            for s in alive[1:]:
                if value[s] < (1 - delta) * value[kept[-1]]:
                    kept.append(s)
            alive = kept
        return pd.DataFrame(out, columns=names[-3:]).assign(**{k: pdf[k].iloc[0] for k in keys})[names]

    fields = ", ".join([*(f"{k} {values.schema[k].dataType.simpleString()}" for k in keys), "start int, batch int, value double"])
    return values.withColumn("_all", F.lit(1)).groupBy("_all", *keys).applyInPandas(run, fields)


def ladder_histogram(values: DataFrame, lengths: DataFrame, keys: Sequence[str] = ()) -> DataFrame:
    """(keys, depth, cnt), depth null for first uses, from readings and the accesses of each batch (keys, batch, length).

    The growth of a counter in a batch is what was new to it; growth of the next younger one less that of a counter is
    the accesses last used between the two starts, at a depth of the older one's reading. Noise below zero counts as none.
    """
    age = Window.partitionBy(*keys, "batch").orderBy("start")
    run = Window.partitionBy(*keys, "start").orderBy("batch")
    grown = values.withColumn("growth", F.greatest(F.col("value") - F.coalesce(F.lag("value").over(run), F.lit(0.0)), F.lit(0.0)))
    placed = grown.withColumn("younger", F.lead("growth").over(age)).withColumn("first", F.row_number().over(age) == 1).join(lengths, [*keys, "batch"])
    reused = placed.select(*keys, F.ceil("value").cast("long").alias("depth"), F.greatest(F.coalesce("younger", F.col("length")) - F.col("growth"), F.lit(0.0)).alias("cnt"))
    cold = placed.where("first").select(*keys, F.lit(None).cast("long").alias("depth"), F.col("growth").alias("cnt"))
    return reused.unionByName(cold).groupBy(*keys, "depth").agg(F.sum("cnt").alias("cnt"))


def depth_curve(hist: DataFrame, sizes: DataFrame, keys: Sequence[str] = ()) -> DataFrame:
    """(keys, c, miss_ratio) from (keys, depth, cnt)."""
    n = hist.groupBy(*keys).agg(F.sum("cnt").alias("n"))
    upto = hist.where(F.col("depth").isNotNull()).withColumn("hits", F.sum("cnt").over(Window.partitionBy(*keys).orderBy("depth")))
    wanted = sizes.select(*keys, "c")
    found = asof(wanted.join(n, [*keys]) if keys else wanted.crossJoin(n), upto, "c", "depth", ["hits"], keys)
    return found.select(*keys, "c", ratio(F.col("n") - F.coalesce("hits", F.lit(0.0)), F.col("n")).alias("miss_ratio"))


#: spacing in accesses as a share of the working set, seconds, and the pruning ratio
PRESETS = {"high": (20, 3600, 0.02), "low": (50, 86400, 0.1)}


def counter_ladder(trace: DataFrame, d: int | str, sizes: DataFrame, counter: str = "exact", delta: float | None = None, seconds: int | None = None, keys: Sequence[str] = ()) -> DataFrame:
    """(keys, c, miss_ratio); a ladder for each value of `keys`, all in one plan."""
    rows = batches(trace, d, seconds)
    values = ladder_values(rows, counter, keys=keys)
    if delta is not None:
        values = prune(values, delta, keys)
    return depth_curve(ladder_histogram(values, rows.groupBy(*keys, "batch").agg(F.count("*").cast("double").alias("length")), keys), sizes, keys)


# -- hashed spatial sampling --------------------------------------------------------------------


def spatial_sample(trace: DataFrame, rate: float | None = None, size: int | None = None, seed: int = 7) -> tuple[DataFrame, float]:
    """Accesses to the blocks whose draw is under a bound, and the rate that bound stands for. With `size`, the bound
    is the (size + 1)-th smallest draw of the blocks."""
    rows = trace.withColumn("_h", draw(seed, F.col("block")))
    if size is not None:
        least = rows.select("block", "_h").distinct().orderBy("_h").limit(size + 1).agg(F.max("_h").alias("h"), F.count("*").alias("n")).first()
        bound = least.h if least.n > size else 2**32
        return rows.where(F.col("_h") < bound).drop("_h"), bound / 2**32
    return rows.where(F.col("_h") < below(rate)).drop("_h"), rate


def spatial_curve(trace: DataFrame, sizes: DataFrame, rate: float | None = None, size: int | None = None, adjust: bool = False, n: int | None = None, seed: int = 7, how: str = "dominance") -> DataFrame:
    """(program, c, miss_ratio): depths of the kept accesses, divided by the rate. `adjust` gives the difference between
    expected and kept accesses to the smallest depth."""
    kept, share = spatial_sample(trace, rate, size, seed)
    # the kept accesses on a clock of their own: depths count kept blocks only
    depths = stack_depths(assign_clock(kept, ["t"], F.expr("t div 65536"), KEYS), how)
    hist = depths.groupBy("program", "depth").agg(F.count("*").cast("double").alias("cnt"))
    if adjust:
        total = n if n is not None else trace.count()
        extra = hist.groupBy("program").agg((F.lit(total * share) - F.sum("cnt")).alias("cnt")).select("program", F.lit(1).cast("long").alias("depth"), "cnt")
        hist = hist.unionByName(extra).groupBy("program", "depth").agg(F.sum("cnt").alias("cnt"))
    whole = hist.groupBy("program").agg(F.sum("cnt").alias("n"))
    upto = hist.where(F.col("depth").isNotNull()).withColumn("hits", F.sum("cnt").over(Window.partitionBy("program").orderBy("depth")))
    scaled = sizes.join(whole, "program").withColumn("_s", F.floor(F.col("c") * share))
    found = asof(scaled, upto, "_s", "depth", ["hits"], ["program"])
    return found.select("program", "c", ratio(F.col("n") - F.coalesce("hits", F.lit(0.0)), F.col("n")).alias("miss_ratio"))


def mini_sim(trace: DataFrame, rate: float, sizes: Sequence[int], policy: str = "fifo", seed: int = 7) -> DataFrame:
    """(program, c, miss_ratio) of another policy ('fifo', 'adaptive'): the cache itself, run on the kept blocks at sizes times the rate."""
    kept, share = spatial_sample(trace, rate, seed=seed)
    small = {max(1, round(c * share)): c for c in sizes}
    out = simulate(kept, list(small), policy)
    back = F.create_map(*[F.lit(x) for s, c in small.items() for x in (int(s), int(c))])
    return out.select("program", back[F.col("c").cast("int")].cast("long").alias("c"), ratio(F.col("misses"), F.col("n")).alias("miss_ratio"))


# -- footprints ---------------------------------------------------------------------------------


def gap_histogram(trace: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, gap, cnt): reuse times, the places of first uses from 1, and those of last uses from the end."""
    w = Window.partitionBy("block", *keys).orderBy("t")
    ends = trace.groupBy(*keys).agg(F.min("t").alias("_lo"), F.max("t").alias("_hi"))
    rows = trace.withColumn("_p", F.lag("t").over(w)).withColumn("_n", F.lead("t").over(w)).join(ends, list(keys))
    gaps = F.array(F.coalesce(F.col("t") - F.col("_p"), F.col("t") - F.col("_lo") + 1), F.when(F.col("_n").isNull(), F.col("_hi") - F.col("t") + 1))
    return rows.select(*keys, F.explode(F.filter(gaps, lambda x: x.isNotNull())).alias("gap")).groupBy(*keys, "gap").agg(F.count("*").alias("cnt"))


def footprint(trace: DataFrame, windows: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, w, total, windows, fp): the mean number of distinct blocks in all windows of w accesses, for rows (keys, w).

    A gap of g accesses hides its block from g - w windows of length w; with sums of counts and of gaps over the longer gaps
    that is one lookup for each w, and all sums are whole numbers.
    """
    gaps = kept(gap_histogram(trace, keys))
    size = trace.groupBy(*keys).agg(F.count("*").alias("n"), F.count_distinct("block").alias("m"))
    all_of = gaps.groupBy(*keys).agg(F.sum("cnt").alias("_c"), F.sum(F.col("cnt") * F.col("gap")).alias("_g"))
    w = Window.partitionBy(*keys).orderBy("gap")
    upto = gaps.select(*keys, "gap", F.sum("cnt").over(w).alias("c"), F.sum(F.col("cnt") * F.col("gap")).over(w).alias("g"))
    wanted = windows.join(size, list(keys)).join(all_of, list(keys)).where((F.col("w") >= 1) & (F.col("w") <= F.col("n")))
    found = asof(wanted, upto, "w", "gap", ["c", "g"], keys)
    hidden = (F.col("_g") - F.coalesce("g", F.lit(0))) - F.col("w") * (F.col("_c") - F.coalesce("c", F.lit(0)))
    count = F.col("n") - F.col("w") + 1
    return found.select(*keys, "w", (F.col("m") * count - hidden).cast("long").alias("total"), count.alias("windows"), (F.col("m") - hidden / count).alias("fp"))


def footprint_curve(footprints: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, w, c, miss_ratio): at a size of fp(w) the ratio is the growth of fp over the next access."""
    w = Window.partitionBy(*keys).orderBy("w")
    rows = footprints.withColumn("_n", F.lead("fp").over(w)).withColumn("_w", F.lead("w").over(w))
    return rows.where(F.col("_w") == F.col("w") + 1).select(*keys, "w", F.col("fp").alias("c"), (F.col("_n") - F.col("fp")).alias("miss_ratio"))


def burst_length(c: int, least_ratio: float) -> int:
    """Accesses that a burst needs to fill a cache of c blocks at the least ratio of interest."""
    return -(-c * 1_000_000 // round(least_ratio * 1_000_000))


def burst_accesses(c: Column, least_ratio: float) -> Column:
    """burst_length() of a column of sizes."""
    ratio = F.lit(round(least_ratio * 1_000_000)).cast("long")
    return F.ceil((c * 1_000_000).cast("decimal(38,0)") / ratio).cast("long")


def burst_footprint(trace: DataFrame, burst: int, hibernation: int, windows: Sequence[int], keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, w, fp): mean over the whole bursts of the footprint inside each; nothing is seen between bursts."""
    period = burst * (1 + hibernation)
    seen = trace.where(F.col("t") % period < burst).withColumn("_b", F.expr(f"t div {period}"))
    whole = seen.groupBy(*keys, "_b").agg(F.count("*").alias("_n")).where(F.col("_n") == burst).select(*keys, "_b")
    group = [*keys, "_b"]
    wanted = whole.select(*group, F.explode(F.array(*[F.lit(int(w)).cast("long") for w in windows if w <= burst])).alias("w"))
    each = footprint(kept(seen.join(whole, group, "left_semi")), wanted, group)
    return each.groupBy(*keys, "w").agg(F.avg("fp").alias("fp"))


def exact_by_size(trace: DataFrame, sizes: DataFrame) -> DataFrame:
    return exact_curve(stack_depths(trace), sizes)


def forward_samples(trace: DataFrame) -> DataFrame:
    return reuse_times(trace, "forward")
