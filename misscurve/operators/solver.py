"""From a histogram to the miss curve.

The tail P(t) is the share of accesses whose reuse time is over t; it is constant between the distinct reuse times,
so that one row for each of them (a segment) holds all of it. A block that was not used for t ticks has moved down area(t),
the sum of P below t; the time at which the area reaches c is the mean eviction time of a cache of c blocks, and P at that time is the miss ratio.
Counts are whole numbers until the end: areas are kept times n, as decimals of 38 digits.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from misscurve.functions.windows import asof, following, running_sum
from misscurve.operators.histogram import KEYS
from misscurve.operators.ranged import curve_of_lists, lists_of
from misscurve.sources.store import kept

WIDE = "decimal(38,0)"


def ratio(a: Column, b: Column) -> Column:
    """a / b in doubles (a quotient of wide decimals would keep six digits)."""
    return a.cast("double") / b.cast("double")


def tail_probability(hist: DataFrame, keys: Sequence[str] = KEYS, cold: str = "infinite", width: int | None = None, weights: bool = False) -> DataFrame:
    """(keys, t_from, t_to, survivors, n, area_n): accesses with reuse time over t for t_from <= t < t_to.

    cold='drop' leaves the infinite bin out. `width` cuts the times into ranges for histograms that are not binned: then no
    window holds more than a range, or one row a range. With
    `weights`, counts are doubles (composed histograms).
    """
    mass = "double" if weights else WIDE
    rows = hist if cold == "infinite" else hist.where(F.col("rt").isNotNull())
    summed = rows.groupBy(*keys, "rt").agg(F.sum("cnt").cast(mass).alias("cnt"))
    total = summed.groupBy(*keys).agg(F.sum("cnt").cast(mass).alias("n"))
    starts = total.select(*keys, F.lit(0).cast("long").alias("t_from"), F.lit(0).cast(mass).alias("cnt"))
    finite = summed.where(F.col("rt").isNotNull()).select(*keys, F.col("rt").cast("long").alias("t_from"), "cnt")
    points = starts.unionByName(finite).groupBy(*keys, "t_from").agg(F.sum("cnt").cast(mass).alias("cnt"))
    # the area up to t is t times what is left there, and the reuse times of all that is not
    done = running_sum(points, "t_from", {"done": F.col("cnt"), "walked": (F.col("cnt") * F.col("t_from")).cast(mass)}, keys, width)
    joined = done.join(total, list(keys)) if keys else done.crossJoin(total)
    # what is left of doubles that cancel is no mass
    left = (F.col("n") - F.col("done")).cast(mass)
    survivors = F.when(left > F.col("n") * 1e-12, left).otherwise(F.lit(0.0)) if weights else left
    seg = following(joined.withColumn("survivors", survivors), "t_from", "t_to", keys, width)
    return seg.select(*keys, "t_from", "t_to", "survivors", "n", (F.col("walked") + F.col("t_from") * F.col("survivors")).cast(mass).alias("area_n"))


def survivors_at(tail: DataFrame, times: DataFrame, on: str = "t", keys: Sequence[str] = KEYS) -> DataFrame:
    """Adds survivors and n at each time."""
    return asof(times, tail, on, "t_from", ["survivors", "n"], keys)


def area_at(tail: DataFrame, times: DataFrame, on: str = "t", keys: Sequence[str] = KEYS) -> DataFrame:
    """Adds area_n, n times the distance that a block has moved down by each time, survivors and n."""
    found = asof(times, tail, on, "t_from", ["t_from", "survivors", "n", "area_n"], keys)
    return found.withColumn("area_n", F.col("area_n") + (F.col(on) - F.col("t_from")) * F.col("survivors")).drop("t_from")


def deceleration(tail: DataFrame, pairs: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """For rows (keys, T, dT): the loss of survivors, and so of speed, between T and T + dT."""
    now = survivors_at(tail, pairs, "T", keys).withColumnRenamed("survivors", "s0")
    then = survivors_at(tail, now.withColumn("T2", F.col("T") + F.col("dT")).drop("n"), "T2", keys)
    return then.select(*keys, "T", "dT", (F.col("s0") - F.col("survivors")).cast("long").alias("lost"), ratio(F.col("s0") - F.col("survivors"), F.col("n")).alias("v"))


def size_rows(tail: DataFrame, sizes: str | Sequence[int], keys: Sequence[str] = KEYS, most: int | None = None) -> DataFrame:
    """(keys, c): all sizes from 0 to `most`, a log grid, or a list."""
    groups = tail.select(*keys).distinct()
    if sizes == "all":
        c = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(int(most or 0)).cast("long")))
    elif sizes == "log":
        grid = sorted({0} | {(1 << k) + (j << k >> 2) for k in range(max(1, int(most or 1)).bit_length()) for j in range(4) if (1 << k) + (j << k >> 2) <= (most or 1)})
        c = F.explode(F.array(*[F.lit(x).cast("long") for x in grid]))
    else:
        c = F.explode(F.array(*[F.lit(int(x)).cast("long") for x in sizes]))
    return groups.select(*keys, c.alias("c")) if keys else tail.sparkSession.range(1).select(c.alias("c"))


def eviction_times(tail: DataFrame, sizes: DataFrame, keys: Sequence[str] = KEYS, form: str = "continuous") -> DataFrame:
    """(keys, c, evict_time, survivors, n): mean eviction time of each size and the survivors there.

    'continuous' takes the area as an integral; 'integer' takes the first tick at which it is at least c. Where the area
    never reaches c (no infinite bin), the time is null and nothing survives.
    """
    totals = tail.groupBy(*keys).agg(F.max("n").alias("_n"))
    wanted = (sizes.join(totals, list(keys)) if keys else sizes.crossJoin(totals)).withColumn("_cn", F.col("c") * F.col("_n"))
    seg = asof(wanted, tail, "_cn", "area_n", ["t_from", "survivors", "n", "area_n"], keys)
    rest = F.col("_cn") - F.col("area_n")
    at = F.col("t_from") + F.when(F.col("survivors") > 0, ratio(rest, F.col("survivors"))).when(rest == 0, F.lit(0.0))
    if form == "continuous":
        return seg.select(*keys, "c", at.cast("double").alias("evict_time"), F.when(at.isNull(), 0).otherwise(F.col("survivors")).alias("survivors"), "n")
    up = F.col("t_from") + F.when(F.col("survivors") > 0, F.expr("(_cn - area_n + survivors - 1) div survivors")).when(rest == 0, F.lit(0))
    ticks = seg.select(*keys, "c", up.cast("long").alias("evict_time"), F.col("n").alias("_n"))
    known = asof(ticks.where(F.col("evict_time").isNotNull()), tail, "evict_time", "t_from", ["survivors", "n"], keys)
    never = ticks.where(F.col("evict_time").isNull()).select(*keys, "c", "evict_time", "_n", F.lit(0).cast(WIDE).alias("survivors"), F.col("_n").alias("n"))
    return known.unionByName(never).drop("_n")


def miss_ratio_at(evictions: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, c, misses, n, miss_ratio)."""
    return evictions.select(*keys, "c", F.col("survivors").alias("misses"), "n", ratio(F.col("survivors"), F.col("n")).alias("miss_ratio"))


def miss_curve(hist: DataFrame, sizes: str | Sequence[int] | DataFrame = "all", keys: Sequence[str] = KEYS, most: int | None = None, form: str = "continuous", cold: str = "infinite", width: int | None = None, weights: bool = False, lists: bool = False) -> DataFrame:
    """(keys, c, misses, n, miss_ratio). With `lists`, for rows of sizes, the tail is solved in ranges of reuse times that are lists: the same
    curve, by few rows."""
    if lists:
        return curve_of_lists(kept(lists_of(hist, keys), "zstd"), sizes, keys)
    tail = tail_probability(hist, keys, cold, width, weights)
    wanted = sizes if isinstance(sizes, DataFrame) else size_rows(tail, sizes, keys, most)
    return miss_ratio_at(eviction_times(tail, wanted, keys, form), keys)


def curve_steps(tail: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """The whole curve as steps: ratio survivors / n for sizes from area(t_from) to the next step."""
    w = Window.partitionBy(*keys).orderBy("t_from")
    return tail.select(*keys, "t_from", ratio(F.col("area_n"), F.col("n")).alias("c_from"), F.lead(ratio(F.col("area_n"), F.col("n"))).over(w).alias("c_to"), ratio(F.col("survivors"), F.col("n")).alias("miss_ratio"))


def area_by_position(tail: DataFrame, most: int, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, m, part_n): n times the area between the arrival times (whole ticks) at positions m and m + 1."""
    at = eviction_times(tail, size_rows(tail, "all", keys, most), keys, "integer").select(*keys, F.col("c").alias("m"), F.col("evict_time").alias("t"))
    areas = area_at(tail, at.where(F.col("t").isNotNull()), "t", keys)
    w = Window.partitionBy(*keys).orderBy("m")
    return areas.withColumn("part_n", F.lead("area_n").over(w) - F.col("area_n")).where(F.col("part_n").isNotNull()).select(*keys, "m", "part_n")


def estimated_depth(tail: DataFrame, times: DataFrame, on: str = "rt", keys: Sequence[str] = KEYS) -> DataFrame:
    """Adds area_n at each reuse time: n times the estimated stack depth, the inverse of the eviction time."""
    return area_at(tail, times, on, keys)


def curve_from_estimated_depth(hist: DataFrame, sizes: DataFrame, keys: Sequence[str] = KEYS, lists: bool = False) -> DataFrame:
    """(keys, c, misses, n, miss_ratio): accesses whose estimated depth is over c, and the infinite ones. With `lists`, areas are looked up in
    ranges, as in miss_curve()."""
    if lists:
        return curve_of_lists(kept(lists_of(hist, keys), "zstd"), sizes, keys)
    total = hist.groupBy(*keys).agg(F.sum("cnt").alias("n"))
    # each finite reuse time is a start of the tail, so that its estimated depth is the area there, and grows with it
    upto = tail_probability(hist, keys).select(*keys, "area_n", (F.col("n") - F.col("survivors")).cast("long").alias("upto"))
    wanted = sizes.join(total, list(keys)).withColumn("_cn", F.col("c") * F.col("n"))
    found = asof(wanted, upto, "_cn", "area_n", ["upto"], keys)
    misses = F.col("n") - F.coalesce("upto", F.lit(0))
    return found.select(*keys, "c", misses.alias("misses"), "n", ratio(misses, F.col("n")).alias("miss_ratio"))


def check_units(evictions: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Sizes at which the next arrival time is less than one tick later (there are none in the integer form)."""
    w = Window.partitionBy(*keys).orderBy("c")
    return evictions.withColumn("next_time", F.lead("evict_time").over(w)).where(F.col("next_time") < F.col("evict_time") + 1).select(*keys, "c", "evict_time", "next_time")


def check_unique(tail: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Whether the area grows strictly, so that every size has one eviction time: the least survivors of a segment."""
    return tail.groupBy(*keys).agg(F.min("survivors").cast("long").alias("least_survivors"), (F.min("survivors") > 0).alias("unique"))


def size_for_ratio(curve: DataFrame, target: float, block_bytes: int = 4096, keys: Sequence[str] = KEYS) -> DataFrame:
    """Smallest size, in blocks and bytes, with a miss ratio of at most the target."""
    found = curve.where(F.col("miss_ratio") <= target).groupBy(*keys).agg(F.min("c").alias("c"))
    return found.withColumn("bytes", F.col("c") * block_bytes)


def hit_ratio(miss_ratio: Column) -> Column:
    return 1 - miss_ratio
