"""Programs that share one cache, composed from their solo histograms.

In a group of programs with access rates w_i (W in all), a reuse time of program i becomes W / w_i times as long and its
mass counts w_i / W: the composed histogram is the weighted union of the stretched ones, and one solver gives one
eviction time for the group and every member.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from misscurve.functions.windows import asof
from misscurve.operators.solver import eviction_times, miss_curve, miss_ratio_at, ratio, tail_probability

GROUP = "group"


def with_rates(hists: DataFrame, rates: Mapping[str, int]) -> DataFrame:
    """Adds w; a constant map of the (few) programs."""
    chosen = F.create_map(*[x for p, w in rates.items() for x in (F.lit(p), F.lit(int(w)))])
    return hists.where(F.col("program").isin(*rates)).withColumn("w", chosen[F.col("program")].cast("long"))


def stretched(hists: DataFrame, rates: Mapping[str, int]) -> DataFrame:
    """(program, w, rt, cnt) with reuse times in the group's ticks: the least whole number not below rt * W / w."""
    total = sum(rates.values())
    return with_rates(hists, rates).withColumn("rt", F.expr(f"(rt * {total} + w - 1) div w"))


def compose(hists: DataFrame, rates: Mapping[str, int], equal_lengths: bool = False) -> DataFrame:
    """(program='group', rt, cnt). With programs of equal length the mass is whole numbers, w_i * cnt; else doubles, w_i * cnt / n_i."""
    rows = stretched(hists, rates)
    if equal_lengths:
        mass = F.col("w") * F.col("cnt")
    else:
        lengths = hists.groupBy("program").agg(F.sum("cnt").alias("n_i"))
        rows = rows.join(lengths, "program")
        mass = F.col("w") * F.col("cnt") / F.col("n_i")
    return rows.groupBy("rt").agg(F.sum(mass).alias("cnt")).select(F.lit(GROUP).alias("program"), "rt", "cnt")


def corun_symmetric(hist: DataFrame, copies: int) -> DataFrame:
    """The histogram of a group of equal programs: reuse times are `copies` times as long."""
    return hist.select(F.lit(GROUP).alias("program"), (F.col("rt") * copies).alias("rt"), (F.col("cnt") * copies).alias("cnt"))


def corun_eviction(composed: DataFrame, sizes: DataFrame, equal_lengths: bool = False) -> DataFrame:
    """(program, c, evict_time, survivors, n) of the group; it holds for every member."""
    return eviction_times(tail_probability(composed, weights=not equal_lengths), sizes)


def corun_shares(hists: DataFrame, rates: Mapping[str, int], evictions: DataFrame) -> DataFrame:
    """(program, c, share, own_ratio): each program's part of the group's miss ratio, and its misses in its own accesses."""
    total = sum(rates.values())
    tails = tail_probability(stretched(hists, rates).select("program", "rt", "cnt"))
    programs = hists.sparkSession.createDataFrame([(p,) for p in rates], "program string")
    wanted = evictions.select("c", "evict_time").crossJoin(F.broadcast(programs)).where(F.col("evict_time").isNotNull())
    found = with_rates(asof(wanted, tails, "evict_time", "t_from", ["survivors", "n"], ["program"]), rates)
    own = ratio(F.col("survivors"), F.col("n"))
    return found.select("program", "c", (own * F.col("w") / total).alias("share"), own.alias("own_ratio"))


def corun_conventional(shares: DataFrame, rates: Mapping[str, int]) -> DataFrame:
    """Each program's miss ratio over its own accesses: share * W / w."""
    return with_rates(shares, rates).select("program", "c", (F.col("share") * sum(rates.values()) / F.col("w")).alias("miss_ratio"))


def composition_gap(group: DataFrame, shares: DataFrame) -> DataFrame:
    """(c, group_ratio, sum_shares): equal for the eviction-time composition."""
    return group.select("c", F.col("miss_ratio").alias("group_ratio")).join(shares.groupBy("c").agg(F.sum("share").alias("sum_shares")), "c")


def partition_windows(traces: DataFrame, rates: Mapping[str, int], most: int, length: int) -> DataFrame:
    """(program, w): the windows that compose_natural_partition() needs for sizes up to `most`, at most `length` a program.

    The summed footprint does not fall as the group's window grows. Windows of powers of two are tried, all in one plan, and
    the first that fills more than `most` bounds the rest; where none does, all windows are needed.
    """
    from misscurve.operators.baselines import footprint

    spark, total = traces.sparkSession, sum(rates.values())
    steps = [1 << k for k in range((length * total).bit_length() + 1)]
    tried = [(p, g, g * r // total) for p, r in rates.items() for g in steps if 1 <= g * r // total <= length]
    asked = spark.createDataFrame(tried, "program string, g long, w long")
    found = footprint(traces, asked.select("program", "w").distinct()).join(F.broadcast(asked), ["program", "w"])
    filled = {x.g: (x.c, x.k) for x in found.groupBy("g").agg(F.sum("fp").alias("c"), F.count("*").alias("k")).collect()}
    least = min((g for g, (c, k) in filled.items() if k == len(rates) and c > most + 1), default=None)
    bounds = [(p, length if least is None else min(length, (least + 1) * r // total + 1)) for p, r in rates.items()]
    last = max(x for _, x in bounds)
    windows = spark.range(1, last + 1).select(F.col("id").alias("w"))
    return windows.crossJoin(F.broadcast(spark.createDataFrame(bounds, "program string, _most long"))).where("w <= _most").select("program", "w")


def compose_natural_partition(footprints: DataFrame, rates: Mapping[str, int], sizes: Sequence[int]) -> DataFrame:
    """(c, w, group_ratio, sum_ratio) by footprints (program, w, fp): the window w at which the programs' footprints, each over its
    share of w, fill c. group_ratio is the slope of the summed footprint; sum_ratio adds the members' own slopes by rate."""
    total = sum(rates.values())
    lengths = footprints.groupBy("program").agg(F.max("w").alias("_last"))
    least = min(x._last * total // rates[x.program] for x in lengths.collect() if x.program in rates)
    spark = footprints.sparkSession
    grid = spark.range(0, int(least)).select(F.col("id").alias("g")).crossJoin(F.broadcast(spark.createDataFrame([(p, int(r)) for p, r in rates.items()], "program string, r long")))
    wide = footprints.select("program", "w", "fp").withColumn("w", F.col("w").cast("long"))
    at = lambda shift, name: grid.withColumn("w", F.expr(f"(g + {shift}) * r div {total}")).join(wide, ["program", "w"], "left").select("program", "g", "r", F.coalesce("fp", F.lit(0.0)).alias(name))
    both = at(0, "f0").join(at(1, "f1"), ["program", "g", "r"])
    summed = both.groupBy("g").agg(F.sum("f0").alias("c_at"), F.sum(F.col("f1") - F.col("f0")).alias("group_ratio"))
    # a member's own slope per access of its own, weighted by its rate
    own = wide.join(wide.select("program", (F.col("w") - 1).alias("w"), F.col("fp").alias("fp1")), ["program", "w"]).withColumn("slope", F.col("fp1") - F.col("fp"))
    member = grid.withColumn("w", F.expr(f"g * r div {total}")).join(own.select("program", "w", "slope"), ["program", "w"]).groupBy("g").agg(F.sum(F.col("slope") * F.col("r") / total).alias("sum_ratio"))
    rows = summed.join(member, "g")
    wanted = spark.createDataFrame([(int(c),) for c in sizes], "c long")
    return asof(wanted, rows, "c", "c_at", ["g", "group_ratio", "sum_ratio"]).select("c", F.col("g").alias("w"), "group_ratio", "sum_ratio")


def best_groups(hists: DataFrame, programs: Sequence[str], size: int, k: int, top: int = 5) -> DataFrame:
    """(members, miss_ratio) of the k-member groups with the lowest ratio at a cache of `size`, all in one plan."""
    groups = ["+".join(g) for g in combinations(sorted(programs), k)]
    spark = hists.sparkSession
    members = spark.createDataFrame([(g, p) for g in groups for p in g.split("+")], "members string, program string")
    lengths = hists.groupBy("program").agg(F.sum("cnt").alias("n_i"))
    mass = (F.col("cnt") / F.col("n_i")).alias("cnt")
    rows = hists.join(F.broadcast(members), "program").join(lengths, "program").select("members", (F.col("rt") * k).alias("rt"), mass)
    curve = miss_ratio_at(eviction_times(tail_probability(rows, ["members"], weights=True), rows.select("members").distinct().withColumn("c", F.lit(size).cast("long")), ["members"]), ["members"])
    return curve.select("members", "miss_ratio").orderBy("miss_ratio", "members").limit(top)


def group_curve(composed: DataFrame, sizes: DataFrame, equal_lengths: bool = False) -> DataFrame:
    return miss_curve(composed, sizes, weights=not equal_lengths)
