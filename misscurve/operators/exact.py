"""Exact stack depths, hits, residences, evictions and LRU simulation: the ground truth.

The depth of an access is 1 plus the number of distinct blocks since the block's last use; it misses in a cache of c
blocks if the depth is over c, or if it is a first use (depth null).
"""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from misscurve.functions.windows import running_sum
from misscurve.operators.histogram import KEYS, reuse_times
from misscurve.operators.levels import count_levels
from misscurve.operators.policies import POLICIES
from misscurve.operators.ranged import Ranged
from misscurve.operators.solver import ratio
from misscurve.session import ship
from misscurve.sources.store import kept


SPAN = 1 << 16
LAST = 1 << 60
FIRST_USE = (1 << 63) - 1


def stack_depths(trace: DataFrame | Ranged, how: str = "dominance", keys: Sequence[str] = KEYS, span: int = SPAN) -> DataFrame:
    """(keys, t, block, depth): 'rangejoin' (uses that are the last of their block at the access), 'dominance' (reuses that lie inside
    the interval, needs a dense clock) or 'tree' (the same count: each range is a tree of counts over the bits). Both work on
    ranges of `span` ticks, at least the two-thirds power of the clock, and a task holds one range at a time."""
    if isinstance(trace, Ranged):
        return trace.depths()
    top = trace.agg(F.max("t")).first()[0] or 0
    span = max(span, 1 << 2 * int(top).bit_length() // 3)
    w = Window.partitionBy("block", *keys).orderBy("t")
    uses = trace.select(*keys, "t", "block").withColumn("prev", F.lag("t").over(w))
    if how == "rangejoin":
        return _rangejoin(uses.withColumn("_last", F.lead("t").over(w).isNull()), keys, span)
    return _dominance(uses, keys, span)


def _ahead(points: DataFrame, keys: Sequence[str], span: int) -> DataFrame:
    """Adds _more to rows with columns _x and _y, each without repeats for a key: the rows with a smaller _x and a greater _y. Rows without
    _y count nothing and get 0.

    Both axes are cut into ranges. Rows of smaller _x ranges and greater _y ranges come from the counts of the cells of that
    grid; those of the same _y range and smaller _x ranges, and those of the same _x range, are counted inside a range, which holds
    at most `span` rows (rows without _y beside them). The rows are written once, as the cells and the ranges both start from them.
    """
    ship(points.sparkSession)
    rows = kept(points).withColumn("_rx", F.expr(f"_x div {span}")).withColumn("_ry", F.expr(f"coalesce(_y, _x) div {span}"))
    fields = T.StructType([*rows.schema.fields, T.StructField("_more", T.LongType())])

    def put(table: pa.Table, at: np.ndarray, more: np.ndarray) -> pa.Table:
        every = np.zeros(len(table), np.int64)
        every[at] = more
        return table.append_column("_more", pa.array(every))

    def across(table: pa.Table) -> pa.Table:
        y = pc.fill_null(table["_y"], -1).to_numpy()
        at = np.flatnonzero(y >= 0)
        at = at[np.lexsort((y[at], table["_rx"].to_numpy()[at]))]
        return put(table, at, count_levels(y[at]))

    def along(table: pa.Table, cells: pa.Table) -> pa.Table:
        before, y = table["_more"].to_numpy(), pc.fill_null(table["_y"], -1).to_numpy()
        at = np.flatnonzero(y >= 0)
        at = at[np.argsort(table["_x"].to_numpy()[at], kind="stable")]
        columns, counts = cells["_ry"].to_numpy(), cells["_cells"].to_numpy()
        order = np.argsort(columns, kind="stable")
        grid = counts[order][np.searchsorted(columns[order], table["_ry"].to_numpy()[at])] if len(at) else 0
        return put(table.drop_columns("_more"), at, before[at] + grid + count_levels(y[at]))

    known = rows.where(F.col("_y").isNotNull())
    cells = known.groupBy(*keys, "_rx", "_ry").agg(F.count("*").alias("_n"))
    places = cells.groupBy(*keys).agg(F.collect_set("_rx").alias("_rxs"), F.collect_set("_ry").alias("_rys"))
    grid = places.select(*keys, F.explode("_rxs").alias("_rx"), "_rys").select(*keys, "_rx", F.explode("_rys").alias("_ry"), F.lit(0).cast("long").alias("_n"))
    full = cells.unionByName(grid).groupBy(*keys, "_rx", "_ry").agg(F.sum("_n").alias("_n"))
    left = Window.partitionBy(*keys, "_ry").orderBy("_rx").rowsBetween(Window.unboundedPreceding, -1)
    over = Window.partitionBy(*keys, "_rx").orderBy(F.desc("_ry")).rowsBetween(Window.unboundedPreceding, -1)
    full = full.withColumn("_n", F.coalesce(F.sum("_n").over(left), F.lit(0))).withColumn("_cells", F.coalesce(F.sum("_n").over(over), F.lit(0)).cast("long"))
    inside = rows.groupBy("_ry", *keys).applyInArrow(across, fields)
    both = inside.groupBy("_rx", *keys).cogroup(full.select(*keys, "_rx", "_ry", "_cells").groupBy("_rx", *keys))
    return both.applyInArrow(along, fields).drop("_rx", "_ry")


def _rangejoin(uses: DataFrame, keys: Sequence[str], span: int) -> DataFrame:
    """depth = #{blocks used before t} - #{uses before prev that are the last of their block at t}; such a use has its next use after t, or none."""
    seen = running_sum(uses, "t", {"_seen": F.col("prev").isNull().cast("int")}, keys, width=span)
    own = seen.select(*keys, "t", "block", "_seen", F.coalesce("prev", "t").alias("_x"), F.when(F.col("prev").isNotNull(), F.col("t")).alias("_y"))
    ends = uses.where("_last").select(*keys, F.lit(None).cast("long").alias("t"), "block", F.lit(None).cast("long").alias("_seen"), F.col("t").alias("_x"), (F.col("t") + LAST).alias("_y"))
    out = _ahead(own.unionByName(ends), keys, span).where(F.col("t").isNotNull())
    return out.select(*keys, "t", "block", F.when(F.col("_y").isNotNull(), F.col("_seen") - F.col("_more")).cast("long").alias("depth"))


def _dominance(uses: DataFrame, keys: Sequence[str], span: int) -> DataFrame:
    """depth = rt - #{k before t: prev(k) > prev(t)}."""
    points = uses.withColumnsRenamed({"t": "_x", "prev": "_y"})
    depth = F.col("_x") - F.col("_y") - F.col("_more")
    return _ahead(points, keys, span).select(*keys, F.col("_x").alias("t"), "block", depth.cast("long").alias("depth"))


def exact_curve(depths: DataFrame, sizes: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, c, misses, n, miss_ratio) from depths; `sizes` has rows (keys, c). Sizes and counts of depths pass one window in the
    order of both, so that the depths are made once."""
    hist = depths.groupBy(*keys, "depth").agg(F.count("*").alias("cnt"))
    counts = hist.select(*keys, F.coalesce("depth", F.lit(FIRST_USE)).alias("_x"), "cnt", F.lit(None).cast(sizes.schema["c"].dataType).alias("c"))
    wanted = sizes.where(F.col("c").isNotNull()).select(*keys, F.col("c").cast("long").alias("_x"), F.lit(0).cast("long").alias("cnt"), "c")
    upto = Window.partitionBy(*keys).orderBy("_x").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    both = counts.unionByName(wanted).withColumns({"hits": F.sum("cnt").over(upto), "n": F.sum("cnt").over(Window.partitionBy(*keys))})
    misses = F.col("n") - F.col("hits")
    return both.where(F.col("c").isNotNull() & (F.col("n") > 0)).select(*keys, "c", misses.alias("misses"), "n", ratio(misses, F.col("n")).alias("miss_ratio"))


def lru_hits(depths: DataFrame, c: int) -> DataFrame:
    return depths.withColumn("hit", F.coalesce(F.col("depth") <= c, F.lit(False)))


def residences(depths: DataFrame, c: int, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, block, loaded_at, hits, last_use): a stay in the cache starts at each miss of the block."""
    w = Window.partitionBy(*keys, "block").orderBy("t")
    stays = lru_hits(depths, c).withColumn("_stay", F.sum((~F.col("hit")).cast("int")).over(w))
    return stays.groupBy(*keys, "block", "_stay").agg(F.min("t").alias("loaded_at"), (F.count("*") - 1).alias("hits"), F.max("t").alias("last_use")).drop("_stay")


def observed_evictions(trace: DataFrame, c: int, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, block, last_use, evicted_at, duration) of an LRU cache of c blocks, by simulation: Spark sorts the accesses, one task for
    each key reads them in batches and holds the cache alone."""
    ship(trace.sparkSession)
    rows = trace.select(*keys, "t", "block").repartition(*keys).sortWithinPartitions(*keys, "t")
    names = [*keys, "block", "last_use", "evicted_at", "duration"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own, cache = None, OrderedDict()
        for pdf in batches:
            out = []
            for *key, t, block in zip(*(pdf[x].tolist() for x in [*keys, "t", "block"]), strict=True):
                if key != own:
                    own, cache = key, OrderedDict()
                cache.pop(block, None)
                cache[block] = t
                if len(cache) > c:
                    old, at = cache.popitem(last=False)
                    out.append((*key, old, at, t, t - at))
            yield pd.DataFrame(out, columns=names)

    fields = ", ".join([*(f"{k} {trace.schema[k].dataType.simpleString()}" for k in keys), "block long, last_use long, evicted_at long, duration long"])
    return rows.mapInPandas(run, fields)


def descent(trace: DataFrame, u: int, c: int, keys: Sequence[str] = KEYS, rule: str = "elapsed") -> DataFrame:
    """(keys, t, position, evicted): the way down of the block used at time u, until it leaves a cache of c blocks.

    'elapsed': an access moves it iff its own last use lies before u. 'arrival': iff its reuse time is over the
    arrival time at the present position, counted in accesses since u; that rule is sequential.
    """
    rows = reuse_times(trace, keys=keys)
    block = F.first(F.when(F.col("t") == u, F.col("block")), ignorenulls=True).over(Window.partitionBy(*keys))
    after = rows.withColumn("_own", block).where(F.col("t") >= u)
    if rule == "elapsed":
        w = Window.partitionBy(*keys).orderBy("t")
        back = F.sum(((F.col("t") > u) & (F.col("block") == F.col("_own"))).cast("int")).over(w)
        moved = F.sum(((F.col("t") > u) & (F.col("rt").isNull() | (F.col("t") - F.col("rt") < u))).cast("int")).over(w)
        steps = after.withColumn("_back", back).withColumn("position", moved).where("_back = 0")
        until = steps.where(F.col("position") >= c).groupBy(*keys).agg(F.min("t").alias("_end"))
        return steps.join(until, list(keys), "left").where(F.col("_end").isNull() | (F.col("t") <= F.col("_end"))).select(*keys, "t", F.col("position").cast("long").alias("position"), (F.col("position") >= c).alias("evicted"))
    ship(trace.sparkSession)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("t")
        place, arrival, out = 0, 0, []
        for i, (t, b, own, rt) in enumerate(zip(pdf["t"], pdf["block"], pdf["_own"], pdf["rt"], strict=True)):
            if i and b == own:
                break
            if i and (pd.isna(rt) or rt > arrival):
                place, arrival = place + 1, t - u
            out.append((*[pdf[k].iloc[0] for k in keys], t, place, place >= c))
            if place >= c:
                break
        return pd.DataFrame(out, columns=[*keys, "t", "position", "evicted"])

    fields = ", ".join([*(f"{k} {trace.schema[k].dataType.simpleString()}" for k in keys), "t long, position long, evicted boolean"])
    return after.groupBy(*keys).applyInPandas(run, fields)


def speed_by_position(trace: DataFrame, c: int, starts: Sequence[int], keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, position, mean_steps): mean number of accesses that the blocks used at `starts` stay at each position."""
    out = None
    for u in starts:
        one = descent(trace, u, c, keys).groupBy(*keys, "position").agg(F.count("*").alias("steps"))
        out = one if out is None else out.unionByName(one)
    return out.where(F.col("position") < c).groupBy(*keys, "position").agg(F.avg("steps").alias("mean_steps"))


def simulate(trace: DataFrame, sizes: Sequence[int], policy: str = "lru", keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, c, misses, n) by running the cache itself, one task for each size; policy 'lru', 'fifo' or 'adaptive'.

    Spark sorts the accesses (and spills), the task reads them in batches and holds the cache alone.
    """
    ship(trace.sparkSession)
    make, group = POLICIES[policy], [*keys, "c"]
    rows = trace.select(*keys, "t", "block", F.explode(F.array(*[F.lit(int(x)).cast("long") for x in sizes])).alias("c"))
    rows = rows.repartition(*group).sortWithinPartitions(*group, "t").select(*group, "block")
    names = [*group, "misses", "n"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        at, cache, misses, n = None, None, 0, 0
        for pdf in batches:
            out = []
            for *key, block in zip(*(pdf[x].tolist() for x in [*group, "block"]), strict=True):
                if key != at:
                    if at is not None:
                        out.append((*at, misses, n))
                    at, cache, misses, n = key, make(key[-1]), 0, 0
                misses, n = misses + (not cache.use(block)), n + 1
            yield pd.DataFrame(out, columns=names)
        if at is not None:
            yield pd.DataFrame([(*at, misses, n)], columns=names)

    fields = ", ".join([*(f"{k} {trace.schema[k].dataType.simpleString()}" for k in keys), "c long, misses long, n long"])
    return rows.mapInPandas(run, fields)


def working_set_size(trace: DataFrame | Ranged, keys: Sequence[str] = KEYS, approximate: bool = False) -> DataFrame:
    if isinstance(trace, Ranged):
        return trace.working_set_size()
    m = F.approx_count_distinct("block") if approximate else F.count_distinct("block")
    return trace.groupBy(*keys).agg(m.cast("long").alias("m"), F.count("*").alias("n"))


def windowed_wss(trace: DataFrame, w: int, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, t, wss): distinct blocks among the last w accesses up to t, at each t >= w - 1.

    A block is counted at its first use inside the window; that is the number of accesses in it whose next use lies
    after t, or of all its last uses, which a difference of running sums gives.
    """
    times = reuse_times(trace, "forward", keys)
    born = times.select(*keys, F.col("t").alias("at"), F.lit(1).alias("d"))
    # a use counts until the next use of its block or until it leaves the window
    gone = times.select(*keys, (F.col("t") + F.least(F.coalesce("rt", F.lit(w)), F.lit(w))).alias("at"), F.lit(-1).alias("d"))
    change = born.unionByName(gone).groupBy(*keys, "at").agg(F.sum("d").alias("d"))
    live = running_sum(change, "at", {"wss": F.col("d")}, keys, width=65536)
    return times.select(*keys, "t").join(live.withColumnRenamed("at", "t"), [*keys, "t"]).where(F.col("t") >= w - 1).select(*keys, "t", F.col("wss").cast("long").alias("wss"))
