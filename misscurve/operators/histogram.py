"""Reuse times and their histogram.

Backward reuse time of an access: its clock less that of the block's last use before; null, the infinite time, for a first use.
A histogram has rows (keys, rt, cnt), rt null for the infinite bin.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from misscurve.operators.ranged import Ranged

KEYS = ("program",)
PARTS = 256


def reuse_times(trace: DataFrame | Ranged, direction: str = "backward", keys: Sequence[str] = KEYS, salt: int | None = None) -> DataFrame:
    """Adds rt. With `salt`, a block's uses are cut into time ranges of that many ticks, each paired by itself, and
    the ranges' first and last uses are joined by a second, small window: a block that holds most of the trace is spread out."""
    if isinstance(trace, Ranged):
        return trace.times(direction)
    back = direction == "backward"
    if salt is None:
        w = Window.partitionBy("block", *keys).orderBy("t")  # the block first, as a sort compares its first column fastest
        rt = F.col("t") - F.lag("t").over(w) if back else F.lead("t").over(w) - F.col("t")
        return trace.withColumn("rt", rt)
    rows = trace.withColumn("_r", F.floor(F.col("t") / salt))
    inner = Window.partitionBy(*keys, "block", "_r").orderBy("t")
    rows = rows.withColumn("_o", F.lag("t").over(inner) if back else F.lead("t").over(inner))
    edges = rows.groupBy(*keys, "block", "_r").agg(F.min("t").alias("_first"), F.max("t").alias("_last"))
    across = Window.partitionBy(*keys, "block").orderBy("_r")
    edges = edges.select(*keys, "block", "_r", (F.lag("_last").over(across) if back else F.lead("_first").over(across)).alias("_edge"))
    other = F.coalesce("_o", "_edge")
    rows = rows.join(edges, [*keys, "block", "_r"])
    return rows.withColumn("rt", F.col("t") - other if back else other - F.col("t")).drop("_r", "_o", "_edge")


def reuse_histogram(times: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    return times.groupBy(*keys, "rt").agg(F.count("*").alias("cnt"))


def proportions(hist: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Adds share = cnt / n."""
    return hist.withColumn("share", F.col("cnt") / F.sum("cnt").over(Window.partitionBy(*keys)))


def bin_low(rt: Column, parts: int = PARTS) -> tuple[Column, Column]:
    """(lower edge, width) of the log-linear bin: `parts` bins for each power of two."""
    free = parts.bit_length() - 1
    shift = F.greatest(F.length(F.bin(rt)) - 1 - free, F.lit(0))
    width = F.call_function("shiftleft", F.lit(1).cast("long"), shift)
    return F.call_function("shiftleft", F.call_function("shiftright", rt, shift), shift), width


def bin_histogram(rows: DataFrame, parts: int = PARTS, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, bin_lo, bin_width, cnt) from a histogram, or from reuse times (cnt 1 each): then the key space of the partial
    aggregate is bounded by 256 bins a power of two."""
    lo, width = bin_low(F.col("rt"), parts)
    cnt = F.col("cnt") if "cnt" in rows.columns else F.lit(1)
    return rows.groupBy(*keys, lo.alias("bin_lo"), width.alias("bin_width")).agg(F.sum(cnt).cast("long").alias("cnt"))


def unbin(binned: DataFrame, place: str = "lo") -> DataFrame:
    """A histogram whose mass sits at the lower edge, the middle or the upper end of each bin."""
    at = {"lo": F.col("bin_lo"), "mid": F.expr("bin_lo + bin_width div 2"), "hi": F.col("bin_lo") + F.col("bin_width") - 1}[place]
    return binned.withColumn("rt", at).drop("bin_lo", "bin_width")


def merge_histograms(*hists: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    out = hists[0]
    for h in hists[1:]:
        out = out.unionByName(h)
    return out.groupBy(*keys, "rt").agg(F.sum("cnt").alias("cnt"))


def histogram_of(trace: DataFrame | Ranged, keys: Sequence[str] = KEYS) -> DataFrame:
    return reuse_histogram(reuse_times(trace, keys=keys), keys)
