"""Accuracy and cost measures of curves, samplers and ladders."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

ENTRY_BYTES = 24
BIN_BYTES = 8


def absolute_errors(predicted: DataFrame, exact: DataFrame, keys: Sequence[str] = ("program",)) -> DataFrame:
    """(keys, c, abs_err) for the sizes that both curves have."""
    b = exact.select(*keys, "c", F.col("miss_ratio").alias("_exact"))
    return predicted.join(b, [*keys, "c"]).select(*keys, "c", F.abs(F.col("miss_ratio") - F.col("_exact")).alias("abs_err"))


def mean_error(errors: DataFrame, keys: Sequence[str] = ("program",)) -> DataFrame:
    return errors.groupBy(*keys).agg(F.avg("abs_err").alias("mae"), F.max("abs_err").alias("max_err"))


def arithmetic_mean(maes: DataFrame) -> DataFrame:
    return maes.agg(F.avg("mae").alias("mean_err"))


def weighted_mean(maes: DataFrame, sizes: DataFrame) -> DataFrame:
    """Mean error weighted by each trace's working-set size (program, m)."""
    return maes.join(sizes, "program").agg((F.sum(F.col("m") * F.col("mae")) / F.sum("m")).alias("weighted_err"))


def error_cdf(errors: DataFrame, step: float = 0.001) -> DataFrame:
    """(bin, share): part of all errors of at most bin * step."""
    bins = errors.groupBy(F.ceil(F.round(F.col("abs_err") / step, 6)).cast("long").alias("bin")).agg(F.count("*").alias("n"))
    w = Window.orderBy("bin")
    return bins.select("bin", (F.sum("n").over(w) / F.sum("n").over(Window.partitionBy())).alias("share"))


def error_quantile(errors: DataFrame, q: float = 0.9) -> DataFrame:
    return errors.agg(F.percentile("abs_err", q).alias("quantile"))


def share_below(errors: DataFrame, level: float | Column) -> DataFrame:
    return errors.agg(F.avg((F.col("abs_err") < level).cast("double")).alias("share"))


def accuracy_gain(errors: DataFrame, baseline: DataFrame) -> DataFrame:
    """1 less the ratio of the mean errors."""
    return errors.agg(F.avg("abs_err").alias("a")).crossJoin(baseline.agg(F.avg("abs_err").alias("b"))).select((1 - F.col("a") / F.col("b")).alias("gain"))


def monitor_bytes(peaks: DataFrame, entry_bytes: int = ENTRY_BYTES) -> DataFrame:
    return peaks.withColumn("bytes", F.col("peak") * entry_bytes)


def histogram_bytes(binned: DataFrame, keys: Sequence[str] = ("program",)) -> DataFrame:
    return binned.groupBy(*keys).agg(F.count("*").alias("bins"), (F.count("*") * BIN_BYTES).alias("bytes"))


def ladder_bytes(values: DataFrame, counter_bytes: int) -> DataFrame:
    """Most living counters after a batch, and their bytes."""
    live = values.groupBy("batch").agg(F.count("*").alias("live"))
    return live.agg(F.max("live").alias("peak")).withColumn("bytes", F.col("peak") * counter_bytes)


def reach(curve: DataFrame, keys: Sequence[str] = ("program",)) -> DataFrame:
    return curve.groupBy(*keys).agg(F.max("c").alias("reach"))


def knee(curve: DataFrame, keys: Sequence[str] = ("program",)) -> DataFrame:
    """(keys, c, drop): the size before which the curve falls most in one step of the grid; the smallest of equals."""
    w = Window.partitionBy(*keys).orderBy("c")
    falls = curve.withColumn("drop", F.lag("miss_ratio").over(w) - F.col("miss_ratio")).where(F.col("drop").isNotNull())
    best = falls.groupBy(*keys).agg(F.max(F.struct(F.round("drop", 12).alias("drop"), (-F.col("c")).alias("minus"))).alias("x"))
    return best.select(*keys, (-F.col("x.minus")).alias("c"), F.col("x.drop").alias("drop"))
