"""Dense clocks, two-level running sums, as-of lookups and hashed draws."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BROADCAST_ROWS = 100_000


def checked_broadcast(df: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint if a count finds few rows, else the frame as it is (for a shuffled join)."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def assign_clock(df: DataFrame, order: Sequence[str | Column], bucket: Column, keys: Sequence[str] = ()) -> DataFrame:
    """Adds t = 0, 1, 2 ... in the order of `order`, within `keys`.

    `bucket` must not decrease along that order. Rows are counted by bucket, the counts are summed over the (few) buckets,
    and each bucket is numbered by itself: no window sees all rows of a trace.
    """
    rows = df.withColumn("_bucket", bucket)
    counts = rows.groupBy(*keys, "_bucket").agg(F.count("*").alias("_n"))
    before = Window.partitionBy(*keys).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*keys, F.col("_bucket"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_offset"))
    inside = Window.partitionBy(*keys, "_bucket").orderBy(*order)
    numbered = rows.withColumn("_i", F.row_number().over(inside) - 1)
    joined = numbered.join(offsets, [*keys, "_bucket"])
    return joined.withColumn("t", (F.col("_offset") + F.col("_i")).cast("long")).drop("_bucket", "_offset", "_i")


def offsets_of(df: DataFrame, order: Sequence[str | Column], bucket: Column, size: str, keys: Sequence[str]) -> DataFrame:
    """Adds <key>_before for each of the key columns: the sum of `size` over the rows before in `order` that have the same value of it.

    As in assign_clock(), rows are summed inside buckets and over the buckets' totals, and rows without a bucket are left out. They are
    dealt out once, by bucket, for all keys.
    """
    rows = df.withColumn("_bucket", bucket).where(F.col("_bucket").isNotNull())
    each = F.explode(F.array(*[F.struct(F.lit(k).alias("_key"), F.col(k).alias("_value")) for k in keys]))
    sums = rows.select("_bucket", size, each.alias("_x")).groupBy("_bucket", "_x._key", "_x._value").agg(F.sum(size).alias("_n"))
    past = Window.partitionBy("_key", "_value").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("_bucket", "_key", "_value", F.coalesce(F.sum("_n").over(past), F.lit(0)).alias("_offset"))
    out = rows.repartition("_bucket")
    for k in keys:
        inside = Window.partitionBy("_bucket", k).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
        out = out.withColumn(f"{k}_before", F.coalesce(F.sum(size).over(inside), F.lit(0)))
    for k in keys:
        own = offsets.where(F.col("_key") == k).select("_bucket", F.col("_value").alias(k), "_offset")
        out = out.join(checked_broadcast(own), ["_bucket", k], "left").withColumn(f"{k}_before", F.col(f"{k}_before") + F.col("_offset")).drop("_offset")
    return out.drop("_bucket")


def running_sum(df: DataFrame, order: str, values: dict[str, Column], keys: Sequence[str] = (), width: int | None = None) -> DataFrame:
    """Adds, for each name in `values`, the sum over the rows up to and with each row in the order of a whole-number column.

    With `width` the column is cut into ranges of that width: sums inside a range and over the ranges' totals
    add up, so that no task holds more than one range. Without it one window a key does all (bounded histograms).
    """
    if width is None:
        w = Window.partitionBy(*keys).orderBy(order)
        return df.withColumns({name: F.sum(v).over(w) for name, v in values.items()})
    rows = df.withColumn("_range", F.floor(F.col(order) / width))
    totals = rows.groupBy(*keys, "_range").agg(*[F.sum(v).alias(f"_{name}") for name, v in values.items()])
    before = Window.partitionBy(*keys).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select(*keys, "_range", *[F.sum(f"_{name}").over(before).alias(f"_o_{name}") for name in values])
    inner = Window.partitionBy(*keys, "_range").orderBy(order)
    out = rows.withColumns({name: F.sum(v).over(inner) for name, v in values.items()}).join(offsets, [*keys, "_range"])
    return out.withColumns({name: F.col(name) + F.coalesce(f"_o_{name}", F.lit(0)) for name in values}).drop("_range", *[f"_o_{name}" for name in values])


def following(df: DataFrame, order: str, name: str, keys: Sequence[str] = (), width: int | None = None) -> DataFrame:
    """Adds the next value of a whole-number column without repeats; with `width` in two levels, as running_sum() does."""
    if width is None:
        return df.withColumn(name, F.lead(order).over(Window.partitionBy(*keys).orderBy(order)))
    rows = df.withColumn("_range", F.floor(F.col(order) / width))
    firsts = rows.groupBy(*keys, "_range").agg(F.min(order).alias("_first"))
    edges = firsts.select(*keys, "_range", F.lead("_first").over(Window.partitionBy(*keys).orderBy("_range")).alias("_edge"))
    inner = F.lead(order).over(Window.partitionBy(*keys, "_range").orderBy(order))
    return rows.withColumn("_inner", inner).join(edges, [*keys, "_range"]).withColumn(name, F.coalesce("_inner", "_edge")).drop("_range", "_inner", "_edge")


def asof(left: DataFrame, right: DataFrame, left_on: str, right_on: str, take: Sequence[str], keys: Sequence[str] = (), width: int | None = None) -> DataFrame:
    """Adds to each left row the `take` columns of the last right row with right_on <= left_on (null if none).

    Spark has no as-of join: both sides are put together in order and the last right row is carried forward. With `width`, that is
    done inside ranges of that width, and the last right row of the ranges before is carried over the (few) ranges.
    """
    if width is not None:
        return _asof_by_ranges(left, right, left_on, right_on, take, keys, width)
    found = F.struct(*[F.col(c) for c in take])
    kind = "decimal(38,6)"
    a = left.select(*keys, F.col(left_on).cast(kind).alias("_x"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"))
    b = right.select(*keys, F.col(right_on).cast(kind).alias("_x"), F.lit(0).alias("_side"), found.alias("_found"))
    w = Window.partitionBy(*keys).orderBy("_x", "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = a.unionByName(b, allowMissingColumns=True).withColumn("_last", F.last("_found", ignorenulls=True).over(w))
    return both.where("_side = 1").select("_row.*", *[F.col(f"_last.{c}").alias(c) for c in take])


def _asof_by_ranges(left: DataFrame, right: DataFrame, left_on: str, right_on: str, take: Sequence[str], keys: Sequence[str], width: int) -> DataFrame:
    found = F.struct(*[F.col(c) for c in take])
    kind = "decimal(38,6)"
    a = left.select(*keys, F.col(left_on).cast(kind).alias("_x"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"))
    b = right.select(*keys, F.col(right_on).cast(kind).alias("_x"), F.lit(0).alias("_side"), found.alias("_found"))
    both = a.unionByName(b, allowMissingColumns=True).withColumn("_range", F.floor(F.col("_x") / F.lit(width)))
    w = Window.partitionBy(*keys, "_range").orderBy("_x", "_side").rowsBetween(Window.unboundedPreceding, 0)
    inner = both.withColumn("_last", F.last("_found", ignorenulls=True).over(w))
    ends = both.groupBy(*keys, "_range").agg(F.max_by("_found", F.when(F.col("_side") == 0, F.col("_x"))).alias("_end"))
    before = Window.partitionBy(*keys).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.select(*keys, "_range", F.last("_end", ignorenulls=True).over(before).alias("_carried"))
    out = inner.where("_side = 1").join(carried, [*keys, "_range"]).withColumn("_last", F.coalesce("_last", "_carried"))
    return out.select("_row.*", *[F.col(f"_last.{c}").alias(c) for c in take])


def draw(seed: Column | int, index: Column) -> Column:
    """A whole number below 2**32 from md5(seed:index), the same on every engine and on every retry."""
    text = F.concat_ws(":", F.lit(seed).cast("string") if isinstance(seed, int) else seed.cast("string"), index.cast("string"))
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long")


def below(rate: float) -> int:
    """The bound under which a draw keeps that share."""
    return int(rate * 2**32)


def drawn(seed: int, index: Column, rate: float) -> Column:
    """draw(seed, index) < below(rate), on the hexadecimal digits, which need no conversion."""
    text = F.concat_ws(":", F.lit(seed).cast("string"), index.cast("string"))
    return F.lit(True) if rate >= 1 else F.substring(F.md5(text.cast("binary")), 1, 8) < F.lit(f"{below(rate):08x}")


def draw_sql(seed: str | int, index: str) -> str:
    """draw() in DuckDB's SQL."""
    return f"('0x' || substr(md5('{seed}:' || {index}), 1, 8))::bigint" if isinstance(seed, int) else f"('0x' || substr(md5({seed} || ':' || {index}), 1, 8))::bigint"
