"""Histograms from samples, and from phases of a trace.

Every sampler returns sampled accesses (keys, t, block, rt) with rt the forward reuse time, null where no later use is seen:
that is the infinite bin of a sample. Draws are md5 of seed:index, the same for a retried task. A sampler
that needs later uses reads only the accesses to sampled blocks through the shuffle: a first pass over the samples marks their
blocks in a bitmap of bounded size, a second filters the trace by it where it is read, and the exact join sees what is left.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from misscurve.functions.windows import BROADCAST_ROWS, below, draw, drawn
from misscurve.operators.histogram import KEYS, reuse_histogram, reuse_times
from misscurve.operators.ranged import Ranged
from misscurve.operators.solver import miss_curve
from misscurve.sources.store import kept

CHUNK_POINTS = 64
#: Bits of a piece of a bitmap (4 KB), bits a value gets, and most pieces (128 MB in all).
PIECE, BITS_EACH, MOST_PIECES = 1 << 15, 16, 1 << 15


def sample_addresses(trace: DataFrame, rate: float, seed: int = 1, keys: Sequence[str] = KEYS) -> DataFrame:
    """All accesses to a fixed share of the blocks; the filter is on the blocks, before the shuffle by block."""
    return reuse_times(trace.where(drawn(seed, F.col("block"), rate)), "forward", keys)


def points(spark: SparkSession, n: int, rate: float, seed: int) -> DataFrame:
    """Monitoring points below n with random gaps of 1 .. 2 / rate - 1.

    Each chunk of 64 / rate ticks has its own sequence of at most 128 gaps, so that chunks can be made anywhere.
    """
    length, widest = int(CHUNK_POINTS / rate), max(1, int(2 / rate) - 1)
    gaps = spark.range(-(-n // length)).select(F.col("id").alias("chunk"), F.explode(F.sequence(F.lit(0), F.lit(2 * CHUNK_POINTS - 1))).alias("i"))
    gaps = gaps.withColumn("gap", 1 + draw(seed, F.concat_ws("/", "chunk", "i")) % widest)
    w = Window.partitionBy("chunk").orderBy("i")
    at = gaps.withColumn("inside", F.sum("gap").over(w) - 1).where(F.col("inside") < length)
    return at.select((F.col("chunk") * length + F.col("inside")).cast("long").alias("t")).where(F.col("t") < n)


def marked(rows: DataFrame, wanted: DataFrame, on: Sequence[str], most: int = BROADCAST_ROWS) -> DataFrame:
    """The rows whose values of `on` stand in `wanted`; none of them moves unless a bitmap of the wanted values has its bit.

    The bitmap of sieved() is followed by an exact join; a few wanted rows are broadcast themselves.
    """
    held, exact = sieved(rows, wanted, on, most)
    return held if exact else held.join(wanted, [*on], "left_semi")


def sieved(rows: DataFrame, wanted: DataFrame, on: Sequence[str], most: int = BROADCAST_ROWS) -> tuple[DataFrame, bool]:
    """The rows whose values of `on` stand in `wanted`, where they are read, and whether these are all: of many wanted rows a bitmap of
    hashed values is broadcast, which other rows pass too. It has 16 bits a value up to 2**30 bits, whatever the input, so that at most
    a sixteenth of the other rows pass it (more beyond 2**26 values).
    """
    small = wanted.limit(most + 1).count() <= most
    if small:
        return rows.join(F.broadcast(wanted), [*on], "left_semi"), True
    pieces = min(MOST_PIECES, 1 << (-(-wanted.count() * BITS_EACH // PIECE)).bit_length())
    place = F.pmod(F.xxhash64(*on), F.lit(pieces * PIECE).cast("long"))
    bits = wanted.select(place.alias("_at")).groupBy(F.floor(F.col("_at") / PIECE).alias("_piece")).agg(F.bitmap_construct_agg(F.col("_at") % PIECE).alias("_bits"))
    held = rows.withColumn("_at", place).withColumn("_piece", F.floor(F.col("_at") / PIECE)).join(F.broadcast(bits), "_piece")
    byte = F.conv(F.hex(F.substring("_bits", (F.floor(F.col("_at") % PIECE / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    held = held.where(byte.bitwiseAND(F.call_function("shiftleft", F.lit(1), (F.col("_at") % 8).cast("int"))) != 0)
    return held.select(*rows.columns), False


def resolve(trace: DataFrame, sampled: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Adds the forward reuse time to sampled accesses; only accesses to their blocks are shuffled. The samples, and the blocks, are
    written once, as they are counted, mapped and joined. A sample stands behind its own access in the order of its block, so that
    the next row there is the next use; accesses to other blocks that pass the bitmap are followed by no sample and go."""
    sampled = kept(sampled.select(*trace.columns))
    uses, _ = sieved(trace, kept(sampled.select(*keys, "block").distinct()), [*keys, "block"])
    both = uses.withColumn("_sampled", F.lit(False)).unionByName(sampled.withColumn("_sampled", F.lit(True)))
    after = F.lead("t").over(Window.partitionBy("block", *keys).orderBy("t", "_sampled"))
    return both.withColumn("rt", after - F.col("t")).where("_sampled").drop("_sampled")


def sample_fixed(trace: DataFrame, m: int, offset: int = 0, keys: Sequence[str] = KEYS) -> DataFrame:
    return resolve(trace, trace.where(F.col("t") % m == offset), keys)


def sample_random(trace: DataFrame, rate: float, seed: int = 1, keys: Sequence[str] = KEYS, mode: str = "gaps", n: int | None = None) -> DataFrame:
    if mode == "coin":
        return resolve(trace, trace.where(drawn(seed, F.col("t"), rate)), keys)
    n = n if n is not None else trace.count()
    return resolve(trace, marked(trace, kept(points(trace.sparkSession, n, rate, seed)), ["t"]), keys)


def sample_reservoir(trace: DataFrame, rate: float, k: int | Column, seed: int = 1, keys: Sequence[str] = KEYS, n: int | None = None) -> DataFrame:
    """A uniform choice of k (a number, or a column that depends on the keys) of each program's random samples: those of the k
    smallest hashed priorities.

    It has the distribution of replacing entries one by one, and merges by taking the smallest again; a task passes on
    at most k rows of a program.
    """
    order = Window.partitionBy(*keys).orderBy(draw(seed + 1_000_003, F.col("t")), "t")
    return sample_random(trace, rate, seed, keys, n=n).withColumn("_rank", F.row_number().over(order)).where(F.col("_rank") <= k).drop("_rank")


def sample_histogram(samples: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    return reuse_histogram(samples, keys)


def first_use_histogram(trace: DataFrame, samples: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """The variant that takes true first uses among the samples as the infinite bin (needs the whole trace)."""
    first = trace.groupBy(*keys, "block").agg(F.min("t").alias("_first"))
    cold = samples.join(first, [*keys, "block"]).where(F.col("t") == F.col("_first")).select(*keys, F.lit(None).cast("long").alias("rt"))
    return reuse_histogram(samples.where(F.col("rt").isNotNull()).select(*keys, "rt").unionByName(cold), keys)


def sweep(trace: DataFrame | Ranged, rates: Sequence[float], seeds: Sequence[int], sizes: Sequence[int] | DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, rate, seed, c, misses, n, miss_ratio) for all rates and seeds in one plan; coin samples."""
    if isinstance(trace, Ranged):
        return trace.sweep(rates, seeds, sizes)
    uses = reuse_times(trace, "forward", keys)
    runs = F.array(*[F.struct(F.lit(float(r)).alias("rate"), F.lit(below(r)).cast("long").alias("bound"), F.lit(int(s)).alias("seed")) for r in rates for s in seeds])
    hit = F.filter(runs, lambda x: draw(x["seed"], F.col("t")) < x["bound"])  # an access makes rows only for the runs that sample it
    group = [*keys, "rate", "seed"]
    return miss_curve(reuse_histogram(uses.select(*keys, "t", "rt", F.explode(hit).alias("x")).select(*keys, "t", "rt", "x.*"), group), sizes, group)


def sweep_reservoirs(trace: DataFrame, rate: float, ks: Sequence[int], seeds: Sequence[int], sizes: Sequence[int], keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, k, seed, c, misses, n, miss_ratio) for all reservoir sizes and seeds: coin samples ranked once by priority, so that
    a reservoir is a prefix of each larger one."""
    picks = F.array(*[F.lit(int(s)) for s in seeds])
    hit = F.filter(picks, lambda s: draw(s, F.col("t")) < below(rate))
    uses = reuse_times(trace, "forward", keys).select(*keys, "t", "rt", F.explode(hit).alias("seed"))
    order = Window.partitionBy(*keys, "seed").orderBy(draw(F.col("seed") + 1_000_003, F.col("t")), "t")
    ranked = uses.withColumn("_rank", F.row_number().over(order)).where(F.col("_rank") <= max(ks))
    group = [*keys, "k", "seed"]
    held = ranked.withColumn("k", F.explode(F.filter(F.array(*[F.lit(int(k)) for k in ks]), lambda k: k >= F.col("_rank"))))
    return miss_curve(reuse_histogram(held.select(*group, "t", "rt"), group), sizes, group)


def monitor_size(samples: DataFrame, end: int, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, peak): most entries that wait for their reuse at a time; open ones stay to the end."""
    ends = F.col("t") + F.coalesce("rt", F.lit(end))
    change = samples.select(*keys, F.col("t").alias("at"), F.lit(1).alias("d")).unionByName(samples.select(*keys, ends.alias("at"), F.lit(-1).alias("d")))
    net = change.groupBy(*keys, "at").agg(F.sum("d").alias("d"))
    live = net.withColumn("live", F.sum("d").over(Window.partitionBy(*keys).orderBy("at")))
    return live.groupBy(*keys).agg(F.max("live").cast("long").alias("peak"))


def phase_of(t: Column, phases: int, n: int) -> Column:
    return F.floor(t * phases / n).cast("int")


def phase_histograms(times: DataFrame, phases: int, n: int, credit: str = "end", keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, phase, rt, cnt). Rows carry backward times for credit='end' and forward times for 'start' (the row's own phase);
    for samples (credit='sample') a forward time counts in the phase where it ends, an open one where it was drawn."""
    at = F.col("t") if credit in ("end", "start") else F.col("t") + F.coalesce("rt", F.lit(0))
    return reuse_histogram(times.withColumn("phase", phase_of(at, phases, n)), [*keys, "phase"])


def mean_of_phases(hists: DataFrame, sizes: Sequence[int] | str, most: int | None = None, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, c, miss_ratio): plain mean of the phases' curves; a phase without accesses has none."""
    curves = miss_curve(hists, sizes, [*keys, "phase"], most)
    return curves.groupBy(*keys, "c").agg(F.avg("miss_ratio").alias("miss_ratio"))


def phase_curve(trace: DataFrame, phases: int, n: int, sizes: Sequence[int] | str, most: int | None = None, credit: str = "end", keys: Sequence[str] = KEYS) -> DataFrame:
    times = reuse_times(trace, "backward" if credit == "end" else "forward", keys)
    return mean_of_phases(phase_histograms(times, phases, n, credit, keys), sizes, most, keys)


def sample_phases(trace: DataFrame, phases: int, n: int, rate: float, seed: int, sizes: Sequence[int] | str, most: int | None = None, keys: Sequence[str] = KEYS) -> DataFrame:
    """Random samples of the whole trace, pending over the borders of phases."""
    return mean_of_phases(phase_histograms(sample_random(trace, rate, seed, keys, n=n), phases, n, "sample", keys), sizes, most, keys)
