"""The collector as a stream of accesses.

Accesses carry event time and their clock. Curves by time window come from the pairs of neighbouring uses that a stateful operator
emits; its state is one entry for each block (or for each monitored block, when it samples), which can expire. A reservoir keeps a
fixed number of entries instead.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from misscurve.functions.windows import below, draw
from misscurve.operators.histogram import merge_histograms
from misscurve.session import ship

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
PAIRS = "block long, t long, rt long, ts timestamp, late boolean"


def access_stream(spark: SparkSession, folder: str, lateness: str = "1 hour") -> DataFrame:
    """(t, block, ts) from a folder of event files; ts is cast, as a watermark refuses times without a zone."""
    rows = spark.readStream.schema(EVENTS).parquet(folder)
    return rows.select(F.col("event_id").alias("t"), F.col("user_id").alias("block"), F.col("ts").cast("timestamp").alias("ts")).withWatermark("ts", lateness)


def unique(stream: DataFrame) -> DataFrame:
    """Each access once, however often it arrives within the watermark."""
    return stream.dropDuplicatesWithinWatermark(["t"])


def _ordered(batches: Iterator[pd.DataFrame], columns: Sequence[str]) -> Iterator[tuple]:
    """A group's rows of one micro-batch by t; the trigger bounds how many there are."""
    yield from pd.concat(list(batches)).sort_values("t")[list(columns)].itertuples(index=False)


def reuse_stream(stream: DataFrame, rate: float = 1.0, seed: int = 1, expire_ms: int | None = None) -> DataFrame:
    """(block, t, rt, ts, late): backward reuse times, rt null for a block's first use.

    With a rate below 1 only sampled uses are kept in state, until their block's next use (forward times, credited where
    they end). An access older than its block's last one changes nothing and is marked late.

    With `expire_ms`, a use that no other follows within so much event time is forgotten: the next one is a first use again, and
    a sampled one comes out with rt null. The rule compares event times, so that the rows do not depend on the batches;
    the watermark only deletes the state (and brings out sampled uses that nothing follows).
    """
    ship(stream.sparkSession)
    rows = stream.withColumn("_pick", F.lit(True) if rate >= 1 else draw(seed, F.col("t")) < below(rate)).withColumn("_ms", F.unix_millis("ts"))

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, seen = state.get if state.exists else (None, None)
        out = []
        if state.hasTimedOut:
            if rate < 1:
                out.append((key[0], last, None, pd.Timestamp(seen, unit="ms"), False))
            last = None
        else:
            for t, ts, pick, ms in _ordered(batches, ("t", "ts", "_pick", "_ms")):
                if last is not None and t <= last:
                    out.append((key[0], t, None, ts, True))
                    continue
                if last is not None and expire_ms is not None and ms - seen > expire_ms:
                    if rate < 1:
                        out.append((key[0], last, None, pd.Timestamp(seen, unit="ms"), False))
                    last = None
                if last is not None or rate >= 1:
                    out.append((key[0], t, None if last is None else t - last, ts, False))
                last, seen = (int(t), int(ms)) if pick else (None, None)
        if last is None:
            if state.exists:
                state.remove()
        else:
            state.update((last, seen))
            if expire_ms is not None:
                state.setTimeoutTimestamp(max(seen + expire_ms, state.getCurrentWatermarkMs()) + 1)
        frame = pd.DataFrame(out, columns=["block", "t", "rt", "ts", "late"])
        yield frame.astype({"rt": "Int64"})

    timeout = GroupStateTimeout.NoTimeout if expire_ms is None else GroupStateTimeout.EventTimeTimeout
    return rows.groupBy("block").applyInPandasWithState(run, PAIRS, "last long, seen long", "append", timeout)


def reservoir_stream(stream: DataFrame, rate: float, k: int, seed: int = 1, shards: int = 16) -> DataFrame:
    """(shard, t, block, rt, rank): after each batch, all entries of each shard that it touched.

    A sampled access enters with a hashed rank and stays while its rank is among the k smallest of its shard; its block's next use
    tags it with the reuse time (rt stays null until then). Shards divide the blocks, so that an entry meets its reuse. The state of a
    shard is k entries, however long the stream; the k smallest ranks of all shards are a uniform choice (reservoir()).
    """
    ship(stream.sparkSession)
    shard = F.pmod(F.xxhash64("block"), F.lit(shards)).cast("int").alias("shard")
    rows = stream.select(shard, "t", "block", (draw(seed, F.col("t")) < below(rate)).alias("_pick"), draw(seed + 1_000_003, F.col("t")).alias("_rank"))

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        entries = {(r, t): (b, None if rt < 0 else rt) for r, t, b, rt in zip(*state.get, strict=True)} if state.exists else {}
        waiting = {b: at for at, (b, rt) in entries.items() if rt is None}
        worst = [(-r, -t) for r, t in entries]
        heapq.heapify(worst)
        for t, block, pick, rank in _ordered(batches, ("t", "block", "_pick", "_rank")):
            at = waiting.get(block)
            if at is not None and t > at[1]:
                entries[at] = (block, t - at[1])
                del waiting[block]
            if pick and (len(entries) < k or (-rank, -t) > worst[0]):
                entries[rank, t] = (block, None)
                waiting[block] = (rank, t)
                heapq.heappush(worst, (-rank, -t))
                if len(entries) > k:
                    r, u = heapq.heappop(worst)
                    gone, _ = entries.pop((-r, -u))
                    if waiting.get(gone) == (-r, -u):
                        del waiting[gone]
        rows = [(int(r), int(t), int(b), -1 if rt is None else int(rt)) for (r, t), (b, rt) in sorted(entries.items())]
        state.update(tuple(list(x) for x in zip(*rows, strict=True)) if rows else ([], [], [], []))
        frame = pd.DataFrame([(key[0], t, b, None if rt < 0 else rt, r) for r, t, b, rt in rows], columns=["shard", "t", "block", "rt", "rank"])
        yield frame.astype({"rt": "Int64"})

    held = "rank array<long>, t array<long>, block array<long>, rt array<long>"
    return rows.groupBy("shard").applyInPandasWithState(run, "shard int, t long, block long, rt long, rank long", held, "update", GroupStateTimeout.NoTimeout)


def store_reservoir(path: str):
    """A foreachBatch writer of the entries, one folder for each batch number; a repeated batch writes the same folder again."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write


def reservoir(spark: SparkSession, path: str, k: int) -> DataFrame:
    """(program, t, block, rt): the k entries of smallest rank, from each shard's latest batch."""
    rows = spark.read.parquet(path)
    latest = rows.groupBy("shard").agg(F.max("batch").alias("batch"))
    return rows.join(latest, ["shard", "batch"]).orderBy("rank", "t").limit(k).select(F.lit("stream").alias("program"), "t", "block", "rt")


def window_histograms(pairs: DataFrame, window: Column) -> DataFrame:
    """(window, rt, cnt) by tumbling or sliding windows."""
    return pairs.where(~F.col("late")).groupBy(window.alias("window"), "rt").agg(F.count("*").alias("cnt"))


def tumbling(length: str = "1 day") -> Column:
    return F.window("ts", length)


def sliding(length: str = "7 days", step: str = "1 day") -> Column:
    return F.window("ts", length, step)


def sessions(stream: DataFrame, gap: str = "2 hours") -> DataFrame:
    """(session, block, uses): a block's bursts of use."""
    return stream.groupBy(F.session_window("ts", gap).alias("session"), "block").agg(F.count("*").alias("uses"))


def with_rates(stream: DataFrame, rates: DataFrame) -> DataFrame:
    """A stream joined to a small static table of program rates."""
    return stream.join(F.broadcast(rates), "program")


def shared_uses(a: DataFrame, b: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Uses of one block by two programs within an interval of each other."""
    x, y = a.select(F.col("block"), F.col("t").alias("t_a"), F.col("ts").alias("ts_a")), b.select(F.col("block").alias("block_b"), F.col("t").alias("t_b"), F.col("ts").alias("ts_b"))
    near = F.expr(f"ts_b between ts_a - interval {within} and ts_a + interval {within}")
    return x.join(y, (F.col("block") == F.col("block_b")) & near).drop("block_b")


def store_histogram(path: str):
    """A foreachBatch writer that adds a batch's pairs to the histogram kept at `path`, one folder for each batch number.

    A repeated batch writes the same folder again, so that nothing is counted twice.
    """

    def write(batch: DataFrame, number: int) -> None:
        hist = batch.where(~F.col("late")).groupBy("rt").agg(F.count("*").alias("cnt"))
        hist.withColumn("program", F.lit("stream")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write


def store_windows(path: str, window: Column):
    """The same by window: rows (start, rt, cnt) for each batch number."""

    def write(batch: DataFrame, number: int) -> None:
        window_histograms(batch, window).select("window.start", "rt", "cnt").write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write


def stored_windows(spark: SparkSession, path: str) -> DataFrame:
    """(start, rt, cnt) over all batches; a window's curve is miss_curve() with start as its key."""
    return spark.read.parquet(path).groupBy("start", "rt").agg(F.sum("cnt").alias("cnt"))


def stored_histogram(spark: SparkSession, path: str) -> DataFrame:
    return merge_histograms(spark.read.parquet(path).select("program", "rt", "cnt"))
