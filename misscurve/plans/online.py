"""Queries of the stream collector: the events table replayed from files to the end."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from misscurve.functions.windows import below, draw_sql
from misscurve.operators import solver as V
from misscurve.plans import sql as Q
from misscurve.registry import query
from misscurve.sources.store import shared_folder
from misscurve.streaming import online as O


def _folder(spark, d):
    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    spark.read.parquet(f"{d}/events.parquet").write.parquet(f"{folder}/in")
    return folder


def _run(stream, writer, folder, mode="append"):
    """The stream to its end; its output is in `folder`/out."""
    stream.writeStream.outputMode(mode).foreachBatch(writer).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    return f"{folder}/out"


def _pairs(spark, folder, **how):
    return O.reuse_stream(O.access_stream(spark, f"{folder}/in"), **how)


@query("stream_rth", Q.select(Q.hist("T1"), "select rt, cnt from h"))
def stream_rth(spark, d):
    """The stream's histogram equals the batch one."""
    folder = _folder(spark, d)
    out = _run(_pairs(spark, folder), O.store_histogram(f"{folder}/out"), folder)
    return O.stored_histogram(spark, out).select("rt", "cnt")


EXPIRE_MS = 36 * 3_600_000


@query("stream_expiry", f"with x as (select event_id, epoch_ms(ts) as ms, event_id - lag(event_id) over w as rt, epoch_ms(ts) - lag(epoch_ms(ts)) over w as idle from events window w as (partition by user_id order by event_id)) select case when idle <= {EXPIRE_MS} then rt end as rt, count(*) as cnt from x group by 1")
def stream_expiry(spark, d):
    """Blocks unused for 36 hours of event time are forgotten: their next use is a first use."""
    folder = _folder(spark, d)
    out = _run(_pairs(spark, folder, expire_ms=EXPIRE_MS), O.store_histogram(f"{folder}/out"), folder)
    return O.stored_histogram(spark, out).select("rt", "cnt")


STREAM_RATE, STREAM_K = 0.2, 512


@query("stream_reservoir", f"with x as (select event_id as t, lead(event_id) over (partition by user_id order by event_id) - event_id as rt from events), s as (select * from x where {draw_sql(1, 't')} < {below(STREAM_RATE)} order by {draw_sql(1_000_004, 't')}, t limit {STREAM_K}) select rt, count(*) as cnt from s group by rt")
def stream_reservoir(spark, d):
    """The online reservoir of fixed size, by replacement and tags in state, against the batch choice."""
    folder = _folder(spark, d)
    entries = O.reservoir_stream(O.access_stream(spark, f"{folder}/in"), STREAM_RATE, STREAM_K)
    out = _run(entries, O.store_reservoir(f"{folder}/out"), folder, "update")
    return O.reservoir(spark, out, STREAM_K).groupBy("rt").agg(F.count("*").alias("cnt"))


def _windows(spark, d):
    folder = _folder(spark, d)
    return O.stored_windows(spark, _run(_pairs(spark, folder), O.store_windows(f"{folder}/out", O.tumbling()), folder))


@query("stream_curves")
def stream_curves(spark, d):
    """A miss curve for each day of the stream."""
    hists = _windows(spark, d).withColumn("day", F.date_format("start", "yyyy-MM-dd")).drop("start")
    return V.miss_curve(hists, [0, 1, 5, 10, 20, 40, 80, 160], ["day"]).select("day", "c", "miss_ratio")


@query("stream_windows", Q.select("tr as (select event_id as t, user_id as block, ts from events)", "r as (select ts, t - lag(t) over (partition by block order by t) as rt from tr)", "select strftime(ts, '%Y-%m-%d') as day, count(*) as n, count(*) filter (where rt is null) as cold from r group by 1"))
def stream_windows(spark, d):
    """Histograms by day that the stream writes."""
    return _windows(spark, d).groupBy(F.date_format("start", "yyyy-MM-dd").alias("day")).agg(F.sum("cnt").alias("n"), F.coalesce(F.sum(F.when(F.col("rt").isNull(), F.col("cnt"))), F.lit(0)).alias("cold"))
