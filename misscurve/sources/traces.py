"""Reference traces: rows (program, t, block), t a dense clock from 0 for each program."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from misscurve.functions.windows import assign_clock

TRACE = T.StructType([T.StructField("program", T.StringType()), T.StructField("t", T.LongType()), T.StructField("block", T.LongType())])
EXAMPLE = [1, 2, 3, 4, 1, 4, 1, 2, 1, 3, 5, 4]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def build_trace(df: DataFrame, block: Column, order: Sequence[str | Column], bucket: Column, where: Column | None = None, program: str = "trace") -> DataFrame:
    """A trace from a table: rows that `where` keeps, in `order`, numbered after the filter. Null blocks are left out."""
    rows = df if where is None else df.where(where)
    rows = rows.withColumn("block", block).where(F.col("block").isNotNull())
    return assign_clock(rows, order, bucket).select(F.lit(program).alias("program"), "t", "block")


def example(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([("example", t, b) for t, b in enumerate(EXAMPLE)], TRACE)


def _day(c: str) -> Column:
    return F.to_date(F.col(c))


LINE_ORDER = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


def events(spark: SparkSession, sf_dir: str, block: str = "user_id", where: Column | None = None, program: str = "T1") -> DataFrame:
    return build_trace(table(spark, sf_dir, "events"), F.col(block), ("ts", "event_id"), _day("ts"), where, program)


def orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build_trace(table(spark, sf_dir, "orders"), F.col("o_custkey"), ("o_orderdate", "o_orderkey"), _day("o_orderdate"), program="T3")


def lineitem(spark: SparkSession, sf_dir: str, block: str = "l_partkey", where: Column | None = None, program: str = "T4") -> DataFrame:
    return build_trace(table(spark, sf_dir, "lineitem"), F.col(block), LINE_ORDER, _day("l_shipdate"), where, program)


def part_blocks(spark: SparkSession, sf_dir: str, records: int = 16) -> DataFrame:
    """T7: sixteen records share a block; the order of the order keys."""
    df = table(spark, sf_dir, "lineitem")
    return build_trace(df, F.expr(f"l_partkey div {records}"), ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"), F.expr("l_orderkey div 1024"), program="T7")


def _numbered(words: DataFrame, program: str) -> DataFrame:
    """Words as 64-bit hashes, which stand for a dictionary."""
    return words.select(F.lit(program).alias("program"), "t", F.xxhash64("word").alias("block"))


def words(spark: SparkSession, sf_dir: str, name: str = "documents", value: Column | None = None) -> DataFrame:
    """(program, t, word) of the words of a text table split at single spaces, in the order of its ids; `value` of each word instead, if given."""
    ids = {"documents": ("doc_id",), "conversations": ("conv_id", "turn"), "benchmark": ("item_id",)}[name]
    rows = table(spark, sf_dir, name).where(F.col("text").isNotNull()).select(*ids, F.posexplode(F.split("text", " ")).alias("pos", "word"))
    rows = rows if value is None else rows.withColumn("word", value)
    return assign_clock(rows, (*ids, "pos"), F.col(ids[0])).select(F.lit(name).alias("program"), "t", "word")


def word_trace(spark: SparkSession, sf_dir: str, name: str = "documents", program: str = "T8") -> DataFrame:
    """The hashes take the place of the words before the clock is assigned, so that no word is shuffled."""
    return words(spark, sf_dir, name, F.xxhash64("word")).select(F.lit(program).alias("program"), "t", F.col("word").alias("block"))


def links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """T10: the link targets of the pages."""
    rows = table(spark, sf_dir, "pages").select("page_id", F.posexplode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("pos", "word"))
    return _numbered(assign_clock(rows, ("page_id", "pos"), F.col("page_id")), "T10")


def extents(spark: SparkSession, sf_dir: str, block_chars: int = 4096) -> DataFrame:
    """Documents laid end to end, each read touching all its blocks in turn."""
    from misscurve.functions.windows import running_sum

    docs = running_sum(table(spark, sf_dir, "documents").select("doc_id", "n_chars"), "doc_id", {"upto": F.col("n_chars")}, width=4096)
    first, last = F.expr(f"(upto - n_chars) div {block_chars}"), F.expr(f"greatest(upto - 1, upto - n_chars) div {block_chars}")
    rows = docs.select("doc_id", F.explode(F.sequence(first, last)).alias("block"))
    return build_trace(rows, F.col("block"), ("doc_id", "block"), F.col("doc_id"), program="extents")


def tagged(trace: DataFrame, k: int) -> DataFrame:
    """Blocks of different programs made distinct: block * 16 + k."""
    return trace.withColumn("block", F.col("block") * 16 + k)


def concat(traces: Sequence[tuple[DataFrame, int]], program: str) -> DataFrame:
    """Traces one after the other; each comes with its length."""
    out, at = None, 0
    for k, (trace, n) in enumerate(traces):
        part = tagged(trace, k).where(F.col("t") < n).select(F.lit(program).alias("program"), (F.col("t") + at).alias("t"), "block")
        out = part if out is None else out.unionByName(part)
        at += n
    return out


def interleave(traces: Sequence[DataFrame], length: int, program: str = "T12") -> DataFrame:
    """One access of each trace in turn, each cut to `length`."""
    out = None
    for k, trace in enumerate(traces):
        part = tagged(trace, k).where(F.col("t") < length).select(F.lit(program).alias("program"), (F.col("t") * len(traces) + k).alias("t"), "block")
        out = part if out is None else out.unionByName(part)
    return out


def interleave_rates(traces: Sequence[DataFrame], rates: Sequence[int], length: int, program: str = "corun") -> DataFrame:
    """Program i makes rates[i] accesses while program 0 makes rates[0]: ordered by time t / rate, then numbered anew."""
    out = None
    scale = 1
    for r in rates:
        scale *= r
    for k, (trace, r) in enumerate(zip(traces, rates, strict=True)):
        part = tagged(trace, k).where(F.col("t") < length * r).select(F.lit(program).alias("program"), ((F.col("t") + 1) * (scale // r)).alias("at"), F.lit(k).alias("k"), "block")
        out = part if out is None else out.unionByName(part)
    return assign_clock(out, ("at", "k"), F.expr(f"at div {scale * 64}")).select("program", "t", "block")


def merged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W3: orders and line items by date, events spread over the same days by rank of time; blocks carry their source."""
    o = table(spark, sf_dir, "orders").select(F.to_date("o_orderdate").alias("day"), F.lit(0).alias("k"), F.col("o_orderkey").alias("a"), F.lit(0).alias("b"), F.col("o_custkey").alias("block"))
    li = table(spark, sf_dir, "lineitem").select(F.to_date("l_shipdate").alias("day"), F.lit(1).alias("k"), F.col("l_orderkey").alias("a"), (F.col("l_linenumber") * 10**12 + F.col("l_partkey") * 10**6 + F.col("l_suppkey")).alias("b"), F.col("l_partkey").alias("block"))
    span = o.agg(F.min("day").alias("lo"), F.max("day").alias("hi")).first()
    days = (span.hi - span.lo).days
    ev = assign_clock(table(spark, sf_dir, "events").select("ts", "event_id", "user_id"), ("ts", "event_id"), _day("ts"))
    n = ev.count()
    ev = ev.select(F.expr(f"date_add(date'{span.lo}', cast(t * {days} div {n} as int))").alias("day"), F.lit(2).alias("k"), F.col("t").alias("a"), F.lit(0).alias("b"), F.col("user_id").alias("block"))
    rows = o.unionByName(li).unionByName(ev).withColumn("block", F.col("block") * 16 + F.col("k"))
    return build_trace(rows, F.col("block"), ("day", "k", "a", "b"), F.col("day"), program="merged")


def catalogue(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The traces of numeric blocks on the order and event tables."""
    return {
        "T1": events(spark, sf_dir),
        "T2": build_trace(table(spark, sf_dir, "events").withColumn("k", F.get_json_object("props", "$.k").cast("long")), F.col("k"), ("ts", "event_id"), _day("ts"), program="T2"),
        "T3": orders(spark, sf_dir),
        "T4": lineitem(spark, sf_dir),
        "T5": lineitem(spark, sf_dir, "l_suppkey", program="T5"),
        "T6": lineitem(spark, sf_dir, "l_orderkey", program="T6"),
        "T7": part_blocks(spark, sf_dir),
    }


def all_of(traces: Sequence[DataFrame]) -> DataFrame:
    out = traces[0]
    for t in traces[1:]:
        out = out.unionByName(t)
    return out
