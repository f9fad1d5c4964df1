"""Mixing sources to target weights by hash-threshold histograms (native).

Sources in code point order (null last) weigh 1, 2, 3, repeating. Each source's target is its share
of all words, at most `REPEAT` times its own words; what is cut off goes to the others by weight until none is above
(solved in closed form over the sources sorted by size / weight). A source with target q * size + rest takes
every document q times and those below a threshold of the 60-bit hash of doc_id once more. The threshold comes
from histograms: words by source and hash digit, a running sum within the source, the digit in which
the budget ends; then only that digit's documents are counted again by their next digit, until all
digits are known. Thresholds are nested: a larger budget keeps what a smaller one took. No document is sorted.

Defined cases: null and empty texts have size 0 and take 0; a null source is a source of its own; equal
ids hash alike and are taken together; a null id hashes as an empty text; sources without a word have target 0.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from misscurve.llm import common as C

WEIGHTS = (1, 2, 3)
REPEAT = 3
DIGITS, DIGIT_BITS = 5, 12


def sized(docs: DataFrame) -> DataFrame:
    """(doc_id, source, size, hash): the only columns that later steps read."""
    code = F.conv(F.substring(F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")), 1, 15), 16, 10).cast("long")
    return docs.select("doc_id", F.col("source").cast("string").alias("source"), F.size(C.words_of(F.col("text").cast("string"))).cast("long").alias("size"), code.alias("hash"))


def targets(sizes: DataFrame) -> DataFrame:
    """(source, source_size, target, q, budget) from (source, source_size), one row a source.

    The windows run over the sources alone, a table with one row for each of them.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weights = F.array(*[F.lit(w) for w in WEIGHTS])
    ranked = sizes.withColumn("w", weights[F.pmod(F.row_number().over(by_name) - 1, F.lit(len(WEIGHTS)))].cast("double"))
    all_of = Window.partitionBy()
    # sources in the order in which they reach their cap; above: words and weights of those that come before
    order = Window.orderBy((F.col("source_size") / F.col("w")).asc(), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    level = (
        ranked.withColumn("total", F.sum("source_size").over(all_of))
        .withColumn("weights", F.sum("w").over(all_of))
        .withColumn("capped", F.coalesce(F.sum("source_size").over(before), F.lit(0)) * REPEAT)
        .withColumn("spent", F.coalesce(F.sum("w").over(before), F.lit(0.0)))
        .withColumn("level", (F.col("total") - F.col("capped")).cast("double") / (F.col("weights") - F.col("spent")))
        .withColumn("above", F.col("w") * F.col("level") > F.col("source_size") * REPEAT)
        # caps are reached in this order: the first source that stays below its cap sets the level for all after it
        .withColumn("final", F.min(F.when(~F.col("above"), F.struct("spent", "level"))).over(all_of)["level"])
    )
    target = F.when(F.col("final").isNull() | (F.col("w") * F.col("final") > F.col("source_size") * REPEAT), (F.col("source_size") * REPEAT).cast("double")).otherwise(F.col("w") * F.col("final"))
    out = level.withColumn("target", target).withColumn("q", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
    return out.select("source", "source_size", "target", "q", F.floor(F.col("target") - F.col("q") * F.col("source_size")).cast("long").alias("budget"))


def thresholds(rows: DataFrame, budgets: DataFrame) -> DataFrame:
    """(source, threshold): documents of hash < threshold have the most words that the budget holds."""
    state = budgets.select("source", "budget", F.lit(0).cast("long").alias("prefix"))
    for digit in range(DIGITS):
        shift = DIGIT_BITS * (DIGITS - 1 - digit)
        # documents of the digit in which the budget ends (all at first), by their next digit
        known = C.small(state.select(F.col("source").alias("_s"), "budget", "prefix"))
        inside = rows.join(known, F.col("source").eqNullSafe(F.col("_s"))).where(F.shiftright("hash", shift + DIGIT_BITS) == F.col("prefix"))
        bins = inside.groupBy("source", "budget", F.shiftright("hash", shift).alias("bin")).agg(F.sum("size").alias("words"))
        summed = bins.withColumn("upto", F.sum("words").over(Window.partitionBy("source").orderBy("bin")))
        # the first digit that does not fit, and what the digits before it leave; if all fit, the digit after the last
        over = summed.where(F.col("upto") > F.col("budget")).groupBy("source").agg(F.min(F.struct("bin", (F.col("budget") - F.col("upto") + F.col("words")).alias("left"))).alias("x"))
        state = C.cut(
            known.join(over, F.col("_s").eqNullSafe(F.col("source")), "left").select(
                F.col("_s").alias("source"),
                F.coalesce("x.left", known["budget"]).alias("budget"),
                F.coalesce("x.bin", F.shiftleft(F.col("prefix") + 1, DIGIT_BITS)).alias("prefix"),
            )
        )
    return state.select("source", F.col("prefix").alias("threshold"))


def mix(docs: DataFrame) -> DataFrame:
    """(doc_id, source, size, hash, source_size, target, times) for each document."""
    rows = C.cut(sized(docs))
    plan = C.cut(targets(rows.groupBy("source").agg(F.sum("size").alias("source_size"))))
    chosen = thresholds(rows, plan)
    per_source = C.small(plan.join(chosen, plan.source.eqNullSafe(chosen.source)).select(plan.source.alias("_s"), "source_size", "target", "q", "threshold"))
    return rows.join(per_source, F.col("source").eqNullSafe(F.col("_s"))).select("doc_id", "source", "size", "hash", "source_size", "target", (F.col("q") + (F.col("hash") < F.col("threshold")).cast("long")).alias("times"))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mix(C.load(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("times") * F.col("size")).alias("taken"), "times")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it (0 to 3 rows); a document that is taken keeps its columns."""
    C.give_back(spark)
    rows = docs.select(F.struct("*").alias("row"))
    times = mix(docs).groupBy(C.order_id(F.col("doc_id")).alias("_k"), F.col("source").alias("_s")).agg(F.first("times").alias("times")).where("times > 0")
    keyed = rows.join(times, (C.order_id(F.col("row.doc_id")) == F.col("_k")) & F.col("row.source").cast("string").eqNullSafe(F.col("_s")))
    return keyed.select("row", F.explode(F.sequence(F.lit(1), F.col("times").cast("int"))).alias("_n")).select("row.*")


ORACLE_SQL = r"""
with rows as (
  select doc_id, source, cast(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) as bigint) as size, ('0x' || substr(md5(coalesce(cast(doc_id as varchar), '')), 1, 15))::bigint as h from documents
), s as (
  select source, cast(sum(size) as bigint) as source_size, cast(((row_number() over (order by source asc nulls last) - 1) % 3) + 1 as double) as w from rows group by source
), o as (
  select *, sum(source_size) over () as total, sum(w) over () as weights, 3 * coalesce(sum(source_size) over b, 0) as capped, coalesce(sum(w) over b, 0) as spent
  from s window b as (order by source_size / w, source nulls last rows between unbounded preceding and 1 preceding)
), l as (
  select *, cast(total - capped as double) / (weights - spent) as level from o
), f as (
  select *, (select x.level from l x where not (x.w * x.level > 3 * x.source_size) order by x.spent limit 1) as final from l
), t as (
  select source, source_size, case when final is null or w * final > 3 * source_size then cast(3 * source_size as double) else w * final end as target from f
), q as (
  select *, cast(case when source_size > 0 then floor(target / source_size) else 0 end as bigint) as q from t
), b as (
  select *, cast(floor(target - q * source_size) as bigint) as budget from q
), r as (
  select rows.*, sum(size) over (partition by source order by h) as upto from rows
), a as (
  select r.*, b.source_size, b.target, b.q + case when r.upto <= b.budget then 1 else 0 end as times from r join b on r.source is not distinct from b.source
)
select doc_id, size, source_size, target, cast(times * size as bigint) as taken, cast(times as bigint) as times from a
"""
