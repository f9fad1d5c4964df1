"""Quality rules with adaptive thresholds from mergeable quantile sketches (native).

Each document has a few measures, scaled to whole thousandths. For each language and source a sketch of
each measure counts log-linear bins (values below 256 exact, above with 7 bits after the leading one, so a bin's edge is
off by less than 1/128); bins of two sketches add up, and the result depends neither on order nor on partitioning.
The thresholds of a group are its quartiles widened by SPREAD times their distance and a fixed SLACK. Groups with fewer
than LEAST documents use the merged sketch of their language, then that of all documents.

Defined cases: null and empty texts have no words, measures of 0, and fail the base rule; null languages and sources
are groups of their own; rows are judged one by one, so that repeated rows get equal verdicts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from misscurve.llm import common as C

LEAST = 50
SPREAD = 3
#: measure -> (slack in thousandths, whether values below the lower fence fail too); the slack keeps groups whose documents hardly
#: differ from failing on trifles, and is small against the base rule (200 thousandths of repeated words)
RULES = {"mean_chars": (3000, True), "symbols": (100, False), "upper": (150, False), "dup_lines": (100, False), "repeats": (50, False)}
BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def _repeat_words(words: Column) -> Column:
    """Words that lie in a five-word window which the text holds twice or more."""

    def covered(p):
        last = F.size(p) - 1
        gaps = F.transform(C.indexes(F.size(p)), lambda j: F.when(j == last, 5).otherwise(F.least(F.lit(5), p[F.least(j + 1, last)] - p[j])))
        return F.aggregate(gaps, F.lit(0), lambda a, x: a + x)

    def twice(s):
        n = F.size(s)
        same = F.filter(C.indexes(n), lambda j: (s[j]["v"] == s[F.greatest(j - 1, F.lit(0))]["v"]) & (j > 0) | (s[j]["v"] == s[F.least(j + 1, n - 1)]["v"]) & (j < n - 1))
        return F.sort_array(F.transform(same, lambda j: s[j]["i"]))

    def slow(h):
        return C.let(C.let(F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("v"), i.alias("i")))), twice), covered)

    def windows(h):
        return F.transform(C.indexes(F.size(h) - 4), lambda i: F.xxhash64(*[h[i + k] for k in range(5)]))

    hashes = C.let(F.transform(words, lambda w: F.xxhash64(w)), windows)
    return C.let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(slow(h)))


def counted(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source and the counts of each document."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]")))
    base = docs.select("doc_id", F.col("lang").cast("string").alias("lang"), F.col("source").cast("string").alias("source"), text.alias("text"), C.words_of(text).alias("words"))
    return base.select(
        "doc_id",
        "lang",
        "source",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.length(F.regexp_replace("text", r"[^#*$%&|<>]+", "")).cast("long").alias("n_symbols"),
        C.let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        F.size(lines).cast("long").alias("n_lines"),
        _repeat_words(F.col("words")).cast("long").alias("n_repeat_words"),
        F.length(F.regexp_replace("text", r"\P{Lu}+", "")).cast("long").alias("n_upper"),
    )


def measured(counts: DataFrame) -> DataFrame:
    """The counts and the measures in thousandths; a document without words (or lines) measures 0."""

    def share(a: str, b: str) -> Column:
        return F.when(F.col(b) > 0, F.expr(f"{a} * 1000 div {b}")).otherwise(F.lit(0).cast("long"))

    return counts.withColumns({"mean_chars": share("word_chars", "n_words"), "symbols": share("n_symbols", "n_words"), "upper": share("n_upper", "word_chars"), "dup_lines": share("n_dup_lines", "n_lines"), "repeats": share("n_repeat_words", "n_words")})


def bin_of(value: Column) -> Column:
    """The lower edge of the bin of a value >= 0."""
    shift = F.greatest(F.length(F.bin(value)) - 8, F.lit(0))
    return F.call_function("shiftleft", F.call_function("shiftright", value, shift), shift)


def sketches(measures: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, rule, bin, n): the mergeable sketch of each measure for each group."""
    rows = measures.select("lang", "source", F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), bin_of(F.col(r)).alias("bin")) for r in RULES])).alias("x"))
    return rows.groupBy(*keys, "x.rule", "x.bin").agg(F.count("*").alias("n"))


def fences(sketch: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, rule, docs, lo, hi) of each group's sketch."""
    own = Window.partitionBy(*keys, "rule")
    run = sketch.withColumn("docs", F.sum("n").over(own)).withColumn("upto", F.sum("n").over(own.orderBy("bin")))
    at = lambda q: F.min(F.when(F.col("upto") * 4 >= F.col("docs") * q, F.col("bin")))
    quartiles = run.groupBy(*keys, "rule", "docs").agg(at(1).alias("q1"), at(3).alias("q3"))
    slack = F.coalesce(*[F.when(F.col("rule") == r, F.lit(s)) for r, (s, _) in RULES.items()])
    wide = (F.col("q3") - F.col("q1")) * SPREAD + slack
    return quartiles.select(*keys, "rule", "docs", (F.col("q1") - wide).alias("lo"), (F.col("q3") + wide).alias("hi"))


def thresholds(measures: DataFrame) -> DataFrame:
    """(lang, source, <rule>_lo, <rule>_hi): one row for each group of the table."""
    fine = C.cut(sketches(measures, ["lang", "source"]))
    by_lang = fine.groupBy("lang", "rule", "bin").agg(F.sum("n").alias("n"))
    by_all = by_lang.groupBy("rule", "bin").agg(F.sum("n").alias("n"))
    own = fences(fine, ["lang", "source"])
    lang = fences(by_lang, ["lang"]).select(F.col("lang").alias("_l"), F.col("rule").alias("_r"), F.col("docs").alias("docs1"), F.col("lo").alias("lo1"), F.col("hi").alias("hi1"))
    total = fences(by_all, []).select(F.col("rule").alias("_a"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
    joined = own.join(lang, F.col("lang").eqNullSafe(F.col("_l")) & (F.col("rule") == F.col("_r"))).join(total, F.col("rule") == F.col("_a"))
    level = lambda c: F.when(F.col("docs") >= LEAST, F.col(c)).when(F.col("docs1") >= LEAST, F.col(f"{c}1")).otherwise(F.col(f"{c}2"))
    picked = joined.select("lang", "source", "rule", level("lo").alias("lo"), level("hi").alias("hi"))
    at = lambda r, c: F.max(F.when(F.col("rule") == r, F.col(c))).alias(f"{r}_{c}")
    return picked.groupBy("lang", "source").agg(*[at(r, c) for r in RULES for c in ("lo", "hi")])


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, the counts, base_failed, kept, and `failed`: the rules that a document breaks."""
    measures = C.cut(measured(counted(docs)))
    limits = C.small(thresholds(measures)).withColumnsRenamed({"lang": "_l", "source": "_s"})
    joined = measures.join(limits, F.col("lang").eqNullSafe(F.col("_l")) & F.col("source").eqNullSafe(F.col("_s")))
    broken = [F.when((F.col(r) > F.col(f"{r}_hi")) | (F.lit(both) & (F.col(r) < F.col(f"{r}_lo"))), F.lit(r)) for r, (_, both) in RULES.items()]
    failed = F.array_compact(F.array(*broken))
    base_failed = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return joined.select("doc_id", *BASE, base_failed.alias("base_failed"), (~base_failed & (F.size(failed) == 0)).alias("kept"), failed.alias("failed"))


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = judge(C.load(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text"))
    return out.select("doc_id", *BASE, "base_failed", "kept", F.array_join("failed", ",").alias("failed"))


_RULE_ROWS = ", ".join(f"('{r}', {s}, {str(b).lower()})" for r, (s, b) in RULES.items())
ORACLE_SQL = rf"""
with d as (
  select doc_id, lang, source, coalesce(text, '') as text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') as words,
    [x for x in string_split(coalesce(text, ''), chr(10)) if regexp_matches(x, '[^\x20\x09-\x0D]')] as lines from documents
), w as (
  select doc_id, unnest(words) as w, generate_subscripts(words, 1) as pos from d
), g as (
  select doc_id, pos, w || ' ' || lead(w) over o || ' ' || lead(w, 2) over o || ' ' || lead(w, 3) over o || ' ' || lead(w, 4) over o as s from w window o as (partition by doc_id order by pos)
), r as (
  select doc_id, pos from (select doc_id, pos, count(*) over (partition by doc_id, s) as n from g where s is not null) where n > 1
), rep as (
  select doc_id, count(distinct pos + k) as n from r cross join range(5) t(k) group by doc_id
), c as (
  select d.doc_id, lang, source, cast(len(words) as bigint) as n_words, cast(length(list_aggregate(words, 'string_agg', '')) as bigint) as word_chars0,
    cast(length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g')) as bigint) as n_symbols, cast(len(lines) - len(list_distinct(lines)) as bigint) as n_dup_lines, cast(len(lines) as bigint) as n_lines,
    cast(coalesce(rep.n, 0) as bigint) as n_repeat_words, cast(length(regexp_replace(text, '\P{{Lu}}+', '', 'g')) as bigint) as n_upper
  from d left join rep using (doc_id)
), c1 as (
  select *, coalesce(word_chars0, 0) as word_chars from c
), m as (
  select *, case when n_words > 0 then word_chars * 1000 // n_words else 0 end as mean_chars, case when n_words > 0 then n_symbols * 1000 // n_words else 0 end as symbols,
    case when word_chars > 0 then n_upper * 1000 // word_chars else 0 end as upper_, case when n_lines > 0 then n_dup_lines * 1000 // n_lines else 0 end as dup_lines,
    case when n_words > 0 then n_repeat_words * 1000 // n_words else 0 end as repeats from c1
), v as (
  select doc_id, lang, source, 'mean_chars' as rule, mean_chars as x from m union all select doc_id, lang, source, 'symbols', symbols from m union all
  select doc_id, lang, source, 'upper', upper_ from m union all select doc_id, lang, source, 'dup_lines', dup_lines from m union all select doc_id, lang, source, 'repeats', repeats from m
), e as (
  select *, case when x < 256 then x else (x // (1 << (length(bin(x)) - 8)::int)) * (1 << (length(bin(x)) - 8)::int) end as edge from v
), f1 as (
  select lang, source, rule, count(*) as docs, quantile_disc(edge, 0.25) as q1, quantile_disc(edge, 0.75) as q3 from e group by all
), f2 as (
  select lang, rule, count(*) as docs, quantile_disc(edge, 0.25) as q1, quantile_disc(edge, 0.75) as q3 from e group by all
), f3 as (
  select rule, quantile_disc(edge, 0.25) as q1, quantile_disc(edge, 0.75) as q3 from e group by all
), k(rule, slack, both_sides) as (values {_RULE_ROWS}), q as (
  select f1.lang, f1.source, f1.rule, slack, both_sides,
    case when f1.docs >= {LEAST} then f1.q1 when f2.docs >= {LEAST} then f2.q1 else f3.q1 end as q1,
    case when f1.docs >= {LEAST} then f1.q3 when f2.docs >= {LEAST} then f2.q3 else f3.q3 end as q3
  from f1 join f2 on f1.lang is not distinct from f2.lang and f1.rule = f2.rule join f3 on f1.rule = f3.rule join k on k.rule = f1.rule
), b as (
  select v.doc_id, v.rule from v join q on v.lang is not distinct from q.lang and v.source is not distinct from q.source and v.rule = q.rule
  where v.x > q3 + (q3 - q1) * {SPREAD} + slack or both_sides and v.x < q1 - (q3 - q1) * {SPREAD} - slack
), bad as (
  select doc_id, string_agg(rule, ',' order by case rule when 'mean_chars' then 1 when 'symbols' then 2 when 'upper' then 3 when 'dup_lines' then 4 else 5 end) as failed from b group by doc_id
), o as (
  select m.*, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed, coalesce(failed, '') as failed from m left join bad using (doc_id)
)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and failed = '' as kept, failed from o
"""
