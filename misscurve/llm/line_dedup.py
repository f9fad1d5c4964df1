"""Line dedup by overlapping windows of three lines (native).

The lines of a document are its `\\n`-split lines that hold a word; each three that follow one
another are a window. A window is a later occurrence if the same three lines stand in a document with
a smaller id, or earlier in the same document. Lines covered by later occurrences go, the others stay
in order, blank lines included. Windows are judged on the input.

Cost: one row a window is shuffled twice (a partial aggregate with the smallest id, then a join that
adaptive execution can split for a window that a third of all rows share), and the texts once.

Defined cases: null text has no lines and stays null; a null doc_id counts as the largest id; rows with
equal id belong to one document, none of them earlier than another; fewer than three lines lose
nothing; a document that loses every line keeps its row with an empty text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from misscurve.llm import common as C

WINDOW = 3


def _worded(x: Column) -> Column:
    return F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]"))


def _windows(text: Column) -> Column:
    """array<struct<w, a, b, local>>: place among the worded lines, 128-bit hash, repeated before in the text."""
    lines = F.filter(F.split(text, "\n"), _worded)
    hashes = F.transform(lines, lambda x: F.struct(F.xxhash64(x).alias("a"), F.xxhash64(F.lit(7), x).alias("b")))

    def windows(h):
        return F.transform(
            C.indexes(F.size(h) - (WINDOW - 1)),
            lambda i: F.struct(F.xxhash64(*[h[i + k]["a"] for k in range(WINDOW)]).alias("a"), F.xxhash64(*[h[i + k]["b"] for k in range(WINDOW)]).alias("b")),
        )

    def flagged(w, places, local):
        return F.transform(places, lambda i: F.struct(i.alias("w"), w[i]["a"].alias("a"), w[i]["b"].alias("b"), F.lit(local).alias("local")))

    def marked(w):
        return C.let(C.later_repeats(w), lambda again: F.concat(flagged(w, F.array_except(C.indexes(F.size(w)), again), False), flagged(w, again, True)))

    return C.let(C.let(hashes, windows), marked)


def mark(docs: DataFrame) -> DataFrame:
    """Rows (_k, _t, later): for each document that loses lines, the places of its later windows."""
    keyed = docs.select(C.order_id(F.col("doc_id")).alias("_k"), F.xxhash64("text").alias("_t"), F.explode(_windows(F.col("text").cast("string"))).alias("x"))
    seen = keyed.select("_k", "_t", "x.w", "x.a", "x.b", "x.local")
    first = seen.groupBy("a", "b").agg(F.min("_k").alias("lo"), F.max("_k").alias("hi"), F.max("local").alias("again")).where((F.col("lo") < F.col("hi")) | F.col("again"))
    later = seen.join(first.select("a", "b", "lo"), ["a", "b"]).where((F.col("_k") > F.col("lo")) | F.col("local"))
    return later.groupBy("_k", "_t").agg(F.collect_set("w").alias("later"))


def dedup(docs: DataFrame) -> DataFrame:
    """Columns `row` (the input row), `text` (what is left), `n_lines` and `n_removed`."""
    keyed = docs.select(F.struct("*").alias("row"), C.order_id(F.col("doc_id")).alias("_k"), F.xxhash64("text").alias("_t"))
    joined = keyed.join(mark(docs), ["_k", "_t"], "left")
    lines = F.split(F.col("row.text").cast("string"), "\n")
    covered = F.array_distinct(F.flatten(F.transform(F.col("later"), lambda w: F.array(*[w + k for k in range(WINDOW)]))))

    def kept(x):
        places = F.transform(F.filter(F.transform(x, lambda v, i: F.struct(i.alias("i"), _worded(v).alias("worded"))), lambda v: v["worded"]), lambda v: v["i"])
        gone = C.let(places, lambda p: F.transform(covered, lambda c: p[c]))
        return F.array_join(F.transform(F.array_except(C.indexes(F.size(x)), gone), lambda i: x[i]), "\n")

    return joined.select(
        "row",
        F.when(F.col("later").isNull(), F.col("row.text").cast("string")).otherwise(C.let(lines, kept)).alias("text"),
        F.coalesce(F.size(F.filter(lines, _worded)), F.lit(0)).cast("long").alias("n_lines"),
        F.coalesce(F.size(covered), F.lit(0)).cast("long").alias("n_removed"),
    )


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup(C.load(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("row.doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document with its remaining lines; n_chars, where there is one, follows the text."""
    new = {"text": F.col("text"), "n_chars": F.length("text").cast("long")}
    return dedup(docs).select(*[(new[c] if c in new else F.col("row")[c]).cast(docs.schema[c].dataType).alias(c) for c in docs.columns])


ORACLE_SQL = r"""
with lines as (
  select doc_id, unnest(string_split(text, chr(10))) as line, generate_subscripts(string_split(text, chr(10)), 1) as pos from documents where text is not null
), worded as (
  select *, row_number() over (partition by doc_id order by pos) as w from lines where regexp_matches(line, '[^\x20\x09-\x0D]')
), windows as (
  select doc_id, w, line as l1, lead(line) over d as l2, lead(line, 2) over d as l3 from worded window d as (partition by doc_id order by w)
), later as (
  select doc_id, w from (select doc_id, w, row_number() over (partition by l1, l2, l3 order by doc_id, w) as nth from windows where l3 is not null) where nth > 1
), covered as (
  select distinct doc_id, w + k as w from later cross join range(3) as r(k)
), kept as (
  select l.doc_id, string_agg(l.line, chr(10) order by l.pos) as text from lines l left join worded x using (doc_id, pos) left join covered c on c.doc_id = x.doc_id and c.w = x.w where c.w is null group by l.doc_id
)
select d.doc_id, cast(coalesce(n.n, 0) as bigint) as n_lines, cast(coalesce(g.n, 0) as bigint) as n_removed, sha256(coalesce(k.text, '')) as kept_sha256
from documents d left join kept k using (doc_id)
left join (select doc_id, count(*) as n from worded group by doc_id) n using (doc_id)
left join (select doc_id, count(*) as n from covered group by doc_id) g using (doc_id)
"""
