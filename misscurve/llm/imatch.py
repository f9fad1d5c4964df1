"""Document fingerprints by I-Match over randomised lexicon subsets (native).

Terms are lower-cased words. The lexicon holds the terms whose document frequency lies in a band; since
the document frequencies add up to the documents' distinct terms, it has at most (mean distinct terms) / LOW members
however large the corpus is, and can be sent along with the plan. Subsets are drawn by the bits of a term's hash
in tiers of falling rate: in a tier of rate 1/r each subset holds each lexicon term with that chance. A document keeps
its distinct lexicon terms, sorted; the fingerprint is the hash of those in each subset. Small subsets survive edits of long
texts, large ones of short texts. A text with fewer than FEW lexicon terms uses all its terms.

The likeness of two fingerprints is 1 if they are equal, else the best tier's n_equal / (n_used + 2), where subsets
that are empty in both do not count.

Defined cases: null and empty texts have no terms and equal fingerprints; a null doc_id counts as the largest id;
rows that repeat an id and a text are one document; a single document is its own next one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from misscurve.llm import common as C

LOW, HIGH = 0.005, 0.03
FEW = 4
LOAD = 8
#: (rate of a subset, subsets) of each tier
TIERS = ((4, 8), (16, 16), (64, 16), (256, 16), (1024, 16))
CELLS = sum(n for _, n in TIERS)


def _terms(text: Column) -> Column:
    """Distinct hashes of a text's terms."""
    return F.array_distinct(F.transform(C.words_of(F.lower(text)), lambda w: F.xxhash64(w)))


def lexicon(docs: DataFrame, low: float = LOW, high: float = HIGH) -> list[int]:
    """Hashes of the terms in at least low and at most high of all documents (and in two at least)."""
    n = docs.count()
    df = docs.select(F.explode(_terms(F.col("text").cast("string"))).alias("h")).groupBy("h").count()
    picked = df.where((F.col("count") >= max(2, low * n)) & (F.col("count") <= max(2, high * n))).select("h")
    return sorted(x.h for x in picked.collect())


def cuckoo(values: list[int]) -> list[int]:
    """A table in which each value stands at one of its two slots; free slots hold the first value."""
    size = 1 << max(4, (4 * len(values)).bit_length())
    while True:
        slots: dict[int, int] = {}
        for v in values:
            at = v % size
            for _ in range(500):
                if at not in slots:
                    slots[at] = v
                    break
                slots[at], v = v, slots[at]
                at = (v >> 32) % size if at == v % size else v % size
            else:
                break
        else:
            return [slots.get(i, values[0]) for i in range(size)]
        size *= 2


def member(band: list[int]):
    """A test of a hash against the lexicon: a constant table in the plan, looked up at two places."""
    if not band:
        return lambda h: F.lit(False)
    slots = cuckoo(band)
    table = F.split(F.lit(",".join(map(str, slots))), ",").cast("array<bigint>")
    size = F.lit(len(slots)).cast("long")
    return lambda h: (table[F.pmod(h, size).cast("int")] == h) | (table[F.pmod(F.shiftright(h, 32), size).cast("int")] == h)


def fingerprint(text: Column, band: list[int]) -> Column:
    """array<int>: one hash for each subset, null where the text has none of its terms."""
    known = member(band)

    def own(terms):
        return F.sort_array(F.filter(terms, known))

    def cells(terms):
        out, seed = [], 0

        def light(tier, rate, many):
            # a subset of more than LOAD expected terms tells no edited text from another one
            return F.when(F.size(terms) <= LOAD * rate, tier).otherwise(F.array_repeat(F.lit(None).cast("int"), many))

        for rate, many in TIERS:
            seed += 1

            def tier(kept):
                in_cell = lambda j: F.filter(kept, lambda x: x["c"] == j)
                one = lambda j: C.let(in_cell(j), lambda t: F.when(F.size(t) > 0, F.hash(t)))
                return F.transform(F.sequence(F.lit(0), F.lit(many - 1)), one)  # noqa: B023

            if rate < many:  # subsets overlap: each draws for itself
                draw = lambda j: C.let(F.filter(terms, lambda h: F.pmod(F.xxhash64(h, j), F.lit(rate)) == 0), lambda t: F.when(F.size(t) > 0, F.hash(t)))  # noqa: B023, E731
                out.append(light(F.transform(F.sequence(F.lit(0), F.lit(many - 1)), draw), rate, many))
            else:  # the first `many` of `rate` cells
                cell = F.filter(F.transform(terms, lambda h: F.struct(F.pmod(F.xxhash64(h, F.lit(1000 + seed)), F.lit(rate)).alias("c"), h.alias("h"))), lambda x: x["c"] < many)  # noqa: B023
                out.append(light(C.let(cell, tier), rate, many) if rate * many < 2**14 else C.let(cell, tier))
        return F.concat(*out)

    def choose(terms):
        return C.let(own(terms), lambda kept: F.when(F.size(kept) >= FEW, kept).otherwise(F.sort_array(terms)))

    return C.let(C.let(_terms(text), choose), cells)


def as_string(fp: Column) -> Column:
    """Eight hex digits a subset, '-' for an empty one, joined by dots."""
    return F.array_join(F.transform(fp, lambda x: F.when(x.isNull(), F.lit("-")).otherwise(F.lower(F.lpad(F.hex(x.cast("long").bitwiseAND(F.lit(0xFFFFFFFF))), 8, "0")))), ".")


def likeness(a: Column, b: Column) -> Column:
    """0 to 1 from two fingerprints."""
    shares, at = [], 1
    for _, many in TIERS:
        pairs = F.arrays_zip(F.slice(a, at, many).alias("x"), F.slice(b, at, many).alias("y"))
        used = F.filter(F.transform(pairs, lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))), lambda p: p["x"].isNotNull() | p["y"].isNotNull())
        shares.append(C.let(used, lambda u: F.size(F.filter(u, lambda p: p["x"].eqNullSafe(p["y"]))) / (F.size(u) + 2)))
        at += many
    return F.when(a.eqNullSafe(b), F.lit(1.0)).otherwise(F.greatest(*shares))


def next_of(rows: DataFrame) -> DataFrame:
    """(_k, _t, n, next_k, next_t) for distinct (_k, _t, n): the next in falling order, the first after the last.

    Rows are dealt out by range; each range is ordered by itself, and the last row of a range takes
    the first of the next. Only one row of each range meets in one task.
    """
    key = F.struct("_k", "_t")
    dealt = C.cut(rows.repartitionByRange(F.col("_k").desc(), F.col("_t").desc()).withColumn("_p", F.spark_partition_id()))
    tops = dealt.groupBy("_p").agg(F.max(key).alias("top"), F.max("_k").alias("_m"))
    order = Window.orderBy(F.col("_m").desc(), F.col("top").desc())
    heads = tops.select(F.col("_p"), F.coalesce(F.lead("top").over(order), F.first("top").over(order)).alias("head"))
    inner = dealt.withColumn("_n", F.lead(key).over(Window.partitionBy("_p").orderBy(F.col("_k").desc(), F.col("_t").desc())))
    return inner.join(heads, "_p").select("_k", "_t", "n", F.coalesce("_n", "head").alias("x")).select("_k", "_t", "n", F.col("x._k").alias("next_k"), F.col("x._t").alias("next_t"))


def edit_likeness(docs: DataFrame, part: int = 3) -> DataFrame:
    """doc_id, n_chars, edited_sha256, both fingerprints, near_edited and near_next of each document."""
    band = lexicon(docs)
    C.release(docs.sparkSession)
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    base = docs.select("doc_id", C.order_id(F.col("doc_id")).alias("_k"), text.alias("text")).withColumn("_t", F.xxhash64("text"))
    narrow = base.select("_k", "_t", F.length("text").cast("long").alias("n")).distinct()
    pairs = next_of(narrow)
    # both joins below take the same columns by the same key, so that the texts are shuffled once
    full = base.select("_k", "_t", "text", fingerprint(F.col("text"), band).alias("fp"))
    # each document hands its next one's opening and fingerprint over
    asked = pairs.select(F.col("next_k").alias("_k"), F.col("next_t").alias("_t"), F.col("_k").alias("own_k"), F.col("_t").alias("own_t"), F.expr(f"n div {part}").cast("int").alias("need"))
    given = full.join(asked, ["_k", "_t"]).groupBy(F.col("own_k").alias("_k"), F.col("own_t").alias("_t")).agg(F.first(F.struct(F.expr("left(text, need)").alias("opening"), "need", "fp")).alias("next"))
    joined = full.join(given, ["_k", "_t"])
    edited = joined.select(F.when(F.col("_k") != C.NULL_ID, F.col("_k")).alias("doc_id"), F.length("text").cast("long").alias("n_chars"), "fp", F.col("next.fp").alias("next_fp"), F.concat(F.expr("left(text, length(text) - next.need)"), F.col("next.opening")).alias("edited"))
    both = edited.select("doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "fp", "next_fp", fingerprint(F.col("edited"), band).alias("edited_fp"))
    return both.select("doc_id", "n_chars", "edited_sha256", as_string(F.col("fp")).alias("fingerprint"), as_string(F.col("edited_fp")).alias("edited_fingerprint"), likeness(F.col("fp"), F.col("edited_fp")).alias("near_edited"), likeness(F.col("fp"), F.col("next_fp")).alias("near_next"))


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_likeness(C.load(spark, sf_dir, "documents").select("doc_id", "text"))
