"""Substring dedup by difference-cover anchors.

A difference cover D modulo v has for every shift d two members that differ by d. Two documents that
share `window` words at places i and j therefore share an anchor: the window - v + 1 words at i + e
and j + e, for an e < v with both places in D modulo v. So only places of D are hashed. Anchors
that occur in documents of different ids are extended: every whole window around such an anchor gets a
code of 79 bits, and a window whose code also occurs under a smaller id is a repeat. Covered places are merged, and
words under them go. A partial aggregate keeps hot anchors and windows to one row a task, and the
joins back to their documents can be split by adaptive execution; no pairs of documents are made. Whole copies are
found by their text's hash beforehand and need no windows.

Defined cases: words are unchanged runs outside 0x20 and 0x09-0x0D; null text has none; a null
doc_id counts as the largest id; rows of equal id are one document, neither earlier; fewer words than a window
lose nothing; repeats inside one document stay.
"""

from __future__ import annotations

import hashlib
from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from misscurve.llm import common as C
from misscurve.session import ship

WINDOW = 50
PERIOD = 31
SECOND_BASE = 0xD6E8FEB86659FD93


def difference_cover(v: int) -> np.ndarray:
    """The smallest set of residues (the first in order) of which each shift modulo v is a difference."""
    size = 1
    while size * (size - 1) + 1 < v:
        size += 1
    while True:
        for rest in combinations(range(1, v), size - 1):
            own = (0, *rest)
            if len({(a - b) % v for a in own for b in own}) == v:
                return np.array(own)
        size += 1


def word_codes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(code, start, end, row) of each word, and the place of each row's first word, one longer than the rows."""
    start, end, row = C.runs(~C.SEPARATOR[data], offsets)
    code = C.span_code(C.prefix_code(C.BYTE_CODE[data]), start, end) if len(start) else np.zeros(0, np.uint64)
    return code, start, end, row, np.searchsorted(row, np.arange(len(offsets)))


def window_codes(code: np.ndarray, starts: np.ndarray, length: int, base: int = C.BASE) -> np.ndarray:
    return C.span_code(C.prefix_code(code, base), starts, starts + length, base)


def _fitting(first: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place in the chunk, row, place in the row) of each window of that length within one row."""
    many = np.maximum(np.diff(first) - length + 1, 0)
    row = np.repeat(np.arange(len(many)), many)
    place = np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)
    return first[:-1][row] + place, row, place


def anchors(keyed: DataFrame, window: int, period: int) -> DataFrame:
    """(h, _k, _t, place) of each anchor of rows (_k, _t, text). _t tells rows of one id with different texts apart.

    h has 48 bits: a chance match only adds windows, which are compared whole, and shorter rows make smaller shuffles.
    """
    cover = np.zeros(period, bool)
    cover[difference_cover(period)] = True
    length = window - period + 1

    def run(batches):
        for batch in batches:
            for a, b, data, offsets in C.chunks(batch.column(2)):
                code, _, _, _, first = word_codes(data, offsets)
                at, row, place = _fitting(first, length)
                # a document that is shorter than a window has nothing to share
                keep = cover[place % period] & (np.diff(first)[row] >= window)
                at, row, place = at[keep], row[keep], place[keep]
                rows = pa.array(row)
                yield pa.RecordBatch.from_arrays(
                    [pa.array((window_codes(code, at, length) >> np.uint64(16)).astype(np.int64)), batch.column(0).slice(a, b - a).take(rows), batch.column(1).slice(a, b - a).take(rows), pa.array(place.astype(np.int32))],
                    names=["h", "_k", "_t", "place"],
                )

    return keyed.mapInArrow(run, "h long, _k long, _t int, place int")


def candidate_windows(found: DataFrame, window: int, period: int) -> DataFrame:
    """(a, b, _k, _t, place) of each whole window around the anchors of rows (_k, _t, row, anchors).

    a and b are 64 and 15 bits of two independent codes.
    """
    length = window - period + 1

    def run(batches):
        for batch in batches:
            for a, b, data, offsets in C.chunks(pa.compute.struct_field(batch.column(2), "text")):
                code, _, _, _, first = word_codes(data, offsets)
                lists = batch.column(3).slice(a, b - a)
                own = np.asarray(lists.flatten(), np.int64)
                row = np.repeat(np.arange(b - a), np.asarray(pa.compute.list_value_length(lists), np.int64))
                # windows that hold the anchor: starts place - period + 1 .. place, within the row
                edge = np.zeros(len(code) + 1, np.int64)
                np.add.at(edge, first[row] + np.maximum(own - (window - length), 0), 1)
                np.add.at(edge, first[row] + own + 1, -1)
                near = np.cumsum(edge)[:-1] > 0
                at, rows, place = _fitting(first, window)
                keep = near[at]
                at, rows, place = at[keep], rows[keep], place[keep]
                index = pa.array(rows)
                second = (window_codes(code, at, window, SECOND_BASE) >> np.uint64(49)).astype(np.int16)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(window_codes(code, at, window).view(np.int64)), pa.array(second), batch.column(0).slice(a, b - a).take(index), batch.column(1).slice(a, b - a).take(index), pa.array(place.astype(np.int32))],
                    names=["a", "b", "_k", "_t", "place"],
                )

    return found.select("_k", "_t", "row", "anchors").mapInArrow(run, "a long, b short, _k long, _t int, place int")


def keyed_rows(docs: DataFrame) -> DataFrame:
    """(row, _k, _t): the row with a string `text`, its id and a hash of the text."""
    text = F.col("text").cast("string")
    return docs.withColumn("text", text).select(F.struct("*").alias("row"), C.order_id(F.col("doc_id")).alias("_k"), F.hash(text).alias("_t"))


def later_copies(docs: DataFrame) -> DataFrame:
    """(_k, _t) of documents whose whole text also stands under a smaller id: all their windows are repeats."""
    text = F.col("text").cast("string")
    narrow = docs.select(C.order_id(F.col("doc_id")).alias("_k"), F.hash(text).alias("_t"), F.xxhash64(text).alias("x"), F.length(text).alias("n"))
    first = narrow.groupBy("x", "n").agg(F.min("_k").alias("lo"), F.max("_k").alias("hi")).where("lo < hi")
    return narrow.join(first, ["x", "n"]).where(F.col("_k") > F.col("lo")).select("_k", "_t").distinct()


def shared_anchors(docs: DataFrame, window: int, period: int) -> DataFrame:
    """(_k, _t, anchors): the places of each document's anchors that documents of different ids hold, cut."""
    text = F.col("text").cast("string")
    every = anchors(docs.select(C.order_id(F.col("doc_id")).alias("_k"), F.hash(text).alias("_t"), text.alias("text")), window, period)
    shared = every.groupBy("h").agg(F.min("_k").alias("lo"), F.max("_k").alias("hi")).where("lo < hi").select("h")
    return C.cut(every.join(shared, "h").groupBy("_k", "_t").agg(F.collect_set("place").alias("anchors")))


def repeats(docs: DataFrame, copies: DataFrame, window: int = WINDOW, period: int = PERIOD) -> DataFrame:
    """(_k, _t, places): the window places of each document, later copies apart, that also start under a smaller id; cut."""
    ship(docs.sparkSession)
    marked = shared_anchors(docs, window, period)
    C.release(docs.sparkSession)
    windows = candidate_windows(keyed_rows(docs.select("doc_id", "text")).join(marked, ["_k", "_t"]).join(copies, ["_k", "_t"], "left_anti"), window, period)
    first = windows.groupBy("a", "b").agg(F.min("_k").alias("lo"), F.max("_k").alias("hi")).where("lo < hi").select("a", "b", "lo")
    return C.cut(windows.join(first, ["a", "b"]).where(F.col("_k") > F.col("lo")).groupBy("_k", "_t").agg(F.collect_set("place").alias("places")))


RESULT = "n_words long, n_removed long, kept_sha256 string, kept string, spans array<struct<first:int,last:int>>"


def dedup(docs: DataFrame, window: int = WINDOW, period: int = PERIOD, texts: bool = True) -> DataFrame:
    """`row` (the input row), n_words, n_removed, kept_sha256, spans of removed words and, on request, the kept text."""
    keyed, copies = keyed_rows(docs), C.cut(later_copies(docs))
    marks = repeats(docs, copies, window, period)
    C.release(docs.sparkSession)
    joined = keyed.join(marks, ["_k", "_t"], "left").join(copies.withColumn("copy", F.lit(True)), ["_k", "_t"], "left").select("row", "places", F.coalesce("copy", F.lit(False)).alias("copy"))

    def run(batches):
        kind = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32())]))
        for batch in batches:
            out: dict[str, list] = {"n_words": [], "n_removed": [], "kept_sha256": [], "kept": [], "spans": []}
            for text, places, copy in zip(pa.compute.struct_field(batch.column(0), "text"), batch.column(1), batch.column(2), strict=True):
                words = (text.as_py() or "").encode("utf-8", "surrogatepass").split()
                spans = []
                if copy.as_py() and len(words) >= window:
                    spans, kept = [(0, len(words))], []
                elif places.is_valid:
                    at = np.sort(np.asarray(places.values, np.int64))
                    cuts = np.flatnonzero(np.diff(at) > window) + 1
                    spans = [(int(x[0]), int(x[-1]) + window) for x in np.split(at, cuts)]
                    kept, done = [], 0
                    for lo, hi in spans:
                        kept += words[done:lo]
                        done = hi
                    kept += words[done:]
                else:
                    kept = words
                left = b" ".join(kept)
                out["n_words"].append(len(words))
                out["n_removed"].append(len(words) - len(kept))
                out["kept_sha256"].append(hashlib.sha256(left).hexdigest())
                out["kept"].append(left.decode("utf-8", "surrogatepass") if texts else None)
                out["spans"].append([{"first": lo, "last": hi - 1} for lo, hi in spans])
            types = [pa.int64(), pa.int64(), pa.string(), pa.string(), kind]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(v, t) for v, t in zip(out.values(), types, strict=True)]], names=["row", *out])

    schema = T.StructType([T.StructField("row", keyed.schema["row"].dataType), *T.StructType.fromDDL(RESULT).fields])
    return joined.mapInArrow(run, schema)


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = dedup(C.load(spark, sf_dir, "documents").select("doc_id", "text"), texts=False)
    return out.select("row.doc_id", "n_words", "n_removed", "kept_sha256", F.size("spans").cast("long").alias("n_spans"))
