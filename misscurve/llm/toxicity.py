"""Toxicity by multiple-instance learning.

A document is a bag of sentences. A sentence scores sigmoid(bias + sum of the weights of its
features); the document's score is the noisy-or of its sentences, and only that is trained, from
document labels. Features are hashes of the lower-cased word and of its first 4, 5 and 6 bytes.
The learner sees at most MOST_TOXIC + MOST_CLEAN labelled rows (those of smallest hashed id), so
the driver's part has a fixed bound; scoring is one map-side pass without a shuffle.

Defined cases: null and empty texts have no sentence and score 0; a repeated id counts as toxic if
any of its label rows is; labels without a text are ignored; without both classes the score
is a constant under 0.5; extra columns of the input pass through untouched.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from misscurve.llm import common as C
from misscurve.session import ship

MOST_TOXIC, MOST_CLEAN = 1500, 2500
#: Text that the learner turns into features at a time; the driver's memory follows it.
TRAIN_BYTES = 1 << 17
DIMS = 1 << 18
PREFIXES = (4, 5, 6)

_TOKEN = np.zeros(256, bool)
_TOKEN[48:58] = _TOKEN[65:91] = _TOKEN[97:123] = _TOKEN[128:] = True
_TOKEN[39] = True
_STOP = np.zeros(256, bool)
_STOP[[10, 33, 46, 63]] = True

RESULT = T.StructType([
    T.StructField("score", T.DoubleType()),
    T.StructField("n_sentences", T.LongType()),
    T.StructField("offending", T.ArrayType(T.StructType([T.StructField("start_byte", T.LongType()), T.StructField("end_byte", T.LongType()), T.StructField("prob", T.DoubleType())]))),
])


def featurize(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(features: tokens x 4, sentence of each token, row, start and end byte of each sentence)."""
    start, end, row = C.runs(_TOKEN[data], offsets)
    if not len(start):
        z = np.zeros(0, np.int64)
        return np.zeros((0, 1 + len(PREFIXES)), np.int64), z, z, z, z
    prefix = C.prefix_code(C.LOWER_CODE[data])
    columns = [C.span_code(prefix, start, end)]
    for k in PREFIXES:
        columns.append(C.span_code(prefix, start, np.minimum(start + k, end)) + np.uint64(k))
    features = np.stack([(C.mix(c) & np.uint64(DIMS - 1)).astype(np.int64) for c in columns], axis=1)
    stops = np.concatenate([[0], np.cumsum(_STOP[data])])
    new = np.ones(len(start), bool)
    new[1:] = (row[1:] != row[:-1]) | (stops[start[1:]] != stops[end[:-1]])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(start)) - 1
    return features, np.cumsum(new) - 1, row[first], start[first], end[last]


def noisy_or(z: np.ndarray, row: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Probability of each sentence and the log of the chance that no sentence of a row is toxic."""
    p = 1 / (1 + np.exp(-np.clip(z, -40, 40)))
    return p, np.bincount(row, weights=-np.logaddexp(0, np.clip(z, -40, 40)), minlength=n)


def train(texts: list[str], labels: list[int], steps: int = 150, rate: float = 0.1, screen: float = 3.0, sparse: float = 0.1) -> tuple[np.ndarray, float]:
    """Weights and bias by proximal Adam on the document log loss with an L1 term.

    Only features that at least three toxic documents hold, and `screen` standard deviations more of
    them than chance gives, take part; `sparse` is the L1 weight in documents.
    """
    weights, bias = np.zeros(DIMS), -5.0
    y = np.asarray(labels, float)
    if not len(y) or y.min() == y.max():
        return weights, -12.0
    feats, sents, rows, sent_at = [], [], [], 0
    n, share = len(y), y.mean()
    df, toxic_df = np.zeros(DIMS), np.zeros(DIMS)
    for a, _, data, offsets in C.chunks(pa.array(texts, pa.string()), TRAIN_BYTES):
        f, s, r, _, _ = featurize(data, offsets)
        feats.append(f.astype(np.int32))
        sents.append((s + sent_at).astype(np.int32))
        rows.append(r + a)
        sent_at += len(r)
        pairs = np.unique((r[s] + a)[:, None] * DIMS + f)
        df += np.bincount(pairs % DIMS, minlength=DIMS)
        toxic_df += np.bincount(pairs % DIMS, weights=y[pairs // DIMS], minlength=DIMS)
    C.powers.cache_clear()
    f, s, r = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (feats, sents, rows))
    del feats, sents, rows
    if not len(r):
        return weights, -12.0
    keep = (toxic_df >= 3) & (toxic_df - df * share > screen * np.sqrt(df * share * (1 - share)))
    used = np.flatnonzero(keep)
    place = np.full(DIMS, -1, np.int32)
    place[used] = np.arange(len(used))
    at = place[f]
    sent, col = np.broadcast_to(s[:, None], f.shape)[at >= 0], at[at >= 0]
    del f, s, at
    w = np.zeros(len(used) + 1)
    w[-1] = bias
    m, v = np.zeros_like(w), np.zeros_like(w)
    for step in range(1, steps + 1):
        p, log_clean = noisy_or(w[-1] + np.bincount(sent, weights=w[col], minlength=len(r)), r, n)
        clean = np.exp(log_clean)
        slope = np.where(y > 0, -clean / np.maximum(1 - clean, 1e-6), 1.0)
        g_sentence = slope[r] * p
        g = np.append(np.bincount(col, weights=g_sentence[sent], minlength=len(used)), g_sentence.sum()) / n
        m = 0.9 * m + 0.1 * g
        v = 0.99 * v + 0.01 * g * g
        pace = rate / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
        w -= pace * (m / (1 - 0.9**step))
        w[:-1] = np.sign(w[:-1]) * np.maximum(np.abs(w[:-1]) - pace[:-1] * sparse / n, 0)
    weights[used] = w[:-1]
    return weights, float(w[-1])


def fit(docs: DataFrame, labels: DataFrame, most_toxic: int = MOST_TOXIC, most_clean: int = MOST_CLEAN) -> tuple[np.ndarray, float]:
    """Trains on a bounded sample of labelled rows whose crc32(doc_id) mod 5 is not 0."""
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1) & ~C.held(F.col("doc_id"), 5))
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    picked = [known.where(F.col("toxic") == t).orderBy(*order).limit(n) for t, n in ((1, most_toxic), (0, most_clean))]
    picked = C.cut(picked[0].unionByName(picked[1]))
    texts = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "toxic").collect()
    texts.sort(key=lambda x: (x.doc_id, x.text or ""))
    return train([x.text or "" for x in texts], [x.toxic for x in texts])


def score(docs: DataFrame, model: tuple[np.ndarray, float], flag: float = 0.5) -> DataFrame:
    """Columns `row` (the input row as a struct) and `toxicity` (score, n_sentences, offending spans)."""
    spark: SparkSession = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((model[0].astype(np.float32), model[1]))

    def run(batches):
        weights, bias = shared.value
        kind = pa.struct([("score", pa.float64()), ("n_sentences", pa.int64()), ("offending", pa.list_(pa.struct([("start_byte", pa.int64()), ("end_byte", pa.int64()), ("prob", pa.float64())])))])
        for batch in batches:
            out = []
            for a, b, data, offsets in C.chunks(batch.column(1)):
                f, s, r, start, end = featurize(data, offsets)
                n = b - a
                if not len(r):
                    out += [{"score": 0.0, "n_sentences": 0, "offending": []}] * n
                    continue
                z = bias + np.add.reduceat(weights[f].sum(axis=1, dtype=np.float64), np.flatnonzero(np.r_[True, s[1:] != s[:-1]]))
                p, log_clean = noisy_or(z, r, n)
                total = np.clip(1 - np.exp(log_clean), 0, 1)
                many = np.bincount(r, minlength=n)
                bad: dict[int, list] = {}
                for j in np.flatnonzero(p >= flag):
                    k = int(r[j])
                    bad.setdefault(k, []).append({"start_byte": int(start[j] - offsets[k]), "end_byte": int(end[j] - offsets[k]), "prob": float(p[j])})
                out += [{"score": float(total[k]), "n_sentences": int(many[k]), "offending": bad.get(k, [])} for k in range(n)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, kind)], names=["row", "toxicity"])

    schema = T.StructType([T.StructField("row", docs.schema), T.StructField("toxicity", RESULT)])
    return docs.select(F.struct("*").alias("row"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.load(spark, sf_dir, "documents")
    model = fit(docs, C.load(spark, sf_dir, "labels"))
    scored = score(docs.select("doc_id", "text"), model)
    return scored.select(
        F.col("row.doc_id").alias("doc_id"),
        C.held(F.col("row.doc_id"), 5).alias("held_out"),
        F.col("toxicity.score").alias("score"),
        (F.col("toxicity.score") >= 0.5).cast("int").alias("predicted"),
        F.col("toxicity.n_sentences").alias("n_sentences"),
        F.size("toxicity.offending").cast("long").alias("n_offending"),
        F.element_at(F.transform("toxicity.offending", lambda x: x["start_byte"]), F.when(F.size("toxicity.offending") > 0, 1)).alias("first_offending_byte"),
    )


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score under 0.5, unchanged."""
    model = fit(docs, C.load(spark, sf_dir, "labels"))
    return score(docs, model).where(F.col("toxicity.score") < 0.5).select("row.*")
