"""Scoring of texts by a class-based bigram model with exchange clustering.

Training words are counted over the whole training part. The TOP most frequent words get CLASSES classes by
exchange clustering: each word in turn moves to the class that raises the class-bigram likelihood most, until no
round brings much. Then all other words of the LOOKUP most frequent that occur FEWEST times or more make one exchange step side by
side: the classes of their neighbours are counted over the whole training part, and each moves to the class of the highest gain.
Rarer words, known or not, have a class by their shape (length, and whether they hold signs or
bytes above 127). Transitions are counted anew with all these classes. The score of a text is the sum over its tokens
of log10 p(class | previous class) + log10 p(word | class): transitions are interpolated with the class frequency by
the counts of the previous class (Witten-Bell), emissions are count + 0.1 over the class's mass. A document starts and ends at `end`.

What a worker gets by broadcast is fixed by TOP, CLASSES and LOOKUP: the counts of at most LOOKUP most frequent words (all
of a count or none). The other words of a document are joined by word code to their counts, one row for each
distinct word of a document, and summed by document; no count is left out.

Defined cases: null is an empty text with the single token `end`; null ids are training rows; repeated rows count as often as
they occur; without training rows N is 0 and all words are unknown.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from misscurve.llm import common as C
from misscurve.session import ship

TOP = 2000
LOOKUP = 200_000
FEWEST = 2  # words seen once stay with their shapes, which stand for unknown words
CLASSES = 60
LENGTHS = 12
SHAPES = LENGTHS * 3
END = 0  # the number of the end token among the frequent words
ALPHA = 0.1


class Chunk(NamedTuple):
    code: np.ndarray
    shape: np.ndarray
    row: np.ndarray


def tokens(data: np.ndarray, offsets: np.ndarray) -> Chunk:
    """Code, shape number and row of each word, after lower-casing A-Z."""
    start, end, row = C.runs(~C.SEPARATOR[data], offsets)
    if not len(start):
        z = np.zeros(0, np.uint64)
        return Chunk(z, z.astype(np.int64), z.astype(np.int64))
    code = C.span_code(C.prefix_code(C.LOWER_CODE[data]), start, end)
    high = np.concatenate([[0], np.cumsum(data >= 128)])
    odd = np.concatenate([[0], np.cumsum((data < 128) & ~((data >= 97) & (data <= 122) | (data >= 65) & (data <= 90)))])
    kind = np.where(odd[end] > odd[start], 2, np.where(high[end] > high[start], 1, 0))
    return Chunk(code, np.minimum(end - start, LENGTHS) - 1 + LENGTHS * kind, row)


def numbers(code: np.ndarray, sorted_codes: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Number of each frequent word (1 .. TOP), -1 for others."""
    if not len(sorted_codes):
        return np.full(len(code), -1)
    at = np.minimum(np.searchsorted(sorted_codes, code), len(sorted_codes) - 1)
    return np.where(sorted_codes[at] == code, order[at] + 1, -1)


def word_counts(train: DataFrame) -> DataFrame:
    """(code, shape, n) of each word of the training texts, summed in each task before the shuffle."""

    def run(batches):
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        size = 0

        def merged():
            code, shape, n = (np.concatenate(x) for x in zip(*held, strict=True))
            unique, first, inverse = np.unique(code, return_index=True, return_inverse=True)
            return unique, shape[first], np.bincount(inverse, weights=n).astype(np.int64)

        def out(x):
            return pa.RecordBatch.from_arrays([pa.array(x[0].view(np.int64)), pa.array(x[1]), pa.array(x[2])], names=["code", "shape", "n"])

        for batch in batches:
            for _, _, data, offsets in C.chunks(batch.column(0)):
                c = tokens(data, offsets)
                if len(c.code):
                    unique, first, n = np.unique(c.code, return_index=True, return_counts=True)
                    held.append((unique, c.shape[first], n))
                    size += len(unique)
                if size > 3_000_000:
                    held = [merged()]
                    size = len(held[0][0])
                    if size > 1_500_000:  # a task's memory is bounded; the aggregate adds these rows up
                        yield out(held.pop())
                        size = 0
        if held:
            yield out(merged())

    counted = train.select("text").mapInArrow(run, "code long, shape long, n long")
    return counted.groupBy("code").agg(F.first("shape").alias("shape"), F.sum("n").alias("n"))


def bigrams(train: DataFrame, shared) -> DataFrame:
    """(pair, n) of neighbouring units: frequent words by number, others by shape after them."""

    def run(batches):
        codes, order = shared.value
        units = 1 + len(order) + SHAPES
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for a, b, data, offsets in C.chunks(batch.column(0)):
                u, row = units_of(tokens(data, offsets), codes, order)
                left, right = with_ends(u, row, b - a)
                keys, n = np.unique(left * units + right, return_counts=True)
                total[len(total)] = np.stack([keys, n])
                if len(total) > 16:
                    total = {0: _add(total)}
        if total:
            keys, n = _add(total)
            yield pa.RecordBatch.from_arrays([pa.array(keys), pa.array(n)], names=["pair", "n"])

    return train.select("text").mapInArrow(run, "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n"))


def classes_of(c: Chunk, codes: np.ndarray, cls: np.ndarray, classes: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(class, place in `codes`, whether it is there) of each word; cls holds the classes of `codes`."""
    if not len(codes):
        return classes + 1 + c.shape, np.zeros(len(c.code), np.int64), np.zeros(len(c.code), bool)
    at = np.minimum(np.searchsorted(codes, c.code), len(codes) - 1)
    there = codes[at] == c.code
    return np.where(there, cls[at], classes + 1 + c.shape), at, there


def neighbours(train: DataFrame, shared, place: bool) -> DataFrame:
    """(word, slot, n): with `place`, how often each word to be placed has each class before it (slot = class) and after it (slot =
    class + number of classes) and follows itself (the last slot); without, word and slot are the classes of all neighbouring tokens."""

    def run(batches):
        codes, cls, number, classes = shared.value
        k = classes + 1 + SHAPES
        slots = 2 * k + 1
        total: dict[int, np.ndarray] = {}

        def out(x):
            return pa.RecordBatch.from_arrays([pa.array(x[0] // slots), pa.array(x[0] % slots), pa.array(x[1])], names=["word", "slot", "n"])

        for batch in batches:
            for a, b, data, offsets in C.chunks(batch.column(0)):
                c = tokens(data, offsets)
                own, at, there = classes_of(c, codes, cls, classes)
                left, right = with_ends(own, c.row, b - a, classes)
                if place:
                    which = np.where(there, number[at], -1) if len(codes) else np.full(len(own), -1)
                    word_left, word_right = with_ends(which, c.row, b - a, -1)
                    own = word_left == word_right
                    x, y, z = (word_right >= 0) & ~own, (word_left >= 0) & ~own, (word_right >= 0) & own
                    keys = np.concatenate([word_right[x] * slots + left[x], word_left[y] * slots + k + right[y], word_right[z] * slots + 2 * k])
                else:
                    keys = left * slots + right
                total[len(total)] = np.stack(np.unique(keys, return_counts=True))
                if len(total) > 16:
                    total = {0: _add(total)}
                    if total[0].shape[1] > 2_000_000:  # a task's memory is bounded; the aggregate adds these rows up
                        yield out(total.pop(0))
        if total:
            yield out(_add(total))

    ship(train.sparkSession)
    rows = train.select("text").mapInArrow(run, "word long, slot long, n long")
    return rows.repartition("word").groupBy("word", "slot").agg(F.sum("n").alias("n"))


def placed(counts: DataFrame, shared) -> DataFrame:
    """(word, cls): the class of the highest gain in class-bigram likelihood for each word of neighbours(place=True).

    Each word is taken out of its shape's class and moved alone, with all others where the clustering left them.
    """

    def run(batches):
        table, shape, classes = shared.value
        f = lambda x: x * np.log(np.maximum(x, 1))
        k = len(table)
        one = np.arange(classes)
        d, left, right = table[one, one], table.sum(axis=1)[:classes], table.sum(axis=0)[:classes]
        base = f(table[:classes]).sum(axis=1) + f(table[:, :classes]).sum(axis=0) - f(d) - f(left) - f(right)
        for batch in batches:
            found = []
            for word, slots, n in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                seen = np.zeros(2 * k + 1)
                seen[slots.values.to_numpy()] = n.values.to_numpy()
                fro, to, own = seen[:k], seen[k : 2 * k], seen[2 * k]
                rows, cols, s = table[:classes].copy(), table[:, :classes].T.copy(), classes + 1 + shape[word]
                before = base - f(rows[:, s]) - f(cols[:, s])
                rows[:, s] -= fro[:classes]
                cols[:, s] -= to[:classes]
                before += f(rows[:, s]) + f(cols[:, s])
                gain = f(rows + to).sum(axis=1) + f(cols + fro).sum(axis=1) - f(d + to[:classes]) - f(d + fro[:classes]) + f(d + to[:classes] + fro[:classes] + own)
                found.append(int((gain - f(left + to.sum() + own) - f(right + fro.sum() + own) - before).argmax()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.int64())], names=["word", "cls"])

    # at most two lists of one entry for each class
    lists = counts.groupBy("word").agg(F.sort_array(F.collect_list(F.struct("slot", "n"))).alias("x"))
    return lists.select("word", F.col("x.slot").alias("slots"), F.col("x.n").alias("times")).mapInArrow(run, "word long, cls long")


def _add(parts: dict[int, np.ndarray]) -> np.ndarray:
    keys, n = np.concatenate(list(parts.values()), axis=1)
    unique, inverse = np.unique(keys, return_inverse=True)
    return np.stack([unique, np.bincount(inverse, weights=n).astype(np.int64)])


def units_of(c: Chunk, codes: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    number = numbers(c.code, codes, order)
    return np.where(number > 0, number, 1 + len(order) + c.shape), c.row


def with_ends(u: np.ndarray, row: np.ndarray, rows: int, end: int = END) -> tuple[np.ndarray, np.ndarray]:
    """Left and right units of all bigrams; each row is framed by `end`."""
    many = np.bincount(row, minlength=rows)
    last = np.cumsum(many + 1) - 1
    right = np.full(len(u) + rows, end, np.int64)
    inner = np.ones(len(right), bool)
    inner[last] = False
    right[inner] = u
    left = np.append(end, right[:-1])
    return left, right


def exchange(pairs: np.ndarray, n: np.ndarray, words: int, fixed: np.ndarray, classes: int, rounds: int = 6) -> np.ndarray:
    """Class of each unit: units 1 .. words move among `classes` classes, the others keep the class in `fixed`."""
    units = len(fixed)
    left, right = pairs // units, pairs % units
    cls = fixed.copy()
    total = int(fixed.max()) + 1
    table = np.zeros((total, total))
    np.add.at(table, (cls[left], cls[right]), n)
    out_order, in_order = np.argsort(left, kind="stable"), np.argsort(right, kind="stable")
    out_at, in_at = np.searchsorted(left[out_order], np.arange(units + 1)), np.searchsorted(right[in_order], np.arange(units + 1))
    f = lambda x: x * np.log(np.maximum(x, 1))
    for _ in range(rounds):
        moved = 0
        for w in range(1, words + 1):
            outs, ins = out_order[out_at[w] : out_at[w + 1]], in_order[in_at[w] : in_at[w + 1]]
            own = n[outs[right[outs] == w]].sum()
            to = np.bincount(cls[right[outs]], weights=n[outs] * (right[outs] != w), minlength=total)
            fro = np.bincount(cls[left[ins]], weights=n[ins] * (left[ins] != w), minlength=total)
            a = cls[w]
            # take w out
            table[a, :] -= to
            table[:, a] -= fro
            table[a, a] -= own
            sums_l, sums_r = table.sum(axis=1) + fro, table.sum(axis=0) + to  # what the classes count without w
            rows, cols = table[:classes, :], table[:, :classes].T
            gain = (f(rows + to) - f(rows)).sum(axis=1) + (f(cols + fro) - f(cols)).sum(axis=1)
            k = np.arange(classes)
            d = table[k, k]
            gain += f(d + to[k] + fro[k] + own) - f(d + to[k]) - f(d + fro[k]) + f(d)
            s = to.sum() + own
            t = fro.sum() + own
            gain -= f(sums_l[:classes] + s) - f(sums_l[:classes]) + f(sums_r[:classes] + t) - f(sums_r[:classes])
            b = int(gain.argmax()) if gain.max() > gain[a] + 1e-9 else a
            table[b, :] += to
            table[:, b] += fro
            table[b, b] += own
            moved += b != a
            cls[w] = b
        if moved < words / 200:
            break
    return cls


class Model(NamedTuple):
    codes: np.ndarray  # sorted codes of the words whose counts are at hand
    logs: np.ndarray  # log10(count + ALPHA) of these
    cls: np.ndarray  # and their classes
    end_log: float  # log10(count + ALPHA) of the end token
    classes: int  # of clustered words; the next is that of `end`, then the shapes
    log_step: np.ndarray  # log10 p(class | previous class)
    log_class: np.ndarray  # log10 of the emission's denominator, by class
    n: int
    v: int


def _arrays(df: DataFrame) -> dict[str, np.ndarray]:
    table = df.toArrow()
    return {c: table.column(c).to_numpy() for c in table.column_names}


def fit(train: DataFrame, counts: DataFrame, top: int = TOP, classes: int = CLASSES, lookup: int = LOOKUP, fewest: int = FEWEST) -> Model:
    spark = train.sparkSession
    docs, totals = train.count(), counts.groupBy("shape").agg(F.sum("n").alias("n"), F.count("*").alias("v")).collect()
    least, held = 1, 0
    for x in sorted(counts.groupBy("n").agg(F.count("*").alias("words")).collect(), key=lambda x: -x.n):
        held += x.words
        if held > lookup:
            least = x.n + 1
            break
    seen = _arrays(counts.where(F.col("n") >= least))
    order = np.argsort(seen["code"].astype(np.int64).view(np.uint64), kind="stable")
    codes, seen_n, seen_shape = seen["code"].astype(np.int64).view(np.uint64)[order], seen["n"][order], seen["shape"][order]
    rank = np.lexsort((codes, -seen_n))[:top]
    sort = np.argsort(codes[rank], kind="stable")
    rows = _arrays(bigrams(train, spark.sparkContext.broadcast((codes[rank][sort], sort.astype(np.int64)))))
    pairs, n = rows["pair"].astype(np.int64), rows["n"].astype(float)
    m = len(rank)
    units = 1 + m + SHAPES
    fixed = np.concatenate([[classes], np.arange(m) % classes, classes + 1 + np.arange(SHAPES)]).astype(np.int64)
    unit_cls = exchange(pairs, n, m, fixed, classes) if len(pairs) else fixed
    k = classes + 1 + SHAPES
    table = np.zeros((k, k))
    np.add.at(table, (unit_cls[pairs // units], unit_cls[pairs % units]), n)
    cls = classes + 1 + seen_shape
    cls[rank] = unit_cls[1 : m + 1]
    later = seen_n >= fewest
    later[rank] = False
    if later.any():
        number = np.where(later, np.cumsum(later) - 1, -1)
        near = neighbours(train, spark.sparkContext.broadcast((codes, cls, number, classes)), True)
        found = _arrays(placed(near, spark.sparkContext.broadcast((table, seen_shape[later], classes))))
        cls[np.flatnonzero(later)[found["word"]]] = found["cls"]
        rows = _arrays(neighbours(train, spark.sparkContext.broadcast((codes, cls, number, classes)), False))
        table = np.zeros((k, k))
        table[rows["word"], rows["slot"]] = rows["n"]
    mass, size = np.bincount(cls, weights=seen_n, minlength=k), np.bincount(cls, minlength=k).astype(float)
    mass[classes] += docs
    size[classes] += 1
    for x in totals:  # words whose counts are not at hand
        mine = seen_shape == x.shape
        mass[classes + 1 + x.shape] += x.n - seen_n[mine].sum()
        size[classes + 1 + x.shape] += x.v - mine.sum()
    share = (mass + 0.5) / (mass + 0.5).sum()
    kinds, total = (table > 0).sum(axis=1, keepdims=True), table.sum(axis=1, keepdims=True)
    step = (table + (kinds + 1) * share) / (total + kinds + 1)
    denominator = mass + ALPHA * (size + (np.arange(k) > classes))  # classes of shapes keep room for an unknown word
    return Model(codes, np.log10(seen_n + ALPHA), cls, float(np.log10(docs + ALPHA)), classes, np.log10(step), np.log10(np.maximum(denominator, ALPHA)), int(sum(x.n for x in totals)) + docs, int(sum(x.v for x in totals)) + (docs > 0))


def score(docs: DataFrame, counts: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, base_score and score of each row."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast(model)
    base_log = float(np.log10(model.n + ALPHA * (model.v + 1)))
    end_known = model.n > 0
    names = ["_k", "_t", "code", "times", "n_tokens", "n_known", "base", "model"]

    def run(batches):
        m = shared.value
        for batch in batches:
            for a, b, data, offsets in C.chunks(batch.column(2)):
                c = tokens(data, offsets)
                row = c.row
                own, at, at_hand = classes_of(c, m.codes, m.cls, m.classes)
                rows = b - a
                left, right = with_ends(own, row, rows, m.classes)
                many = np.bincount(row, minlength=rows)
                owner = np.repeat(np.arange(rows), many + 1)
                steps = np.bincount(owner, weights=m.log_step[left, right] - m.log_class[right], minlength=rows)
                logs = np.bincount(row[at_hand], weights=m.logs[at[at_hand]] if len(m.codes) else None, minlength=rows) + m.end_log
                known = np.bincount(row[at_hand], minlength=rows) + end_known
                # one row for each distinct other word of a document
                who, code = row[~at_hand], c.code[~at_hand]
                order = np.lexsort((code, who))
                who, code = who[order], code[order]
                new = np.ones(len(who), bool)
                new[1:] = (who[1:] != who[:-1]) | (code[1:] != code[:-1])
                first = np.flatnonzero(new)
                times = np.diff(np.append(first, len(who)))
                keys = [batch.column(i).slice(a, rows) for i in (0, 1)]
                index = pa.array(who[first])
                zero = pa.nulls(len(first), pa.int64()), pa.nulls(len(first), pa.float64())
                yield pa.RecordBatch.from_arrays([keys[0].take(index), keys[1].take(index), pa.array(code[first].view(np.int64)), pa.array(times.astype(np.int64)), zero[0], zero[0], zero[1], zero[1]], names=names)
                # and one that carries what is known of the document here; its code meets no word on purpose
                yield pa.RecordBatch.from_arrays([*keys, keys[1], pa.array(np.zeros(rows, np.int64)), pa.array(many + 1), pa.array(known.astype(np.int64)), pa.array(logs - (many + 1) * base_log), pa.array(steps + logs)], names=names)

    rows = docs.select(C.order_id(F.col("doc_id")).alias("_k"), F.xxhash64("text").alias("_t"), F.col("text").cast("string").alias("text"))
    flat = rows.mapInArrow(run, "_k long, _t long, code long, times long, n_tokens long, n_known long, base double, model double")
    joined = flat.join(counts.select("code", "n"), "code", "left")
    n = F.coalesce("n", F.lit(0))
    log = F.col("times") * F.log10(n + ALPHA)
    # rows that repeat an id and a text meet in one group: their sums are divided by their number again
    summed = joined.groupBy("_k", "_t").agg(
        F.count("n_tokens").cast("int").alias("m"),
        F.max("n_tokens").alias("n_tokens"),
        F.sum(F.coalesce("n_known", F.when(n > 0, F.col("times")).otherwise(0))).alias("known"),
        F.sum(F.coalesce("base", log)).alias("base"),
        F.sum(F.coalesce("model", log)).alias("model"),
    )
    doc_id = F.when(F.col("_k") != C.NULL_ID, F.col("_k"))
    each = summed.select(doc_id.alias("doc_id"), "n_tokens", F.expr("known div m").alias("n_known"), (F.col("base") / F.col("m")).alias("base_score"), (F.col("model") / F.col("m")).alias("score"), F.explode(F.sequence(F.lit(1), "m")).alias("_c"))
    return each.select("doc_id", C.held(F.col("doc_id"), 10).alias("held_out"), "n_tokens", "n_known", F.lit(model.n).cast("long").alias("train_tokens"), "base_score", "score")


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = C.load(spark, sf_dir, "documents").select("doc_id", "text")
    train = docs.where(~C.held(F.col("doc_id"), 10)).select("text")
    counts = C.cut(word_counts(train))
    return score(docs, counts, fit(train, counts))
