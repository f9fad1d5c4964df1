"""SimHash near-dedup with a generalised pigeonhole search.

Fingerprints of equal value are one node. The 64 bits are divided into parts of bits that go together
(by their correlation over a bounded sample of fingerprints), and each part i gets a threshold t_i >= -1
with sum(t_i + 1) = limit + 1: two fingerprints within `limit` bits differ in at most t_i bits of
some part i. A dynamic programme chooses the thresholds (and the best number of parts) that cost least,
by the candidate counts estimated on the sample plus the probes themselves. Each fingerprint is stored
once for each part and probed with every change of at most t_i bits; candidates are verified on all 64 bits. The
sample only moves cost: any partition and any such thresholds give the same links.

Defined cases: null and empty texts have the zero fingerprint and link like any other; a null doc_id
counts as the largest id (and is returned as null if a group has no other); repeated rows share a node.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from misscurve.llm import common as C
from misscurve.llm.components import components
from misscurve.session import ship

BITS = 64
SAMPLE = 2048
PARTS = (2, 3, 4)
PROBE_COST, CANDIDATE_COST, WIDE_COST = 1.0, 0.4, 6.0
#: The similarity of linked shingle sets as a fraction, and the share of bits in which sets at that limit differ.
SIMILAR = (4, 5)
BIT_SHARE = 0.152
#: Bits of 1,024 that such sets may differ in (155 expected, deviation 12; up to 192 for sets of a few shingles).
ACCEPT, ACCEPT_FEW, FEW = 192, 230, 20
#: The chance that all tables miss a pair at the limit, the step of the dynamic programme over it, and the tables whose rows
#: are on disk at a time.
MISS, GAIN_STEP, ROUND = 0.005, 0.0005, 48


_LANES = np.uint64(0x0101010101010101)


def shingle_hashes(text: str | None, words: int) -> np.ndarray:
    """The hash of each run of so many words (of the whole text if it is shorter), with repeats."""
    import xxhash

    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    data = b" ".join(tokens)
    ends = np.cumsum(np.fromiter(map(len, tokens), np.int64, len(tokens)) + 1) - 1
    starts = np.append(0, ends[:-1] + 1)
    if len(tokens) > words:
        starts, ends = starts[: len(tokens) - words + 1], ends[words - 1 :]
    else:
        starts, ends = starts[:1], ends[-1:]
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(data[a:b], 42) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)), np.uint64, len(starts))


def shingle_codes(column: pa.Array, words: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(codes, how many of each row) of the distinct runs of so many words of some rows in turn, each row's in order."""
    for _, _, data, offsets in C.chunks(column):
        start, end, row = C.runs(~C.SEPARATOR[data], offsets)
        word = C.span_code(C.prefix_code(C.LOWER_CODE[data]), start, end) if len(start) else np.zeros(0, np.uint64)
        first = np.searchsorted(row, np.arange(len(offsets)))
        have = np.diff(first)
        length = np.minimum(have, words)
        many = np.where(have > 0, have - length + 1, 0)
        row = np.repeat(np.arange(len(many)), many)
        at = first[:-1][row] + np.arange(len(row)) - np.repeat(np.cumsum(many) - many, many)
        code = C.span_code(C.prefix_code(word), at, at + length[row]) if len(at) else np.zeros(0, np.uint64)
        order = np.lexsort((code, row))
        code, row = code[order], row[order]
        new = np.ones(len(code), bool)
        new[1:] = (code[1:] != code[:-1]) | (row[1:] != row[:-1])
        yield code[new], np.bincount(row[new], minlength=len(many))


def prints(hashes: np.ndarray, many: np.ndarray, width: int = 1) -> np.ndarray:
    """(rows, width) SimHashes of rows with so many hashes each, in turn; the first value is the plain 64-bit SimHash.

    A bit is set if it is set in over half of the hashes. Eight byte counters share a word, for up to 255 hashes.
    """
    out = np.zeros((len(many), width), np.uint64)
    some = np.flatnonzero(many)
    if not len(some):
        return out
    n = many[some].astype(np.int64)
    cuts = -(-n // 255)
    of_row = np.cumsum(cuts) - cuts
    starts = np.repeat(np.cumsum(n) - n, cuts) + 255 * (np.arange(cuts.sum()) - np.repeat(of_row, cuts))
    total = np.empty((len(some), 8, 8), np.int64)
    for k in range(width):
        own = hashes if k == 0 else C.mix(hashes + np.uint64(0x9E3779B97F4A7C15 * k % 2**64))
        for b in range(8):
            sums = np.add.reduceat((own >> np.uint64(b)) & _LANES, starts).view(np.uint8).reshape(-1, 8)
            total[:, :, b] = sums if len(sums) == len(some) else np.add.reduceat(sums.astype(np.int64), of_row, axis=0)
        out[some, k] = np.packbits(2 * total.reshape(-1, 64) > n[:, None], axis=1, bitorder="little").view("<u8").ravel()
    return out


def fingerprints(docs: DataFrame, words: int = 3, width: int = 1) -> DataFrame:
    """(_k, _t, fp): id with null as the largest, hash of the text, fingerprint as signed longs (one long for width 1).

    Width 1 is the SimHash of the shingles' XXH64, with repeats. Wide fingerprints count each shingle once, so that
    they depend on the set alone, whose size is in `n`, and hash it as shingle_codes() does.
    """
    ship(docs.sparkSession)

    def plain(batches):
        for batch in batches:
            texts = batch.column(2).to_pylist()
            for at in range(0, len(texts), 256):
                found = [shingle_hashes(x, words) for x in texts[at : at + 256]]
                values = prints(np.concatenate(found), np.array([len(x) for x in found]))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, 256), batch.column(1).slice(at, 256), pa.array(values.ravel().view(np.int64))], names=["_k", "_t", "fp"])

    def wide(batches):
        for batch in batches:
            at = 0
            for codes, many in shingle_codes(batch.column(2), words):
                values = pa.array(prints(codes, many, width).ravel().view(np.int64))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(values) + 1, width), pa.int32()), values)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(many)), batch.column(1).slice(at, len(many)), lists, pa.array(many.astype(np.int32))], names=["_k", "_t", "fp", "n"])
                at += len(many)

    rows = docs.select(C.order_id(F.col("doc_id")).alias("_k"), F.xxhash64("text").alias("_t"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(plain, "_k long, _t long, fp long") if width == 1 else rows.mapInArrow(wide, "_k long, _t long, fp array<long>, n int")


def shingle_sets(texts: DataFrame, words: int) -> DataFrame:
    """(fp, shingles): the distinct shingles of each text of `texts` (fp, text), each as a hash of 32 bits."""
    ship(texts.sparkSession)

    def run(batches):
        for batch in batches:
            at = 0
            for codes, many in shingle_codes(batch.column(1), words):
                ends = np.append(0, np.cumsum(many)).astype(np.int32)
                sets = pa.ListArray.from_arrays(pa.array(ends), pa.array(codes.astype(np.uint32).view(np.int32)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(many)), sets], names=["fp", "shingles"])
                at += len(many)

    return texts.select("fp", F.col("text").cast("string").alias("text")).mapInArrow(run, "fp long, shingles array<int>")


def group_bits(sample: np.ndarray, parts: int) -> list[list[int]]:
    """Parts of equal size; each is seeded by the strongest pair of bits left and takes the bits nearest to it."""
    bits = np.unpackbits(sample.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(float)
    bits -= bits.mean(axis=0)
    norm = np.sqrt((bits**2).sum(axis=0))
    tie = np.abs(bits.T @ bits) / np.maximum(np.outer(norm, norm), 1e-9)
    np.fill_diagonal(tie, -1)
    left, out = list(range(BITS)), []
    for k in range(parts):
        room = len(left) // (parts - k)
        inner = tie[np.ix_(left, left)]
        own = [left[i] for i in sorted(set(np.unravel_index(int(inner.argmax()), inner.shape)))]
        while len(own) < room:
            rest = [b for b in left if b not in own]
            own.append(max(rest, key=lambda b: (tie[b, own].sum(), -b)))
        out.append(sorted(own))
        left = [b for b in left if b not in own]
    return out


def plan(sample: np.ndarray, n: int, limit: int) -> list[tuple[list[int], int]]:
    """(bits, threshold) of each part that is probed."""
    best: tuple[float, list[tuple[list[int], int]]] | None = None
    for count in PARTS:
        parts = group_bits(sample, count) if len(sample) > 1 else [list(range(k, BITS, count)) for k in range(count)]
        cost = []
        for part in parts:
            mask = np.uint64(sum(1 << b for b in part))
            cut = sample[:512] & mask
            apart = np.bitwise_count(cut[:, None] ^ cut[None, :])[np.triu_indices(len(cut), 1)]
            row = [0.0]
            for t in range(limit + 1):
                probes = sum(comb(len(part), j) for j in range(t + 1))
                chance = max(probes / 2.0 ** len(part), float((apart <= t).mean()) if len(apart) else 0.0)
                row.append(n * PROBE_COST * (probes + 1) + n * n / 2 * chance * CANDIDATE_COST)
            cost.append(row)
        # table[s]: least cost of the parts so far with thresholds t_i + 1 that add up to s
        table: dict[int, tuple[float, list[int]]] = {0: (0.0, [])}
        for row in cost:
            new: dict[int, tuple[float, list[int]]] = {}
            for s, (c, chosen) in table.items():
                for k in range(limit + 2 - s):
                    if s + k not in new or c + row[k] < new[s + k][0]:
                        new[s + k] = (c + row[k], [*chosen, k - 1])
            table = new
        c, chosen = table[limit + 1]
        if best is None or c < best[0]:
            best = (c, [(p, t) for p, t in zip(parts, chosen, strict=True) if t >= 0])
    return best[1]


def _signed(x: int) -> int:
    return x - 2**64 if x >= 2**63 else x


def _changes(part: list[int], most: int) -> list[int]:
    return [_signed(sum(1 << b for b in bits)) for k in range(most + 1) for bits in combinations(part, k)]


def links(distinct: DataFrame, limit: int = 3) -> DataFrame:
    """(a, b) with a < b for all fingerprints of `distinct` (fp, each once) at most `limit` bits apart."""
    picked = [x.fp for x in distinct.orderBy(F.xxhash64("fp")).limit(SAMPLE).collect()]
    chosen = plan(np.array(picked, np.int64).view(np.uint64), distinct.count(), limit)

    def key(i: int, part: list[int], change: Column | None = None) -> Column:
        own = F.col("fp").bitwiseAND(F.lit(_signed(sum(1 << b for b in part))))
        return F.struct(F.lit(i).alias("part"), (own if change is None else own.bitwiseXOR(change)).alias("key"))

    def probes(i: int, part: list[int], most: int) -> Column:
        return F.transform(F.array(*[F.lit(x) for x in _changes(part, most)]), lambda x: key(i, part, x))

    stored = F.array(*[key(i, p) for i, (p, _) in enumerate(chosen)])
    probed = [probes(i, p, t) for i, (p, t) in enumerate(chosen)]
    store = distinct.select(F.col("fp").alias("b"), F.explode(stored).alias("x")).select("b", "x.part", "x.key")
    probe = distinct.select(F.col("fp").alias("a"), F.explode(F.concat(*probed)).alias("x")).select("a", "x.part", "x.key")
    near = probe.join(store, ["part", "key"]).where((F.col("a") < F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= limit))
    return near.select("a", "b").distinct()


def wide_pool(sample: np.ndarray, bits: int, most: int) -> list[list[tuple[int, int]]]:
    """At most so many tables for (n, values) sampled fingerprints: the (value, mask) pairs of each key of so many bits.

    Each value is divided into cells of correlated bits, and a key is two cells. The cells are paired anew in each round
    of a round-robin, so that the keys of a round share nothing and two keys share half at most.
    """
    half = bits - bits // 2
    cells = []
    for w in range(sample.shape[1]):
        column = np.ascontiguousarray(sample[:, w])
        many = max(1, BITS // half)
        cells += [(w, part[:half]) for part in (group_bits(column, many) if len(sample) > 1 else [list(range(k, BITS, many)) for k in range(many)])]
    cells = cells[: len(cells) // 2 * 2]
    mask = lambda cell, size: (cell[0], sum(1 << b for b in cell[1][:size]))
    last, tables = len(cells) - 1, []
    for r in range(last):
        for i, j in [(r, last), *[((r + k) % last, (r - k) % last) for k in range(1, last // 2 + 1)]]:
            tables.append([mask(cells[i], half), mask(cells[j], bits - half)])
        if len(tables) >= most:
            break
    return tables[:most]


def wide_plan(sample: np.ndarray, n: int, share: float = BIT_SHARE, miss: float = MISS) -> list[tuple[list[tuple[int, int]], int]]:
    """(pairs of value and mask, threshold) of each table that is probed, for n fingerprints.

    No thresholds over parts of useful width add up to the distance of a similarity of 0.8, so a dynamic programme takes
    the place of the exact sum: each table gets the threshold -1 (unused), 0 or 1 so that a pair with that share of differing bits
    is missed by all tables with a chance of `miss` at most, at the least cost of probes and candidates. The chance of a candidate is estimated on the sample.
    Keys have 4 or 6 bits more than n needs, so that chance matches stay a fixed share of the rows at any size.
    """
    best = None
    some = sample[:256]
    upper = np.triu_indices(len(some), 1)
    goal = int(np.ceil(-np.log(miss) / GAIN_STEP))
    for bits in (n.bit_length() + 4, n.bit_length() + 6):
        tables = wide_pool(sample, min(bits, BITS), 16 + int(1.25 * -np.log(miss) / (1 - share) ** bits))
        # least[g]: least cost of the tables so far that reach a gain of g steps (goal: that or more)
        least = np.full(goal + 1, np.inf)
        least[0] = 0.0
        steps = []
        for pairs in tables:
            own = sum(mask.bit_count() for _, mask in pairs)
            apart = sum((np.bitwise_count((some[:, w] & np.uint64(mask))[:, None] ^ (some[:, w] & np.uint64(mask))[None, :])[upper].astype(int) for w, mask in pairs), np.zeros(len(upper[0]), int))
            chosen, new, options = np.full(goal + 1, -1, np.int8), least.copy(), []
            for t in (0, 1):
                hit = sum(comb(own, j) * share**j * (1 - share) ** (own - j) for j in range(t + 1))
                probes = sum(comb(own, j) for j in range(t + 1))
                chance = max(probes / 2.0**own, float((apart <= t).mean()) if len(apart) else 0.0)
                crowd = 1 - np.exp(-n * chance)
                cost = n * probes * (PROBE_COST + crowd * WIDE_COST) + n * n / 2 * chance * CANDIDATE_COST
                gain = min(goal, int(-np.log1p(-hit) / GAIN_STEP))
                start = goal - gain + int(least[goal - gain :].argmin())
                other = np.full(goal + 1, np.inf)
                other[gain:goal] = least[: goal - gain] + cost
                other[goal] = least[start] + cost
                chosen[other < new] = t
                new = np.minimum(new, other)
                options.append((gain, start))
            least = new
            steps.append((chosen, options))
        top = int(np.flatnonzero(np.isfinite(least))[-1])
        rank = (top < goal, goal - top, float(least[top]))
        if best is None or rank < best[0]:
            g, thresholds = top, []
            for chosen, options in reversed(steps):
                t = int(chosen[g])
                thresholds.append(t)
                if t >= 0:
                    g = options[t][1] if g == goal else g - options[t][0]
            best = (rank, [(p, t) for p, t in zip(tables, reversed(thresholds), strict=True) if t >= 0])
    return best[1]


def table_rows(nodes: DataFrame, tables: list[tuple[list[tuple[int, int]], int]], first: int = 0) -> DataFrame:
    """(key, fp, root, slot, store): each node of (fp, root, wide) under its key in each table, and with store = false under
    the keys one bit off where the threshold is 1."""
    spec = [(slot, [(w, np.uint64(mask)) for w, mask in pairs], [(w, np.uint64(1 << b)) for w, mask in pairs for b in range(64) if mask >> b & 1] if t else []) for slot, (pairs, t) in enumerate(tables, first)]
    ship(nodes.sparkSession)

    def run(batches):
        for batch in batches:
            n = batch.num_rows
            wide = np.asarray(batch.column(2).flatten(), np.int64).view(np.uint64).reshape(n, -1) if n else np.zeros((0, 1), np.uint64)
            for slot, pairs, flips in spec:
                for flip in [(None, np.uint64(0)), *flips]:
                    code = np.full(n, (slot + 1) * 0x9E3779B97F4A7C15 % 2**64, np.uint64)
                    for w, mask in pairs:
                        code = C.mix(code ^ ((wide[:, w] & mask) ^ (flip[1] if flip[0] == w and mask & flip[1] else np.uint64(0))))
                    yield pa.RecordBatch.from_arrays([pa.array(code.view(np.int64)), batch.column(0), batch.column(1), pa.array(np.full(n, slot, np.int32)), pa.array(np.full(n, flip[0] is None))], names=["key", "fp", "root", "slot", "store"])

    return nodes.select("fp", "root", "wide").mapInArrow(run, "key long, fp long, root long, slot int, store boolean")


def wide_links(nodes: DataFrame, width: int, texts_of: Callable[[DataFrame], DataFrame], words: int) -> DataFrame:
    """(a, b) with a < b for nodes (fp: id, wide: array<long>, n) whose shingle sets have a similarity of SIMILAR or more.

    Candidates agree in a table of wide_plan() to its threshold and differ in at most ACCEPT of all bits; they are verified on the
    shingles of texts_of(ids). Links inside a group that is already connected are left out:

    1. In each bucket of the first tables, the node with the most neighbours is the pivot, and every other node is compared with it
       alone. That is linear in the bucket, and joins dense groups around their centres.
    2. All pairs of a bucket whose groups still differ are compared, each pair in the first table that holds it.

    A bucket of one group makes no rows. Wide fingerprints travel only with rows of buckets that hold several groups.
    """
    picked = np.array([x.wide for x in nodes.orderBy(F.xxhash64("fp")).limit(SAMPLE).select("wide").collect()], np.int64).reshape(-1, width).view(np.uint64)
    tables = wide_plan(picked, nodes.count())
    flat = [{"t": t, **{f"{k}{i}": v for i, (w, mask) in enumerate([*pairs, (0, 0)][:2]) for k, v in (("w", w), ("m", _signed(mask)))}} for pairs, t in tables]
    known = F.from_json(F.lit(json.dumps(flat)), "array<struct<t:int,w0:int,m0:long,w1:int,m1:long>>")
    apart = sum((F.bit_count(F.col("a.wide")[i].bitwiseXOR(F.col("b.wide")[i])) for i in range(width)), F.lit(0))
    large = F.greatest("a.n", "b.n")
    near = (F.least("a.n", "b.n") * SIMILAR[1] >= large * SIMILAR[0]) & (apart <= F.when(large <= FEW, ACCEPT_FEW).otherwise(ACCEPT))

    def differ(w: Column, mask: Column) -> Column:
        return F.bit_count(F.get(F.col("a.wide"), w).bitwiseXOR(F.get(F.col("b.wide"), w)).bitwiseAND(mask))

    earlier = F.exists(F.slice(known, F.lit(1), F.col("a.slot")), lambda x: differ(x["w0"], x["m0"]) + differ(x["w1"], x["m1"]) <= x["t"])

    def verified(close: DataFrame) -> DataFrame:
        needed = close.select(F.explode(F.array("a", "b")).alias("fp")).distinct()
        sets = C.cut(shingle_sets(texts_of(needed), words).groupBy("fp").agg(F.first("shingles").alias("shingles")))
        left, right = sets.select(F.col("fp").alias("a"), F.col("shingles").alias("x")), sets.select(F.col("fp").alias("b"), F.col("shingles").alias("y"))
        both = F.size(F.array_intersect("x", "y"))
        return close.join(left, "a").join(right, "b").where(both * (SIMILAR[0] + SIMILAR[1]) >= (F.size("x") + F.size("y")) * SIMILAR[0]).select("a", "b")

    def crowded(rows: DataFrame) -> DataFrame:
        """Rows of keys that several groups hold, with the number of the key's rows and the wide fingerprints; cut."""
        held = rows.groupBy("key").agg(F.min("root").alias("_lo"), F.max("root").alias("_hi"), F.count("*").alias("many"), F.max("store").alias("_s")).where("_lo < _hi and _s").select("key", "many")
        return C.cut(rows.join(held, "key").join(nodes, "fp").select("key", "slot", "store", "fp", "root", "many", "wide", "n"))

    step = -(-len(tables) // -(-len(tables) // ROUND))
    first = crowded(table_rows(nodes.withColumn("root", F.col("fp")), tables[:step]))
    degree = C.cut(first.groupBy("fp").agg(F.sum(F.col("many") - 1).alias("degree")))
    ranked = first.join(degree, "fp")
    pivots = ranked.where("store").groupBy("key").agg(F.max_by(F.struct("fp", "wide", "n", "degree"), F.struct("degree", "fp")).alias("x")).select("key", "x.*")
    stars = ranked.alias("b").join(pivots.alias("a"), (F.col("a.key") == F.col("b.key")) & (F.struct("a.degree", "a.fp") > F.struct("b.degree", "b.fp")) & near)
    C.give_back(nodes.sparkSession)
    stars = C.cut(stars.groupBy(F.col("a.fp").alias("a"), F.col("b.fp").alias("b")).agg(F.max("a.degree").alias("degree")))
    linked = C.cut(verified(stars.select("a", "b")).join(stars, ["a", "b"]))
    # the driver keeps the broadcasts and plans of finished steps until it collects its garbage
    del first, degree, ranked, pivots, stars
    C.give_back(nodes.sparkSession)
    # each node goes to the pivot of highest rank that it links to; ranks grow along the way, and a few jumps come near its end
    roots = linked.groupBy("b").agg(F.max(F.struct("degree", "a")).alias("x")).select(F.col("b").alias("fp"), F.col("x.a").alias("root"))
    for _ in range(3):
        roots = C.cut(roots.join(roots.select(F.col("fp").alias("root"), F.col("root").alias("_next")), "root", "left").select("fp", F.coalesce("_next", "root").alias("root")))
    rooted = C.cut(nodes.join(roots, "fp", "left").select("fp", "wide", F.coalesce("root", "fp").alias("root")))
    found = None
    for at in range(0, len(tables), step):  # a part of the tables at a time, so that the disk holds one part's rows
        rows = crowded(table_rows(rooted, tables[at : at + step], at))
        same = (F.col("a.key") == F.col("b.key")) & F.col("a.store") & (F.col("a.fp") < F.col("b.fp")) & (F.col("a.root") != F.col("b.root"))
        part = C.cut(rows.alias("a").join(rows.alias("b"), same & near & ~earlier).select(F.col("a.fp").alias("a"), F.col("b.fp").alias("b")).distinct())
        found = part if found is None else found.unionByName(part)
        del rows, part
        C.give_back(nodes.sparkSession)
    return linked.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).unionByName(verified(found))


def near_groups(prints: DataFrame, limit: int = 3, width: int = 1, docs: DataFrame | None = None, words: int = 5) -> DataFrame:
    """(fp, root, component): the group's own root and the smallest _k in it, for each fingerprint (for wide ones of `docs`, for its hash)."""
    if width == 1:
        nodes = C.cut(prints.groupBy("fp").agg(F.min("_k").alias("lo")))
        found = links(nodes.select("fp"), limit)
    else:
        wide = C.cut(prints.groupBy(F.xxhash64("fp").alias("id"), "fp").agg(F.min(F.struct("_k", "_t", "n")).alias("one")).select(F.col("id").alias("fp"), F.col("fp").alias("wide"), "one._k", "one._t", "one.n"))

        def texts_of(ids: DataFrame) -> DataFrame:
            chosen = C.small(wide.join(ids, "fp").select("fp", "_k", "_t"))
            return docs.select(C.order_id(F.col("doc_id")).alias("_k"), F.xxhash64("text").alias("_t"), "text").join(chosen, ["_k", "_t"]).select("fp", "text")

        found = wide_links(wide.select("fp", "wide", "n"), width, texts_of, words)
        nodes = wide.select("fp", F.col("_k").alias("lo"))
    roots = components(found).withColumnRenamed("node", "fp")
    if width > 1:
        C.give_back(docs.sparkSession)
    rooted = C.cut(nodes.join(roots, "fp", "left").select("fp", "lo", F.coalesce("root", "fp").alias("root")))
    return rooted.join(rooted.groupBy("root").agg(F.min("lo").alias("component")), "root").select("fp", "root", "component")


def hex_of(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    prints = C.cut(fingerprints(C.load(spark, sf_dir, "documents").select("doc_id", "text")))
    null = lambda c: F.when(F.col(c) != C.NULL_ID, F.col(c))
    return prints.join(near_groups(prints), "fp").select(null("_k").alias("doc_id"), hex_of(F.col("fp")).alias("fingerprint"), null("component").alias("component_id"))


#: The stage's fingerprint: 16 values over shingles of five words.
STAGE = {"words": 5, "width": 16}


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of smallest id of each group, unchanged; rows with the same id and text are one document.

    A null id counts as the largest; rows of a group that share the smallest id go by the smallest hash of their text.
    Unrelated documents with the same id, or without one, stay groups of their own.

    Groups are linked by a similarity of 0.8 of the sets of five-word shingles; fingerprints of 1,024 bits find the pairs.
    """
    C.give_back(spark)
    prints = C.cut(fingerprints(docs, **STAGE))
    ids = prints.select("_k", "_t", F.xxhash64("fp").alias("fp"))
    groups = near_groups(prints, docs=docs, **STAGE)
    counted = ids.groupBy("_k", "_t", "fp").agg(F.count("*").alias("n"))
    best = counted.join(groups, "fp").groupBy("root").agg(F.min(F.struct("_k", "_t", "n")).alias("one"))
    best = C.cut(best.select("one.*"))
    keyed = docs.select(F.struct("*").alias("row"), C.order_id(F.col("doc_id")).alias("_k"), F.xxhash64("text").alias("_t"))
    kept = keyed.join(best, ["_k", "_t"])
    # rows that share an id and a text: any one of them
    single, repeated = kept.where("n = 1").select("row"), kept.where("n > 1").groupBy("_k", "_t").agg(F.first("row").alias("row")).select("row")
    return single.unionByName(repeated).select("row.*")
