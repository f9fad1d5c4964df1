"""Byte-level BPE: encoding by merge replay over distinct pieces, and decoding.

A task splits its texts with the public pattern, numbers the distinct pieces, and encodes the new
ones together. An inverted index leads from the rank of a token pair to the positions where the pair
stands; merges are applied in rank order, and each touches only the merged places and the pairs beside them. The index
is kept in bands of ranks: pairs that arise for a later band wait there unsorted. Pieces are independent, so that
the result equals the encoding of each piece alone, and no shuffle is needed. Ranks come from a file that the
driver reads and broadcasts (a vocabulary has a fixed size); numbered pieces are dropped when there are too many,
which costs time, never results.

Defined cases: null and empty texts have no ids; special-token strings are ordinary text; decoding
joins the tokens' bytes, so that it gives the text's UTF-8 back.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Sequence
from functools import lru_cache
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from misscurve.llm import common as C
from misscurve.session import ship

NONE = np.int64(1 << 30)
BAND = 6
CHUNK = 6 << 20
MOST_PIECES = 250_000


class Vocabulary:
    """Tokens by rank and, for each pair of tokens whose bytes join to a token, that token's rank."""

    def __init__(self, tokens: list[bytes]) -> None:
        rank = {t: i for i, t in enumerate(tokens)}
        keys, values = [], []
        for t, r in rank.items():
            for k in range(1, len(t)):
                if (a := rank.get(t[:k])) is not None and (b := rank.get(t[k:])) is not None:
                    keys.append(a << 20 | b)
                    values.append(r)
        order = np.argsort(np.array(keys, np.int64), kind="stable")
        self.keys = np.append(np.array(keys, np.int64)[order], np.int64(1 << 62))
        self.values = np.append(np.array(values, np.int64)[order], NONE)
        self.tokens = tokens
        self.names = [str(i) for i in range(len(tokens))]
        self.of_byte = np.array([rank[bytes([b])] for b in range(256)], np.int64)

    def pair_rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a.astype(np.int64) << 20 | b
        at = np.searchsorted(self.keys, key)
        return np.where(self.keys[at] == key, self.values[at], NONE)

    def replay(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all pieces in order, number of ids of each piece)."""
        if not pieces:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        lengths = np.fromiter(map(len, pieces), np.int64, len(pieces))
        data = np.frombuffer(b"".join(pieces), np.uint8)
        n, ends = len(data), np.cumsum(lengths)
        token = np.append(self.of_byte[data], (1 << 20) - 1).astype(np.int32)
        after, before = np.arange(1, n + 2, dtype=np.int32), np.arange(-1, n, dtype=np.int32)
        after[ends - 1] = n
        before[ends - lengths] = n
        rank = np.append(self.pair_rank(token[:n], token[after[:n]]), NONE).astype(np.int32)
        dead = np.zeros(n + 1, bool)
        waiting: list[list[np.ndarray]] = [[] for _ in range((len(self.tokens) >> BAND) + 1)]

        def put(places: np.ndarray) -> None:
            places = places[rank[places] < NONE]
            bands = rank[places] >> BAND
            order = np.argsort(bands, kind="stable")
            bands, places = bands[order], places[order]
            cuts = np.flatnonzero(np.diff(bands)) + 1
            for group in np.split(places, cuts):
                if len(group):
                    waiting[int(rank[group[0]]) >> BAND].append(group)

        def by_rank(places: np.ndarray, index: dict[int, list[np.ndarray]]) -> list[int]:
            new = []
            order = np.argsort(rank[places], kind="stable")
            places = places[order]
            for group in np.split(places, np.flatnonzero(np.diff(rank[places])) + 1):
                r = int(rank[group[0]])
                if r not in index:
                    new.append(r)
                index.setdefault(r, []).append(group)
            return new

        put(np.arange(n, dtype=np.int32))
        for band in range(len(waiting)):
            if not waiting[band]:
                continue
            start = np.unique(np.concatenate(waiting[band]))
            waiting[band] = []
            start = start[(rank[start] >> BAND) == band]
            if not len(start):
                continue
            index: dict[int, list[np.ndarray]] = {}
            heap = by_rank(start, index)
            heapify(heap)
            later: list[np.ndarray] = []
            while heap:
                r = heappop(heap)
                groups = index.pop(r)
                p = groups[0] if len(groups) == 1 else np.unique(np.concatenate(groups))
                p = p[rank[p] == r]
                if not len(p):
                    continue
                q = after[p]
                touching = q[:-1] == p[1:]
                if touching.any():  # of pairs that overlap, each second one, from the left
                    runs = np.arange(len(p)) - np.maximum.accumulate(np.where(np.append(False, touching), -1, np.arange(len(p))))
                    p = p[runs % 2 == 0]
                    q = after[p]
                token[p] = r
                dead[q] = True
                rank[q] = NONE
                behind = after[q]
                after[p] = behind
                before[behind] = p
                ahead = before[p]
                touched = np.concatenate([ahead[ahead < n], p])
                rank[touched] = self.pair_rank(token[touched], token[after[touched]])
                now = rank[touched]
                near = (now >> BAND) <= band
                if near.any():
                    for x in by_rank(np.unique(touched[near]), index):
                        heappush(heap, x)
                later.append(touched[~near])
            if later:
                put(np.concatenate(later))
        alive = ~dead[:n]
        return token[:n][alive], np.add.reduceat(alive.astype(np.int64), ends - lengths)


@lru_cache(4)
def read_ranks(path: str) -> tuple[bytes, ...]:
    """The tokens of a rank file in order of rank; ranks are 0, 1, 2 and so on."""
    with open(path, "rb") as f:
        pairs = [line.split() for line in f if line.strip()]
    tokens = {int(b): base64.b64decode(a) for a, b in pairs}
    return tuple(tokens[i] for i in range(len(tokens)))


class Numbered(dict):
    """Numbers keys in the order in which they are first asked for."""

    def __missing__(self, key: str) -> int:
        self[key] = n = len(self)
        return n


class Encoder:
    def __init__(self, tokens: list[bytes], pattern: str) -> None:
        import regex

        self.find = regex.compile(pattern).findall
        self.vocabulary = Vocabulary(tokens)
        self.forget()

    def forget(self) -> None:
        self.number, self.text, self.raw = Numbered(), [], []
        self.flat, self.count, self.start = np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def learn(self) -> None:
        """Encodes the pieces that were numbered since the last call, together."""
        new = list(self.number)[len(self.text) :]
        ids, counts = self.vocabulary.replay([x.encode("utf-8", "surrogatepass") for x in new])
        names, tokens, at, flat = self.vocabulary.names, self.vocabulary.tokens, 0, ids.tolist()
        for c in counts.tolist():
            own = flat[at : at + c]
            at += c
            self.text.append(" ".join([names[i] for i in own]))
            self.raw.append(b"".join([tokens[i] for i in own]))
        self.start = np.concatenate([self.start, len(self.flat) + np.cumsum(counts) - counts])
        self.flat = np.concatenate([self.flat, ids.astype(np.int32)])
        self.count = np.concatenate([self.count, counts])

    def ids_of(self, pieces: np.ndarray) -> np.ndarray:
        """The ids of a text from its piece numbers."""
        many = self.count[pieces]
        return self.flat[np.repeat(self.start[pieces] - np.cumsum(many) + many, many) + np.arange(many.sum())]

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Piece numbers of each text; text, raw and count are by piece number."""
        if len(self.number) > MOST_PIECES:
            self.forget()
        number = self.number.__getitem__
        out = [np.fromiter(map(number, self.find(x)), np.int32) for x in texts]
        self.learn()
        return out


_ENCODERS: dict[tuple, Encoder] = {}


def encode(docs: DataFrame, path: str, pattern: str, ids: bool = True, keep: Sequence[str] | None = None) -> DataFrame:
    """`row` (the input row, or its columns `keep`), n_tokens, ids_sha256, decoded_sha256 and, on request, ids (array<int>)."""
    spark = docs.sparkSession
    kept = docs.select(*keep) if keep else docs
    ship(spark)
    shared = spark.sparkContext.broadcast((list(read_ranks(path)), pattern))

    def run(batches):
        tokens, own = shared.value
        key = (len(tokens), own, hash(tuple(tokens[-50:])))
        if key not in _ENCODERS:
            _ENCODERS.clear()
            C.powers.cache_clear()  # what earlier stages left in a worker that lives on
            pa.default_memory_pool().release_unused()
            _ENCODERS[key] = Encoder(tokens, own)
        enc = _ENCODERS[key]
        for batch in batches:
            for a, b, _, _ in C.chunks(batch.column(1), CHUNK):
                texts = [x or "" for x in batch.column(1).slice(a, b - a).to_pylist()]
                found = enc.encode(texts)
                names, raw = enc.text, enc.raw
                columns = [
                    batch.column(0).slice(a, b - a),
                    pa.array([int(enc.count[x].sum()) for x in found], pa.int64()),
                    pa.array([hashlib.sha256(" ".join([names[i] for i in x.tolist()]).encode()).hexdigest() for x in found]),
                    pa.array([hashlib.sha256(b"".join([raw[i] for i in x.tolist()])).hexdigest() for x in found]),
                ]
                if ids:
                    lists = [enc.ids_of(x) for x in found]
                    offsets = np.cumsum([0, *map(len, lists)])
                    columns.append(pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(lists))))
                yield pa.RecordBatch.from_arrays(columns, names=["row", "n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * ids])
                del columns, found, texts
        enc.forget()  # the worker lives on for other tasks

    schema = T.StructType([T.StructField("row", kept.schema), T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())] + [T.StructField("ids", T.ArrayType(T.IntegerType()))] * ids)
    return docs.select(F.struct(*[docs[c] for c in kept.columns]).alias("row"), F.col("text").cast("string").alias("text")).mapInArrow(run, schema)


def decode(ids: list[int], path: str) -> bytes:
    tokens = read_ranks(path)
    return b"".join([tokens[i] for i in ids])


def _public() -> tuple[str, str]:
    from misscurve import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = encode(C.load(spark, sf_dir, "documents").select("doc_id", "text"), *_public(), ids=False, keep=["doc_id"])
    return out.select("row.doc_id", "n_tokens", "ids_sha256", "decoded_sha256")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids, ids_sha256 and decoded_sha256 of each document."""
    return encode(docs.select("doc_id", "text"), *_public(), keep=["doc_id"]).select("row.doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256")
