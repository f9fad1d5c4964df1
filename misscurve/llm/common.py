"""What the operators share: words, lets, cuts of lineage, checked broadcasts and byte-level hashing.

A word is a run of bytes outside 0x20 and 0x09-0x0D. The native operators get words
with ``words_of``; the Arrow operators work on the UTF-8 buffer of a whole batch with numpy,
so that no Python code runs per word.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from misscurve.session import ship

WORD_SPLIT = r"[\x20\x09-\x0D]+"
NULL_ID = 2**63 - 1
CHUNK_BYTES = 1 << 21


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), WORD_SPLIT), "")


def let(value: Column, body) -> Column:
    """body(value) with the value computed once a row, also when it is used inside a lambda."""
    return F.transform(F.array(value), body)[0]


def indexes(n: Column) -> Column:
    """0 .. n-1, empty for n <= 0."""
    return F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))


def later_repeats(values: Column) -> Column:
    """Indexes whose value also stands at a smaller index, in no particular order."""
    empty = F.array().cast("array<int>")

    def neighbours(s):
        return F.transform(F.filter(indexes(F.size(s)), lambda j: (j > 0) & (s[j]["v"] == s[F.greatest(j - 1, F.lit(0))]["v"])), lambda j: s[j]["i"])

    def slow(v):
        return let(F.sort_array(F.transform(v, lambda x, i: F.struct(x.alias("v"), i.alias("i")))), neighbours)

    return let(values, lambda v: F.when(F.size(F.array_distinct(v)) == F.size(v), empty).otherwise(slow(v)))


def order_id(doc_id: Column) -> Column:
    """doc_id with null as the largest."""
    return F.coalesce(doc_id.cast("long"), F.lit(NULL_ID))


def shared_folder(spark: SparkSession) -> str:
    """The folder that the session names for checkpoints; a local one only where it names none and runs in one process."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        found = sc.getConf().get("spark.checkpoint.dir")
        if not found and not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(found or "/tmp/misscurve-checkpoints")
    return sc.getCheckpointDir()


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def cut(df: DataFrame) -> DataFrame:
    """The same rows behind a reliable checkpoint in the shared folder.

    The shuffle files that led to it go as soon as it is written; nothing needs them any more. A plan is bound to
    that setting when its frame is made, hence the select.
    """
    spark = df.sparkSession
    shared_folder(spark)
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        return df.select("*").checkpoint()
    finally:
        spark.conf.set(CLEANUP, before)


def release(spark: SparkSession) -> None:
    """Lets the cleaner delete the shuffle files of frames that nothing refers to any more.

    Spark deletes them when the driver collects its garbage, which a driver with little to do seldom does; between two
    phases of an operator, that would keep the files of both on disk. cut() needs no such help.
    """
    import gc
    import time

    for _ in range(2):  # what the first round frees may hold more
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.5)


#: The part of the heap that give_back() leaves free, in percent; the JVM by itself keeps up to 70.
HEAP_FREE = "40"


def give_back(spark: SparkSession) -> None:
    """release(), and the driver's JVM returns free heap and free native memory to the system.

    By itself, a JVM keeps a heap of over three times what lives in it, and the native memory of threads that have
    ended. The option changes for one collection alone. JVMs without these calls keep what they have.
    """
    from py4j.protocol import Py4JError

    release(spark)
    sc = spark.sparkContext
    jvm, new_array = sc._jvm, sc._gateway.new_array

    def array(kind, values):
        out = new_array(kind, len(values))
        for i, x in enumerate(values):
            out[i] = x
        return out

    def call(kind, on, name, kinds, *args):  # by the public type, as the object's own class is not open to others
        return kind.getMethod(name, array(jvm.java.lang.Class, kinds)).invoke(on, array(jvm.java.lang.Object, args))

    try:
        of, beans = jvm.java.lang.Class.forName, jvm.java.lang.management.ManagementFactory
        text, options = of("java.lang.String"), of("com.sun.management.HotSpotDiagnosticMXBean")
        bean = beans.getPlatformMXBean(options)
        before = call(options, bean, "getVMOption", [text], "MaxHeapFreeRatio").getValue()
        call(options, bean, "setVMOption", [text, text], "MaxHeapFreeRatio", HEAP_FREE)
        try:
            jvm.System.gc()
        finally:
            call(options, bean, "setVMOption", [text, text], "MaxHeapFreeRatio", before)
        name = jvm.javax.management.ObjectName
        kinds = [of("javax.management.ObjectName"), text, of("[Ljava.lang.Object;"), of("[Ljava.lang.String;")]
        call(of("javax.management.MBeanServer"), beans.getPlatformMBeanServer(), "invoke", kinds, name("com.sun.management:type=DiagnosticCommand"), "systemTrimNativeHeap", array(jvm.java.lang.Object, []), array(jvm.java.lang.String, []))
    except Py4JError:
        pass


def small(df: DataFrame, most: int = 100_000) -> DataFrame:
    """df, cut and counted; with a broadcast hint only if it has at most so many rows."""
    df = cut(df)
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def held(doc_id: Column, mod: int) -> Column:
    """True for rows that learning must not see."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % mod == 0, F.lit(False))


# -- numpy over the bytes of a batch ------------------------------------------------------------

_RNG = np.random.default_rng(20240229)
BYTE_CODE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
LOWER_CODE = BYTE_CODE.copy()
LOWER_CODE[65:91] = BYTE_CODE[97:123]
BASE = 0x9E3779B97F4A7C15 | 5
SEPARATOR = np.zeros(256, bool)
SEPARATOR[[0x20, 9, 10, 11, 12, 13]] = True


@lru_cache(2)
def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**k and base**-k modulo 2**64 for k < n."""
    inverse = pow(base, -1, 2**64)
    out = []
    for b in (base, inverse):
        p = np.empty(n, np.uint64)
        p[0] = 1
        k = 1
        with np.errstate(over="ignore"):
            while k < n:
                step = np.uint64(pow(b, k, 2**64))
                m = min(k, n - k)
                p[k : k + m] = p[:m] * step
                k += m
        out.append(p)
    return out[0], out[1]


def room(n: int) -> int:
    """A few sizes only, so that powers() is computed seldom."""
    return 1 << max(14, int(n).bit_length())


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


def prefix_code(values: np.ndarray, base: int = BASE) -> np.ndarray:
    """Running polynomial code, one longer than the values, for span_code()."""
    power, _ = powers(base, room(len(values)))
    out = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(values * power[: len(values)], out=out[1:])
    return out


def span_code(prefix: np.ndarray, start: np.ndarray, end: np.ndarray, base: int = BASE) -> np.ndarray:
    """64-bit code of each span; equal spans have equal codes wherever they stand."""
    _, inverse = powers(base, room(len(prefix) - 1))
    return mix((prefix[end] - prefix[start]) * inverse[start] + np.uint64(0x9E3779B97F4A7C15) * (end - start).astype(np.uint64))


def chunks(column: pa.Array | pa.ChunkedArray, most: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) over a text column; null is empty, no row is divided."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    if not len(column):
        return
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    at = 0
    while at < len(column):
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1)
        to = min(to, len(column))
        yield at, to, data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def runs(mask: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of each run of true bytes that does not cross a row's border."""
    n = len(mask)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, z
    border = np.zeros(n + 1, bool)
    border[offsets] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = mask[:-1]
    start = np.flatnonzero(mask & (~before | border[:-1]))
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = mask[1:]
    end = np.flatnonzero(mask & (~after | border[1:])) + 1
    return start, end, np.searchsorted(offsets, start, "right") - 1
