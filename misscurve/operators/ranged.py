"""Traces of texts in ranges: the words of a range are linked, counted and drawn by numpy in one task.

A range is a run of whole texts in their order, so that each program's accesses in it are consecutive ticks. Uses of a block inside a range
are paired there; of each block only its first and last use in the range (an edge) go through a shuffle, where the ranges are linked.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from misscurve.functions.windows import asof, below, checked_broadcast, offsets_of
from misscurve.operators.levels import count_levels, draws
from misscurve.session import ship
from misscurve.sources.store import kept

#: Words of a range (at least the two-thirds power of all words), and ticks of a range of reuse times.
SPAN, WIDTH = 1 << 20, 1 << 21
NONE = -1
#: Rows that a task puts into lists at once.
MOST = 1 << 20


def consecutive(texts: pa.Table) -> Iterator[tuple[str, int, np.ndarray]]:
    """(program, first tick, blocks) of each program of a range; what the range before has left free is given back first."""
    pa.default_memory_pool().release_unused()
    lists = texts["blocks"].combine_chunks()
    flat, ends = lists.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False))])
    places = texts["places"].combine_chunks()
    each = places.flatten()
    text = np.repeat(np.arange(len(texts)), places.value_lengths().to_numpy(zero_copy_only=False))
    names = each.field("program").dictionary_encode()
    code, start = names.indices.to_numpy(zero_copy_only=False), each.field("t0").to_numpy(zero_copy_only=False)
    for k, program in enumerate(names.dictionary.to_pylist()):
        at = np.flatnonzero(code == k)
        at = at[np.lexsort((ends[text[at] + 1] - ends[text[at]], start[at]))]
        yield program, int(start[at[0]]), np.concatenate([flat[ends[i] : ends[i + 1]] for i in text[at]])


class Uses:
    """The uses of a program's blocks in a range, by their place in it: sorted blocks, their first and last place, and pairs of uses."""

    def __init__(self, blocks: np.ndarray):
        order = np.argsort(blocks, kind="stable")
        inside = blocks[order]
        new = np.ones(len(blocks), bool)
        new[1:] = inside[1:] != inside[:-1]
        again = np.flatnonzero(~new)
        self.n, self.blocks, self.first, self.last = len(blocks), inside[new], order[new], order[np.append(new[1:], True)[: len(blocks)]]
        self.later, self.earlier = order[again], order[again - 1]


def _edges(table: pa.Table) -> pa.Table:
    part, out = table["part"][0].as_py(), []
    for program, t0, blocks in consecutive(table):
        u = Uses(blocks)
        m = len(u.blocks)
        out.append(pa.table({"part": pa.array(np.full(m, part)), "program": _same(program, m), "block": u.blocks, "i": np.arange(m, dtype=np.int32), "first": u.first + t0}))
    return pa.concat_tables(out)


def _same(program: str, n: int) -> pa.Array:
    return pa.DictionaryArray.from_arrays(pa.array(np.zeros(n, np.int32)), pa.array([program])).cast(pa.string())


def _lists(table: pa.Table, keys: Sequence[str], inside: str) -> pa.Table:
    """The rows as lists: one row for each value of `keys`, in the order of the column `inside`."""
    codes = [table[k].combine_chunks().dictionary_encode() for k in keys]
    codes = [c.indices.to_numpy(zero_copy_only=False) for c in codes]
    order = np.lexsort((table[inside].to_numpy(), *codes[::-1]))
    new = np.zeros(len(order), bool)
    new[:1] = True
    for c in codes:
        new[1:] |= c[order][1:] != c[order][:-1]
    starts = np.flatnonzero(new)
    ends, sorted_rows = pa.array(np.append(starts, len(order)), pa.int32()), table.take(order)
    heads = sorted_rows.take(starts)
    return pa.table({c: heads[c] if c in keys else pa.ListArray.from_arrays(ends, sorted_rows[c].combine_chunks()) for c in table.column_names})


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += len(batch)
        if n >= MOST:
            yield from _lists(pa.Table.from_batches(held), ["part", "program"], "i").to_batches()
            held, n = [], 0
    if n:
        yield from _lists(pa.Table.from_batches(held), ["part", "program"], "i").to_batches()


def _own(lists: pa.Table, program: str, *names: str) -> list[np.ndarray]:
    """The columns of the rows of a program, from lists; no number is NONE."""
    own = lists.filter(pc.equal(lists["program"], program))
    return [pc.fill_null(pc.list_flatten(own[x]), False if x == "old" else NONE).to_numpy() for x in names]


@dataclass
class Ranged:
    """`texts` has rows (part, places [(program, t0)], words, text); `edges` has, as lists for a range and program, the places i of blocks among
    its sorted ones, their next range, place and tick, and whether they are old, used in an earlier range."""

    texts: DataFrame
    edges: DataFrame

    def words(self) -> DataFrame:
        """(part, places, blocks), by range; the texts are dealt out, their hashes made behind it."""
        blocks = F.transform(F.split("text", " "), lambda w: F.xxhash64(w))
        return self.texts.repartition("part").select("part", "places", blocks.alias("blocks"))

    def both(self, edges: DataFrame, run, fields: str) -> DataFrame:
        ship(self.texts.sparkSession)
        return self.words().groupBy("part").cogroup(edges.groupBy("part")).applyInArrow(run, fields)

    def times(self, direction: str) -> DataFrame:
        """(program, t, block, rt). A reuse over ranges is a row of the earlier one."""
        back = direction == "backward"

        def run(texts: pa.Table, edges: pa.Table) -> pa.Table:
            out = []
            for program, t0, blocks in consecutive(texts):
                u = Uses(blocks)
                if back:
                    i, after, old = _own(edges, program, "i", "next", "old")
                    new = u.first[i[~old]]
                    i, after = i[after >= 0], after[after >= 0]
                    at = np.concatenate([u.later + t0, after, new + t0])
                    rt = np.concatenate([u.later - u.earlier, after - u.last[i] - t0, np.full(len(new), NONE)])
                    own = np.concatenate([blocks[u.later], u.blocks[i], blocks[new]])
                else:
                    at, rt, own = np.arange(t0, t0 + u.n), _ahead_by_place(u, t0, program, edges), blocks
                out.append(pa.table({"program": _same(program, len(at)), "t": at, "block": own, "rt": pa.array(rt, mask=rt < 0)}))
            return pa.concat_tables(out)

        return self.both(self.edges.select("part", "program", "i", "next", "old"), run, "program string, t long, block long, rt long")

    def behind(self) -> DataFrame:
        """(part, program, i, before, inside, since) in lists: when each old block of a range was used last, how many blocks of that range were
        used after it and not again before this range, and how many of the ranges between were not."""

        def run(texts: pa.Table, edges: pa.Table) -> pa.Table:
            out = []
            for program, t0, blocks in consecutive(texts):
                u = Uses(blocks)
                i, part, place = _own(edges, program, "i", "next_part", "next_i")
                last = u.last[i]
                order = np.argsort(-last)
                m = len(order)
                # ties count as later: the block was not used again before that range either
                values = np.where(part < 0, 1 << 31, part)[order] * m + np.arange(m, 0, -1) - 1
                inside = np.empty(m, np.int64)
                inside[order] = count_levels(values)
                some = part >= 0
                out.append(pa.table({"program": _same(program, int(some.sum())), "part": part[some], "i": place[some], "before": last[some] + t0, "inside": inside[some]}))
            found = _lists(pa.concat_tables(out), ["program", "part"], "i")
            return found.append_column("earlier", pa.array(np.full(len(found), texts["part"][0].as_py())))

        lists = self.both(self.edges.select("part", "program", "i", "next_part", "next_i"), run, "program string, part long, i array<int>, before array<long>, inside array<long>, earlier long")
        links = self.edges.select("program", "part", F.explode("next_part").alias("to")).groupBy("program", "part", "to").agg(F.count("*").alias("_n"))
        links = kept(links)
        parts = links.groupBy("program", "part").agg(F.sum("_n").alias("_all"))
        # of each range, the blocks that are not used again before a later one; summed over the ranges between two
        grid = parts.join(parts.select("program", F.col("part").alias("to")), "program").where("to > part")
        gone = grid.join(links, ["program", "part", "to"], "left")
        nearer = Window.partitionBy("program", "part").orderBy("to").rowsBetween(Window.unboundedPreceding, -1)
        left = gone.withColumn("_left", F.col("_all") - F.coalesce(F.sum("_n").over(nearer), F.lit(0)))
        between = Window.partitionBy("program", "to").orderBy(F.desc("part")).rowsBetween(Window.unboundedPreceding, -1)
        since = left.select("program", F.col("part").alias("earlier"), F.col("to").alias("part"), F.coalesce(F.sum("_left").over(between), F.lit(0)).cast("long").alias("since"))
        return lists.join(checked_broadcast(kept(since)), ["program", "part", "earlier"]).drop("earlier")

    def depths(self) -> DataFrame:
        """(program, t, block, depth): inside a range as ranges of clocks are counted; for the first use in a range, the rank of its block at the
        start of the range, and the blocks used in the range before it, less those that rank and are used there."""

        def run(texts: pa.Table, edges: pa.Table) -> pa.Table:
            out = []
            edges = edges.append_column("each", pa.chunked_array([pc.list_value_length(edges["i"]).combine_chunks()]))
            for program, t0, blocks in consecutive(texts):
                u = Uses(blocks)
                depth, prev = np.full(u.n, NONE, np.int64), np.full(u.n, NONE, np.int64)
                prev[u.later] = u.earlier
                at = np.flatnonzero(prev >= 0)
                depth[at] = at - prev[at] - count_levels(prev[at])
                i, used, inside = _own(edges, program, "i", "before", "inside")
                own = edges.filter(pc.equal(edges["program"], program))
                before, rank = np.full(len(u.blocks), NONE, np.int64), np.zeros(len(u.blocks), np.int64)
                before[i], rank[i] = used, inside + np.repeat(own["since"].to_numpy(), own["each"].to_numpy())
                firsts = np.argsort(u.first)  # the blocks in the order of their first use
                before, rank = before[firsts], rank[firsts]
                old = np.flatnonzero(before >= 0)
                depth[u.first[firsts[old]]] = 1 + rank[old] + old - count_levels(before[old])
                out.append(pa.table({"program": _same(program, u.n), "t": np.arange(t0, t0 + u.n), "block": blocks, "depth": pa.array(depth, mask=depth < 0)}))
            return pa.concat_tables(out)

        return self.both(self.behind(), run, "program string, t long, block long, depth long")

    def working_set_size(self) -> DataFrame:
        n = self.texts.select(F.explode("places.program").alias("program"), "words").groupBy("program").agg(F.sum("words").alias("n"))
        once = self.edges.select("program", F.size(F.filter("old", lambda x: ~x)).alias("_n")).groupBy("program").agg(F.sum("_n").alias("m"))
        return once.join(n, "program").select("program", F.col("m").cast("long").alias("m"), F.col("n").cast("long").alias("n"))

    def sweep(self, rates: Sequence[float], seeds: Sequence[int], sizes: DataFrame) -> DataFrame:
        """(program, rate, seed, c, misses, n, miss_ratio) of coin samples. The reuse times that a run samples in a range leave it as lists,
        a list for each range of reuse times; the curve is solved in two levels over these."""
        rates, seeds = [float(r) for r in rates], [int(s) for s in seeds]
        bounds, most = {r: below(r) for r in rates}, max(below(r) for r in rates)

        def run(texts: pa.Table, edges: pa.Table) -> pa.Table:
            rows = []
            for program, t0, blocks in consecutive(texts):
                rt = _ahead_by_place(Uses(blocks), t0, program, edges)
                for seed in seeds:
                    drawn = draws(seed, t0, len(blocks))
                    some = np.flatnonzero(drawn < most)
                    for rate, bound in bounds.items():
                        times, counts = np.unique(rt[some[drawn[some] < bound]], return_counts=True)
                        ranges = times // WIDTH
                        cuts = np.concatenate([[0], np.flatnonzero(ranges[1:] != ranges[:-1]) + 1, [len(times)]])
                        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                            if a < b:
                                k = int(ranges[a])
                                rows.append((program, rate, seed, k, (times[a:b] - max(k, 0) * WIDTH).astype(np.int32), counts[a:b].astype(np.int32)))
            columns = [*zip(*rows, strict=True)] or [()] * 6
            lists = lambda xs: pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, xs)]), pa.int32()), pa.array(np.concatenate([np.empty(0, np.int32), *xs]), pa.int32()))
            return pa.table({"program": pa.array(columns[0], pa.string()), "rate": pa.array(columns[1], pa.float64()), "seed": pa.array(columns[2], pa.int32()), "range": pa.array(columns[3], pa.int64()), "times": lists(columns[4]), "counts": lists(columns[5])})

        drawn = kept(self.both(self.edges.select("part", "program", "i", "next"), run, "program string, rate double, seed int, range long, times array<int>, counts array<int>"), "zstd")
        return curve_of_lists(drawn, sizes, ["program", "rate", "seed"])


def _ahead_by_place(u: Uses, t0: int, program: str, edges: pa.Table) -> np.ndarray:
    """Forward reuse times by place, NONE where no use follows."""
    rt = np.full(u.n, NONE, np.int64)
    rt[u.earlier] = u.later - u.earlier
    i, after = _own(edges, program, "i", "next")
    i, after = i[after >= 0], after[after >= 0]
    rt[u.last[i]] = after - u.last[i] - t0
    return rt


def lists_of(hist: DataFrame, keys: Sequence[str]) -> DataFrame:
    """A histogram (keys, rt, cnt) as the lists of curve_of_lists(), one for each range of reuse times."""
    part = F.coalesce(F.expr(f"rt div {WIDTH}"), F.lit(NONE).cast("long"))
    time = F.coalesce((F.col("rt") % WIDTH).cast("int"), F.lit(0))
    both = hist.groupBy(*keys, part.alias("range")).agg(F.collect_list(F.struct(time.alias("time"), F.col("cnt").cast("long").alias("cnt"))).alias("_both"))
    return both.select(*keys, "range", F.col("_both.time").alias("times"), F.col("_both.cnt").alias("counts"))


def curve_of_lists(lists: DataFrame, sizes: DataFrame, keys: Sequence[str]) -> DataFrame:
    """(keys, c, misses, n, miss_ratio) from reuse times in lists (keys, range, times, counts): times less the start of their range, the range
    below zero for the infinite time. Areas at the starts of the ranges give each size its range; inside it, the last reuse time
    whose area is not over the size is looked up. Whole numbers all along."""
    ship(lists.sparkSession)
    add = lambda x: F.aggregate(x, F.lit(0).cast("long"), lambda a, b: a + b)
    walked = F.zip_with("times", "counts", lambda t, c: t.cast("long") * c)
    wide = "decimal(38,0)"
    parts = lists.select(*keys, "range", add(F.transform("counts", lambda c: c.cast("long"))).alias("cnt"), add(walked).alias("walked"))
    total = parts.groupBy(*keys).agg(F.sum("cnt").alias("n"))
    zero = total.select(*keys, F.lit(0).cast("long").alias("range"), F.lit(0).cast("long").alias("cnt"), F.lit(0).cast("long").alias("walked"))
    ranges = parts.where(F.col("range") >= 0).unionByName(zero).groupBy(*keys, "range").agg(F.sum("cnt").cast(wide).alias("cnt"), F.sum("walked").cast(wide).alias("walked"))
    start = (F.col("range") * WIDTH).cast("decimal(19,0)")
    before = Window.partitionBy(*keys).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    none = F.lit(0).cast(wide)
    done = ranges.select(*keys, "range", F.coalesce(F.sum("cnt").over(before), none).cast(wide).alias("done"), F.coalesce(F.sum((F.col("walked") + start * F.col("cnt")).cast(wide)).over(before), none).cast(wide).alias("far"))
    known = done.join(total, [*keys]).withColumn("left", (F.col("n") - F.col("done")).cast("long"))
    known = kept(known.select(*keys, "range", "left", (F.col("far") + start * F.col("left")).cast(wide).alias("area_n")))
    wanted = sizes.select(*keys, "c").join(total, [*keys]).withColumn("_cn", (F.col("c").cast("decimal(19,0)") * F.col("n").cast("decimal(18,0)")).cast(wide))
    placed = asof(wanted, known, "_cn", "area_n", ["range", "left", "area_n"], keys)
    asked = placed.select(*keys, "range", "c", "n", "left", (F.col("_cn") - F.col("area_n")).cast("decimal(38,0)").alias("_rest"))
    asked = asked.withColumn("rest", F.least("_rest", F.lit((1 << 62))).cast("long")).drop("_rest")

    def run(parts: pa.Table, asked: pa.Table) -> pa.Table:
        if not len(asked):
            return asked.select([*keys, "c", "n"]).append_column("misses", pa.array([], pa.int64()))
        flat = lambda name: parts[name].combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(np.int64)
        counts = np.zeros(0, np.int64)
        times = counts
        if len(parts):
            times, where = np.unique(flat("times"), return_inverse=True)
            counts = np.bincount(where, flat("counts"), len(times)).astype(np.int64)
        left = asked["left"][0].as_py() - np.concatenate([[0], np.cumsum(counts)])
        areas = np.concatenate([[0], np.cumsum(counts * times)]) + np.concatenate([[0], times]) * left
        at = np.searchsorted(areas, asked["rest"].to_numpy(), side="right") - 1
        return asked.select([*keys, "c", "n"]).append_column("misses", pa.array(left[at]))

    names = [*keys, "range"]
    kinds = ", ".join(f"{k} {asked.schema[k].dataType.simpleString()}" for k in [*keys, "c", "n"])
    solved = lists.where(F.col("range") >= 0).groupBy(*names).cogroup(asked.groupBy(*names)).applyInArrow(run, f"{kinds}, misses long")
    return solved.select(*keys, "c", "misses", "n", (F.col("misses").cast("double") / F.col("n").cast("double")).alias("miss_ratio"))


def ranged(texts: DataFrame, programs: Sequence[str], order: Sequence[str], bucket: Column) -> Ranged:
    """Texts (text, the columns `programs`, each with the name of a program that reads the text or null, and those of `order`) with each program's
    clock: the words of its texts before. Clocks are counted by text, so that no word moves; `bucket` must not decrease along the order.
    Texts of the same place follow each other."""
    rows = texts.withColumns({"words": F.size(F.split("text", " ")).cast("long"), "_all": F.lit("")})
    every = ["_all", *programs]
    clocked = offsets_of(rows, [*order, F.xxhash64("text", *programs)], bucket, "words", every)
    places = F.filter(F.array(*[F.struct(F.col(p).alias("program"), F.col(f"{p}_before").alias("t0")) for p in programs]), lambda x: x["program"].isNotNull())
    total = rows.agg(F.sum("words")).first()[0] or 0
    span = max(SPAN, 1 << 2 * int(total).bit_length() // 3)
    held = kept(clocked.select(F.expr(f"_all_before div {span}").alias("part"), places.alias("places"), "words", "text").where(F.size("places") > 0), "zstd")
    ship(held.sparkSession)
    found = Ranged(held, None).words().groupBy("part").applyInArrow(_edges, "part long, program string, block long, i int, first long")
    w = Window.partitionBy("block", "program").orderBy("first")
    linked = found.select("part", "program", "i", *[F.lead(x).over(w).alias(y) for x, y in (("part", "next_part"), ("i", "next_i"), ("first", "next"))], F.lag("i").over(w).isNotNull().alias("old"))
    return Ranged(held, kept(linked.mapInArrow(_packed, "part long, program string, i array<int>, next_part array<long>, next_i array<int>, next array<long>, old array<boolean>"), "zstd"))
