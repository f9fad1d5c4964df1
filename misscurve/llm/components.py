"""Connected components of an edge list by alternating large and small stars.

Every node is moved to the smallest neighbour it knows; the number of rounds grows with the logarithm of the
diameter, and a hot centre is only ever a join key (which adaptive execution can split) or
the key of a partial minimum. Nothing is collected.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from misscurve.llm import common as C


def _star(edges: DataFrame, large: bool) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    near = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    if large:  # neighbours above the node go to its minimum
        moved = both.join(near, "a").where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:  # the node and its neighbours below go to its minimum
        below = both.join(near, "a").where(F.col("b") < F.col("a"))
        moved = below.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(near.where(F.col("m") < F.col("a")).select("a", F.col("m").alias("b")))
    return moved.where(F.col("a") != F.col("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for each node of `edges` (a, b); root is the smallest node of its component."""
    now = C.cut(edges.select("a", "b").where(F.col("a") != F.col("b")).distinct())
    last = None
    while True:
        now = C.cut(_star(_star(now, True), False))
        state = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if (state.n, state.h) == last:
            break
        last = (state.n, state.h)
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
