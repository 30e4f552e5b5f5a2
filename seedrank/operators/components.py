"""Connected components by alternating large-star and small-star rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import Scratch, free_shuffles


def signature(edges: DataFrame) -> tuple:
    """Equal for equal edge sets, and all but certainly different for others."""
    h = F.xxhash64("u", "v")
    return tuple(edges.agg(F.count("*"), F.sum(h.cast("decimal(20,0)")), F.bit_xor(h)).first())


def components(edges: DataFrame, max_rounds: int = 60, free: bool = False) -> DataFrame:
    """node, root: the smallest node reachable, for every node with an edge but the roots themselves (edges: a, b long).

    Each round is two aggregations and a written table, and the number of rounds
    grows with the log of the longest path, not with the path itself. A round's
    table goes once the next is written, with `free` its shuffles too. A centre of many nodes is one row on the
    aggregated side of its joins, so the other side can be split by skew.
    """
    scratch = Scratch(edges.sparkSession, "components")
    state = scratch.put(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct())
    mark = signature(state)
    for _ in range(max_rounds):
        if not mark[0]:
            break
        both = state.union(state.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.union(low.filter("m < u").select("u", F.col("m").alias("v"))).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v")
        earlier, state = state, scratch.put(small.union(least.select("u", F.col("m").alias("v"))).distinct())
        scratch.drop(earlier)
        if free:
            free_shuffles(edges.sparkSession)
        before, mark = mark, signature(state)
        if mark == before:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return state.select(F.col("u").alias("node"), F.col("v").alias("root"))
