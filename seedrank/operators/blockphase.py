"""Block scores: how they start and how they spread between subgraphs.

`held` is the output of the local phase: id, pid, block, size, lp.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import cut


def block_start(held: DataFrame, start: str, n: int, s: int) -> DataFrame:
    """block, br: 1 / number of blocks, or the block's share of the vertices."""
    blocks = held.groupBy("block").agg(F.count("*").alias("c"))
    return blocks.select("block", (F.lit(1.0) / F.lit(s) if start == "uniform" else F.col("c") / F.lit(n)).alias("br"))


def native_transition(held: DataFrame, walk: DataFrame) -> DataFrame:
    """src_block, dst_block, w: local rank times the share of the full out-degree, over all edges, a block's own too."""
    source = held.select(F.col("id").alias("src"), F.col("block").alias("src_block"), "lp")
    target = held.select(F.col("id").alias("dst"), F.col("block").alias("dst_block"))
    return walk.filter("src <> dst").join(source, "src").join(target, "dst").groupBy("src_block", "dst_block").agg(F.sum(F.col("lp") * F.col("w")).alias("w"))


def meta_transition(held: DataFrame, edges: DataFrame, multiplicity: bool = False) -> DataFrame:
    """src_block, dst_block, w: an even split over the distinct neighbour blocks, or one by the number of edges."""
    source = held.select(F.col("id").alias("src"), F.col("block").alias("src_block"))
    target = held.select(F.col("id").alias("dst"), F.col("block").alias("dst_block"))
    # Blocks only meet across partitions, so edges inside one are never joined.
    pairs = edges.filter("src_pid <> dst_pid").select("src", "dst").join(source, "src").join(target, "dst").groupBy("src_block", "dst_block").agg(F.count("*").alias("c"))
    weight = F.col("c") if multiplicity else F.lit(1)
    total = pairs.groupBy(F.col("src_block").alias("b")).agg(F.sum(weight).alias("t"))
    return pairs.join(total, F.col("src_block") == F.col("b")).select("src_block", "dst_block", (weight / F.col("t")).alias("w"))


def block_scores(start: DataFrame, transition: DataFrame, s: int, *, alpha: float = 0.85, updates: int = 9, spread_lost: bool = False) -> DataFrame:
    """block, br and l1 (move of the last update) after the updates. The meta graph is small; Spark broadcasts what is under its threshold."""
    links = cut(transition.union(start.select(F.col("block").alias("src_block"), F.col("block").alias("dst_block"), F.lit(None).cast("double").alias("w"))).repartition("src_block"))
    outs = links.groupBy("src_block").agg(F.count("w").alias("outs"))
    state = cut(start.join(outs, F.col("block") == F.col("src_block")).select("block", "br", "outs"))
    own = F.col("w").isNull()
    for _ in range(updates):
        lost = state.filter("outs = 0").agg(F.sum("br")).first()[0] or 0.0 if spread_lost else 0.0
        sums = state.join(links, state["block"] == links["src_block"]).groupBy("dst_block").agg(F.sum(F.col("br") * F.coalesce("w", F.lit(0.0))).alias("s"), F.max(F.when(own, F.col("outs"))).alias("outs"))
        state = sums.select(F.col("dst_block").alias("block"), (F.lit(alpha) * (F.coalesce("s", F.lit(0.0)) + F.lit(lost / s)) + F.lit((1 - alpha) / s)).alias("br"), "outs")
        if spread_lost:
            state = cut(state)
    return state.select("block", "br")


def distribute(held: DataFrame, scores: DataFrame) -> DataFrame:
    """id, pr: block score times local rank."""
    return held.select("id", "block", "lp").join(scores, "block").select("id", (F.col("br") * F.col("lp")).alias("pr"))
