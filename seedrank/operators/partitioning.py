"""Partition schemes: which share of the vertices a worker holds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import cut


def scheme_column(scheme: str, p: int) -> Column:
    """Partition id of a vertex row under a scheme that needs no iteration."""
    if scheme == "range":
        return F.expr(f"cast(pos * {p} div total as int)")
    if scheme == "mod":
        return (F.col("id") % p).cast("int")
    if scheme == "hash":
        return F.pmod(F.xxhash64("id"), F.lit(p)).cast("int")
    if scheme == "attr":
        return (F.col("attr") % p).cast("int")
    if scheme == "colocate":
        return (F.col("home") % p).cast("int")
    raise ValueError(f"unknown scheme {scheme}")


def label_propagation(vertices: DataFrame, edges: DataFrame, p: int, rounds: int = 8, slack: float = 1.1) -> DataFrame:
    """Balanced label propagation from a hash start: id, pid.

    Each round a vertex wants the partition that most of its neighbours are in,
    a full partition counting less; of those that want to move into a partition
    only as many may, by gain, as there is room for. A stand-in for a multilevel partitioner.
    """
    n = vertices.count()
    room = slack * n / p
    state = cut(vertices.select("id", F.pmod(F.xxhash64("id"), F.lit(p)).cast("int").alias("pid")))
    for _ in range(rounds):
        load = state.groupBy("pid").agg(F.count("*").alias("load"))  # p rows
        votes = edges.join(state, edges["dst"] == state["id"]).groupBy("src", "pid").agg(F.count("*").alias("votes"))
        scored = votes.join(F.broadcast(load), "pid").withColumn("score", F.col("votes") * F.greatest(F.lit(0.05), 1 - F.col("load") / F.lit(room)))
        best = scored.groupBy("src").agg(F.max_by(F.struct("pid", "score", "load"), F.struct("score", (-F.col("pid")).alias("p"))).alias("b"), F.max_by("votes", "score").alias("votes"))
        moved = state.join(best, state["id"] == best["src"], "left").select("id", "pid", F.col("b.pid").alias("to"), F.col("votes"), F.col("b.load").alias("load"))
        wants = moved.filter("to is not null and to <> pid").withColumn("place", F.row_number().over(W.partitionBy("to").orderBy(F.col("votes").desc(), "id")))
        allowed = wants.filter(F.col("place") <= F.greatest(F.lit(0), F.floor(F.lit(room) - F.col("load")))).select("id", "to")
        state = cut(state.join(allowed, "id", "left").select("id", F.coalesce("to", "pid").alias("pid")))
    return state


def partition_report(vertices: DataFrame, edges: DataFrame, blocks: DataFrame, scheme: str, p: int) -> DataFrame:
    """One row: cut share, vertex balance (largest over mean), subgraphs, singletons, largest subgraph."""
    cutting = edges.agg(F.avg((F.col("src_pid") != F.col("dst_pid")).cast("double")).alias("cut_share"))
    sizes = vertices.groupBy("pid").agg(F.count("*").alias("c")).agg((F.max("c") / (F.sum("c") / F.lit(float(p)))).alias("balance"))
    shape = blocks.groupBy("block").agg(F.count("*").alias("c")).agg(F.count("*").alias("blocks"), F.sum((F.col("c") == 1).cast("long")).alias("singletons"), F.max("c").alias("max_block"))
    row = cutting.crossJoin(F.broadcast(sizes)).crossJoin(F.broadcast(shape))  # one row each
    return row.select(F.lit(scheme).alias("scheme"), F.lit(p).alias("p"), F.round("cut_share", 6).alias("cut_share"), F.round("balance", 6).alias("balance"), "blocks", "singletons", "max_block")
