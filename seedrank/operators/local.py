"""Subgraphs of each partition and the rank inside each of them, in one pass without a shuffle beyond the deal by partition."""

from __future__ import annotations

import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import Scratch, cut, free_shuffles, shuffle_width
from .components import components
from .kernels import rank_partition


def local_rows(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """pid, src, dst: edges inside a partition, and a row v, v for each vertex so that lone ones are there too."""
    inside = edges.filter("src_pid = dst_pid").select(F.col("src_pid").alias("pid"), "src", "dst")
    return inside.union(vertices.select("pid", F.col("id").alias("src"), F.col("id").alias("dst")))


def local_rank(vertices: DataFrame, edges: DataFrame, *, alpha: float = 0.85, eps: float = 1e-4, iters: int | None = None, dangling: str = "spread", unit: str = "component") -> DataFrame:
    """id, pid, block (smallest id of the subgraph), size, lp, lp_iters, lp_l1.

    A partition's local edges must fit a Python worker; `local_rank_frame` does the same by
    joins where they do not. `RankGraph.held` chooses by the largest partition's rows.
    """

    def run(t: pa.Table) -> pa.Table:
        out = rank_partition(t.column("src").to_numpy(), t.column("dst").to_numpy(), alpha, eps, iters, dangling, unit)
        pid = pa.array([t.column("pid")[0].as_py()] * len(out["id"]), pa.int32())
        return pa.table({"id": out["id"], "pid": pid, "block": out["block"], "size": out["size"], "lp": out["lp"], "lp_iters": out["lp_iters"], "lp_l1": out["lp_l1"]})

    return local_rows(vertices, edges).groupBy("pid").applyInArrow(run, "id long, pid int, block long, size long, lp double, lp_iters int, lp_l1 double")


def largest_partition(vertices: DataFrame, edges: DataFrame) -> int:
    """Rows that the largest partition's local phase would hold in one task."""
    return local_rows(vertices, edges).groupBy("pid").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0


def find_blocks_frame(vertices: DataFrame, edges: DataFrame, unit: str = "component") -> DataFrame:
    """id, pid, block by distributed components, for partitions too large for one task."""
    if unit == "partition":
        return vertices.join(vertices.groupBy("pid").agg(F.min("id").alias("block")), "pid").select("id", "pid", "block")
    roots = components(edges.filter("src_pid = dst_pid").select(F.col("src").alias("a"), F.col("dst").alias("b")), free=True)
    return vertices.join(roots, vertices["id"] == roots["node"], "left").select("id", "pid", F.coalesce("root", "id").alias("block"))


def local_rank_frame(vertices: DataFrame, edges: DataFrame, *, alpha: float = 0.85, eps: float = 1e-4, iters: int | None = None, dangling: str = "spread", unit: str = "component", every: int = 5, most: int = 1000) -> DataFrame:
    """The same as `local_rank`, by joins and aggregations a sweep: no task holds a partition or a block.

    With `iters` every block takes that many sweeps, else each stops by itself once its own
    L1 move is at most eps. What a block loses and how far it moves are sums by block.
    """
    scratch = Scratch(edges.sparkSession, "local")
    blocks = scratch.put(find_blocks_frame(vertices, edges, unit))
    sizes = blocks.groupBy("block").agg(F.count("*").alias("size"))
    inside = edges.filter("src_pid = dst_pid").select("src", "dst")
    degree = inside.groupBy("src").agg(F.count("*").alias("deg"))
    placed = blocks.join(sizes, "block").join(degree, F.col("id") == F.col("src"), "left").select("id", "pid", "block", "size", F.coalesce("deg", F.lit(0)).alias("deg"))
    placed = scratch.put(placed)
    scratch.drop(blocks)
    loses = dangling == "spread" and not placed.filter("deg = 0 and size > 1").isEmpty()
    if iters and not loses:
        return fixed_sweeps(scratch, placed, inside, alpha, iters, dangling)
    held = placed.withColumn("lp", 1.0 / F.col("size"))
    held = cut(held.withColumn("live", F.lit(True)).withColumn("lp_iters", F.lit(0)).withColumn("lp_l1", F.lit(float("inf"))))
    walk = inside.join(degree, "src").select("src", "dst", (1.0 / F.col("deg")).alias("w")).union(held.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(0.0).alias("w")))
    walk = cut(walk.repartition("src"))
    state, keep = held, ["pid", "block", "size", "deg", "lp", "live", "lp_iters", "lp_l1"]
    own = F.col("src") == F.col("dst")
    loses = dangling == "spread" and not held.filter("deg = 0").isEmpty()  # vertices alone in their block as well
    for k in range(1, (most if iters is None else iters) + 1):
        sums = state.join(walk, state["id"] == walk["src"]).groupBy("dst").agg(F.sum(F.col("lp") * F.col("w")).alias("s"), *[F.max(F.when(own, F.col(c))).alias(c) for c in keep])
        if loses:
            lost = state.filter("deg = 0").groupBy("block").agg(F.sum("lp").alias("lost"))
            sums = sums.join(lost, "block", "left").withColumn("s", F.col("s") + F.coalesce("lost", F.lit(0.0)) / F.col("size")).drop("lost")
        new = sums.select(F.col("dst").alias("id"), *keep, (F.lit(alpha) * F.col("s") + F.lit(1 - alpha) / F.col("size")).alias("value"))
        if iters is None:
            new = cut(new)
        moved = new.groupBy("block").agg(F.sum(F.abs(F.col("value") - F.col("lp"))).alias("move"))
        new = new.join(moved, "block") if iters is None or k == iters else new.withColumn("move", F.lit(None).cast("double"))
        state = new.select(
            "id", "pid", "block", "size", "deg",
            F.when(F.col("live"), F.col("value")).otherwise(F.col("lp")).alias("lp"),
            (F.col("live") & (F.lit(iters is not None) | F.coalesce(F.col("move") > eps, F.lit(True)))).alias("live"),
            (F.col("lp_iters") + F.col("live").cast("int")).alias("lp_iters"),
            F.when(F.col("live") & F.col("move").isNotNull(), F.col("move")).otherwise(F.col("lp_l1")).alias("lp_l1"),
        )
        if iters is None or k % every == 0:
            state = cut(state)
        if iters is None and state.filter("live").isEmpty():
            break
    return state.select("id", F.col("pid").cast("int").alias("pid"), "block", F.col("size").cast("long").alias("size"), "lp", F.col("lp_iters").cast("int").alias("lp_iters"), "lp_l1")


def fixed_sweeps(scratch: Scratch, placed: DataFrame, inside: DataFrame, alpha: float, iters: int, dangling: str, every: int = 3) -> DataFrame:
    """`local_rank_frame` for a number of sweeps where only vertices alone in their block lose rank.

    Values are times the size of the block, which all ends of an edge share, so that a sweep moves
    an id and a number and nothing else. What a few sweeps leave on disk goes before the next few.
    """
    spark = placed.sparkSession
    lone = F.when(F.col("deg") == 0, F.lit(1.0 if dangling == "spread" else 0.0)).otherwise(F.lit(0.0))
    real = inside.join(placed.select(F.col("id").alias("src"), "deg"), "src").select("src", "dst", (1.0 / F.col("deg")).alias("w"))
    every_link = real.union(placed.select(F.col("id").alias("src"), F.col("id").alias("dst"), lone.alias("w")))
    walk = every_link.repartition(shuffle_width(spark), "src").sortWithinPartitions("src").persist(StorageLevel.MEMORY_AND_DISK)
    state = before = None
    for k in range(1, iters + 1):
        now = placed.select("id", F.lit(1.0).alias("y")) if state is None else state.select("id", "y")
        sums = now.join(walk, now["id"] == walk["src"]).groupBy("dst").agg(F.sum(F.col("y") * F.col("w")).alias("s"), F.max(F.when(F.col("src") == F.col("dst"), F.col("y"))).alias("was"))
        state = sums.select(F.col("dst").alias("id"), (F.lit(alpha) * F.col("s") + F.lit(1 - alpha)).alias("y"), *(["was"] if k == iters else []))
        if k % every == 0 or k == iters:
            state, earlier = scratch.put(state), before
            if earlier is not None:
                scratch.drop(earlier)
            before, now, sums = state, None, None
            free_shuffles(spark)
    walk.unpersist()
    both = placed.join(state, "id")
    moved = both.groupBy("block").agg(F.sum(F.abs(F.col("y") - F.col("was")) / F.col("size")).alias("lp_l1"))
    return both.join(moved, "block").select("id", F.col("pid").cast("int").alias("pid"), "block", F.col("size").cast("long").alias("size"), (F.col("y") / F.col("size")).alias("lp"), F.lit(iters).alias("lp_iters"), "lp_l1")
