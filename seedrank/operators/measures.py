"""Quality and cost measures over rank vectors, traces and graphs."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import cut

#: The quality thresholds.
DELTAS = (0.1, 0.01, 0.001, 0.0001)


def dfc(ranks: DataFrame, ref: DataFrame) -> DataFrame:
    """One row: summed absolute distance; a vertex that only one side has counts with all its rank."""
    r = ref.select("id", F.col("pr").alias("ref")) if "pr" in ref.columns else ref
    return ranks.join(r, "id", "full").agg(F.sum(F.abs(F.coalesce("pr", F.lit(0.0)) - F.coalesce("ref", F.lit(0.0)))).alias("dfc"))


def step_l1(a: DataFrame, b: DataFrame) -> DataFrame:
    return dfc(a, b).withColumnRenamed("dfc", "l1_step")


def step_linf(a: DataFrame, b: DataFrame) -> DataFrame:
    other = b.select("id", F.col("pr").alias("other"))
    return a.join(other, "id", "full").agg(F.max(F.abs(F.coalesce("pr", F.lit(0.0)) - F.coalesce("other", F.lit(0.0)))).alias("linf_step"))


def oscillations(trace: DataFrame) -> DataFrame:
    """method, changes: how often the successive L1 move turns from falling to rising or back."""
    w = W.partitionBy("method").orderBy("superstep")
    d = trace.filter("l1_step is not null").withColumn("d", F.signum(F.col("l1_step") - F.lag("l1_step").over(w))).filter("d <> 0")
    turned = d.withColumn("turn", (F.col("d") != F.lag("d").over(w)).cast("long"))
    return turned.groupBy("method").agg(F.coalesce(F.sum("turn"), F.lit(0)).alias("changes"))


def reach(trace: DataFrame, deltas: Sequence[float] = DELTAS) -> DataFrame:
    """method, delta, superstep, wall_s: the first superstep at or under each threshold (null if none) and the time until then."""
    timed = trace.withColumn("until", F.sum(F.coalesce("wall_s", F.lit(0.0))).over(W.partitionBy("method").orderBy("superstep")))
    each = timed.withColumn("delta", F.explode(F.array(*[F.lit(float(d)) for d in deltas])))
    hit = F.when(F.col("dfc") <= F.col("delta"), F.col("superstep"))
    return each.groupBy("method", "delta").agg(F.min(hit).alias("superstep"), F.min_by("until", hit).alias("wall_s"))


def makespan(trace: DataFrame) -> DataFrame:
    return trace.select("method", "superstep", F.sum("wall_s").over(W.partitionBy("method").orderBy("superstep")).alias("makespan_s"))


def per_phase(trace: DataFrame) -> DataFrame:
    return trace.filter("wall_s is not null").rollup("method", "phase").agg(F.count("*").alias("supersteps"), F.sum("wall_s").alias("seconds"), F.avg("wall_s").alias("s_per_superstep"))


def gain(reached: DataFrame, base: str = "plain", column: str = "superstep") -> DataFrame:
    """method, delta, gain: the share of the base's cost that a method saves."""
    b = reached.filter(F.col("method") == base).select("delta", F.col(column).alias("base_cost"))
    return reached.filter(F.col("method") != base).join(F.broadcast(b), "delta").select("method", "delta", F.round((F.col("base_cost") - F.col(column)) / F.col("base_cost"), 6).alias("gain"))


def speedup(sweep: DataFrame, column: str = "superstep") -> DataFrame:
    """p, cost, speed-up and share saved over the smallest p, for each method and delta (and graph, if there are several)."""
    w = W.partitionBy(*[c for c in ("graph", "method", "delta") if c in sweep.columns]).orderBy("p")
    first = F.first(column).over(w)
    return sweep.withColumn("speedup", F.round(first / F.col(column), 6)).withColumn("saved", F.round((first - F.col(column)) / first, 6))


def slope(trace: DataFrame) -> DataFrame:
    """Ratio of a superstep's distance to the one before."""
    w = W.partitionBy("method").orderBy("superstep")
    return trace.select("method", "superstep", (F.col("dfc") / F.lag("dfc").over(w)).alias("slope")).filter("slope is not null")


def messages(edges: DataFrame) -> DataFrame:
    """One row: remote edges, and messages left when a sender's to one partition, or all to one target from one partition, are one."""
    remote = edges.filter("src_pid <> dst_pid")
    return remote.agg(F.count("*").alias("raw"), F.count_distinct("src", "dst_pid").alias("by_source"), F.count_distinct("src_pid", "dst").alias("by_target"))


def block_concentration(scores: DataFrame) -> DataFrame:
    """How far block scores are from all alike."""
    s = scores.agg(F.count("*").alias("s"))
    joined = scores.crossJoin(F.broadcast(s))  # one row
    return joined.agg(F.round(F.sum(F.abs(F.col("br") - 1 / F.col("s"))), 6).alias("l1"), F.round(F.max(F.abs(F.col("br") * F.col("s") - 1)), 6).alias("worst"))


def cost_model(n: int, edges: int, remote: int, blocks: int, largest: int, largest_edges: int, m: int, q: int, p: int) -> dict:
    """Operations of the three phases: m local sweeps of the largest subgraph, ten block supersteps, q global ones on p workers."""
    return {"local_ops": m * (largest + largest_edges), "block_ops": 10 * (blocks + remote), "global_ops": q * (n + edges) / p}


def topk_overlap(a: DataFrame, b: DataFrame, k: int) -> DataFrame:
    """Share of the k best of one vector that are among the k best of the other."""
    top = lambda d: d.orderBy(F.round("pr", 12).desc(), "id").limit(k).select("id")
    return top(a).join(top(b), "id").agg((F.count("*") / F.lit(float(k))).alias("overlap"))


def bfs_levels(edges: DataFrame, root: int, cap: int = 10_000) -> DataFrame:
    """id, level: hops from the root; each level is one join of the frontier with the edges."""
    spark = edges.sparkSession
    seen = frontier = spark.createDataFrame([(root, 0)], "id long, level int")
    for level in range(1, cap):
        nxt = edges.join(frontier, edges["src"] == frontier["id"]).select(F.col("dst").alias("id")).distinct().join(seen, "id", "left_anti")
        frontier = cut(nxt.withColumn("level", F.lit(level)))
        if frontier.isEmpty():
            break
        seen = cut(seen.union(frontier))
    return seen


def diameter_bound(edges: DataFrame, root: int) -> int:
    """Double sweep: a lower bound of the diameter of the root's component."""
    far = bfs_levels(edges, root).orderBy(F.col("level").desc(), "id").first()
    return bfs_levels(edges, far["id"]).agg(F.max("level")).first()[0]


def triangles(edges: DataFrame) -> DataFrame:
    """a, b, c of every triangle once, edges pointing from lower to higher (degree, id), so hubs open few pairs."""
    deg = edges.groupBy("src").agg(F.count("*").alias("deg"))
    up = edges.join(deg, "src").withColumnRenamed("deg", "sd").join(deg.select(F.col("src").alias("dst"), F.col("deg").alias("dd")), "dst")
    up = up.filter("sd < dd or (sd = dd and src < dst)").select("src", "dst")
    wedge = up.select(F.col("src").alias("a"), F.col("dst").alias("b")).join(up.select(F.col("src").alias("b"), F.col("dst").alias("c")), "b")
    return wedge.join(up.select(F.col("src").alias("a"), F.col("dst").alias("c")), ["a", "c"])


def graph_report(vertices: DataFrame, edges: DataFrame, directed: bool) -> DataFrame:
    """One row: vertices, edges, edges a vertex, largest degree, triangles."""
    v, e = vertices.agg(F.count("*").alias("vertices")), edges.agg(F.count("*").alias("directed_edges"))
    deg = edges.groupBy("src").agg(F.count("*").alias("d")).agg(F.max("d").alias("max_degree"))
    t = triangles(edges).agg(F.count("*").alias("triangles")) if not directed else vertices.limit(1).agg(F.lit(None).cast("long").alias("triangles"))
    row = v.crossJoin(F.broadcast(e)).crossJoin(F.broadcast(deg)).crossJoin(F.broadcast(t))  # one row each
    edges_ = F.col("directed_edges") / (1 if directed else 2)
    return row.select("vertices", edges_.cast("long").alias("edges"), F.round(edges_ / F.col("vertices"), 6).alias("edges_per_vertex"), "max_degree", "triangles")
