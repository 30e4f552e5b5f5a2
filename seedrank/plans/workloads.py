"""The experiments as functions that return DataFrames; partitions stand in for workers.

Seconds here are of one machine and small graphs; supersteps, distances, cut
shares and message counts carry the claims.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import measures
from ..operators.partitioning import partition_report
from .graph import RankGraph, graph
from .methods import METHODS, OWN, TRACE, init_uniform, rank, reference, scores, seed, trace_all, transition
from .iterate import Halt

#: The stand-in graphs and how each is dealt: well cut, in between, and the negative control.
GRAPHS = {"lattice": "range", "hub": "colocate", "copurchase": "range"}


def frame(spark: SparkSession, rows: Sequence[dict], schema: str) -> DataFrame:
    names = [c.split()[0] for c in schema.split(", ")]
    return spark.createDataFrame([tuple(r.get(c) for c in names) for r in rows], schema)


def stack(frames: Sequence[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def w1_graphs(spark, sf_dir) -> DataFrame:
    """Vertices, edges, edges a vertex, largest degree and a diameter bound of each graph."""
    rows = []
    for name in GRAPHS:
        g = graph(spark, sf_dir, name)
        r = measures.graph_report(g.vertices, g.edges, g.directed).first()
        root = g.edges.agg(F.min("src")).first()[0]
        rows.append({"graph": name, **r.asDict(), "diameter_at_least": measures.diameter_bound(g.edges, root)})
    return frame(spark, rows, "graph string, vertices long, edges long, edges_per_vertex double, max_degree long, triangles long, diameter_at_least int")


def traces(spark, sf_dir, name: str, methods: Sequence[str], p: int = 6, last: int = 60, scheme: str | None = None) -> DataFrame:
    g = graph(spark, sf_dir, name, scheme or GRAPHS[name], p)
    return frame(spark, trace_all(g, methods, last), TRACE).withColumn("graph", F.lit(name)).withColumn("scheme", F.lit(scheme or GRAPHS[name]))


def w2_wobble(spark, sf_dir) -> DataFrame:
    """Successive L1 move of plain over 100 supersteps on the lattice."""
    return traces(spark, sf_dir, "lattice", ["plain"], last=100).select("superstep", "l1_step")


def w3_native_against_plain(spark, sf_dir) -> DataFrame:
    return stack([traces(spark, sf_dir, n, ["plain", "block_native"], last=100) for n in ("copurchase", "lattice")])


def w4_all_methods(spark, sf_dir, last: int = 60) -> DataFrame:
    return stack([traces(spark, sf_dir, n, list(METHODS), last=last) for n in ("copurchase", "lattice")])


def w5_hub(spark, sf_dir, last: int = 60) -> DataFrame:
    return stack([traces(spark, sf_dir, "hub", ["plain", "seed_sized"], last=last, scheme=s) for s in ("mod", "colocate")])


def timed_run(g: RankGraph, method: str, delta: float, alpha: float = 0.85, every: int = 2) -> dict:
    """One method alone to one threshold: the superstep and the seconds, the local phase's included.

    The edges are laid out and the reference is made beforehand for every method, in the task that holds the graph if one can;
    by joins `every` supersteps share a job, whose time is split evenly.
    """
    if not g.in_one_task:
        reference(g, alpha=alpha)
        g.walk.count()
    g.__dict__.pop("_held", None)  # the local phase is part of what is timed
    run = rank(g, method, Halt.dfc(delta, 120), alpha=alpha, ref=OWN, every=every, exchange="target")
    hit = next((r for r in run.trace if r["dfc"] is not None and r["dfc"] <= delta), None)
    upto = [r for r in run.trace if hit is None or r["superstep"] <= hit["superstep"]]
    moved = [r["wall_s"] for r in run.trace if r["phase"] == "global"]
    return {"graph": g.name, "method": method, "delta": delta, "superstep": hit and hit["superstep"], "seconds": sum(r["wall_s"] for r in upto), "seed_s": run.trace[0]["wall_s"], "per_superstep_s": sum(moved) / max(1, len(moved)), "msgs": sum(r.get("msgs") or 0 for r in upto), "trace": run.trace}


TIMED = "graph string, method string, delta double, superstep int, seconds double, seed_s double, per_superstep_s double, msgs long"


def w6_seconds_all_methods(spark, sf_dir, repeat: int = 3, graphs: Sequence[str] = ("copurchase", "lattice")) -> DataFrame:
    """Seconds and superstep to the tightest threshold, seven methods; the mean of `repeat` runs."""
    rows = [timed_run(graph(spark, sf_dir, n, GRAPHS[n], 6), m, 0.0001) for n in graphs for m in METHODS for _ in range(repeat)]
    mean = [F.avg(c).alias(c) for c in ("seconds", "seed_s", "per_superstep_s")]
    return frame(spark, rows, TIMED).groupBy("graph", "method", "delta").agg(F.min("superstep").alias("superstep"), *mean, F.count("*").alias("runs"), F.min("msgs").alias("msgs"))


def w7_seconds_to_each_threshold(spark, sf_dir) -> DataFrame:
    rows = [timed_run(graph(spark, sf_dir, n, GRAPHS[n], 6), m, d) for n in GRAPHS for m in ("plain", "seed_sized") for d in measures.DELTAS]
    return frame(spark, rows, TIMED)


def w8_scaling(spark, sf_dir) -> DataFrame:
    """seed_sized on 3, 6 and 9 partitions at the two tight thresholds."""
    out = []
    for name in ("lattice", "hub"):
        for p in (3, 6, 9):
            t = traces(spark, sf_dir, name, ["seed_sized"], p, 60)
            out.append(measures.reach(t, (0.001, 0.0001)).select(F.lit(name).alias("graph"), F.lit(p).alias("p"), "method", "delta", "superstep"))
    return measures.speedup(stack(out))


def w9_phases(spark, sf_dir) -> DataFrame:
    """Seconds by phase of seed_sized on each graph, from its trace."""
    out = []
    for n, scheme in GRAPHS.items():
        rows = timed_run(graph(spark, sf_dir, n, scheme, 6), "seed_sized", 0.001)["trace"]
        out.append(measures.per_phase(frame(spark, rows, TRACE)).filter("method is not null").withColumn("graph", F.lit(n)))
    return stack(out)


def w8_seconds(spark, sf_dir, p: int, repeat: int = 2, graphs: Sequence[str] = ("lattice",)) -> list[dict]:
    """seed_sized on p partitions to the two tight thresholds in seconds; the session is to have p cores."""
    out = []
    for name in graphs:
        g = graph(spark, sf_dir, name, GRAPHS[name], p)
        runs = [timed_run(g, "seed_sized", 0.0001) for _ in range(repeat + 1)][1:]  # the first warms up
        for delta in (0.001, 0.0001):
            hit = next(r["superstep"] for r in runs[0]["trace"] if r["dfc"] <= delta)
            seconds = [sum(r["wall_s"] for r in run["trace"] if r["superstep"] <= hit) for run in runs]
            out.append({"graph": name, "p": p, "delta": delta, "superstep": hit, "seconds": sum(seconds) / repeat, "local_s": sum(r["seed_s"] for r in runs) / repeat})
    return out


def w10_messages(spark, sf_dir) -> DataFrame:
    return stack([measures.messages(graph(spark, sf_dir, n, s, 6).edges).withColumn("graph", F.lit(n)) for n, s in GRAPHS.items()])


def w11_schemes(spark, sf_dir) -> DataFrame:
    """Cut, subgraphs and the seed's distance under each scheme and number of partitions."""
    out = []
    for scheme in ("range", "mod", "attr", "labelprop", "multilevel"):
        for p in (3, 6, 9):
            g = graph(spark, sf_dir, "lattice", scheme, p)
            d = measures.dfc(seed(g, "seed_sized"), reference(g)).first()[0]
            out.append(partition_report(g.vertices, g.edges, g.held(), scheme, p).withColumn("seed_dfc", F.lit(d)))
    return stack(out)


def w12_block_unit(spark, sf_dir) -> DataFrame:
    rows = []
    for name, scheme in GRAPHS.items():
        g = graph(spark, sf_dir, name, scheme, 6)
        for unit in ("component", "partition"):
            rows.append({"graph": name, "unit": unit, "blocks": g.n_blocks(unit=unit), "seed_dfc": measures.dfc(seed(g, "seed_sized", unit=unit), reference(g)).first()[0]})
    return frame(spark, rows, "graph string, unit string, blocks long, seed_dfc double")


def w13_weak_scaling(spark, sf_dirs: Sequence[str], ps: Sequence[int] = (1, 10, 100)) -> DataFrame:
    """The lattice at growing scale with partitions in proportion: supersteps, seconds, cut share."""
    rows = []
    for d, p in zip(sf_dirs, ps, strict=True):
        g = graph(spark, d, "lattice", "range", p)
        r = timed_run(g, "seed_sized", 0.001)
        cut = g.edges.agg(F.avg((F.col("src_pid") != F.col("dst_pid")).cast("double"))).first()[0]
        rows.append({"vertices": g.n, "p": p, "cut_share": cut, **r})
    return frame(spark, rows, "vertices long, p int, cut_share double, superstep int, seconds double, seed_s double")


def meta_report(g: RankGraph, method: str = "block_meta", updates: int = 9, **how) -> DataFrame:
    """Of the graph of subgraphs: blocks, edges, a diameter bound, and the block scores' L1 move at each update."""
    held = g.held(**how)
    links = transition(g, held, METHODS[method].spread)
    pairs = links.filter("src_block <> dst_block").select(F.col("src_block").alias("src"), F.col("dst_block").alias("dst")).cache()
    root = pairs.agg(F.min("src")).first()[0]
    diameter = measures.diameter_bound(pairs, root) if root is not None else 0
    before, moves = scores(g, method, updates_=0, **how), []
    for k in range(1, updates + 1):
        now = scores(g, method, updates_=k, **how)
        moves.append(before.join(now.withColumnRenamed("br", "after"), "block").agg(F.sum(F.abs(F.col("after") - F.col("br")))).first()[0])
        before = now
    base = {"blocks": g.n_blocks(**how), "meta_edges": pairs.count(), "diameter_at_least": diameter}
    return frame(g.spark, [base | {"update": k + 1, "l1_step": m} for k, m in enumerate(moves)], "update int, l1_step double, blocks long, meta_edges long, diameter_at_least int")


WORKLOADS = {f.__name__: f for f in (w1_graphs, w2_wobble, w3_native_against_plain, w4_all_methods, w5_hub, w6_seconds_all_methods, w7_seconds_to_each_threshold, w8_scaling, w9_phases, w10_messages, w11_schemes, w12_block_unit)}

__all__ = [*WORKLOADS, "WORKLOADS", "init_uniform", "meta_report", "w13_weak_scaling"]
