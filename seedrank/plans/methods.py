"""The seven methods as a grid: how block scores start, and how they spread."""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import blockphase, measures
from ..operators.whole import whole_plain, whole_run, whole_seeds, whole_traces, whole_vector
from ..session import cut
from .graph import RankGraph
from .iterate import Halt, superstep, traced, updates


@dataclass(frozen=True)
class MethodSpec:
    start: str | None
    spread: str | None

    @property
    def seed_superstep(self) -> int:
        """The superstep that leaves the vector the global phase goes on from: 1 for plain, 2 without a block phase, 11 with one."""
        return 1 if self.start is None else 2 if self.spread is None else 11


METHODS = {
    "plain": MethodSpec(None, None),
    "block_native": MethodSpec("uniform", "native"),
    "block_meta": MethodSpec("uniform", "meta"),
    "block_native_sized": MethodSpec("sized", "native"),
    "block_meta_sized": MethodSpec("sized", "meta"),
    "seed_uniform": MethodSpec("uniform", None),
    "seed_sized": MethodSpec("sized", None),
}
SEEDED = [m for m in METHODS if m != "plain"]
#: The settings of the local phase.
LOCAL = {"eps", "iters", "dangling", "unit"}
#: For `rank`: distances to the graph's own reference.
OWN = "own"
TRACE = "method string, superstep int, phase string, dfc double, l1_step double, linf_step double, wall_s double, msgs long"


def init_uniform(g: RankGraph) -> DataFrame:
    return g.vertices.select("id", F.lit(1.0 / max(1, g.n)).alias("pr"))


def transition(g: RankGraph, held: DataFrame, spread: str, multiplicity: bool = False) -> DataFrame:
    return blockphase.native_transition(held, g.walk) if spread == "native" else blockphase.meta_transition(held, g.edges, multiplicity)


def scores(g: RankGraph, method: str, *, updates_: int = 9, alpha: float = 0.85, meta_multiplicity: bool = False, meta_dangling: str = "drop", **how) -> DataFrame:
    """block, br of a seeded method at the end of its block phase."""
    spec, held = METHODS[method], g.held(**how)
    s = g.n_blocks(**how)
    start = blockphase.block_start(held, spec.start, g.n, s)
    if spec.spread is None or updates_ == 0:
        return start
    return blockphase.block_scores(start, transition(g, held, spec.spread, meta_multiplicity), s, alpha=alpha, updates=updates_, spread_lost=spec.spread == "meta" and meta_dangling == "spread")


def seed(g: RankGraph, method: str, **how) -> DataFrame:
    """id, pr: the vector a method's global phase starts from."""
    if method == "plain":
        return init_uniform(g)
    local = {k: v for k, v in how.items() if k in LOCAL}
    if method == "seed_sized":  # the local phase already knows each block's size, so there is nothing to join
        return g.held(**local).select("id", (F.col("lp") * F.col("size") / F.lit(g.n)).alias("pr"))
    if method == "seed_uniform":
        return g.held(**local).select("id", (F.col("lp") / F.lit(g.n_blocks(**local))).alias("pr"))
    return blockphase.distribute(g.held(**local), scores(g, method, **how))


@dataclass
class RankRun:
    ranks: DataFrame
    trace: list[dict] = field(default_factory=list)
    seed: DataFrame | None = None

    def trace_frame(self) -> DataFrame:
        rows = [tuple(r.get(c) for c in ("method", "superstep", "phase", "dfc", "l1_step", "linf_step", "wall_s", "msgs")) for r in self.trace]
        return self.ranks.sparkSession.createDataFrame(rows, TRACE)


def reference(g: RankGraph, supersteps: int = 100, alpha: float = 0.85) -> DataFrame:
    """id, ref: the plain vector at superstep 100, which is 99 updates; made once a graph."""
    memo = g.shared.setdefault("reference", {})
    if (supersteps, alpha) not in memo:
        k = supersteps - 1
        ranks = whole_plain(g.vertices, g.whole_links, g.directed, k, alpha) if g.in_one_task else updates(g, init_uniform(g), k, alpha=alpha)
        memo[supersteps, alpha] = cut(ranks.withColumnRenamed("pr", "ref"))
    return memo[supersteps, alpha]


def rank(g: RankGraph, method: str = "plain", halt: Halt | None = None, *, alpha: float = 0.85, ref: DataFrame | str | None = None, seed_ranks: DataFrame | None = None, every: int = 1, exchange: str | None = None, **how) -> RankRun:
    """Run a method until its halting rule. `every` supersteps share a job, and are looked at together.

    seed_ranks: a rank vector to go on from (a warm start) in place of the method's own seed.
    exchange: `edge` or `target` has the trace tell the messages between partitions of each superstep,
    one a cut edge, or one for all contributions of a partition to a target.
    ref: what distances are to; with OWN a graph that one task can hold is run there, the reference included, and
    the vectors are made once they are asked for.
    """
    halt = halt or Halt.fixed(30)
    if isinstance(ref, str):
        if seed_ranks is None and g.in_one_task and how.keys() <= LOCAL:
            return rank_whole(g, method, halt, alpha, every, exchange, how)
        ref = reference(g, alpha=alpha)
    began = time.time()
    start = cut((seed_ranks if seed_ranks is not None else seed(g, method, **how)).select("id", F.col("pr").alias(method)))
    at = METHODS[method].seed_superstep
    state = start.join(ref, "id", "left") if ref is not None else start.withColumn("ref", F.lit(None).cast("double"))
    first = state.agg(F.sum(F.abs(F.col(method) - F.col("ref")))).first()[0]
    spent = {"method": method, "superstep": at, "phase": "seed", "dfc": first, "l1_step": None, "linf_step": None, "wall_s": time.time() - began}
    # Without a block phase the seed is there as the local phase ends, which is superstep 1.
    trace = [spent | {"superstep": 1, "phase": "local"}, spent | {"wall_s": 0.0}] if at == 2 else [spent]
    if halt.kind == "fixed":
        every = max(every, min(8, halt.cap))
    end = traced(g, state, [method], at + 1, halt.cap, alpha=alpha, every=every, on_row=trace.append, stop=lambda: any(halt.met(r) for r in trace))
    if exchange is not None:
        between = g.messages["raw" if exchange == "edge" else "by_target"]
        for r in trace:
            r["msgs"] = between if r["phase"] == "global" else 0 if r["phase"] == "local" else None
    return RankRun(end.select("id", F.col(method).alias("pr")), trace, start.select("id", F.col(method).alias("pr")))


def rank_whole(g: RankGraph, method: str, halt: Halt, alpha: float, every: int, exchange: str | None, local: dict) -> RankRun:
    """`rank` in one task, with distances to the graph's own reference."""
    spec = METHODS[method]
    what = (g.vertices, g.whole_links, g.directed, spec.start, spec.spread)
    found = whole_run(*what, spec.seed_superstep, halt.met, halt.cap, alpha, local, every, exchange is not None)
    trace, steps = [], sum(r["phase"] == "global" for r in found)
    for r in found:
        sent = {"raw": r.pop("raw"), "by_target": r.pop("by_target")}
        trace.append({"method": method, **r})
        if exchange is not None:
            trace[-1]["msgs"] = sent["raw" if exchange == "edge" else "by_target"] if r["phase"] == "global" else 0 if r["phase"] == "local" else None
    return RankRun(whole_vector(*what, steps, alpha, local), trace, whole_vector(*what, 0, alpha, local))


def trace_all(g: RankGraph, methods: Sequence[str] = tuple(METHODS), last: int = 40, *, alpha: float = 0.85, distances: bool = True, **how) -> list[dict]:
    """The traces of several methods over supersteps 1..last.

    A graph that one task can hold is traced there; else vectors that are past their seed move in the same job.
    Without `distances` no reference is made, and dfc is null.
    """
    if g.in_one_task and how.keys() <= LOCAL:
        return trace_deals([g], methods, last, alpha=alpha, distances=distances, **how)[0]
    ref = reference(g, alpha=alpha) if distances else g.vertices.select("id", F.lit(None).cast("double").alias("ref"))
    rows: list[dict] = []
    by_seed: dict[int, list[str]] = {}
    for m in methods:
        by_seed.setdefault(METHODS[m].seed_superstep, []).append(m)
        rows += early_rows(g, m, ref, alpha=alpha, **how)
    state, moving, last_done = ref, [], 0
    for at in sorted(by_seed):
        if moving and at > last_done + 1:
            state = traced(g, state, moving, last_done + 1, min(last, at), alpha=alpha, on_row=rows.append)
        elif moving:
            state = traced(g, state, moving, last_done + 1, at, alpha=alpha, on_row=rows.append)
        for m in by_seed[at]:
            s = seed(g, m, **how).select("id", F.col("pr").alias(m))
            state = state.join(s, "id")
        state = cut(state)
        moving += by_seed[at]
        last_done = at
    if last > last_done:
        traced(g, state, moving, last_done + 1, last, alpha=alpha, on_row=rows.append)
    return sorted((r for r in rows if r["superstep"] <= last), key=lambda r: (r["method"], r["superstep"]))


def trace_deals(graphs: Sequence[RankGraph], methods: Sequence[str] = tuple(METHODS), last: int = 40, *, alpha: float = 0.85, distances: bool = True, **how) -> list[list[dict]]:
    """`trace_all` for each of several deals of one graph; in one task, if it can hold the graph with them."""
    first = graphs[0]
    if not (all(g.shared is first.shared and g.in_one_task for g in graphs) and how.keys() <= LOCAL):
        return [trace_all(g, methods, last, alpha=alpha, distances=distances, **how) for g in graphs]
    found = whole_traces([g.vertices for g in graphs], first.whole_links, first.directed, {m: (METHODS[m].start, METHODS[m].spread) for m in methods}, last, alpha, how, distances=distances)
    return [sorted((r for r in rows if r["superstep"] <= last), key=lambda r: (r["method"], r["superstep"])) for rows in found]


def seed_distances(cases: Sequence[tuple[RankGraph, dict]], alpha: float = 0.85) -> list[dict]:
    """For deals of one graph, each with its local phase: blocks, seed_dfc (seed_sized to the reference) and cut_share."""
    graphs = list({id(g): g for g, _ in cases}.values())
    first = graphs[0]
    if all(g.shared is first.shared and g.in_one_task for g in graphs) and all(how.keys() <= LOCAL for _, how in cases):
        return whole_seeds([g.vertices for g in graphs], first.whole_links, first.directed, [(graphs.index(g), how) for g, how in cases], alpha)
    cutting = F.avg((F.col("src_pid") != F.col("dst_pid")).cast("double"))
    return [{"blocks": g.n_blocks(**how), "seed_dfc": measures.dfc(seed(g, "seed_sized", **how), reference(g, alpha=alpha)).first()[0], "cut_share": g.edges.agg(cutting).first()[0]} for g, how in cases]


def early_rows(g: RankGraph, method: str, ref: DataFrame, *, alpha: float = 0.85, **how) -> list[dict]:
    """Distance to the reference before the global phase: local rank times the block score of that superstep."""
    spec = METHODS[method]

    def row(superstep: int, phase: str, vector: DataFrame) -> dict:
        dfc = vector.join(ref, "id").agg(F.sum(F.abs(F.col("pr") - F.col("ref")))).first()[0]
        return {"method": method, "superstep": superstep, "phase": phase, "dfc": dfc, "l1_step": None, "linf_step": None, "wall_s": None}

    if spec.start is None:
        return [row(1, "seed", init_uniform(g))]
    if spec.spread is None:
        s = row(2, "seed", seed(g, method, **how))
        return [s | {"superstep": 1, "phase": "local"}, s]
    local = {k: v for k, v in how.items() if k in LOCAL}
    held, S = g.held(**local), g.n_blocks(**local)
    # All ten block vectors side by side, then one pass over the vertices.
    links = transition(g, held, spec.spread)
    state = blockphase.block_start(held, spec.start, g.n, S).withColumnRenamed("br", "b0")
    links = cut(links.union(state.select(F.col("block").alias("src_block"), F.col("block").alias("dst_block"), F.lit(None).cast("double").alias("w"))))
    own = F.col("w").isNull()
    for k in range(1, 10):
        earlier = [f"b{i}" for i in range(k)]
        new = state.join(links, state["block"] == links["src_block"]).groupBy("dst_block").agg(F.sum(F.col(f"b{k - 1}") * F.coalesce("w", F.lit(0.0))).alias("s"), *[F.max(F.when(own, F.col(b))).alias(b) for b in earlier])
        state = new.select(F.col("dst_block").alias("block"), *earlier, (F.lit(alpha) * F.col("s") + F.lit((1 - alpha) / S)).alias(f"b{k}"))
        if k % 5 == 0:
            state = cut(state)
    wide = held.select("id", "block", "lp").join(state, "block").join(ref, "id")
    got = wide.agg(*[F.sum(F.abs(F.col("lp") * F.col(f"b{k}") - F.col("ref"))).alias(f"d{k}") for k in range(10)]).first()
    base = {"method": method, "l1_step": None, "linf_step": None, "wall_s": None}
    return [base | {"superstep": 1, "phase": "local", "dfc": got["d0"]}] + [base | {"superstep": 2 + k, "phase": "block", "dfc": got[f"d{k}"]} for k in range(10)]


__all__ = ["METHODS", "OWN", "SEEDED", "Halt", "MethodSpec", "RankRun", "init_uniform", "rank", "reference", "scores", "seed", "seed_distances", "superstep", "trace_all", "trace_deals", "transition"]
