"""The superstep loop: any number of rank vectors over one graph, moved together.

A superstep joins the vectors to the edges laid out by source and sums by target:
one shuffle, whatever the number of vectors. Lineage is cut every few
supersteps; measures ride along as observed metrics of the same jobs.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..session import cut
from .graph import RankGraph


def superstep(graph: RankGraph, state: DataFrame, moving: Sequence[str], *, alpha: float = 0.85, carried: Sequence[str] = (), jump: str | None = None, lost: dict[str, float] | None = None) -> DataFrame:
    """One update of the vectors in `moving`; `carried` columns stay with their vertex. before_<vector> is the value it had."""
    n, own = max(1, graph.n), F.col("src") == F.col("dst")
    sums = [F.sum(F.col(m) * F.col("w")).alias(m) for m in moving]
    kept = [F.max(F.when(own, F.col(m))).alias(f"before_{m}") for m in moving] + [F.max(F.when(own, F.col(c))).alias(c) for c in carried]
    new = graph.meet(state).groupBy("dst").agg(*sums, *kept)
    base = F.lit((1 - alpha) / n) if jump is None else F.lit(1 - alpha) * F.col(jump)
    spread = lambda m: F.lit((lost or {}).get(m, 0.0) / n)
    return new.select(F.col("dst").alias("id"), *[(F.lit(alpha) * (F.col(m) + spread(m)) + base).alias(m) for m in moving], *[f"before_{m}" for m in moving], *carried)


def updates(graph: RankGraph, start: DataFrame, k: int, *, alpha: float = 0.85, dangling: str = "drop", jump: DataFrame | None = None, every: int = 10) -> DataFrame:
    """id, pr after k updates of the vector `pr`."""
    state, carried = start.select("id", "pr"), []
    if jump is not None:
        state = state.join(jump.select("id", F.col("weight").alias("jump")), "id", "left").select("id", "pr", F.coalesce("jump", F.lit(0.0)).alias("jump"))
        carried = ["jump"]
    lose = dangling == "spread" and not graph.dangling.isEmpty()
    for i in range(1, k + 1):
        lost = {}
        if lose:
            lost = {"pr": state.join(graph.dangling, "id", "left_semi").agg(F.sum("pr")).first()[0] or 0.0}
        state = superstep(graph, state, ["pr"], alpha=alpha, carried=carried, jump="jump" if carried else None, lost=lost).drop("before_pr")
        if lose or (i % every == 0 and i < k):
            state = cut(state)
    return state.select("id", "pr")


def pushed_updates(graph: RankGraph, k: int, below: float, *, alpha: float = 0.85, every: int = 5) -> tuple[DataFrame, list[int]]:
    """k updates of plain in which only news is sent, and the number of edges it went over at each update.

    A vertex that has moved by `below` or more since it last spoke sends the difference;
    each sums up what it has been told. So settled parts of the graph send nothing, and no
    vertex's told value is ever further off than `below`.
    """
    n = max(1, graph.n)
    state = graph.vertices.join(graph.degree, F.col("id") == F.col("src"), "left").select("id", F.coalesce("deg", F.lit(0)).alias("deg"), F.lit(1.0 / n).alias("pr"), F.lit(0.0).alias("told"), F.lit(0.0).alias("heard"))
    sent, counted = [], []
    for i in range(1, k + 1):
        speaks = F.lit(True) if i == 1 else F.abs(F.col("pr") - F.col("told")) >= below
        news = state.filter(speaks).select("id", (F.col("pr") - F.col("told")).alias("news"))
        heard = graph.meet(news).filter("src <> dst").groupBy("dst").agg(F.sum(F.col("news") * F.col("w")).alias("more"))
        both = state.join(heard, F.col("id") == F.col("dst"), "left")
        heard_now = F.col("heard") + F.coalesce("more", F.lit(0.0))
        said = F.when(speaks, F.col("deg")).otherwise(0).alias(f"sent_{i}")
        state = both.select("id", "deg", (F.lit(alpha) * heard_now + F.lit((1 - alpha) / n)).alias("pr"), F.when(speaks, F.col("pr")).otherwise(F.col("told")).alias("told"), heard_now.alias("heard"), *counted, said)
        counted.append(f"sent_{i}")
        if i % every == 0 or i == k:
            state = cut(state)
            sent += [x or 0 for x in state.agg(*[F.sum(c) for c in counted]).first()]
            state, counted = state.drop(*counted), []
    return state.select("id", "pr"), sent


@dataclass(frozen=True)
class Halt:
    """When a run ends: a fixed number of supersteps, or a measure at or under a limit; `cap` bounds all of them."""

    kind: str
    limit: float
    cap: int = 500

    @staticmethod
    def fixed(supersteps: int) -> Halt:
        return Halt("fixed", supersteps, supersteps)

    @staticmethod
    def l1(eps: float, cap: int = 500) -> Halt:
        return Halt("l1_step", eps, cap)

    @staticmethod
    def linf(eps: float, cap: int = 500) -> Halt:
        return Halt("linf_step", eps, cap)

    @staticmethod
    def dfc(delta: float, cap: int = 500) -> Halt:
        return Halt("dfc", delta, cap)

    def met(self, row: dict) -> bool:
        return row["superstep"] >= self.cap or (self.kind != "fixed" and row[self.kind] is not None and row[self.kind] <= self.limit)


def traced(graph: RankGraph, state: DataFrame, moving: Sequence[str], first: int, last: int, *, alpha: float = 0.85, every: int = 4, on_row: Callable[[dict], None], stop: Callable[[], bool] = lambda: False) -> DataFrame:
    """Supersteps first..last of all vectors (columns of `state` beside `ref`, or null where there is no reference).

    Each superstep's distance to the reference, L1 and largest move are observed
    in the job that cuts it; on_row gets a row for each vector and superstep.
    """
    s = first
    while s <= last and not stop():
        began, watched = time.time(), []
        for k in range(s, min(last, s + every - 1) + 1):
            state = superstep(graph, state, moving, alpha=alpha, carried=["ref"])
            ask = []
            for m in moving:
                move = F.abs(F.col(m) - F.col(f"before_{m}"))
                ask += [F.sum(F.abs(F.col(m) - F.col("ref"))).alias(f"dfc_{m}"), F.sum(move).alias(f"l1_{m}"), F.max(move).alias(f"linf_{m}")]
            seen = Observation(f"s{k}-{time.time_ns()}")
            state = state.observe(seen, *ask).drop(*[f"before_{m}" for m in moving])
            watched.append((k, seen))
        state = cut(state)
        spent = (time.time() - began) / len(watched)
        for k, seen in watched:
            got = seen.get
            for m in moving:
                on_row({"method": m, "superstep": k, "phase": "global", "dfc": got[f"dfc_{m}"], "l1_step": got[f"l1_{m}"], "linf_step": got[f"linf_{m}"], "wall_s": spent})
        s = watched[-1][0] + 1
    return state
