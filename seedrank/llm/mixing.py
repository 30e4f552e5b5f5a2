"""Mixing sources to target weights by balanced (cube-method) sampling.

A source that may give `target` of its `source_size` words gives every document
floor(target / source_size) times, and the fraction left over is the inclusion
probability of one copy more. Which documents get it is decided by the cube
method: the vector of probabilities walks inside the unit cube along the null
space of the balancing constraints (number of documents, number of words), so
that both totals stay as they are while documents settle at 0 or 1 one by one.
With two constraints a flight ends with at most two documents unsettled.

The flight runs in chunks of a source of about `chunk_rows` documents, dealt by
a hash of the id, so a source with a third of all rows is many tasks. What each
chunk leaves unsettled goes on to the next, some hundred times smaller, flight;
the last one has one chunk a source, and its two documents or so are landed by
choosing, of all their settlements, the one that misses the balance least, and by
at most one exchange of a settled document.

Defined results. Null texts have no words; null sources are one source, the last
in order; a source without words gives nothing (target 0, taken 0). Rows
with equal ids are units of their own. Reruns agree, whatever the partitioning.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import cut
from .common import WORD, row_key

EPS = 1e-9


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: Sequence[float], share: float, repeats: float) -> DataFrame:
    """source, source_size, n_left, target of each source (one row a source, so one task holds them).

    Water-filling without a loop: in order of cap per weight, sources fill up from
    the front; the level is what is left of the budget per weight of those behind.
    """
    order = W.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    weighed = sizes.withColumn("weight", F.element_at(cycle, ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int")))
    weighed = weighed.withColumn("cap", F.col("source_size") * F.lit(float(repeats)))
    everything = W.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    total = F.sum("source_size").over(everything) * F.lit(float(share))
    fill = W.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before = fill.rowsBetween(W.unboundedPreceding, -1)
    after = fill.rowsBetween(W.currentRow, W.unboundedFollowing)
    level = weighed.withColumn("level", (total - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after))
    # The first source whose cap is above its level sets the level for itself and all behind it.
    open_ = F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.col("level"))
    level = level.withColumn("final", F.first(open_, ignorenulls=True).over(fill.rowsBetween(W.unboundedPreceding, W.currentRow)))
    return level.select("source", "source_size", "n_left", F.coalesce(F.least("cap", F.col("final") * F.col("weight")), F.col("cap")).alias("target"))


def fly(prob: np.ndarray, size: np.ndarray, rng_start: int) -> np.ndarray:
    """One flight in the given order, in place of a copy: totals of 1 and of size are kept."""
    p = prob.copy()
    rng = np.random.default_rng(rng_start)
    draws = rng.random(len(p) + 3).tolist()
    live: list[int] = []
    values, sizes = p.tolist(), size.tolist()
    for i in range(len(values)):
        if not EPS < values[i] < 1 - EPS:
            values[i] = round(values[i])
            continue
        live.append(i)
        while len(live) == 3:
            a, b, c = live
            u = (sizes[c] - sizes[b], sizes[a] - sizes[c], sizes[b] - sizes[a])
            if u == (0, 0, 0):
                u = (1, -1, 0)
            up = down = float("inf")
            for j, d in zip(live, u, strict=True):
                if d > 0:
                    up, down = min(up, (1 - values[j]) / d), min(down, values[j] / d)
                elif d < 0:
                    up, down = min(up, values[j] / -d), min(down, (1 - values[j]) / -d)
            go = up if draws[i] * (up + down) < down else -down
            for j, d in zip(live, u, strict=True):
                values[j] += go * d
                if values[j] < EPS:
                    values[j] = 0.0
                elif values[j] > 1 - EPS:
                    values[j] = 1.0
            live = [j for j in live if 0 < values[j] < 1]
    return np.array(values)


def land(prob: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Settle the few that are left: the choice that misses the words least, then the number of documents.

    Where large documents are left the best choice can still miss by half of one;
    then the settled document of the chunk whose size is nearest to the miss changes sides.
    """
    p = prob.copy()
    at = np.flatnonzero((p > 0) & (p < 1))
    if len(at):
        left = p[at]
        miss = lambda s: (round(abs(float(((np.array(s) - left) * size[at]).sum())), 6), abs(float((np.array(s) - left).sum())), s)
        p[at] = min(product((0.0, 1.0), repeat=len(at)), key=miss)
        over = float(((p[at] - left) * size[at]).sum())
        others = np.flatnonzero(p == (1.0 if over > 0 else 0.0))
        if len(others):
            best = others[np.argmin(np.abs(size[others] - abs(over)))]
            if abs(size[best] - abs(over)) < abs(over):
                p[best] = 1.0 - p[best]
    return p


def settle(units: DataFrame, largest: int, chunk_rows: int, seed: int) -> DataFrame:
    """units, with key, source, size, prob and n_left (rows of the source): prob becomes 0 or 1 in every row."""
    columns, done, level = units.columns, None, 0
    while True:
        chunks = F.greatest(F.ceil(F.col("n_left") / chunk_rows), F.lit(1))
        dealt = units.withColumn("chunks", chunks).withColumn("h", F.xxhash64("key", "size", F.lit(seed + level)))
        dealt = dealt.withColumn("chunk", F.pmod("h", F.col("chunks")))

        def flight(g: pd.DataFrame) -> pd.DataFrame:
            g = g.sort_values(["size", "h"], ascending=[False, True], kind="stable")  # large ones first: what is left to land is small
            size = g["size"].to_numpy()
            chunks = int(g["chunks"].iloc[0])
            p = fly(g["prob"].to_numpy(), size, seed + 31 * level + int(size.sum()) % 1_000_003)
            return g.assign(prob=land(p, size) if chunks == 1 else p, n_left=2 * chunks)[columns]

        flown = cut(dealt.groupBy("source", "chunk").applyInPandas(flight, units.schema))
        settled = F.col("prob").isin(0.0, 1.0)
        done = flown.filter(settled) if done is None else done.union(flown.filter(settled))
        if largest <= chunk_rows:
            return done
        units, largest, level = flown.filter(~settled), 2 * -(-largest // chunk_rows), level + 1


def mix_sources(docs: DataFrame, *, key: str = "doc_id", text: str = "text", source: str = "source", weights: Sequence[float] = (5, 2, 1), share: float = 1.5, repeats: float = 2.0, chunk_rows: int = 1024, seed: int = 17) -> DataFrame:
    """key, size, source_size, target, copies, taken of every row. Sources weigh `weights`, repeating, by code point, null last."""
    slim = cut(docs.select(F.col(key).alias("key"), F.col(source).alias("source"), word_count(F.col(text)).alias("size")))
    sizes = slim.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_left"))
    targets = cut(source_targets(sizes, weights, share, repeats))
    largest = targets.agg(F.max("n_left")).first()[0] or 0
    # One row a source: Spark broadcasts it while it is under the session's threshold and shuffles it beyond.
    rated = slim.join(targets.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s")), "left").drop("s")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    rated = rated.withColumn("whole", F.floor(rate + EPS)).withColumn("prob", F.greatest(rate - F.col("whole"), F.lit(0.0)))
    copies = F.col("whole") + F.col("prob").cast("long")
    return settle(rated, largest, chunk_rows, seed).select(F.col("key").alias(key), "size", "source_size", "target", copies.alias("copies"), (copies * F.col("size")).alias("taken"))


def mixed_rows(docs: DataFrame, *, key: str = "doc_id", **options) -> DataFrame:
    """The rows of the mix themselves: each as often as it is taken, with the columns of `docs`.

    Rows with null keys or one key are told apart; rows alike in every column are
    drawn one by one and come back as often as all of them together are taken.
    """
    named = docs.withColumn("__row", row_key(docs, key))
    taken = mix_sources(named, **{**options, "key": "__row"}).groupBy("__row").agg(F.sum("copies").alias("__copies")).filter("__copies > 0")
    kept = named.join(taken, "__row").dropDuplicates(["__row"])
    return kept.withColumn("__n", F.explode(F.sequence(F.lit(1), F.col("__copies").cast("int")))).select(docs.columns)
