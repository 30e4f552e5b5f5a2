"""A multilevel partitioner: coarsen, cut the small graph on the driver, refine on the way back.

Coarsening: at each level a hash makes about half of the vertices centres, and each of
the others goes to the centre it has the heaviest edge to, as far as the centre has
room (accepted by a hash in proportion, so no centre's followers are ever gathered).
Vertices left without any edge are put together by a hash, which cuts nothing.

The coarsest graph has at most some `coarse_to` vertices, whatever the input. It is cut in
two by the second eigenvector of its Laplacian, by weight, and each half again, in
proportion to the parts it must give; vertices then move one by one where that cuts less.

Refining: at every level back to the input, vertices that would cut less in another
part move there, in even rounds upwards only and in odd ones downwards, so that
neighbours do not swap places, and as far as a part has room.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import Scratch, free_shuffles


def share(c: Column, salt: int) -> Column:
    return F.shiftrightunsigned(F.xxhash64(c, F.lit(salt)), 11) / F.lit(float(1 << 53))


def coarsened(nodes: DataFrame, links: DataFrame, room: float, level: int, bins: int, scratch: Scratch) -> tuple[DataFrame, DataFrame, DataFrame]:
    """id, up (its coarse vertex) of every vertex, and the coarse nodes (id, w) and links (src, dst, w)."""
    centre = lambda c: share(c, level) < 0.5
    heaviest = F.max(F.struct("w", F.xxhash64("src", "dst", F.lit(level)).alias("tie"), F.col("dst").alias("to"))).alias("best")
    wish = links.filter(~centre(F.col("src")) & centre(F.col("dst"))).groupBy(F.col("src").alias("id")).agg(heaviest).select("id", F.col("best.to").alias("to"))
    wish = wish.join(nodes, "id").filter(F.col("w") <= room / 2)
    load = wish.groupBy("to").agg(F.sum("w").alias("asked")).join(nodes.select(F.col("id").alias("to"), F.col("w").alias("own")), "to")
    taken = wish.join(load, "to").filter(share(F.col("id"), level + 1000) * F.col("asked") <= F.lit(room) - F.col("own")).select("id", "to")
    loose = nodes.join(links.select(F.col("src").alias("id")).distinct(), "id", "left_anti").filter(F.col("w") <= room / 2)
    bin_ = F.pmod(F.xxhash64("id", F.lit(level)), F.lit(bins))
    heads = loose.groupBy(bin_.alias("bin")).agg(F.min("id").alias("head"))
    put = loose.withColumn("bin", bin_).join(heads, "bin").select("id", F.col("head").alias("to"))
    moved = taken.union(put)
    up = scratch.put(nodes.join(moved, "id", "left").select("id", "w", F.coalesce("to", "id").alias("up")))
    above = scratch.put(up.groupBy("up").agg(F.sum("w").alias("w")).select(F.col("up").alias("id"), "w"))
    a, b = up.select(F.col("id").alias("src"), F.col("up").alias("a")), up.select(F.col("id").alias("dst"), F.col("up").alias("b"))
    joined = links.join(a, "src").join(b, "dst").filter("a <> b").groupBy("a", "b").agg(F.sum("w").alias("w"))
    return up.select("id", "up"), above, scratch.put(joined.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w"))


def halves(weight: np.ndarray, matrix: np.ndarray, at: float) -> np.ndarray:
    """Which vertices are in the upper part, when the lower is to have `at` of the weight: an order by the second eigenvector, cut where it cuts least near there."""
    n = len(weight)
    degree = matrix.sum(axis=1)
    scale = 1 / np.sqrt(np.maximum(degree, 1e-9))
    laplacian = matrix * -scale[:, None]
    laplacian *= scale
    laplacian[np.diag_indices(n)] += degree > 0
    vector = np.linalg.eigh(laplacian)[1][:, :4].copy()
    del laplacian
    # Of several components each has an eigenvalue of zero: the vectors together, with falling say, order them too.
    order = np.lexsort(tuple(np.round(vector[:, i] * scale, 9) for i in range(min(3, n - 1), 0, -1))) if n > 1 else np.zeros(1, dtype=int)
    reach = np.cumsum(weight[order]) / max(weight.sum(), 1e-9)
    inside = matrix[np.ix_(order, order)]
    # Weight of links from the first k to the rest, for every k.
    cut = np.cumsum(inside.sum(axis=1)) - 2 * np.cumsum(np.tril(inside, -1).sum(axis=1) + np.diag(inside) / 2)
    near = np.abs(reach - at) <= max(0.02, np.abs(reach - at).min() + 1e-12)
    k = np.flatnonzero(near)[np.argmin(cut[near])]
    upper = np.ones(n, dtype=bool)
    upper[order[: k + 1]] = False
    return upper


def cut_small(weight: np.ndarray, a: np.ndarray, b: np.ndarray, w: np.ndarray, p: int, slack: float) -> np.ndarray:
    """Parts 0 to p - 1 of a small graph: halves of halves, then single moves that cut less."""
    n = len(weight)
    matrix = np.zeros((n, n))
    np.add.at(matrix, (a, b), w)
    part = np.zeros(n, dtype=np.int64)
    work = [(np.arange(n), 0, p)]
    while work:
        rows, first, parts = work.pop()
        if parts == 1 or len(rows) < 2:
            part[rows] = first
            continue
        upper = halves(weight[rows], matrix[np.ix_(rows, rows)], (parts // 2) / parts)
        work += [(rows[~upper], first, parts // 2), (rows[upper], first + parts // 2, parts - parts // 2)]
    load = np.bincount(part, weights=weight, minlength=p)
    room = slack * weight.sum() / p
    to = np.zeros((n, p))
    for q in range(p):
        to[:, q] = matrix[:, part == q].sum(axis=1)
    for _ in range(20):
        moved = False
        for i in np.argsort(-(to.max(axis=1) - to[np.arange(n), part]), kind="stable"):
            best = np.where(load + weight[i] <= room, to[i], -1.0)
            best[part[i]] = to[i, part[i]]
            q = int(best.argmax())
            if best[q] > to[i, part[i]]:
                old = part[i]
                load[old] -= weight[i]
                load[q] += weight[i]
                to[:, old] -= matrix[:, i]
                to[:, q] += matrix[:, i]
                part[i], moved = q, True
        if not moved:
            break
    return part


def refined(nodes: DataFrame, links: DataFrame, placed: DataFrame, total: float, p: int, slack: float, rounds: int, scratch: Scratch) -> DataFrame:
    """placed (id, pid) after some rounds of moves that cut less."""
    room = slack * total / p
    for k in range(rounds):
        load = placed.join(nodes, "id").groupBy("pid").agg(F.sum("w").alias("load"))  # p rows
        pull = links.join(placed, links["dst"] == placed["id"]).groupBy("src", "pid").agg(F.sum("w").alias("pull"))
        own = placed.select(F.col("id").alias("src"), F.col("pid").alias("here"))
        way = F.col("pid") > F.col("here") if k % 2 == 0 else F.col("pid") < F.col("here")
        stay = F.coalesce(F.sum(F.when(F.col("pid") == F.col("here"), F.col("pull"))), F.lit(0.0)).alias("stay")
        best = F.max(F.when(way, F.struct("pull", F.col("pid").alias("to")))).alias("best")
        wish = pull.join(own, "src").groupBy("src").agg(stay, best).filter("best.pull > stay").select(F.col("src").alias("id"), F.col("best.to").alias("to")).join(nodes, "id")
        asked = wish.groupBy("to").agg(F.sum("w").alias("asked")).join(load.withColumnRenamed("pid", "to"), "to", "left")  # p rows
        free = wish.join(F.broadcast(asked), "to").filter(share(F.col("id"), 77 + k) * F.col("asked") <= F.greatest(F.lit(room) - F.coalesce("load", F.lit(0.0)), F.lit(0.0))).select("id", "to")
        placed = scratch.put(placed.join(free, "id", "left").select("id", F.coalesce("to", "pid").alias("pid")))
    return placed


def multilevel(vertices: DataFrame, edges: DataFrame, p: int, *, coarse_to: int = 1500, slack: float = 1.05, rounds: int = 4, most_levels: int = 60) -> DataFrame:
    """id, pid of every vertex (edges: src, dst in both directions)."""
    spark = vertices.sparkSession
    scratch = Scratch(spark, "multilevel")
    nodes = scratch.put(vertices.select("id", F.lit(1.0).alias("w")))
    links = scratch.put(edges.select("src", "dst", F.lit(1.0).alias("w")))
    n = total = nodes.count()
    levels = []
    while n > coarse_to and len(levels) < most_levels:
        up, above, joined = coarsened(nodes, links, max(2.0, total / (20 * p)), len(levels), max(1, coarse_to // 8), scratch)
        levels.append((nodes, links, up))
        free_shuffles(spark)
        nodes, links, before, n = above, joined, n, above.count()
        if n > 0.99 * before:
            break
    if n <= 4 * coarse_to:
        # Bounded by coarse_to; links may be up to its square, so they come as arrays and never as rows.
        small, joints = nodes.orderBy("id").toArrow(), links.toArrow()
        ids, heads, tails, w = (t.column(c).to_numpy() for t, c in ((small, "id"), (joints, "src"), (joints, "dst"), (joints, "w")))
        part = cut_small(small.column("w").to_numpy(), np.searchsorted(ids, heads), np.searchsorted(ids, tails), w, p, slack) if len(ids) else []
        placed = spark.createDataFrame([(int(i), int(q)) for i, q in zip(ids, part, strict=True)], "id long, pid int")
    else:  # nothing to coarsen along: a hash, and what refining can make of it
        placed = nodes.select("id", F.pmod(F.xxhash64("id"), F.lit(p)).cast("int").alias("pid"))
    placed = scratch.put(placed)
    for nodes, links, up in reversed(levels):
        below = scratch.put(up.join(placed.withColumnRenamed("id", "up"), "up").select("id", "pid"))
        placed = refined(nodes, links, below, float(total), p, slack, rounds, scratch)
        free_shuffles(spark)
    return placed
