"""Exact top-k by inner product: a KD-tree for each shard of the vectors.

Vectors become integers, floor(scale * x), and are dealt to shards of about
`shard_rows` by where they lie: median splits of a bounded sample (`sample_rows`) route
every row to a cell, and cells that hold more than a shard (one vector may stand in
a third of all rows) are dealt out further by row. A shard's task builds a KD-tree by median
splits on the widest side of the tight bounding box, down to leaves of `leaf` vectors.
The largest inner product a query can have with anything in a box is the sum over
dimensions of the larger of q*low and q*high; each query walks the tree best bound
first and stops when the best bound left falls below the kth score it already has.

Every query first asks the shard it lies in. The kth score found there is a true lower
bound and travels with it: the query goes on to those shards only whose root box can
reach it, with that score as its floor. Root boxes are met in pages of `page_shards`,
so nothing is broadcast that grows with the table, and a shard travels once for every
`group_queries` queries of the table.

Scores are exact: float64 products are used only while every sum and key stays
below 2**62, Python integers beyond.

Defined results. Vectors that are null or hold null, NaN or infinite components
take no part, on either side, nor do rows of null id. Vectors of different lengths do not meet.
Scores beyond 64 bits are the largest (smallest) there is and rank as that. Rows
with the query's id are the query's own and no candidates. Ties go to the
smaller id. As in the SQL each row counts: a vector that stands in several rows takes
so many ranks, and a query id that stands in several rows ranks the results of all of them.
An empty table, or one without queries, gives no row. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import Scratch
from .common import hash_share

LEAST, MOST = -(1 << 63), (1 << 63) - 1


class ShardTree:
    """Median splits with tight boxes over integer vectors. Node i has its rows in order[begin[i]:end[i]]; left[i] is 0 for a leaf."""

    def __init__(self, vectors: np.ndarray, leaf: int):
        self.order = np.arange(len(vectors))
        self.begin, self.end, self.left, self.right, low, high = [], [], [], [], [], []
        work = [(0, len(vectors), -1, 0)] if len(vectors) else []
        while work:
            a, z, parent, side = work.pop()
            part, node = vectors[self.order[a:z]], len(self.begin)
            low.append(part.min(axis=0))
            high.append(part.max(axis=0))
            for x, v in ((self.begin, a), (self.end, z), (self.left, 0), (self.right, 0)):
                x.append(v)
            if parent >= 0:
                (self.right if side else self.left)[parent] = node
            spread = high[-1] - low[-1]
            if z - a > leaf and spread.any():
                d, m = int(spread.argmax()), (z - a) // 2
                self.order[a:z] = self.order[a:z][np.argpartition(part[:, d], m)]
                work += [(a, a + m, node, 0), (a + m, z, node, 1)]
        self.low, self.high = np.array(low), np.array(high)

    def upper(self, queries: np.ndarray, nodes: np.ndarray | list[int]) -> np.ndarray:
        """queries x nodes: the largest inner product each query can have inside each node's box."""
        return reach(queries, self.low[nodes], self.high[nodes])


def reach(queries: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    return np.maximum(queries, 0) @ high.T + np.minimum(queries, 0) @ low.T


def saturated(scores: np.ndarray) -> np.ndarray:
    """Scores beyond 64 bits become the ends of their range."""
    return scores if scores.dtype != object else np.minimum(np.maximum(scores, LEAST), MOST)


@dataclass
class Found:
    row: np.ndarray  # of the query
    id: np.ndarray
    score: np.ndarray
    visited: int  # nodes, over all queries


def search_shard(ids: np.ndarray, vectors: np.ndarray, q_ids: np.ndarray, queries: np.ndarray, floor: np.ndarray, k: int, leaf: int) -> Found:
    """Up to k best of the shard for each query, but for those surely under the query's floor."""
    widest = max(abs(int(x)) for part in (vectors, queries) for x in (part.min(initial=0), part.max(initial=0)))
    exact = widest * widest * max(1, vectors.shape[1]) < 1 << 46 and len(ids) < 1 << 16
    kind = np.float64 if exact else object
    by_id = np.argsort(ids, kind="stable")
    ids, v, q = ids[by_id], vectors[by_id].astype(kind), queries.astype(kind)
    tree = ShardTree(v, leaf)
    n, nodes = len(q), len(tree.begin)
    # A key orders by score and then by smaller id: score * unit + (unit - 1 - rank of the id in the shard).
    unit = 1 << 16 if exact else len(ids)
    nothing = -(1 << 62) if exact else -(1 << 400)  # under every key
    best = np.full((n, k), nothing, dtype=np.int64 if exact else object)
    own = {int(i): j for j, i in enumerate(q_ids)}
    owned = np.array([int(i) in own for i in ids], dtype=bool)
    floor = floor.astype(kind)
    # Each query's queue: the bound of every node it has met and not yet opened.
    closed = -np.inf if exact else -(1 << 399)
    queue = np.full((n, nodes), closed, dtype=kind)
    live, visited = np.arange(n), 0
    if nodes:
        queue[:, :1] = saturated(tree.upper(q, [0]))
    while len(live) and nodes:
        node = queue[live].argmax(axis=1)
        bound, kth = queue[live, node], best[live].min(axis=1)
        keep = (bound > closed) & (bound >= floor[live]) & ((kth == nothing) | (bound >= kth // unit))
        live, node = live[keep], node[keep]  # the best bound left is too low: done
        queue[live, node] = closed
        visited += len(live)
        for f in np.unique(node):
            who = live[node == f]
            if tree.left[f]:
                below = [tree.left[f], tree.right[f]]
                queue[np.ix_(who, below)] = saturated(tree.upper(q[who], below))
                continue
            rows = tree.order[tree.begin[f] : tree.end[f]]
            score = saturated(q[who] @ v[rows].T)
            key = (score.astype(np.int64) if exact else score) * unit + (unit - 1) - rows[None, :]
            for c in np.flatnonzero(owned[rows]):
                key[q_ids[who] == ids[rows[c]], c] = nothing
            both = np.concatenate([best[who], key], axis=1)
            best[who] = np.partition(both, both.shape[1] - k, axis=1)[:, -k:] if exact else np.sort(both, axis=1)[:, -k:]
    row, col = np.nonzero(best != nothing)
    key = best[row, col]
    score, rank = key // unit, unit - 1 - key % unit
    ok = score >= floor[row]
    return Found(row[ok], ids[rank[ok].astype(np.int64)], score[ok].astype(np.int64), visited)


def finite(vector: Column) -> Column:
    return vector.isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))


def split_cells(sample: np.ndarray, cells: int) -> list[tuple[int, float, int, int]]:
    """Median splits of a sample into about `cells` cells: (side, value, below or at, above) by node; a side of -1 is a cell, its number in the third place."""
    nodes: list = [None]
    work, made = [(np.arange(len(sample)), max(1, cells), 0)], 0
    while work:
        rows, want, at = work.pop()
        spread = sample[rows].max(axis=0) - sample[rows].min(axis=0) if len(rows) else np.zeros(1)
        side = int(spread.argmax()) if spread.size else 0
        value = np.median(sample[rows, side]) if want > 1 and len(rows) > 1 and spread.any() else None
        low = sample[rows, side] <= value if value is not None else None
        if low is None or low.all():
            nodes[at] = (-1, 0.0, made, 0)
            made += 1
            continue
        nodes[at] = (side, float(value), len(nodes), len(nodes) + 1)
        nodes += [None, None]
        work += [(rows[low], want // 2, nodes[at][2]), (rows[~low], want - want // 2, nodes[at][3])]
    return nodes


def cell_of(nodes: list[tuple[int, float, int, int]], vectors: np.ndarray) -> np.ndarray:
    side, value, low, high = (np.array(c) for c in zip(*nodes, strict=True))
    at, rows = np.zeros(len(vectors), dtype=np.int64), np.arange(len(vectors))
    while len(open_ := rows[side[at] >= 0]):
        here = at[open_]
        at[open_] = np.where(vectors[open_, side[here]] <= value[here], low[here], high[here])
    return low[at]


def packed(m: np.ndarray) -> bytes:
    """Rows of integers in 4 bytes each where they fit, else in 8."""
    return (m.astype(np.int32) if abs(m).max(initial=0) < 1 << 31 else m.astype(np.int64)).tobytes()


def unpacked(raw: bytes, n: int, dim: int) -> np.ndarray:
    return np.frombuffer(raw, np.int32 if len(raw) == 4 * n * dim else np.int64).reshape(n, dim).astype(np.int64)


@dataclass
class Search:
    """What a search is made of: `index` a row a shard, `first` what queries found in their own, `sent` queries on their way to another."""

    index: DataFrame
    first: DataFrame
    sent: DataFrame
    rest: DataFrame


def search(vectors: DataFrame, is_query: Column, *, key: str, vector: str, k: int, scale: int, shard_rows: int, leaf: int, sample_rows: int, page_shards: int, group_queries: int) -> Search:
    scratch = Scratch(vectors.sparkSession, "kdsearch")
    ints = F.transform(F.col(vector), lambda x: F.floor(F.lit(float(scale)) * x.cast("double")).cast("long"))
    good = vectors.filter(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("id"), ints.alias("v"), F.coalesce(is_query, F.lit(False)).alias("is_query"), F.size(vector).alias("dim"), finite(F.col(vector)).alias("ok"))
    good = scratch.put(good.filter("ok").drop("ok"))
    # Cells: from a sample bounded over all lengths together.
    counts = {r["dim"]: r["count"] for r in good.groupBy("dim").count().collect()}  # a row a length
    total = sum(counts.values())
    drawn = good.filter(hash_share(F.col("id"), 3) < sample_rows / max(1, total)).select("dim", "v").limit(2 * sample_rows).collect()
    cells = {dim: split_cells(np.array([r["v"] for r in drawn if r["dim"] == dim], dtype=float).reshape(-1, dim), min(-(-n // shard_rows), sample_rows // 8)) for dim, n in counts.items()}

    def route(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for g in frames:
            cell = np.zeros(len(g), dtype=np.int64)
            for dim in g["dim"].unique():
                at = np.flatnonzero(g["dim"].to_numpy() == dim)
                cell[at] = cell_of(cells[dim], np.array(g["v"].iloc[at].tolist(), dtype=float).reshape(len(at), dim))
            yield g.assign(cell=cell)

    routed = scratch.put(good.mapInPandas(route, "id long, v array<long>, is_query boolean, dim int, cell long").withColumn("row", F.monotonically_increasing_id()))
    sizes = routed.groupBy("dim", "cell").agg(F.ceil(F.count("*") / F.lit(shard_rows)).alias("shards"))
    first_part = F.sum("shards").over(W.partitionBy("dim").orderBy("cell").rowsBetween(W.unboundedPreceding, -1))
    sizes = sizes.withColumn("from", F.coalesce(first_part, F.lit(0)))  # at most sample_rows / 8 rows a length
    dealt = routed.join(sizes, ["dim", "cell"]).withColumn("part", F.col("from") + F.pmod(F.xxhash64("row"), F.col("shards")))

    def pack(g: pd.DataFrame) -> pd.DataFrame:
        dim, n = int(g["dim"].iloc[0]), len(g)
        m = np.array(g["v"].tolist(), dtype=np.int64).reshape(n, dim)
        asks = g["is_query"].to_numpy(dtype=bool)
        order = np.argsort(~asks, kind="stable")  # queries first
        box = np.stack([m.min(axis=0), m.max(axis=0)]) if dim else np.zeros((2, 0), np.int64)
        return pd.DataFrame({"dim": [dim], "part": [int(g["part"].iloc[0])], "n": [n], "queries": [int(asks.sum())], "ids": [g["id"].to_numpy(dtype=np.int64)[order].tobytes()], "rows": [packed(m[order])], "box": [box.tobytes()]})

    index = scratch.put(dealt.groupBy("dim", "part").applyInPandas(pack, "dim int, part long, n long, queries long, ids binary, rows binary, box binary"))
    found = "query_id long, id long, score long"

    def at_home(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        """Each shard's own queries: what they find there, and one row with the queries and their kth scores."""
        for g in frames:
            for r in g.itertuples(index=False):
                ids, v, q = np.frombuffer(r.ids, np.int64), unpacked(r.rows, r.n, r.dim), int(r.queries)
                got = search_shard(ids, v, ids[:q], v[:q], np.full(q, LEAST), k, leaf)
                floors = np.full(q, LEAST, dtype=np.int64)
                full = np.bincount(got.row, minlength=q) >= k
                least = np.full(q, MOST, dtype=np.int64)
                np.minimum.at(least, got.row, got.score)
                floors[full] = least[full]
                yield pd.DataFrame({"query_id": ids[got.row], "id": got.id, "score": got.score})
                yield pd.DataFrame({"dim": [r.dim], "part": [r.part], "n": [q], "ids": [ids[:q].tobytes()], "rows": [packed(v[:q])], "floors": [floors.tobytes()]})

    both = f"{found}, dim int, part long, n long, ids binary, rows binary, floors binary"
    columns = ["query_id", "id", "score", "dim", "part", "n", "ids", "rows", "floors"]

    def at_home_wide(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for g in at_home(frames):
            yield g.reindex(columns=columns).astype({c: "Int64" for c in ("query_id", "id", "score", "dim", "part", "n")}).astype({c: object for c in ("ids", "rows", "floors")}).where(lambda d: d.notna(), None)

    home = scratch.put(index.filter("queries > 0").mapInPandas(at_home_wide, both))
    first = home.filter("query_id is not null").select("query_id", "id", "score")
    asked = home.filter("n is not null").select("dim", "part", "n", "ids", "rows", "floors")
    # Root boxes in pages; every block of queries meets every page of its length, and only rows that a box can reach go on.
    pages = index.select("dim", "part", "box").join(index.groupBy("dim").agg(F.ceil(F.count("*") / F.lit(page_shards)).alias("pages")), "dim").withColumn("page", F.pmod("part", "pages"))
    listed = pages.groupBy("dim", "page", "pages").agg(F.collect_list(F.struct("part", "box")).alias("shards"))
    many = index.agg(F.sum("queries")).first()[0] or 0
    groups = max(1, -(-many // group_queries))
    meet = asked.join(listed.select("dim", "pages").distinct(), "dim").withColumn("page", F.explode(F.sequence(F.lit(0).cast("long"), F.col("pages") - 1)))
    meet = meet.join(listed.select("dim", "page", "shards"), ["dim", "page"])

    def send(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for g in frames:
            for r in g.itertuples(index=False):
                ids, q, floors = np.frombuffer(r.ids, np.int64), unpacked(r.rows, r.n, r.dim), np.frombuffer(r.floors, np.int64)
                to = np.array([s["part"] for s in r.shards], dtype=np.int64)
                boxes = np.array([np.frombuffer(s["box"], np.int64) for s in r.shards]).reshape(len(to), 2, r.dim)
                widest = max(abs(int(x)) for part in (boxes, q) for x in (part.min(initial=0), part.max(initial=0)))
                kind = np.float64 if widest * widest * max(1, r.dim) < 1 << 52 else object
                near = reach(q.astype(kind), boxes[:, 0].astype(kind), boxes[:, 1].astype(kind)) >= floors.astype(kind)[:, None]
                near |= floors[:, None] == LEAST
                near[:, to == r.part] = False
                for j in np.flatnonzero(near.any(axis=0)):
                    at = np.flatnonzero(near[:, j])
                    yield pd.DataFrame({"dim": [r.dim], "part": [to[j]], "group": [int(r.part) % groups], "n": [len(at)], "ids": [ids[at].tobytes()], "rows": [packed(q[at])], "floors": [floors[at].tobytes()]})

    sent = meet.mapInPandas(send, "dim int, part long, group int, n long, ids binary, rows binary, floors binary")
    shards = index.select("dim", "part", F.col("n").alias("size"), F.col("ids").alias("s_ids"), F.col("rows").alias("s_rows"), F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("group"))

    def away(asks: pd.DataFrame, shard: pd.DataFrame) -> pd.DataFrame:
        if not len(asks) or not len(shard):
            return pd.DataFrame({"query_id": [], "id": [], "score": []}, dtype=np.int64)
        s = next(shard.itertuples(index=False))
        ids, v, out = np.frombuffer(s.s_ids, np.int64), unpacked(s.s_rows, s.size, s.dim), []
        q_ids, floors = (np.concatenate([np.frombuffer(x, np.int64) for x in asks[c]]) for c in ("ids", "floors"))
        q = np.concatenate([unpacked(x, n, s.dim) for x, n in zip(asks["rows"], asks["n"], strict=True)])
        for a in range(0, len(q), 4096):
            got = search_shard(ids, v, q_ids[a : a + 4096], q[a : a + 4096], floors[a : a + 4096], k, leaf)
            out.append(pd.DataFrame({"query_id": q_ids[a : a + 4096][got.row], "id": got.id, "score": got.score}))
        return pd.concat(out)

    by = ["dim", "part", "group"]
    rest = sent.groupBy(*by).cogroup(shards.groupBy(*by)).applyInPandas(away, found)
    return Search(index, first, sent, rest)


def top_inner_products(
    vectors: DataFrame, is_query: Column, *, key: str = "vec_id", vector: str = "embedding", k: int = 20, scale: int = 64, shard_rows: int = 4096, leaf: int = 128, sample_rows: int = 32_768, page_shards: int = 1024, group_queries: int = 65_536
) -> DataFrame:
    """query_id, rank, the key, score: each query's k best of all other rows."""
    made = search(vectors, is_query, key=key, vector=vector, k=k, scale=scale, shard_rows=shard_rows, leaf=leaf, sample_rows=sample_rows, page_shards=page_shards, group_queries=group_queries)
    w = W.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("id"))
    kind = vectors.schema[key].dataType
    ranked = made.first.union(made.rest).withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    return ranked.select(F.col("query_id").cast(kind).alias("query_id"), F.col("rank").cast("int").alias("rank"), F.col("id").cast(kind).alias(key), "score")
