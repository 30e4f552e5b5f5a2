"""Groups of texts whose five-word shingle sets are alike (Jaccard similarity of 0.8 or more), every link verified exactly.

One 64-bit fingerprint cannot reach that similarity: such pairs differ in some ten
bits, too many for a ball. So ball hashing of the fingerprints is one of two ways to
candidates. The other is `bands` keys of `band_rows` minima over the set itself; how
likely a pair is to share one hangs on its similarity alone, not on where the texts
differ or how long they are (at 0.8 and the defaults a pair is missed 1.5 times in
100,000).

Candidates are never written as pairs. What shares a key, or a variant of its
fingerprint, is tied to the smallest id there, which is a row a member; the
components of these ties are *units*, and two texts can only be alike inside one.
A unit's sets meet in a task, where a prefix filter over the unit's own document
frequencies finds all its pairs of the similarity exactly, and a spanning forest of
the links leaves it. A unit of more than `block_grams` shingles is cut by set size
(alike sets differ by a class of 1 / similarity at most) and by a hash into blocks,
and every two blocks that can hold a pair meet in a task of their own. So what is
written grows with the rows of a group and what a task holds is two blocks, while
only the comparing itself, in memory, can grow with the square of a group.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..session import Scratch, shuffle_width
from .fingerprints import ball_edges

#: Multipliers of a 64-bit finalising mix, and the step between the hash functions' streams.
MIX_A, MIX_B, STEP = 0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0x9E3779B97F4A7C15


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(MIX_A)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(MIX_B)
    return h ^ (h >> np.uint64(31))


def word_hashes(text: bytes | None) -> np.ndarray:
    words = (text or b"").lower().split()
    return np.fromiter(map(xxhash.xxh64_intdigest, words), dtype=np.uint64, count=len(words))


def shingle_set(words: np.ndarray, k: int) -> np.ndarray:
    """Sorted hashes of the distinct runs of k words; fewer words are one run, none are none."""
    n = len(words) - min(k, len(words)) + 1 if len(words) else 0
    h = np.full(n, len(words) if len(words) < k else k, dtype=np.uint64)
    for i in range(min(k, len(words))):
        h = mixed(h * np.uint64(STEP) + words[i : i + n])
    return np.unique(h)


def set_print(grams: np.ndarray) -> int:
    """SimHash of a set of hashes as a signed number: a bit is set if it is in over half of them."""
    ones = np.zeros(64, dtype=np.int64)
    for i in range(0, len(grams), 16384):
        ones += np.unpackbits(grams[i : i + 16384].view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(grams)).view(np.int64)[0])


def band_keys(grams: np.ndarray, bands: int, rows: int, chunk: int = 512) -> np.ndarray:
    """A key for each band of `rows` minima over hashes of the set, as signed numbers; an empty set has none.

    Two sets share a band's key with a probability of their Jaccard similarity to the power of `rows`.
    """
    if not len(grams):
        return np.zeros(0, dtype=np.int64)
    salt = mixed(np.arange(1, bands * rows + 1, dtype=np.uint64) * np.uint64(STEP))
    flip, times = (salt >> np.uint64(32)).astype(np.uint32)[:, None], ((mixed(salt) >> np.uint64(32)).astype(np.uint32) | np.uint32(1))[:, None]
    short = (grams >> np.uint64(32)).astype(np.uint32)
    low, room = np.full(bands * rows, np.iinfo(np.uint32).max, dtype=np.uint32), np.empty((bands * rows, chunk), dtype=np.uint32)
    for i in range(0, len(short), chunk):
        part = short[None, i : i + chunk]
        at = room[:, : part.shape[1]]
        np.bitwise_xor(part, flip, out=at)
        np.multiply(at, times, out=at)
        np.minimum(low, at.min(axis=1), out=low)
    key = np.arange(1, bands + 1, dtype=np.uint64)
    for r in range(rows):
        key = mixed(key * np.uint64(STEP) + low[r::rows].astype(np.uint64))
    return key.view(np.int64)


def gathered(values: np.ndarray, begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The stretches of `values` that begin at `begin`, one after the other."""
    if not len(begin):
        return values[:0]
    return values[np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))]


def alike_links(sets: list[np.ndarray], similarity: float, apart: np.ndarray | None = None, low: np.ndarray | None = None) -> list[tuple[int, int]]:
    """A spanning forest of all links (Jaccard similarity of at least `similarity`) between sorted, distinct, nonempty sets.

    Pairs with equal `apart`, where it is given, and pairs that are both `low` are not asked: they meet elsewhere.
    Two alike sets share one of the first (1 - similarity) * size + 1 items of each in any order that
    is common to both; here rarest first, so sets that are alike to none are told by their rare items.
    """
    m = len(sets)
    sizes = np.fromiter(map(len, sets), dtype=np.int64, count=m)
    who = np.repeat(np.arange(m), sizes)
    _, item, df = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    rank = np.empty(len(df), dtype=np.int64)
    rank[np.argsort(df, kind="stable")] = np.arange(len(df))
    df = np.sort(df)
    key = np.sort(who * len(df) + rank[item])  # by set, and in it rarest first
    item = key % len(df)
    first = np.cumsum(sizes) - sizes
    prefix = sizes - np.ceil(similarity * sizes - 1e-9).astype(np.int64) + 1
    in_prefix = (np.arange(len(item)) - first[who] < prefix[who]) & (df[item] > 1)
    ask_item, ask_who = item[in_prefix], who[in_prefix]
    ask_first, ask_size = np.searchsorted(ask_who, np.arange(m)), np.bincount(ask_who, minlength=m)
    by_item = np.argsort(ask_item, kind="stable")
    posted, post_first = ask_who[by_item], np.searchsorted(ask_item[by_item], np.arange(len(df) + 1))
    full = np.argsort(item, kind="stable")
    holder, full_first = who[full], np.append(0, np.cumsum(df))
    root, out = np.arange(m), []
    for i in np.flatnonzero(ask_size):
        mine = ask_item[ask_first[i] : ask_first[i] + ask_size[i]]
        near = np.unique(gathered(posted, post_first[mine], post_first[mine + 1] - post_first[mine]))
        near = near[(near < i) & (root[near] != root[i])]
        if apart is not None:
            near = near[apart[near] != apart[i]]
        if low is not None and low[i]:
            near = near[~low[near]]
        near = near[np.minimum(sizes[near], sizes[i]) >= similarity * np.maximum(sizes[near], sizes[i]) - 1e-9]
        if not len(near):
            continue
        if len(near) < 4:
            shared = np.array([len(np.intersect1d(sets[i], sets[j], assume_unique=True)) for j in near])
        else:
            all_mine = item[first[i] : first[i] + sizes[i]]
            all_mine = all_mine[df[all_mine] > 1]
            shared = np.bincount(gathered(holder, full_first[all_mine], df[all_mine]), minlength=m)[near]
        for j in near[shared >= similarity * (sizes[near] + sizes[i] - shared) - 1e-9]:
            if root[j] != root[i]:
                out.append((int(j), int(i)))
                root[root == root[i]] = root[j]
    return out


TILE = ["unit", "top", "x", "y"]


def meeting_places(members: DataFrame, similarity: float, block_grams: int) -> DataFrame:
    """unit, top, x, y (a task's tile), id, block, low of members (id, unit, n), so that every two that can be alike share a tile.

    A unit of up to `block_grams` is one tile. A row of a larger one goes to its own class of sizes and, as `low`,
    to the next; a class of k blocks has a tile for every two of them.
    """
    weight = F.sum(F.col("n") + 16)
    load = members.groupBy("unit").agg(weight.alias("load"))
    sized = members.join(load, "unit")
    small = sized.filter(F.col("load") <= block_grams).select("unit", F.lit(-1).alias("top"), F.lit(0).alias("x"), F.lit(0).alias("y"), "id", F.lit(0).alias("block"), F.lit(False).alias("low"))
    size_class = F.floor(F.log(F.col("n").cast("double")) / F.lit(math.log(1 / similarity)) + 1e-9).cast("int")
    classed = sized.filter(F.col("load") > block_grams).select("unit", "id", "n", size_class.alias("class"))
    classed = classed.withColumn("top", F.explode(F.array(F.col("class"), F.col("class") + 1))).withColumn("low", F.col("class") < F.col("top"))
    of_class = classed.groupBy("unit", "top").agg(weight.alias("load"), F.min("low").alias("idle")).filter("not idle")
    dealt = classed.join(of_class, ["unit", "top"]).withColumn("k", F.ceil(F.col("load") / F.lit(block_grams)).cast("int"))
    dealt = dealt.withColumn("block", F.pmod(F.xxhash64("id"), F.col("k")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("k") - 1)))
    large = dealt.select("unit", "top", F.least("block", "other").alias("x"), F.greatest("block", "other").alias("y"), "id", "block", "low")
    return small.union(large)


def tile_links(shipped: DataFrame, similarity: float) -> DataFrame:
    """a, b: links found in each tile of rows (tile, id, block, low, grams), read tile by tile."""
    rows = shipped.repartition(shuffle_width(shipped.sparkSession), *TILE).sortWithinPartitions(*TILE, "id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tile, ids, blocks, lows, sets = None, [], [], [], []

        def met() -> Iterator[pa.RecordBatch]:
            if len(ids) > 1:
                apart = np.array(blocks) if tile[2] != tile[3] else None
                links = alike_links(sets, similarity, apart, np.array(lows))
                if links:
                    yield pa.RecordBatch.from_arrays([pa.array([ids[a] for a, _ in links], pa.int64()), pa.array([ids[b] for _, b in links], pa.int64())], names=["a", "b"])

        for b in batches:
            columns = [b.column(c).to_pylist() for c in (*TILE, "id", "block", "low")]
            for *at, i, block, is_low, grams in zip(*columns, b.column("grams"), strict=True):
                if at != tile:
                    yield from met()
                    tile, ids, blocks, lows, sets = at, [], [], [], []
                if not ids or ids[-1] != i:  # a row that stands in the table several times comes several times
                    ids.append(i)
                    blocks.append(block)
                    lows.append(is_low)
                    sets.append(np.frombuffer(grams.as_buffer(), dtype=np.uint64))
        yield from met()

    return rows.mapInArrow(run, "a long, b long")


def candidate_ties(distinct: DataFrame, radius: int) -> DataFrame:
    """a < b: every set tied to the smallest id of each of its bands' keys and of its fingerprint's ball."""
    cells = distinct.select("id", F.explode("cells").alias("cell"))
    least = cells.groupBy("cell").agg(F.min("id").alias("a"), F.count("*").alias("members")).filter("members > 1").select("cell", "a")
    ties = cells.join(least, "cell").filter("id <> a").select("a", F.col("id").alias("b"))
    prints = distinct.select("fp", "id")
    head = prints.groupBy("fp").agg(F.min("id").alias("head"))
    balls = ball_edges(head.select("fp"), radius=radius)
    to_a, to_b = head.select(F.col("fp").alias("a"), F.col("head").alias("ha")), head.select(F.col("fp").alias("b"), F.col("head").alias("hb"))
    met = balls.join(to_a, "a").join(to_b, "b").select(F.least("ha", "hb").alias("a"), F.greatest("ha", "hb").alias("b"))
    same = prints.join(head, "fp").filter("id <> head").select(F.col("head").alias("a"), F.col("id").alias("b"))
    return ties.union(met).union(same).distinct()


def similar_groups(
    docs: DataFrame, *, key: str = "doc_id", text: str = "text", shingle: int = 5, similarity: float = 0.8, bands: int = 28, band_rows: int = 5, radius: int = 4, block_grams: int = 1_000_000, broadcast_rows: int = 200_000
) -> DataFrame:
    """key, component (smallest key reachable over links of `similarity` or more) of every row.

    Texts with one shingle set are one text and enter once. Rows are known by key and a hash of the text,
    so null and repeated keys do no harm: rows are judged by their texts, and a group of null keys alone
    has a null component. Blank and null texts are one group. An empty table gives no row. The tiles'
    rows (some 150 bytes each) are broadcast if they are at most `broadcast_rows`, else joined by a shuffle.
    """
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession, "similar")
    base = docs.select(F.col(key).alias("__key"), F.xxhash64(F.col(text)).alias("__hash"), F.col(text).cast("binary").alias("__text"))
    kind = base.schema[0].dataType.simpleString()

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            nodes, sizes, prints, keys = [], [], [], []
            for t in b.column("__text"):
                grams = shingle_set(word_hashes(t.as_py()), shingle)
                nodes.append(xxhash.xxh3_128_digest(grams.tobytes()))
                sizes.append(len(grams))
                prints.append(set_print(grams))
                keys.append(band_keys(grams, bands, band_rows))
            made = [pa.array(nodes, pa.binary()), pa.array(sizes, pa.int64()), pa.array(prints, pa.int64()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays([b.column("__key"), b.column("__hash"), *made], names=["__key", "__hash", "node", "n", "fp", "cells"])

    prints = scratch.put(base.mapInArrow(sketch, f"`__key` {kind}, `__hash` long, node binary, n long, fp long, cells array<long>"))
    one = F.min(F.struct("__key", "__hash")).alias("one")
    distinct = prints.groupBy("node").agg(F.min("__key").alias("least"), one, F.first("n").alias("n"), F.first("fp").alias("fp"), F.first("cells").alias("cells"))
    distinct = scratch.put(distinct.withColumn("id", F.monotonically_increasing_id()))
    ties = scratch.put(candidate_ties(distinct.filter("n > 0"), radius))
    of_unit = components(ties)
    of_unit = of_unit.select(F.col("node").alias("id"), F.col("root").alias("unit")).union(of_unit.select("root", "root").distinct())
    members = scratch.put(distinct.select("id", "one", "n").join(of_unit, "id"))
    scratch.drop(ties)
    tiles = scratch.put(meeting_places(members.select("id", "unit", "n"), similarity, block_grams))
    wanted = tiles.join(members.select("id", F.col("one.__key").alias("__of"), F.col("one.__hash").alias("__hash")), "id")
    if tiles.count() <= broadcast_rows:
        wanted = F.broadcast(wanted)
    rows = base.join(wanted, base["__key"].eqNullSafe(wanted["__of"]) & (base["__hash"] == wanted["__hash"])).select(*TILE, "id", "block", "low", "__text")

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, packed = None, b""
        for b in batches:
            at, sets, held = 0, [], 0
            for k, (i, t) in enumerate(zip(b.column("id").to_pylist(), b.column("__text"), strict=True)):
                if i != known:  # a row of several tiles comes several times in a row
                    known, packed = i, shingle_set(word_hashes(t.as_py()), shingle).tobytes()
                sets.append(packed)
                held += len(packed)
                if held > 1 << 24 or k == b.num_rows - 1:
                    yield pa.RecordBatch.from_arrays([*(b.column(c).slice(at, len(sets)) for c in (*TILE, "id", "block", "low")), pa.array(sets, pa.binary())], names=[*TILE, "id", "block", "low", "grams"])
                    at, sets, held = k + 1, [], 0

    shipped = rows.mapInArrow(gather, "unit long, top int, x int, y int, id long, block int, low boolean, grams binary")
    links = scratch.put(tile_links(shipped, similarity).distinct())
    roots = components(links)
    scratch.drop(tiles, members)
    # Most sets are a group of their own; only those with a link are joined.
    linked = roots.select(F.col("node").alias("id"), "root").union(roots.select("root", "root").distinct())
    linked = distinct.select("id", "node", "least").join(linked, "id")
    least = linked.groupBy("root").agg(F.min("least").alias("component"))
    grouped = linked.join(least, "root").select("node", "component")
    alone = distinct.join(links.select(F.col("a").alias("id")).union(links.select("b")).distinct(), "id", "left_anti").select("node", F.col("least").alias("component"))
    return prints.select("__key", "node").join(grouped.union(alone), "node").select(F.col("__key").alias(key), "component")
