"""SimHash fingerprints and near-duplicate groups by meet-in-the-middle ball hashing.

Two fingerprints within `radius` bits of each other have a common variant within
half the radius of both. Every distinct fingerprint therefore stands for all its
variants within that half radius, the variants are shuffled, and fingerprints
that meet on one are linked. Sending 2,081 variants a fingerprint would shuffle
some 20 KB for each text, so the shuffle key is the variant's leading
`prefix_bits` bits and the row is the fingerprint alone: the receiving task
rebuilds just those of its variants that begin with that prefix (1 + b + b(b-1)/2
rows a fingerprint, 79 for 12 bits), and sorts them to find those that collide.
All members of one variant lie within the radius of each other by the triangle
inequality, so a star to the smallest member keeps every link's connectivity
without writing a pair for each; each star edge is verified by its distance all
the same. Edges are thinned to a spanning forest in the task and joined up by
distributed connected components.

Exact copies share a fingerprint and never enter the shuffle more than once.

Defined results. Null, empty or blank text: fingerprint zero, linked like any
other. Null ids take part in no id minimum but get their group's component.
Repeated rows are each returned. Extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..session import cut, shuffle_width


def simhash(text: bytes | None, shingle: int = 4, seed: int = 42) -> int:
    """Fingerprint of a UTF-8 text as a signed 64-bit number."""
    words = (text or b"").lower().split()  # of bytes: A-Z alone, and ASCII white space
    if not words:
        return 0
    joined = b" ".join(words)
    lens = np.fromiter(map(len, words), dtype=np.int64, count=len(words))
    ends = np.cumsum(lens + 1) - 1
    starts = ends - lens
    k = min(shingle, len(words))
    first, last = starts[: len(words) - k + 1].tolist(), ends[k - 1 :].tolist()
    set_bits = np.zeros(64, dtype=np.int64)
    digest = xxhash.xxh64_intdigest
    for i in range(0, len(first), 65536):
        h = np.array([digest(joined[a:z], seed) for a, z in zip(first[i : i + 65536], last[i : i + 65536], strict=True)], dtype=">u8")
        set_bits += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int(np.packbits(set_bits * 2 > len(first)).view(">i8")[0])


def fingerprints(docs: DataFrame, *, key: str = "doc_id", text: str = "text", shingle: int = 4, seed: int = 42) -> DataFrame:
    """key, fp long (signed) of every row, over whole texts."""
    base = docs.select(F.col(key).alias("__key"), F.col(text).cast("binary").alias("__text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = [simhash(t.as_py(), shingle, seed) for t in b.column("__text")]
            yield pa.RecordBatch.from_arrays([b.column("__key"), pa.array(fp, pa.int64())], names=[key, "fp"])

    return base.mapInArrow(run, f"`{key}` {base.schema[0].dataType.simpleString()}, fp long")


MASKS: dict[tuple[int, int], list[int]] = {}


def flips(bits: int, most: int) -> list[int]:
    """Masks of at most `most` of the lowest `bits` bits."""
    if (bits, most) not in MASKS:
        MASKS[bits, most] = [sum(1 << p for p in ps) for k in range(most + 1) for ps in combinations(range(bits), k)]
    return MASKS[bits, most]


def union_pairs(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Smallest reachable index of each of n nodes, by repeated hooking and pointer jumping."""
    root = np.arange(n)
    while len(a):
        ra, rb = root[a], root[b]
        lo, hi = np.minimum(ra, rb), np.maximum(ra, rb)
        open_ = lo != hi
        if not open_.any():
            break
        a, b, lo, hi = a[open_], b[open_], lo[open_], hi[open_]
        np.minimum.at(root, hi, lo)
        while (nxt := root[root])[...].tobytes() != root.tobytes():
            root = nxt
    return root


def ball_links(values: np.ndarray, prefix: int, prefix_bits: int, half: int) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links that meet on variants beginning with `prefix`.

    values: distinct fingerprints (uint64) with at most `half` bits between their prefix and this one.
    Variants are built and sorted a slice of suffix flips' leading bits at a time, so memory stays near the input's.
    """
    low = 64 - prefix_bits
    values = np.unique(values)
    away = np.bitwise_count((values >> np.uint64(low)) ^ np.uint64(prefix)).astype(np.int64)
    suffix = values & np.uint64((1 << low) - 1)
    edges_a, edges_b = [], []
    # Slices: variants whose next bits are all alike; each holds a share of all variants of this prefix.
    total = sum(int((away == k).sum()) * len(flips(low, half - k)) for k in range(half + 1))
    sub_bits = max(0, min(low, int(np.ceil(np.log2(max(1, total / 2_000_000))))))
    sub_low = low - sub_bits
    masks = {k: np.array(flips(sub_low, k), dtype=np.uint64) for k in range(half + 1)}
    head = suffix >> np.uint64(sub_low)
    for s in range(1 << sub_bits):
        left = half - away - np.bitwise_count(head ^ np.uint64(s)).astype(np.int64)
        var, who = [], []
        for k in range(half + 1):
            at = np.flatnonzero(left == k)
            if len(at):
                tail = suffix[at] & np.uint64((1 << sub_low) - 1)
                var.append((tail[:, None] ^ masks[k][None, :]).ravel())
                who.append(np.repeat(at, len(masks[k])))
        if not var:
            continue
        v, w = np.concatenate(var), np.concatenate(who)
        order = np.argsort(v, kind="stable")
        v, w = v[order], w[order]
        new = np.ones(len(v), dtype=bool)
        new[1:] = v[1:] != v[:-1]
        begin = np.flatnonzero(new)
        meet = np.repeat(np.minimum.reduceat(w, begin), np.diff(np.append(begin, len(v))))
        other = meet != w
        pair = np.unique(meet[other] * len(values) + w[other])
        edges_a.append(pair // len(values))
        edges_b.append(pair % len(values))
    if not edges_a:
        return values[:0], values[:0]
    a, b = np.concatenate(edges_a), np.concatenate(edges_b)
    near = np.bitwise_count(values[a] ^ values[b]) <= 2 * half
    root = union_pairs(a[near], b[near], len(values))
    at = np.flatnonzero(root != np.arange(len(values)))
    return values[root[at]], values[at]


def ball_edges(distinct: DataFrame, *, radius: int = 4, prefix_bits: int = 12) -> DataFrame:
    """a, b long: links that keep the connectivity of all pairs of `fp` within `radius` bits."""
    if radius % 2:
        raise ValueError("the radius must be even: half of it is what every fingerprint spans")
    half, low = radius // 2, 64 - prefix_bits
    masks = F.array(*[F.lit(m) for m in flips(prefix_bits, half)])
    cells = distinct.select("fp", F.explode(F.transform(masks, lambda m: F.shiftrightunsigned("fp", low).bitwiseXOR(m.cast("long")))).alias("cell"))

    def run(cell: tuple, t: pa.Table) -> pa.Table:
        a, b = ball_links(t.column("fp").to_numpy().astype(np.int64).view(np.uint64), int(cell[0].as_py()), prefix_bits, half)
        return pa.table({"a": a.view(np.int64), "b": b.view(np.int64)})

    return cells.groupBy("cell").applyInArrow(run, "a long, b long").distinct()


def near_duplicate_groups(docs: DataFrame, *, key: str = "doc_id", text: str = "text", shingle: int = 4, radius: int = 4, prefix_bits: int = 12) -> DataFrame:
    """key, fp, component (smallest key reachable), n_prints (distinct fingerprints of the component) of every row."""
    prints = cut(fingerprints(docs, key=key, text=text, shingle=shingle))
    distinct = prints.groupBy("fp").agg(F.min(key).alias("least"))
    distinct = cut(distinct.repartition(shuffle_width(docs.sparkSession)))
    roots = components(ball_edges(distinct.select("fp"), radius=radius, prefix_bits=prefix_bits))
    named = distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    named = cut(named)
    groups = named.groupBy("root").agg(F.min("least").alias("component"), F.count("*").alias("n_prints"))
    of_print = named.join(groups, "root").select("fp", "component", "n_prints")
    return prints.join(of_print, "fp").select(key, "fp", "component", "n_prints")


def as_hex(fp: str = "fp"):
    return F.lower(F.lpad(F.hex(F.col(fp)), 16, "0"))
