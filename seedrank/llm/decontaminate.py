"""Benchmark decontamination by q-gram lemma filtering and banded alignment.

Benchmark items, lower-cased and with white space runs made one space, are cut
into windows of `window` characters, one every quarter of a window, so that any
passage of an item as long as a window and a quarter holds a whole one. A window and a stretch
of a text within `edits` edits of it share at least
(window - q + 1) - q * edits q-grams (the q-gram lemma), and all of these lie on
diagonals no further apart than the edits. So q-grams of a text that stand in
some window are counted by window and by band of diagonals, bands overlapping by
half; only (text, window, band) regions that reach the bound are kept, and each
is verified by alignment of the whole window inside the band's stretch of text.
Windows that several items share, as prompts are, stand in the index once, and places
in windows are listed a bounded number at a time, so that a text that holds
what thousands of items share takes time but not memory.

Texts are read whole. The benchmark goes to the executors in blocks of at most
`block_chars` characters, whatever its size; each block is one pass over the texts.

Defined results. Only matches are returned, so a text that is null, empty or
clean has no row. Items shorter than q after normalising are no evidence and
never match; items of null text neither. An item of null id is evidence as any other. Items shorter than a window are one window, with
edits in proportion. Repeated texts and repeated items are each reported.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .common import row_key

BASE = 0x5851F42D4C957F2D


def normal(text: str) -> str:
    return " ".join(text.lower().replace("\0", " ").split())


def codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)


def gram_hashes(c: np.ndarray, q: int) -> np.ndarray:
    """Polynomial hash of the q characters from each position on; doubling where q is a power of two."""
    if len(c) < q:
        return np.empty(0, dtype=np.uint64)
    h, have, power = c.astype(np.uint64), 1, BASE
    while have * 2 <= q:
        h = h[:-have] * np.uint64(power) + h[have:]
        have, power = have * 2, power * power % (1 << 64)
    x = c.astype(np.uint64)
    for i in range(have, q):
        h = h[: len(c) - i] * np.uint64(BASE) + x[i:]
    h = h ^ (h >> np.uint64(31))
    return h * np.uint64(0x9E3779B97F4A7C15)


class GramIndex:
    """Windows of one block of the benchmark and where their q-grams stand."""

    def __init__(self, items: list[tuple[int, str]], q: int, window: int, error_rate: float):
        self.q, self.windows, self.items, self.need, self.edits = q, [], [], [], []
        hashes, wins, at = [], [], []
        known: dict[str, int] = {}
        for item_id, text in items:
            t = normal(text or "")
            if len(t) < q:
                continue
            size = min(window, len(t))
            for a in sorted({*range(0, len(t) - size + 1, max(1, size // 4)), len(t) - size}):
                w = known.setdefault(t[a : a + size], len(self.windows))
                if w < len(self.windows):
                    self.items[w].append(item_id)
                    continue
                e = min(int(size * error_rate), (size - q) // q)
                c = codes(t[a : a + size])
                h = gram_hashes(c, q)
                hashes.append(h)
                wins.append(np.full(len(h), w))
                at.append(np.arange(len(h)))
                self.windows.append(c)
                self.items.append([item_id])
                self.edits.append(e)
                self.need.append(size - q + 1 - q * e)
        empty = np.empty(0, dtype=np.int64)
        h = np.concatenate(hashes) if hashes else np.empty(0, dtype=np.uint64)
        order = np.argsort(h, kind="stable")
        self.hash = h[order]
        self.win, self.at = (np.concatenate(x)[order] if x else empty for x in (wins, at))
        self.need_, self.edits_ = np.array(self.need, dtype=np.int64), np.array(self.edits, dtype=np.int64)
        self.bits = int(min(26, max(16, np.ceil(np.log2(max(2, len(h)))) + 5)))
        self.maybe = np.zeros(1 << self.bits, dtype=bool)
        self.maybe[self.hash >> np.uint64(64 - self.bits)] = True
        self.step = int(max(8, self.edits_.max(initial=0) + 1))

    def entries(self, place: np.ndarray, left: np.ndarray, n: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(window, place in it, band) of the text's q-grams at `place`, some `most` at a time; q-grams at one place stay together."""
        ends = np.cumsum(n)
        a = 0
        while a < len(n):
            z = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + most, side="right")))
            size, begin = n[a:z], left[a:z]
            entry = np.repeat(begin - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
            at = self.at[entry]
            yield self.win[entry], at, (np.repeat(place[a:z], size) - at) // self.step
            a = z

    def regions(self, c: np.ndarray, most: int = 2_000_000) -> tuple[np.ndarray, np.ndarray]:
        """(window, band) pairs that share enough q-grams of the window; a band's stretch begins at band * step."""
        h = gram_hashes(c, self.q)
        place = np.flatnonzero(self.maybe[h >> np.uint64(64 - self.bits)])
        h = h[place]
        left, right = np.searchsorted(self.hash, h, "left"), np.searchsorted(self.hash, h, "right")
        n = right - left
        place, left, n = place[n > 0], left[n > 0], n[n > 0]
        if not len(place):
            return np.empty(0, np.int64), np.empty(0, np.int64)
        # Cheap sieve: hits by hashed (window, band); a collision only lets more through.
        mix = lambda w, b: ((w * 0x9E3779B1 + b * 0x85EBCA77) >> 7) & 0x1FFFFF
        count = np.zeros(1 << 21, dtype=np.int64)
        for win, _, band in self.entries(place, left, n, most):
            count += np.bincount(mix(win, band), minlength=1 << 21)
        kept = []
        for win, at, band in self.entries(place, left, n, most):
            here = count[mix(win, band)]
            near = np.maximum(here + count[mix(win, band - 1)], here + count[mix(win, band + 1)])
            ok = near >= self.need_[win]
            win, at, band = win[ok], at[ok], band[ok]
            # A window's place in a band and in its neighbour; what stands twice counts once.
            kept.append(np.unique(np.concatenate([(win << 40) + ((band + 1) << 12) + at, (win << 40) + (band << 12) + at])))
        # Exactly: distinct positions of the window's q-grams in each band and its neighbour.
        key = np.unique(np.concatenate(kept)) >> 12
        region, shared = np.unique(key, return_counts=True)
        w = region >> 28
        region, w = region[shared >= self.need_[w]], w[shared >= self.need_[w]]
        return w, (region & ((1 << 28) - 1)) - 1

    def verify(self, c: np.ndarray, win: np.ndarray, band: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Fewest edits of each whole window inside its band's stretch, and where that alignment ends."""
        best, end = np.full(len(win), 1 << 30), np.zeros(len(win), dtype=np.int64)
        sizes = np.array([len(self.windows[w]) for w in win], dtype=np.int64)
        for size in np.unique(sizes):
            e = int(self.edits_[win[sizes == size]].max())
            length = 2 * self.step + int(size) + 2 * e
            for part in np.array_split(np.flatnonzero(sizes == size), 1 + int((sizes == size).sum()) // 2000):
                from_ = band[part] * self.step - e
                at = from_[:, None] + np.arange(length)
                text = np.where((at >= 0) & (at < len(c)), c[np.clip(at, 0, len(c) - 1)], 0)
                pattern = np.array([self.windows[w] for w in win[part]])
                ramp = np.arange(length + 1)
                row = np.zeros((len(part), length + 1), dtype=np.int64)
                for i in range(int(size)):
                    new = row + 1
                    new[:, 1:] = np.minimum(new[:, 1:], row[:, :-1] + (text != pattern[:, i : i + 1]))
                    row = np.minimum.accumulate(new - ramp, axis=1) + ramp
                best[part], end[part] = row.min(axis=1), from_ + row.argmin(axis=1)
        return best, end


def scan(index: GramIndex, texts: list[str | None], chars_at_once: int = 400_000, each_item: bool = True) -> Iterator[tuple[int, int, int, int, int]]:
    """(text's index, item, windows found, fewest edits, where the first ends in the normalised text); of one item only unless `each_item`."""
    wall = "\0" * (int(index.edits_.max(initial=0)) + 1)  # between texts: more than any alignment can cross
    group: list[int] = []
    parts: list[str] = []
    size = 0

    def flush() -> Iterator[tuple[int, int, int, int, int]]:
        c = codes(wall.join(parts))
        win, band = index.regions(c)
        if not len(win):
            return
        edits, end = index.verify(c, win, band)
        ok = edits <= index.edits_[win]
        starts = np.cumsum([0, *(len(p) + len(wall) for p in parts)])
        found: dict[tuple[int, int], list[tuple[int, int, int]]] = defaultdict(list)
        for w, e, z in zip(win[ok].tolist(), edits[ok].tolist(), end[ok].tolist(), strict=True):
            k = int(np.searchsorted(starts, z - 1, side="right")) - 1
            found[group[k], w].append((e, z - int(starts[k]), w))
        by_item: dict[tuple[int, int], list[tuple[int, int]]] = defaultdict(list)
        told: dict[int, int] = {}
        for (i, w), hits in found.items():
            for item in index.items[w] if each_item else [told.setdefault(i, index.items[w][0])]:
                by_item[i, item].append(min(hits)[:2])
        for (i, item), hits in by_item.items():
            yield i, item, len(hits), min(e for e, _ in hits), min(z for _, z in hits)

    for i, text in enumerate(texts):
        if text:
            parts.append(normal(text))
            group.append(i)
            size += len(parts[-1])
            if size >= chars_at_once:
                yield from flush()
                group.clear()
                parts.clear()
                size = 0
    if parts:
        yield from flush()


def benchmark_blocks(benchmark: DataFrame, item: str, text: str, block_chars: int) -> Iterator[list[tuple[int, str]]]:
    """The benchmark in blocks of bounded size; a block's items come from its share of a hash."""
    rows = benchmark.filter(F.col(text).isNotNull()).select(F.col(item).alias("i"), F.col(text).alias("t"))
    chars = rows.agg(F.sum(F.length("t"))).first()[0] or 0
    blocks = max(1, -(-chars // block_chars))
    for b in range(blocks):
        yield [(r["i"], r["t"]) for r in rows.filter(F.pmod(F.xxhash64("i", "t"), F.lit(blocks)) == b).collect()]


def contaminated_passages(docs: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", q: int = 8, window: int = 80, error_rate: float = 0.1, block_chars: int = 8_000_000, each_item: bool = True) -> DataFrame:
    """key, item, n_windows, edits, ends_at: texts with a passage of an item, a row for each such pair, or for each text (and block) of one."""
    base = docs.select(F.col(key).alias("__key"), F.col(text).alias("__text"))
    schema = f"`{key}` {base.schema[0].dataType.simpleString()}, `{item}` {benchmark.schema[item].dataType.simpleString()}, n_windows long, edits long, ends_at long"
    item_type = to_arrow_type(benchmark.schema[item].dataType)
    out = None
    for block in benchmark_blocks(benchmark, item, item_text, block_chars):

        def run(batches: Iterator[pa.RecordBatch], block: list = block) -> Iterator[pa.RecordBatch]:
            index = GramIndex(block, q, window, error_rate)
            for b in batches:
                rows = list(zip(*scan(index, b.column("__text").to_pylist(), each_item=each_item), strict=True)) or [[]] * 5
                yield pa.RecordBatch.from_arrays([b.column("__key").take(pa.array(rows[0], pa.int64())), pa.array(rows[1], item_type), *(pa.array(r, pa.int64()) for r in rows[2:])], names=[key, item, "n_windows", "edits", "ends_at"])

        part = base.mapInArrow(run, schema)
        out = part if out is None else out.union(part)
    return out


def without_contaminated(docs: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", **options) -> DataFrame:
    """The rows of `docs` whose text has no passage of the benchmark; rows with null keys or one key are judged each by its own text."""
    named = docs.withColumn("__row", row_key(docs, key))
    bad = contaminated_passages(named, benchmark, **{**options, "key": "__row", "each_item": False}).select("__row").distinct()
    return named.join(bad, "__row", "left_anti").select(docs.columns)
