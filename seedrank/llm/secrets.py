"""Secret scans: fixed patterns, and sliding-window entropy over candidate strings.

Fixed patterns give base spans. Beside them every run of 20 or more key-like
characters that mixes letters and digits is a candidate. A window of `window`
characters slides over it; its Shannon entropy is kept up by counts of characters,
each step taking one out and one in: the counts are packed, several to a number, and
a step touches the two that change. A candidate whose highest window passes its
class's threshold (hexadecimal or mixed) is a secret, unless the allow-list knows the
whole of it for harmless (a UUID, or words, numbers and names joined by - _ or /) or
it lies in a base span. Windows that touch a stretch known to be harmless do not
count; the others of the candidate do.

Places are found without a UDF: what stands between matches (split) and the
matches themselves (extract) alternate, so running lengths give every start. They run
in chunks, so that a text with many matches costs no more than their number times a
chunk. No pattern repeats a group, so no match goes deeper into the stack with
the length of a text, and work grows with the text's length.

Defined results. Null and empty texts and tables have no spans; the digest is then that of
the empty text. Starts are in code points, ends exclusive. Repeated rows are each returned.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The patterns of the base kinds, in the order of their listing.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"  # the run of 18 and more: a shorter run holds no longer one
HEX = r"[0-9a-f]{16,}"
CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"

#: A whole candidate that is harmless, and what stands between - _ and / in names and paths as people
#: write them: letters of one case but for a capital, digits at their end. A name may begin with letters of any case.
UUID = r"^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$"
SEGMENT = r"^(?:[A-Z]?[a-z]{1,15}[0-9]{0,4}|[A-Z]{1,16}[0-9]{0,4}|[0-9]{1,8}|)$"
FIRST = r"^[A-Za-z]{1,16}$"

#: Fixed value: stretches known to be harmless; what stands beside them is judged by itself.
HARMLESS = r"(?i:example|sample|dummy|placeholder|changeme)|(.)\1{5,}"

#: Bits of entropy of a window of 20 that make a secret, for hexadecimal candidates and for others.
HEX_BITS, MIXED_BITS = 3.0, 3.7

SPANS = "array<struct<start:int,kind:int,end:int,hit:string>>"
KINDS = ("assign", "access", "hex", "entropy")
CHUNK = 256


def bound(value: Column, use: Callable[[Column], Column]) -> Column:
    """`use` of a value that is worked out once, however often and in whatever loop it is named there."""
    return F.element_at(F.transform(F.array(value), use), 1)


def chunked(values: Column) -> Column:
    """An array in pieces of at most CHUNK; an empty one is one piece."""
    return bound(values, lambda v: F.transform(F.sequence(F.lit(0), F.greatest(F.ceil(F.size(v) / F.lit(CHUNK)).cast("int") - 1, F.lit(0))), lambda i: F.slice(v, i * CHUNK + 1, F.lit(CHUNK))))


def found_spans(text: Column, pattern: str, kind: int, quick: str | None = None, measured: int = 0, least: int = 0) -> Column:
    """Spans (start, kind, end, hit) of all leftmost non-overlapping matches whose group `measured` has `least` characters or more."""
    regexp = F.lit(pattern)
    parts = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), F.regexp_extract_all(text, regexp, F.lit(0)).alias("hit"), F.regexp_extract_all(text, regexp, F.lit(measured)).alias("part"))
    nothing = F.array().cast(SPANS)

    def one(acc: Column, p: Column) -> Column:
        begin = acc["at"] + F.length(p["gap"])
        end = begin + F.coalesce(F.length(p["hit"]), F.lit(0))
        span = F.struct(begin.alias("start"), F.lit(kind).alias("kind"), end.alias("end"), p["hit"].alias("hit"))
        good = F.coalesce(F.length(p["part"]) >= least, F.lit(False))
        return F.struct(end.alias("at"), F.when(good, F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"]).alias("spans"))

    def run(piece: Column) -> Column:
        return F.aggregate(piece, F.struct(F.lit(0).alias("at"), nothing.alias("spans")), one)

    def moved(s: Column, by: Column) -> Column:
        return F.struct((s["start"] + by).alias("start"), s["kind"].alias("kind"), (s["end"] + by).alias("end"), s["hit"].alias("hit"))

    def joined(runs: Column) -> Column:
        begins = F.aggregate(runs, F.array(F.lit(0)), lambda acc, r: F.concat(acc, F.array(F.element_at(acc, -1) + r["at"])))
        return bound(begins, lambda at: F.flatten(F.transform(runs, lambda r, i: F.transform(r["spans"], lambda s: moved(s, F.element_at(at, i + 1))))))

    spans = bound(F.transform(chunked(parts), run), joined)
    return F.coalesce(F.when(text.rlike(quick or pattern), spans), nothing)


def peak_entropy(candidate: Column, window: int) -> Column:
    """The highest entropy of any window of a candidate (as long as a window or longer) made of '+' to 'z'."""
    width = window.bit_length()  # of a packed count
    each = 63 // width
    slots, most = -(-80 // each), (1 << width) - 1
    weigh = F.array(*[F.lit(c * math.log2(c) if c else 0.0) for c in range(window + 1)])

    def place(ch: Column) -> Column:
        """Which packed number counts the character, how far up, and what one more of it adds there."""
        code = F.ascii(ch) - 43
        shift = (code % each) * width
        return F.struct(F.floor(code / F.lit(each)).cast("int").alias("slot"), shift.alias("shift"), F.call_function("shiftleft", F.lit(1).cast("long"), shift).alias("unit"))

    def count(packed: Column, c: Column) -> Column:
        return F.call_function("shiftright", F.element_at(packed, c["slot"] + 1), c["shift"]).bitwiseAND(F.lit(most)).cast("int")

    def weight(n: Column) -> Column:
        return F.element_at(weigh, n + 1)

    def part(c: Column, at: Column) -> Column:
        return F.when(c["slot"] == at, c["unit"]).otherwise(F.lit(0).cast("long"))

    def run(c: Column) -> Column:
        nothing = F.struct(F.array_repeat(F.lit(0).cast("long"), slots).alias("packed"), F.lit(0.0).alias("total"))

        def take(acc: Column, into: Column) -> Column:
            n = count(acc["packed"], into)
            return F.struct(F.transform(acc["packed"], lambda v, j: v + part(into, j)).alias("packed"), (acc["total"] + weight(n + 1) - weight(n)).alias("total"))

        def slide(acc: Column, t: Column) -> Column:
            into, out, packed = F.element_at(c, t), F.element_at(c, t - window), acc["packed"]
            same = (out["slot"] == into["slot"]) & (out["shift"] == into["shift"])
            m, n = count(packed, out), count(packed, into)
            total = F.when(same, acc["total"]).otherwise(acc["total"] + weight(n + 1) - weight(n) + weight(m - 1) - weight(m))
            new = F.when(same, packed).otherwise(F.transform(packed, lambda v, j: v + part(into, j) - part(out, j)))
            return F.struct(new.alias("packed"), total.alias("total"), F.least(acc["least"], acc["total"]).alias("least"))

        steps = F.when(F.size(c) > window, F.sequence(F.lit(window + 1), F.size(c))).otherwise(F.array().cast("array<int>"))
        first = F.aggregate(F.slice(c, 1, window), nothing, take, lambda acc: F.struct(acc["packed"].alias("packed"), acc["total"].alias("total"), acc["total"].alias("least")))
        return F.aggregate(steps, first, slide, lambda acc: F.lit(math.log2(window)) - F.least(acc["least"], acc["total"]) / window)

    return bound(F.transform(F.split(candidate, ""), place), run)


def harmless(candidate: Column) -> Column:
    segments = F.split(candidate, "[-_/]")
    first, rest = F.element_at(segments, 1), F.slice(segments, 2, F.greatest(F.size(segments) - 1, F.lit(0)))
    return candidate.rlike(UUID) | (candidate.rlike("[-_/]") & (first.rlike(FIRST) | first.rlike(SEGMENT)) & F.forall(rest, lambda s: s.rlike(SEGMENT)))


def entropy_spans(text: Column, assigns: Column, window: int) -> Column:
    """Spans of candidates that pass, but for those inside a base span (assigns: the spans of that kind, in order)."""

    def strong(piece: Column) -> Column:
        bits = F.when(piece.rlike("^[0-9a-fA-F]+$"), F.lit(HEX_BITS)).otherwise(F.lit(MIXED_BITS))
        return (F.length(piece) >= window) & piece.rlike("[0-9]") & piece.rlike("[A-Za-z]") & (peak_entropy(piece, window) >= bits)

    def passes(s: Column, pieces: Column) -> Column:
        c = s["hit"]
        # A candidate is a whole run, so it lies in an access or hex span only if it is one; in an assignment's if that began before it.
        last = F.element_at(pieces, F.greatest(F.size(F.filter(pieces, lambda p: F.coalesce(F.get(p, F.lit(0))["start"] <= s["start"], F.lit(False)))), F.lit(1)))
        inside = c.rlike("^(?:[0-9a-f]+|AKIA[A-Z0-9]{14,})$") | F.exists(last, lambda b: (b["start"] <= s["start"]) & (b["end"] >= s["end"]))
        return c.rlike("[0-9]") & c.rlike("[A-Za-z]") & ~harmless(c) & ~inside & F.exists(F.split(c, HARMLESS), strong)

    candidates = found_spans(text, CANDIDATE, 3)
    return bound(chunked(assigns), lambda pieces: F.filter(candidates, lambda s: passes(s, pieces)))


def bare(spans: Column) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["kind"].alias("kind"), s["end"].alias("end")))


def written(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"], s["end"])), ",")


def scan_secrets(docs: DataFrame, *, key: str = "doc_id", text: str = "text", window: int = 20) -> DataFrame:
    """key, base and all spans (arrays of start, kind, end in order) of every row."""
    rows = docs.select(F.col(key).alias("key"), F.coalesce(F.col(text), F.lit("")).alias("t"))
    rows = rows.withColumn("assigns", found_spans(F.col("t"), ASSIGN, 0, measured=2, least=12))
    rows = rows.withColumn("base", F.array_sort(F.concat(bare(F.col("assigns")), bare(found_spans(F.col("t"), ACCESS, 1)), bare(found_spans(F.col("t"), HEX, 2)))))
    rows = rows.withColumn("more", bare(entropy_spans(F.col("t"), F.col("assigns"), window)))
    return rows.select(F.col("key").alias(key), "base", F.array_sort(F.concat("base", "more")).alias("spans"))
