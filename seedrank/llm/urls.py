"""URL filters: rules first, gradient-boosted trees on lexical features for the rest.

Features come from the URL's text alone (lengths, depth, share of digits,
character entropy, counts of parameters, labels and hyphens) and from statistics
of its suffixes (how often the host's last label, and the path's first segment,
are blocked among all labelled URLs). Statistics are aggregated over all labelled
rows. The trees are boosted on the driver, from a table of binned features of at
most `train_rows` labelled rows; the model becomes one SQL expression, so every
URL is judged inside the scan by DataFrame functions alone. The table is read twice: once
for the labelled rows, whose features are written down and serve all that is learned, once to judge.
The rates are broadcast if they are at most `broadcast_rows`, else joined salted, as suffixes are few and common.

Defined results. Null URLs and URLs without "://": empty host and path, no rule,
judged by the method like any other. Without labelled rows of both kinds every
verdict of the method is `allow`. Repeated rows are each judged.
"""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import Scratch
from .common import ascii_lower, hash_share

FEATURES = ("length", "host_length", "path_length", "depth", "digit_share", "entropy", "params", "labels", "hyphens", "suffix_rate", "segment_rate")


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host, A-Z lower-cased, and path; both empty if there is no "://"."""
    part = lambda i: F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)([^?#]*)", i), F.lit(""))
    return ascii_lower(part(1)), part(2)


def longest_rule(host: Column, path: Column, rules: Sequence[Rule], of) -> Column:
    """`of(rule)` of the longest rule that fits, else null."""
    out = F.lit(None)
    for r in sorted(rules, key=lambda r: (len(r.text), r.text)):  # the last one put on top is asked first
        fits = ((host == r.host) | host.endswith(f".{r.host}")) & path.startswith(r.path)
        out = F.when(fits, F.lit(of(r))).otherwise(out)
    return out.cast("string")


def entropy(text: Column) -> Column:
    """Shannon entropy of a text's characters, in bits."""
    n = F.length(text)
    share = lambda ch: F.lit(1.0) - F.length(F.replace(text, ch, F.lit(""))) / n
    bits = F.aggregate(F.array_distinct(F.split(text, "")), F.lit(0.0), lambda a, ch: a - F.when(F.length(ch) > 0, share(ch) * F.log2(share(ch))).otherwise(0.0))
    return F.when(n > 0, bits).otherwise(0.0)


def lexical(rows: DataFrame, url: str) -> DataFrame:
    """rows (with host, path) and the features that need the URL's text alone, and suffix and segment."""
    u = F.coalesce(F.col(url), F.lit(""))
    n = F.length(u)
    return (
        rows.withColumn("f_length", n.cast("double"))
        .withColumn("f_host_length", F.length("host").cast("double"))
        .withColumn("f_path_length", F.length("path").cast("double"))
        .withColumn("f_depth", (F.length("path") - F.length(F.replace("path", F.lit("/"), F.lit("")))).cast("double"))
        .withColumn("f_digit_share", F.when(n > 0, (n - F.length(F.translate(u, "0123456789", ""))) / n).otherwise(0.0))
        .withColumn("f_entropy", entropy(u))
        .withColumn("f_params", (F.length(u) - F.length(F.translate(u, "?&", ""))).cast("double"))
        .withColumn("f_labels", F.size(F.split("host", r"\.")).cast("double"))
        .withColumn("f_hyphens", (F.length("host") - F.length(F.translate("host", "-", ""))).cast("double"))
        .withColumn("suffix", F.element_at(F.split("host", r"\."), -1))
        .withColumn("segment", F.coalesce(F.try_element_at(F.split("path", "/"), F.lit(2)), F.lit("")))
    )


def rate_table(labelled: DataFrame, by: str) -> DataFrame:
    """Smoothed share of blocked URLs of each value, over all labelled rows."""
    return labelled.groupBy(by).agg(((F.sum("y") + 1.0) / (F.count("*") + 2.0)).alias(f"f_{by}_rate"), F.count("*").alias("n")).filter("n >= 3").drop("n")


def with_rate(rows: DataFrame, rates: DataFrame, by: str, other: float, small: bool, salts: int = 32) -> DataFrame:
    """rows with f_<by>_rate, `other` where the table has none. A large table is repeated for every salt, so that a common value's rows go to many tasks."""
    if small:
        out = rows.join(F.broadcast(rates), by, "left")
    else:
        spread = rates.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
        out = rows.withColumn("salt", F.pmod(F.xxhash64("url"), F.lit(salts)).cast("int")).join(spread, [by, "salt"], "left").drop("salt")
    return out.withColumn(f"f_{by}_rate", F.coalesce(f"f_{by}_rate", F.lit(other)))


def boost(cells: list[tuple[tuple[int, ...], float, float]], rounds: int, depth: int, rate: float, l2: float = 1.0) -> tuple[float, list]:
    """Trees over binned features. cells: (bins, rows, blocked rows). A tree is a leaf value or (feature, bin, left, right): left if bin <= the split's."""
    n, pos = sum(c[1] for c in cells), sum(c[2] for c in cells)
    base = math.log((pos + 0.5) / (n - pos + 0.5))
    score = [base] * len(cells)
    trees = []

    def grow(rows: list[int], grad: list[float], hess: list[float], left: int):
        g, h = sum(grad[i] for i in rows), sum(hess[i] for i in rows)
        best = (1e-6, 0, 0)
        if left and len(rows) > 1:
            for f in range(len(cells[0][0])):
                by_bin: dict[int, list[float]] = {}
                for i in rows:
                    s = by_bin.setdefault(cells[i][0][f], [0.0, 0.0])
                    s[0] += grad[i]
                    s[1] += hess[i]
                gl = hl = 0.0
                for b in sorted(by_bin)[:-1]:
                    gl, hl = gl + by_bin[b][0], hl + by_bin[b][1]
                    gain = gl * gl / (hl + l2) + (g - gl) ** 2 / (h - hl + l2) - g * g / (h + l2)
                    best = max(best, (gain, -f, -b))
        if best[0] <= 1e-6:
            return rate * g / (h + l2)
        f, b = -best[1], -best[2]
        low = [i for i in rows if cells[i][0][f] <= b]
        return (f, b, grow(low, grad, hess, left - 1), grow([i for i in rows if cells[i][0][f] > b], grad, hess, left - 1))

    def value(tree, bins):
        while isinstance(tree, tuple):
            tree = tree[2] if bins[tree[0]] <= tree[1] else tree[3]
        return tree

    for _ in range(rounds):
        p = [1 / (1 + math.exp(-s)) for s in score]
        tree = grow(list(range(len(cells))), [c[2] - c[1] * q for c, q in zip(cells, p, strict=True)], [c[1] * q * (1 - q) for c, q in zip(cells, p, strict=True)], depth)
        trees.append(tree)
        score = [s + value(tree, c[0]) for s, c in zip(score, cells, strict=True)]
    return base, trees


def tree_column(tree, cuts: Sequence[Sequence[float]]) -> Column:
    if not isinstance(tree, tuple):
        return F.lit(float(tree))
    f, b, low, high = tree
    return F.when(F.col(f"f_{FEATURES[f]}") <= F.lit(float(cuts[f][b])), tree_column(low, cuts)).otherwise(tree_column(high, cuts))


def bin_column(feature: str, cuts: Sequence[float]) -> Column:
    """How many cuts lie below the value."""
    return sum((F.when(F.col(f"f_{feature}") > F.lit(float(c)), 1).otherwise(0) for c in cuts), F.lit(0)).alias(feature)


def filter_urls(pages: DataFrame, rules: Sequence[Rule], *, key: str = "page_id", url: str = "url", labels: Column | None = None, train_rows: int = 20_000, bins: int = 16, rounds: int = 20, depth: int = 3, rate: float = 0.3, broadcast_rows: int = 200_000) -> DataFrame:
    """key, host, path, rule, verdict, block_score (0 to 1) of every row.

    labels: a column of `pages` that is `block` or `allow` where a URL is labelled;
    without it the URLs that a rule judges are the labelled ones.
    """
    keep = pages.select(F.col(key).alias("key"), F.col(url).alias("url"), (labels if labels is not None else F.lit(None)).cast("string").alias("label"))
    host, path = url_parts(F.col("url"))
    rows = keep.withColumn("host", host).withColumn("path", path)
    rows = rows.withColumn("rule", longest_rule(F.col("host"), F.col("path"), rules, lambda r: r.text)).withColumn("ruled", longest_rule(F.col("host"), F.col("path"), rules, lambda r: r.verdict))
    rows = lexical(rows, "url")
    known = F.when(F.coalesce("label", "ruled") == "block", 1.0).when(F.coalesce("label", "ruled") == "allow", 0.0)
    scratch = Scratch(pages.sparkSession, "urls")
    labelled = scratch.put(rows.withColumn("y", known).filter("y is not null").select("url", "suffix", "segment", "y", *(f"f_{f}" for f in FEATURES if not f.endswith("_rate"))))
    n, blocked = labelled.agg(F.count("*"), F.sum("y")).first()
    margin = F.lit(-1.0)
    for by in ("suffix", "segment"):
        rates = scratch.put(rate_table(labelled, by))
        how = (rates, by, (blocked or 0.0) / n if n else 0.5, rates.count() <= broadcast_rows)
        rows, labelled = with_rate(rows, *how), with_rate(labelled, *how)
    if n and 0 < blocked < n:
        sample = scratch.put(labelled.filter(F.coalesce(hash_share(F.col("url"), 41), F.lit(0.0)) < train_rows / n).limit(2 * train_rows))
        ask = [F.percentile_approx(f"f_{f}", [i / bins for i in range(1, bins)], 1000).alias(f) for f in FEATURES]
        got = sample.agg(*ask).first()
        cuts = [sorted(set(got[f] or [])) for f in FEATURES]
        cells = sample.select(*(bin_column(f, c) for f, c in zip(FEATURES, cuts, strict=True)), "y").groupBy(*FEATURES).agg(F.count("*").alias("n"), F.sum("y").alias("s")).orderBy(*FEATURES).collect()
        if cells:
            base, trees = boost([(tuple(r[f] for f in FEATURES), float(r["n"]), float(r["s"])) for r in cells], rounds, depth, rate)
            margin = sum((tree_column(t, cuts) for t in trees), F.lit(float(base)))
    score = F.lit(1.0) / (F.lit(1.0) + F.exp(-margin))
    judged = rows.withColumn("block_score", score)
    return judged.select(F.col("key").alias(key), "host", "path", "rule", F.coalesce("ruled", F.when(F.col("block_score") > 0.5, "block").otherwise("allow")).alias("verdict"), "block_score")
