"""Recipes that turn ordinary tables into graphs, and the clean-up that every graph gets.

A recipe gives vertices (id, pos, total, attr, home) and edges (src, dst). pos of
total places a vertex on a line (for range partitions), attr is a natural
grouping key, home the key that related vertices share. What a recipe gets as
`keep` may store the edges, each once, before the vertices are found from them.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .tables import load_table

CUSTOMER, ORDER, SUPPLIER = 1, 2, 3

Keep = Callable[[DataFrame], DataFrame]


def as_it_is(edges: DataFrame) -> DataFrame:
    return edges


def tag_id(kind: int, key: Column) -> Column:
    """Several kinds of entity in one id space: the kind in the highest byte."""
    return F.shiftleft(F.lit(kind).cast("long"), 56).bitwiseOR(key)


def tag_kind(id_: Column) -> Column:
    return F.shiftright(id_, 56).cast("int")


def tag_key(id_: Column) -> Column:
    return id_.bitwiseAND((1 << 56) - 1)


def text_id(text: Column) -> Column:
    """A 60-bit id of a text."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def simplify(edges: DataFrame) -> DataFrame:
    """No loops, no repeats, no null ends."""
    return edges.select("src", "dst").filter("src <> dst").distinct()


def undirect(edges: DataFrame, keep: Keep = as_it_is) -> DataFrame:
    """Both directions of every edge, once each."""
    return both_ways(keep(simplify(edges.filter("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")))))


def both_ways(edges: DataFrame) -> DataFrame:
    """Each edge and its way back, without reading the edges twice."""
    back = F.struct(F.col("dst").alias("src"), F.col("src").alias("dst"))
    return edges.select(F.explode(F.array(F.struct("src", "dst"), back)).alias("e")).select("e.src", "e.dst")


def lattice_links(events: DataFrame) -> DataFrame:
    """Directed links of the lattice: next event of the user; next click or view within the hour."""
    order = ["ts", "event_id"]
    by_user = events.select(F.col("event_id").alias("src"), F.lead("event_id").over(W.partitionBy("user_id").orderBy(*order)).alias("dst"))
    seen = events.filter(F.col("event_type").isin("click", "view"))
    by_hour = seen.select(F.col("event_id").alias("src"), F.lead("event_id").over(W.partitionBy(F.date_trunc("hour", "ts")).orderBy(*order)).alias("dst"))
    return by_user.union(by_hour).filter("dst is not null")


def lattice_vertices(n: int) -> list[Column]:
    return [F.col("event_id").alias("id"), F.col("event_id").alias("pos"), F.lit(n).cast("long").alias("total"), F.col("user_id").alias("attr"), F.col("user_id").alias("home")]


def lattice(spark: SparkSession, sf_dir: str, keep: Keep = as_it_is) -> tuple[DataFrame, DataFrame]:
    events = load_table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    return events.select(*lattice_vertices(events.count())), undirect(lattice_links(events), keep)


@dataclass(frozen=True)
class Chains:
    """A graph whose edges tie each vertex to the next of its home, and each one that is `seen` to the next of its hour.

    rows: the vertices with `at`, their time, and `kind`, 1 if seen and 2 more if home is null. n vertices, `most` edges or fewer.
    """

    rows: DataFrame
    n: int
    most: int


def lattice_chains(spark: SparkSession, sf_dir: str) -> Chains | None:
    """What `lattice_links` are made of, for a task that makes them itself; None where an event has no id."""
    events, seen = load_table(spark, sf_dir, "events"), F.coalesce(F.col("event_type").isin("click", "view"), F.lit(False))
    n, named, n_seen = events.agg(F.count("*"), F.count("event_id"), F.count_if(seen)).first()
    kind = seen.cast("byte") + F.col("user_id").isNull().cast("byte") * F.lit(2).cast("byte")
    return None if named < n else Chains(events.select(*lattice_vertices(n), F.col("ts").alias("at"), kind.cast("byte").alias("kind")), n, n + n_seen)


def copurchase(spark: SparkSession, sf_dir: str, keep: Keep = as_it_is) -> tuple[DataFrame, DataFrame]:
    lines = load_table(spark, sf_dir, "lineitem").filter(F.col("l_shipdate") < F.lit("1996-07-01").cast("timestamp_ntz"))
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    links = lines.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst")).filter("dst is not null")
    edges = undirect(links, keep)
    n = load_table(spark, sf_dir, "part").count()
    ids = edges.select(F.col("src").alias("id")).distinct()
    return ids.select("id", F.col("id").alias("pos"), F.lit(n).cast("long").alias("total"), F.floor(F.col("id") / 10).alias("attr"), F.col("id").alias("home")), edges


def hub(spark: SparkSession, sf_dir: str, keep: Keep = as_it_is) -> tuple[DataFrame, DataFrame]:
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    first = load_table(spark, sf_dir, "lineitem").filter("l_linenumber = 1").select("l_orderkey", "l_suppkey")
    to_customer = orders.select(tag_id(ORDER, F.col("o_orderkey")).alias("src"), tag_id(CUSTOMER, F.col("o_custkey")).alias("dst"))
    to_supplier = first.select(tag_id(ORDER, F.col("l_orderkey")).alias("src"), tag_id(SUPPLIER, F.col("l_suppkey")).alias("dst"))
    edges = undirect(to_customer.union(to_supplier), keep)
    ids = edges.select(F.col("src").alias("id")).distinct()
    home = orders.select(tag_id(ORDER, F.col("o_orderkey")).alias("oid"), "o_custkey")
    vertices = ids.join(home, ids["id"] == home["oid"], "left").select("id", tag_key(F.col("id")).alias("pos"), F.lit(None).cast("long").alias("total"), tag_kind(F.col("id")).cast("long").alias("attr"), F.coalesce("o_custkey", tag_key(F.col("id"))).alias("home"))
    return vertices, edges


def page_links(pages: DataFrame) -> DataFrame:
    """host, from_page, to_page of every link; targets are on the page's host."""
    parts = pages.select(F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1).alias("host"), F.regexp_extract("url", r"^[a-z]+://[^/?#]+([^?#]*)", 1).alias("path"), F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1)).alias("hrefs"))
    return parts.select("host", F.concat("host", "path").alias("page"), F.explode_outer("hrefs").alias("href")).withColumn("target", F.concat("host", "href"))


def weblinks(spark: SparkSession, sf_dir: str, keep: Keep = as_it_is) -> tuple[DataFrame, DataFrame]:
    links = page_links(load_table(spark, sf_dir, "pages"))
    edges = keep(simplify(links.filter("target is not null").select(text_id(F.col("page")).alias("src"), text_id(F.col("target")).alias("dst"))))
    names = links.select("host", F.col("page").alias("name")).union(links.filter("target is not null").select("host", "target")).distinct()
    vertices = names.select(text_id(F.col("name")).alias("id"), text_id(F.col("host")).alias("attr")).distinct()
    return vertices.select("id", F.col("id").alias("pos"), F.lit(None).cast("long").alias("total"), "attr", F.col("attr").alias("home")), edges


RECIPES: dict[str, tuple[Callable, bool]] = {"lattice": (lattice, False), "copurchase": (copurchase, False), "hub": (hub, False), "weblinks": (weblinks, True)}
#: Their vertices are columns of a table, which is read where it is.
IN_PLACE = {"lattice"}
#: Those whose edges one task can make of the vertices, with neither a shuffle nor a file.
CHAINS = {"lattice": lattice_chains}
