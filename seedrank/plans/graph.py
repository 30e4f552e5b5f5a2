"""A graph, dealt to partitions, with what the superstep loop needs laid out once."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import cached_property

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.local import largest_partition, local_rank, local_rank_frame
from ..operators.measures import messages
from ..operators.multilevel import multilevel
from ..operators.partitioning import label_propagation, scheme_column
from ..session import Scratch, cut, free_shuffles, shuffle_width
from ..sources.edges import CHAINS, IN_PLACE, RECIPES, Chains, simplify, undirect
from ..sources.tables import write_bucketed

_BUILT: dict[tuple, object] = {}


def once(spark: SparkSession, key: tuple, make):
    """One copy of what many queries share, for as long as the application lives."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _BUILT:
        _BUILT[full] = make()
    return _BUILT[full]


def is_built(spark: SparkSession, key: tuple) -> bool:
    return (spark.sparkContext.applicationId, *key) in _BUILT


def place_key(source, salt):
    """Where a source's edges of a salt are laid: at its own id for salt 0."""
    return F.when(salt == 0, source).otherwise(F.xxhash64(source, salt))


@dataclass(eq=False)
class RankGraph:
    """vertices: id, pid (and what the recipe gives). edges: src, dst, src_pid, dst_pid; both directions unless directed."""

    spark: SparkSession
    vertices: DataFrame
    #: The edges; or src, dst alone, which are dealt once something asks for `edges`; or what finds these, and each edge once, when something does.
    given: DataFrame | Callable[[], tuple[DataFrame, DataFrame | None]]
    directed: bool = False
    p: int = 1
    name: str = ""
    #: Bytes a task may hold of a partition's local rows; the local phase goes by joins where the largest needs more.
    local_bytes: int = 256 << 20
    #: Edges of one source that a partition may hold; the edges of a source of more are dealt out over several.
    hot_degree: int = 1_000_000
    #: Bytes one task may need to hold the whole graph; traces and references of a graph that needs more go by joins.
    whole_bytes: int = 1280 << 20
    #: What one task makes the edges of, with the vertices' pid.
    chains: Chains | None = None
    #: What does not depend on the partitions, shared by all deals of one graph.
    shared: dict = field(default_factory=dict)

    @cached_property
    def n(self) -> int:
        return self.vertices.count() if self.chains is None else self.chains.n

    @cached_property
    def found(self) -> tuple[DataFrame, DataFrame | None]:
        """The links, and src, dst of every edge once, where an undirected graph's are kept so."""
        return self.given() if callable(self.given) else (self.given, None)

    @cached_property
    def links(self) -> DataFrame:
        return self.found[0]

    @cached_property
    def edges(self) -> DataFrame:
        if "src_pid" in self.links.columns:
            return self.links
        s = self.vertices.select(F.col("id").alias("src"), F.col("pid").alias("src_pid"))
        d = self.vertices.select(F.col("id").alias("dst"), F.col("pid").alias("dst_pid"))
        both = Scratch(self.spark, "graph").put(self.links.join(s, "src").join(d, "dst").select("src", "dst", "src_pid", "dst_pid"))
        free_shuffles(self.spark)
        return both

    @property
    def each_once(self) -> DataFrame:
        """src, dst; an edge that goes both ways is there once."""
        return self.links if self.directed else self.links.filter("src < dst") if self.found[1] is None else self.found[1]

    @cached_property
    def whole_links(self) -> DataFrame | None:
        """What one task makes the whole graph of: its chains, or each edge once; None where it can't hold the graph."""

        def fits(edges: int) -> bool:
            return 72 * self.n + (16 if self.directed else 32) * edges <= self.whole_bytes

        if self.chains is not None and fits(self.chains.most):
            return self.chains.rows
        return self.each_once if fits(self.each_once.count()) else None

    @property
    def in_one_task(self) -> bool:
        return self.whole_links is not None

    @cached_property
    def degree(self) -> DataFrame:
        return self.edges.groupBy("src").agg(F.count("*").alias("deg"))

    @cached_property
    def hot(self) -> DataFrame | None:
        """id, salts of the sources with over `hot_degree` edges, or None if there are none."""
        found = cut(self.degree.filter(F.col("deg") > self.hot_degree).select(F.col("src").alias("id"), F.ceil(F.col("deg") / F.lit(self.hot_degree)).cast("int").alias("salts")))
        return None if found.isEmpty() else found

    @cached_property
    def walk(self) -> DataFrame:
        """src, dst, w = 1 / out-degree, and for each vertex an anchor v, v with w 0.

        Anchors make every vertex a target, so a superstep is one join and one
        aggregation, without an outer join back to the vertices; and they carry a
        vertex's own values to its next state. Partitioned and sorted by src once:
        supersteps read it in place, only ranks move. Kept in executor storage
        above a checkpoint; `use_bucketed` puts a bucketed table in its place
        where that storage is too small.
        """
        real = self.edges.select("src", "dst").join(self.degree, "src").select("src", "dst", (F.lit(1.0) / F.col("deg")).alias("w"))
        anchors = self.vertices.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(0.0).alias("w"))
        every, by = real.union(anchors), "src"
        if self.hot is not None:
            # A hot source's edges go to `salts` places by target; its anchor and all other sources keep their own.
            salted = every.join(self.hot.withColumnRenamed("id", "src"), "src", "left")
            salt = F.when(F.col("salts").isNull() | (F.col("src") == F.col("dst")), F.lit(0)).otherwise(F.pmod(F.xxhash64("dst"), F.col("salts")).cast("int"))
            every, by = salted.withColumn("at", place_key(F.col("src"), salt)).select("src", "dst", "w", "at"), "at"
        laid = cut(every).repartition(shuffle_width(self.spark), by).sortWithinPartitions(by)
        return laid.persist(StorageLevel.MEMORY_AND_DISK)

    def meet(self, state: DataFrame) -> DataFrame:
        """Rank rows (id, ...) joined to the edges that leave them; a hot source's row goes to each place of its edges."""
        if self.hot is None or "at" not in self.walk.columns:
            return state.join(self.walk, state["id"] == self.walk["src"])
        sent = state.join(self.hot, "id", "left").withColumn("salt", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1)))
        sent = sent.withColumn("key", place_key(F.col("id"), F.col("salt"))).drop("salts", "salt")
        # Two places could share a key by chance: the source decides.
        return sent.join(self.walk, (F.col("key") == F.col("at")) & (F.col("id").bitwiseXOR(F.col("src")) == 0)).drop("key", "at")

    def use_bucketed(self, table: str, buckets: int | None = None) -> RankGraph:
        """From now on supersteps read the edges from a table bucketed and sorted by src."""
        write_bucketed(self.walk, table, buckets or shuffle_width(self.spark))
        self.walk.unpersist()
        self.__dict__["walk"] = self.spark.table(table)
        return self

    @cached_property
    def messages(self) -> dict[str, int]:
        """Messages between partitions of a superstep: raw, by_source, by_target."""
        return messages(self.edges).first().asDict()

    @cached_property
    def dangling(self) -> DataFrame:
        return cut(self.vertices.select("id").join(self.edges.select(F.col("src").alias("id")).distinct(), "id", "left_anti"))

    def held(self, *, eps: float = 1e-4, iters: int | None = None, dangling: str = "spread", unit: str = "component") -> DataFrame:
        """The local phase's result, made once for each setting."""
        memo = self.__dict__.setdefault("_held", {})
        key = (eps, iters, dangling, unit)
        if key not in memo:
            fits = 16 * largest_partition(self.vertices, self.edges) <= self.local_bytes
            memo[key] = cut((local_rank if fits else local_rank_frame)(self.vertices, self.edges, eps=eps, iters=iters, dangling=dangling, unit=unit))
        return memo[key]

    def n_blocks(self, **how) -> int:
        return self.held(**how).agg(F.count_distinct("block")).first()[0]


def from_edges(edges: DataFrame, *, directed: bool = False, vertices: DataFrame | None = None, p: int = 1, pid=None) -> RankGraph:
    """A graph from any src, dst table; vertices default to the ends of its edges; pid is a column over id."""
    clean = simplify(edges) if directed else undirect(edges)
    ids = vertices if vertices is not None else edges.select(F.col("src").alias("id")).union(edges.select("dst")).filter("id is not null").distinct()
    placed = cut(ids.select("id", (pid if pid is not None else F.lit(0)).cast("int").alias("pid")).distinct())
    g = RankGraph(edges.sparkSession, placed, clean, directed, p)
    g.links = g.edges
    return g


def graph(spark: SparkSession, sf_dir: str, name: str, scheme: str = "mod", p: int = 1) -> RankGraph:
    """A recipe's graph under a partition scheme, built once an application."""

    def raw() -> tuple[DataFrame, DataFrame, DataFrame | None]:
        scratch, kept = Scratch(spark, "raw"), []

        def keep(edges: DataFrame) -> DataFrame:
            """The vertices are found from the edges as they are kept, and the shuffles of these are gone by then."""
            kept.append(scratch.put(edges))
            free_shuffles(spark)
            return kept[0]

        vertices, edges = RECIPES[name][0](spark, sf_dir, keep)
        if name not in IN_PLACE:
            vertices = scratch.put(vertices)
            free_shuffles(spark)
        return vertices, edges, None if RECIPES[name][1] else kept[0]

    def found() -> tuple[DataFrame, DataFrame, DataFrame | None]:
        return once(spark, (sf_dir, name), raw)

    def make() -> RankGraph:
        chains = once(spark, (sf_dir, name, "chains"), lambda: CHAINS[name](spark, sf_dir)) if name in CHAINS else None
        if scheme in ("labelprop", "multilevel"):
            placed, chains = (label_propagation if scheme == "labelprop" else multilevel)(*found()[:2], p), None
        elif chains is not None:
            chains = replace(chains, rows=chains.rows.withColumn("pid", scheme_column(scheme, p)))
            placed = chains.rows.drop("at", "kind")
        else:
            placed = found()[0].withColumn("pid", scheme_column(scheme, p))
        return RankGraph(spark, placed, lambda: found()[1:], RECIPES[name][1], p, name, chains=chains, shared=once(spark, (sf_dir, name, "shared"), dict))

    return once(spark, (sf_dir, name, scheme, p), make)
