"""The relational operators around the methods, each a registered query with its SQL.

Inputs are the given tables and the graphs built from them; what is joined,
grouped, windowed or set against each other is what a user of the methods meets:
edges, partitions, block scores, events.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans import oracles as sql
from ..plans.graph import RankGraph, graph
from ..plans.iterate import updates
from ..plans.methods import init_uniform
from ..session import ensure_checkpoint_dir
from ..sources.edges import lattice_links, page_links, simplify, tag_id, tag_key, tag_kind, undirect
from ..sources.tables import load_table, open_graph, read_edges, write_edges, write_graph, write_ranks
from . import measures
from .components import components
from .measures import bfs_levels

Query = Callable[[SparkSession, str], DataFrame]
LAT = sql.base("lattice", "range", 6)
PID = "(SELECT a.pid AS sp, b.pid AS dp, src, dst FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst)"
REGISTRY: dict[str, tuple[Query, str | None]] = {}


def query(text: str | None = None, name: str | None = None):
    """Register a query under its function's name."""

    def put(f: Query) -> Query:
        REGISTRY[name or f.__name__] = (f, text)
        return f

    return put


def lat(spark: SparkSession, sf_dir: str) -> RankGraph:
    return graph(spark, sf_dir, "lattice", "range", 6)


def folder(spark: SparkSession, what: str) -> str:
    return f"{ensure_checkpoint_dir(spark)}/{what}-{uuid.uuid4().hex}"


def ranks5(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    g = lat(spark, sf_dir)
    return updates(g, init_uniform(g), k)


def rounded(c: str, n: int = 6) -> Column:
    return F.round(c, n).alias(c)


# Sources and sinks.


@query("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events WHERE value > 10 AND event_type <> 'error' GROUP BY event_type")
def scan_events(spark, sf_dir):
    return load_table(spark, sf_dir, "events").filter("value > 10 and event_type <> 'error'").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def through(fmt: str) -> Query:
    def q(spark, sf_dir):
        edges = graph(spark, sf_dir, "copurchase").edges
        return read_edges(spark, write_edges(edges, folder(spark, fmt), fmt), fmt)

    return q


for _fmt in ("csv", "json", "orc"):
    query(sql.text(sql.base("copurchase"), "SELECT src, dst FROM e"), f"edges_from_{_fmt}")(through(_fmt))


@query(sql.text(LAT, f"SELECT sp AS src_pid, count(*) AS edges, count(DISTINCT src) AS vertices FROM {PID} GROUP BY sp"))
def roundtrip_graph_store(spark, sf_dir):
    g = lat(spark, sf_dir)
    _, edges = open_graph(spark, write_graph(g.vertices, g.edges, folder(spark, "graph")))
    return edges.groupBy("src_pid").agg(F.count("*").alias("edges"), F.count_distinct("src").alias("vertices"))


@query(sql.text([*LAT, sql.plain(5)], sql.RANKS.format("ranks")))
def roundtrip_ranks(spark, sf_dir):
    path = write_ranks(ranks5(spark, sf_dir), folder(spark, "ranks"))
    return spark.read.parquet(path).select("id", F.round(F.col("pr") * lat(spark, sf_dir).n, 6).alias("pr"))


@query(sql.text([*LAT, sql.plain(1)], sql.RANKS.format("ranks")))
def sql_plain_one_step(spark, sf_dir):
    g = lat(spark, sf_dir)
    g.walk.createOrReplaceTempView("walk_now")
    init_uniform(g).createOrReplaceTempView("ranks_now")
    return spark.sql(f"SELECT w.dst AS id, round((0.85D * sum(r.pr * w.w) + 0.15D / {g.n}) * {g.n}, 6) AS pr FROM ranks_now r JOIN walk_now w ON r.id = w.src GROUP BY w.dst")


# Projection, filters, predicates.


@query(sql.text([*LAT, sql.plain(5)], "SELECT id, CASE WHEN pr * n > 1.2 THEN 'high' WHEN pr * n < 0.8 THEN 'low' ELSE 'mid' END AS class, round(coalesce(pr * n, 0), 6) AS relative FROM ranks, n"))
def project_relative_rank(spark, sf_dir):
    r = ranks5(spark, sf_dir).withColumn("x", F.col("pr") * lat(spark, sf_dir).n)
    return r.select("id", F.when(F.col("x") > 1.2, "high").when(F.col("x") < 0.8, "low").otherwise("mid").alias("class"), F.round(F.coalesce("x", F.lit(0.0)), 6).alias("relative"))


@query("SELECT count(*) AS n, min(l_orderkey) AS low FROM lineitem WHERE l_shipdate BETWEEN TIMESTAMP '1995-01-01' AND TIMESTAMP '1995-12-31'")
def filter_line_dates(spark, sf_dir):
    lines = load_table(spark, sf_dir, "lineitem").filter(F.col("l_shipdate").between(F.lit("1995-01-01").cast("timestamp_ntz"), F.lit("1995-12-31").cast("timestamp_ntz")))
    return lines.agg(F.count("*").alias("n"), F.min("l_orderkey").alias("low"))


@query("SELECT user_id, count(*) AS n FROM events WHERE event_type IN ('click', 'view') GROUP BY user_id")
def filter_event_types(spark, sf_dir):
    return load_table(spark, sf_dir, "events").filter(F.col("event_type").isin("click", "view")).groupBy("user_id").agg(F.count("*").alias("n"))


@query("SELECT page_id, url FROM pages WHERE regexp_matches(url, '/en/[0-9]+') AND url LIKE 'https://%' AND html IS NOT NULL")
def filter_urls_rlike(spark, sf_dir):
    return load_table(spark, sf_dir, "pages").filter(F.col("url").rlike("/en/[0-9]+") & F.col("url").like("https://%") & F.col("html").isNotNull()).select("page_id", "url")


@query("SELECT a.e AS event_id, b.k AS k FROM (SELECT event_id AS e, CASE WHEN user_id % 3 = 0 THEN NULL ELSE user_id % 3 END AS k FROM events) a JOIN (SELECT NULL::BIGINT AS k UNION ALL SELECT 1) b ON a.k IS NOT DISTINCT FROM b.k")
def null_safe_block_match(spark, sf_dir):
    a = load_table(spark, sf_dir, "events").select("event_id", F.when(F.col("user_id") % 3 != 0, F.col("user_id") % 3).alias("ak"))
    b = spark.sql("SELECT CAST(NULL AS BIGINT) AS k UNION ALL SELECT 1L")
    return a.join(F.broadcast(b), F.col("ak").eqNullSafe(F.col("k"))).select("event_id", "k")


@query(sql.text(LAT, f"SELECT src, dst FROM {PID} WHERE sp <> dp"))
def edges_remote(spark, sf_dir):
    return lat(spark, sf_dir).edges.filter("src_pid <> dst_pid").select("src", "dst")


@query(sql.text(LAT, f"SELECT sp AS pid, count(*) AS n FROM {PID} WHERE sp = dp GROUP BY sp"))
def edges_local(spark, sf_dir):
    return lat(spark, sf_dir).edges.filter("src_pid = dst_pid").groupBy(F.col("src_pid").alias("pid")).agg(F.count("*").alias("n"))


# Joins.


def rank_step_with(hint: str) -> Query:
    def q(spark, sf_dir):
        g = lat(spark, sf_dir)
        start = ranks5(spark, sf_dir, 4)
        sums = start.hint(hint).join(g.walk, start["id"] == g.walk["src"]).groupBy("dst").agg(F.sum(F.col("pr") * F.col("w")).alias("s"))
        return sums.select(F.col("dst").alias("id"), F.round((0.85 * F.col("s") + F.lit(0.15 / g.n)) * g.n, 6).alias("pr"))

    return q


for _hint, _name in (("shuffle_hash", "rank_step_hash"), ("merge", "rank_step_merge")):
    query(sql.text([*LAT, sql.plain(5)], sql.RANKS.format("ranks")), _name)(rank_step_with(_hint))


@query(sql.text(LAT, "SELECT pid, round(sum(share), 6) AS mass FROM v JOIN (SELECT pid, 1 / count(*)::DOUBLE AS share FROM v GROUP BY pid) USING (pid) GROUP BY pid"))
def seed_join_broadcast(spark, sf_dir):
    v = lat(spark, sf_dir).vertices
    share = v.groupBy("pid").agg((1.0 / F.count("*")).alias("share"))
    return v.join(F.broadcast(share), "pid").groupBy("pid").agg(F.round(F.sum("share"), 6).alias("mass"))  # p rows


@query(sql.text(sql.base("weblinks"), "SELECT id, count(e.src) AS in_degree FROM v LEFT JOIN e ON e.dst = v.id GROUP BY id"))
def in_degree_all(spark, sf_dir):
    g = graph(spark, sf_dir, "weblinks")
    return g.vertices.join(g.edges, g.vertices["id"] == g.edges["dst"], "left").groupBy("id").agg(F.count("src").alias("in_degree"))


@query(sql.text(LAT, f"SELECT id FROM v WHERE id IN (SELECT src FROM {PID} WHERE sp <> dp)"))
def border_vertices(spark, sf_dir):
    g = lat(spark, sf_dir)
    remote = g.edges.filter("src_pid <> dst_pid")
    return g.vertices.join(remote, g.vertices["id"] == remote["src"], "left_semi").select("id")


@query(sql.text(LAT, f"SELECT pid, count(*) AS n FROM v WHERE id NOT IN (SELECT src FROM {PID} WHERE sp <> dp) GROUP BY pid"))
def interior_vertices(spark, sf_dir):
    g = lat(spark, sf_dir)
    remote = g.edges.filter("src_pid <> dst_pid")
    return g.vertices.join(remote, g.vertices["id"] == remote["src"], "left_anti").groupBy("pid").agg(F.count("*").alias("n"))


@query(sql.text(sql.base("weblinks"), "SELECT id FROM v WHERE id NOT IN (SELECT src FROM e)"))
def dangling_pages(spark, sf_dir):
    return graph(spark, sf_dir, "weblinks").dangling


@query("SELECT delta, count(*) AS n FROM (SELECT event_id, value / 1000 AS x FROM events) JOIN (SELECT unnest([0.1, 0.01, 0.001])::DOUBLE AS delta) ON x <= delta GROUP BY delta")
def delta_theta_reach(spark, sf_dir):
    x = load_table(spark, sf_dir, "events").select((F.col("value") / 1000).alias("x"))
    d = spark.createDataFrame([(0.1,), (0.01,), (0.001,)], "delta double")
    return x.join(F.broadcast(d), F.col("x") <= F.col("delta")).groupBy("delta").agg(F.count("*").alias("n"))  # three rows


@query("SELECT a.event_id, count(*) AS near FROM events a JOIN events b ON b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE WHERE a.event_type = 'purchase' AND b.event_type = 'error' GROUP BY a.event_id")
def events_within_10min(spark, sf_dir):
    """A range join as an equi join: each left row is in two buckets of the width, each right row in one."""
    e = load_table(spark, sf_dir, "events").select("event_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    width = 600_000_000
    bucket = F.floor(F.col("us") / width)
    a = e.filter("event_type = 'purchase'").select("event_id", F.col("us").alias("a_us"), F.explode(F.array(bucket, bucket + 1)).alias("bucket"))
    b = e.filter("event_type = 'error'").select(F.col("us").alias("b_us"), bucket.alias("bucket"))
    return a.join(b, "bucket").filter((F.col("b_us") > F.col("a_us")) & (F.col("b_us") <= F.col("a_us") + width)).groupBy("event_id").agg(F.count("*").alias("near"))


@query("SELECT a.event_id, b.event_id AS latest FROM (SELECT * FROM events WHERE event_type = 'purchase') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def asof_events_by_user(spark, sf_dir):
    """Latest view at or before each purchase of the user: one sort a user in place of a join."""
    e = load_table(spark, sf_dir, "events").filter(F.col("event_type").isin("purchase", "view"))
    w = W.partitionBy("user_id").orderBy("ts", F.col("event_type").desc()).rowsBetween(W.unboundedPreceding, 0)
    latest = e.withColumn("latest", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
    return latest.filter("event_type = 'purchase'").select("event_id", "latest")


@query("SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 DAY GROUP BY a.user_id")
def interval_join_user(spark, sf_dir):
    """By user and day: each row meets its own day's and the next one's, never all of the user's."""
    e = load_table(spark, sf_dir, "events").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    width = 86_400_000_000
    day = F.floor(F.col("us") / width)
    a = e.select("user_id", "us", F.explode(F.array(day, day + 1)).alias("day"))
    b = e.select("user_id", F.col("us").alias("later"), day.alias("day"))
    return a.join(b, ["user_id", "day"]).filter((F.col("later") > F.col("us")) & (F.col("later") <= F.col("us") + width)).groupBy("user_id").agg(F.count("*").alias("pairs"))


@query(sql.text(LAT, "SELECT pid, round(count(*) / n, 6) AS share FROM v, n GROUP BY pid, n"))
def scalars_cross(spark, sf_dir):
    v = lat(spark, sf_dir).vertices
    n = v.agg(F.count("*").alias("n"))
    return v.groupBy("pid").agg(F.count("*").alias("c")).crossJoin(F.broadcast(n)).select("pid", F.round(F.col("c") / F.col("n"), 6).alias("share"))  # one row


@query(sql.text(sql.base("copurchase"), "SELECT a.src AS x, a.dst AS y, b.dst AS z FROM e a JOIN e b ON a.dst = b.src AND a.src < a.dst AND b.src < b.dst JOIN e c ON c.src = a.src AND c.dst = b.dst"))
def triangles_copurchase(spark, sf_dir):
    from .measures import triangles

    corner = F.array_sort(F.array("a", "b", "c"))
    return triangles(graph(spark, sf_dir, "copurchase").edges).select(corner[0].alias("x"), corner[1].alias("y"), corner[2].alias("z"))


@query(sql.text([*sql.base("hub"), sql.plain(5)], sql.RANKS.format("ranks")))
def rank_step_salted_hub(spark, sf_dir):
    """Supersteps in which the edges of every source of more than 50 are dealt out over several places."""
    g = graph(spark, sf_dir, "hub")
    salted = RankGraph(spark, g.vertices, g.edges, hot_degree=50)
    return updates(salted, init_uniform(salted), 5).select("id", F.round(F.col("pr") * g.n, 6).alias("pr"))


# Aggregation.


@query(sql.text(LAT, "SELECT pid, count(*) AS vertices, sum(d) AS deg, min(d) AS low, max(d) AS high, round(avg(d), 6) AS mean FROM (SELECT id, pid, count(*) AS d FROM v JOIN e ON e.src = v.id GROUP BY ALL) GROUP BY pid"))
def degree_stats(spark, sf_dir):
    d = lat(spark, sf_dir).edges.groupBy(F.col("src_pid").alias("pid"), "src").agg(F.count("*").alias("d"))
    return d.groupBy("pid").agg(F.count("*").alias("vertices"), F.sum("d").alias("deg"), F.min("d").alias("low"), F.max("d").alias("high"), F.round(F.avg("d"), 6).alias("mean"))


@query(sql.text(LAT, f"SELECT sp AS pid, count(DISTINCT dp) AS parts, sum(DISTINCT dp)::BIGINT AS total FROM {PID} GROUP BY sp"))
def distinct_neighbour_blocks(spark, sf_dir):
    return lat(spark, sf_dir).edges.groupBy(F.col("src_pid").alias("pid")).agg(F.count_distinct("dst_pid").alias("parts"), F.sum_distinct("dst_pid").alias("total"))


@query(sql.text(sql.base("copurchase"), "SELECT src, array_to_string(list(dst ORDER BY dst), ',') AS adj FROM e GROUP BY src"))
def adjacency_arrays(spark, sf_dir):
    return graph(spark, sf_dir, "copurchase").edges.groupBy("src").agg(F.array_join(F.array_sort(F.collect_list("dst")), ",").alias("adj"))


@query(sql.text(LAT, "SELECT pid, arg_max(src, d * 100000 - src) AS hub FROM (SELECT pid, src, count(*) AS d FROM e JOIN v ON v.id = e.src GROUP BY ALL) GROUP BY pid"))
def hub_per_block(spark, sf_dir):
    d = lat(spark, sf_dir).edges.groupBy(F.col("src_pid").alias("pid"), "src").agg(F.count("*").alias("d"))
    return d.groupBy("pid").agg(F.max_by("src", F.col("d") * 100000 - F.col("src")).alias("hub"))


@query(sql.text(sql.base("copurchase"), "SELECT quantile_cont(d, 0.5) AS median, quantile_cont(d, 0.9) AS p90, round(stddev_samp(d), 6) AS sd FROM (SELECT count(*) AS d FROM e GROUP BY src)"))
def degree_percentiles(spark, sf_dir):
    d = graph(spark, sf_dir, "copurchase").edges.groupBy("src").agg(F.count("*").alias("d"))
    return d.agg(F.percentile("d", 0.5).alias("median"), F.percentile("d", 0.9).alias("p90"), F.round(F.stddev_samp("d"), 6).alias("sd"))


def grouped(kind: str) -> Query:
    def q(spark, sf_dir):
        e = lat(spark, sf_dir).edges
        if kind == "sets":
            e.createOrReplaceTempView("edges_now")
            return spark.sql("SELECT src_pid, dst_pid, count(*) AS n FROM edges_now GROUP BY GROUPING SETS ((src_pid), (dst_pid), ())")
        return getattr(e, kind)("src_pid", "dst_pid").agg(F.count("*").alias("n"))

    return q


for _kind, _clause in (("rollup", "ROLLUP (sp, dp)"), ("cube", "CUBE (sp, dp)"), ("sets", "GROUPING SETS ((sp), (dp), ())")):
    query(sql.text(LAT, f"SELECT sp AS src_pid, dp AS dst_pid, count(*) AS n FROM {PID} GROUP BY {_clause}"), {"rollup": "cut_rollup_pid", "cube": "cut_cube_pid", "sets": "cut_grouping_sets"}[_kind])(grouped(_kind))

_PIVOT = "SELECT sp AS src_pid, " + ", ".join(f"count(*) FILTER (dp = {i}) AS p{i}" for i in range(6)) + " FROM {} GROUP BY sp"
_TARGETS = [f"p{i}" for i in range(6)]


@query(sql.text(LAT, _PIVOT.format(PID)))
def cut_pivot(spark, sf_dir):
    p = lat(spark, sf_dir).edges.groupBy("src_pid").pivot("dst_pid", list(range(6))).agg(F.count("src"))
    return p.select("src_pid", *[F.coalesce(str(i), F.lit(0)).alias(f"p{i}") for i in range(6)])


@query(sql.text(LAT, f"SELECT src_pid, unnest({_TARGETS}) AS target, unnest([{', '.join(_TARGETS)}]) AS n FROM ({_PIVOT.format(PID)})"))
def cut_unpivot(spark, sf_dir):
    return cut_pivot(spark, sf_dir).unpivot("src_pid", _TARGETS, "target", "n")


@query()
def approx_vertices(spark, sf_dir):
    return lat(spark, sf_dir).edges.agg(F.approx_count_distinct("src", 0.01).alias("vertices"))


@query()
def approx_rank_quantiles(spark, sf_dir):
    r = ranks5(spark, sf_dir).withColumn("x", F.col("pr") * lat(spark, sf_dir).n)
    sketch = r.agg(F.kll_sketch_agg_double("x").alias("s"))
    return sketch.select(*[F.kll_sketch_get_quantile_double("s", F.lit(q)).alias(f"q{int(q * 100)}") for q in (0.1, 0.5, 0.9)])


@query("SELECT user_id, count(*) AS n FROM events GROUP BY user_id HAVING count(*) > 60")
def users_over_60(spark, sf_dir):
    return load_table(spark, sf_dir, "events").groupBy("user_id").agg(F.count("*").alias("n")).filter("n > 60")


# Windows.

_PLACES = ("row_number", "rank", "dense_rank", "percent_rank", "cume_dist", "ntile")


def placed(kind: str) -> Query:
    def q(spark, sf_dir):
        w = W.partitionBy("o_custkey").orderBy("o_orderpriority") if kind in ("rank", "dense_rank", "percent_rank", "cume_dist") else W.partitionBy("o_custkey").orderBy("o_orderpriority", "o_orderkey")
        f = F.ntile(4) if kind == "ntile" else getattr(F, kind)()
        x = f.over(w)
        x = F.round(x, 6) if kind in ("percent_rank", "cume_dist") else x.cast("long")
        return load_table(spark, sf_dir, "orders").select("o_orderkey", x.alias("place"))

    return q


for _k in _PLACES:
    _o = "o_orderpriority" if _k in ("rank", "dense_rank", "percent_rank", "cume_dist") else "o_orderpriority, o_orderkey"
    _e = f"{_k}({4 if _k == 'ntile' else ''}) OVER (PARTITION BY o_custkey ORDER BY {_o})"
    query(f"SELECT o_orderkey, {f'round({_e}, 6)' if _k in ('percent_rank', 'cume_dist') else f'({_e})::BIGINT'} AS place FROM orders", f"rank_positions_{_k}")(placed(_k))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def step_deltas(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return load_table(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(w).alias("second"))


@query(sql.text([sql.LINKS["lattice"]], "SELECT DISTINCT src, dst FROM links"))
def edges_lattice(spark, sf_dir):
    return simplify(lattice_links(load_table(spark, sf_dir, "events")))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS running, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3 FROM events")
def running_totals_by_user(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return load_table(spark, sf_dir, "events").select("event_id", F.round(F.sum("value").over(w.rowsBetween(W.unboundedPreceding, 0)), 4).alias("running"), F.count("*").over(w.rowsBetween(-2, 0)).alias("last3"))


#: Events read as a trace: a method's supersteps in order, each with its seconds.
_TRACE = "SELECT event_type AS method, event_id AS superstep, CASE user_id % 3 WHEN 0 THEN 'local' WHEN 1 THEN 'block' ELSE 'global' END AS phase, value AS wall_s FROM events"


def events_as_trace(spark, sf_dir):
    phase = F.when(F.col("user_id") % 3 == 0, "local").when(F.col("user_id") % 3 == 1, "block").otherwise("global")
    return load_table(spark, sf_dir, "events").select(F.col("event_type").alias("method"), F.col("event_id").alias("superstep"), phase.alias("phase"), F.col("value").alias("wall_s"))


@query(f"SELECT method, superstep, round(sum(wall_s) OVER (PARTITION BY method ORDER BY superstep ROWS UNBOUNDED PRECEDING), 4) AS makespan_s FROM ({_TRACE})")
def makespan_cumulative(spark, sf_dir):
    return measures.makespan(events_as_trace(spark, sf_dir)).withColumn("makespan_s", F.round("makespan_s", 4))


@query(f"SELECT method, phase, count(*) AS supersteps, round(sum(wall_s), 4) AS seconds, round(avg(wall_s), 6) AS s_per_superstep FROM ({_TRACE}) GROUP BY ROLLUP (method, phase)")
def seconds_per_phase(spark, sf_dir):
    t = measures.per_phase(events_as_trace(spark, sf_dir))
    return t.withColumn("seconds", F.round("seconds", 4)).withColumn("s_per_superstep", F.round("s_per_superstep", 6))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)")
def range_frame_events(spark, sf_dir):
    e = load_table(spark, sf_dir, "events").select("event_id", "user_id", F.unix_seconds(F.date_trunc("second", F.col("ts").cast("timestamp"))).alias("s"))
    return e.select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("day"))


@query(sql.text([*LAT, *sql.local(1), sql.plain(5)], "SELECT block, id, place FROM (SELECT block, id, row_number() OVER (PARTITION BY block ORDER BY round(pr, 12) DESC, id) AS place FROM ranks JOIN held USING (id)) WHERE place <= 3"))
def topk_per_block(spark, sf_dir):
    r = ranks5(spark, sf_dir).join(lat(spark, sf_dir).held(iters=1).select("id", "block"), "id")
    w = W.partitionBy("block").orderBy(F.round("pr", 12).desc(), "id")
    return r.withColumn("place", F.row_number().over(w).cast("long")).filter("place <= 3").select("block", "id", "place")


# Order, limits, sets.

_TOP = "SELECT id FROM ranks ORDER BY round(pr, 12) DESC, id LIMIT {} OFFSET {}"


def best(spark, sf_dir, n: int, skip: int = 0, k: int = 5) -> DataFrame:
    return ranks5(spark, sf_dir, k).orderBy(F.round("pr", 12).desc(), "id").offset(skip).limit(n).select("id")


@query(sql.text([*LAT, sql.plain(5)], _TOP.format(20, 0)))
def topk_plain(spark, sf_dir):
    return best(spark, sf_dir, 20)


@query(sql.text([*LAT, sql.plain(5)], _TOP.format(10, 10)))
def topk_offset(spark, sf_dir):
    return best(spark, sf_dir, 10, 10)


@query(sql.text(LAT, "SELECT src, dst FROM e"))
def undirect_lattice(spark, sf_dir):
    return undirect(lattice_links(load_table(spark, sf_dir, "events")))


_TWO = [*LAT, sql.plain(2, name="a"), sql.plain(8, name="b")]
_TOP2 = "(SELECT id FROM {} ORDER BY round(pr, 12) DESC, id LIMIT 100)"


@query(sql.text(_TWO, f"{_TOP2.format('a')} INTERSECT {_TOP2.format('b')}"))
def topk_common(spark, sf_dir):
    return best(spark, sf_dir, 100, k=2).intersect(best(spark, sf_dir, 100, k=8))


@query(sql.text(_TWO, f"{_TOP2.format('a')} EXCEPT {_TOP2.format('b')}"))
def topk_lost(spark, sf_dir):
    return best(spark, sf_dir, 100, k=2).exceptAll(best(spark, sf_dir, 100, k=8))


@query(sql.text([sql.LINKS["copurchase"]], "SELECT DISTINCT src, dst FROM links WHERE src <> dst"))
def simplify_edges(spark, sf_dir):
    lines = load_table(spark, sf_dir, "lineitem").filter(F.col("l_shipdate") < F.lit("1996-07-01").cast("timestamp_ntz"))
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    return simplify(lines.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst")))


# Scalar functions.


@query("SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) AS host, length(url) AS len, split_part(url, '://', 1) AS scheme, concat_ws('|', page_id::VARCHAR, substr(url, 1, 5)) AS tag FROM pages")
def page_hosts(spark, sf_dir):
    return load_table(spark, sf_dir, "pages").select("page_id", F.lower(F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1)).alias("host"), F.length("url").cast("long").alias("len"), F.substring_index("url", "://", 1).alias("scheme"), F.concat_ws("|", F.col("page_id").cast("string"), F.substring("url", 1, 5)).alias("tag"))


@query("SELECT host || path AS page, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM (SELECT html, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path FROM pages)")
def page_hrefs(spark, sf_dir):
    return page_links(load_table(spark, sf_dir, "pages")).filter("href is not null").select("page", "href")


@query("SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, count(*) AS n FROM events GROUP BY 1")
def events_per_hour(spark, sf_dir):
    hour = F.date_format(F.date_trunc("hour", F.col("ts").cast("timestamp")), "yyyy-MM-dd HH:mm:ss")
    return load_table(spark, sf_dir, "events").groupBy(hour.alias("hour")).agg(F.count("*").alias("n"))


@query("SELECT year(l_shipdate)::INTEGER AS y, count(*) AS n, sum(date_diff('day', l_shipdate::DATE, DATE '1999-01-01'))::BIGINT AS days, count(*) FILTER (l_shipdate + INTERVAL 30 DAY < TIMESTAMP '1995-01-01') AS early FROM lineitem GROUP BY 1")
def line_age_days(spark, sf_dir):
    lines = load_table(spark, sf_dir, "lineitem")
    early = (F.expr("l_shipdate + interval 30 days") < F.lit("1995-01-01").cast("timestamp_ntz")).cast("long")
    return lines.groupBy(F.year("l_shipdate").alias("y")).agg(F.count("*").alias("n"), F.sum(F.datediff(F.lit("1999-01-01").cast("date"), F.col("l_shipdate").cast("date"))).alias("days"), F.sum(early).alias("early"))


@query(sql.text([*LAT, sql.plain(5)], "SELECT floor(log10(pr * n) * 10)::BIGINT AS bin, count(*) AS n FROM ranks, n GROUP BY 1"))
def log_rank_histogram(spark, sf_dir):
    x = F.col("pr") * lat(spark, sf_dir).n
    return ranks5(spark, sf_dir).groupBy(F.floor(F.log10(x) * 10).alias("bin")).agg(F.count("*").alias("n"))


@query("SELECT o_orderkey, (o_orderkey % 7 + 7) % 7 AS m, round(sqrt(o_totalprice), 4) AS root, round(pow(o_custkey, 1.5), 4) AS power, greatest(o_orderkey, o_custkey) AS high, least(o_orderkey, o_custkey) AS low, abs(o_orderkey - o_custkey) AS apart FROM orders")
def arithmetic_orders(spark, sf_dir):
    k, c = F.col("o_orderkey"), F.col("o_custkey")
    return load_table(spark, sf_dir, "orders").select(k, F.pmod(k, F.lit(7)).alias("m"), F.round(F.sqrt("o_totalprice"), 4).alias("root"), F.round(F.pow(c, F.lit(1.5)), 4).alias("power"), F.greatest(k, c).alias("high"), F.least(k, c).alias("low"), F.abs(k - c).alias("apart"))


@query("SELECT o_orderkey AS key, (2::BIGINT << 56) | o_orderkey AS id, 2 AS kind FROM orders")
def tagged_ids_roundtrip(spark, sf_dir):
    tagged = load_table(spark, sf_dir, "orders").select(tag_id(2, F.col("o_orderkey")).alias("id"))
    return tagged.select(tag_key(F.col("id")).alias("key"), "id", tag_kind(F.col("id")).alias("kind"))


@query(sql.text(sql.base("copurchase"), "SELECT src, len(list_filter(a, lambda x: x > src))::BIGINT AS up, list_sum(list_transform(a, lambda x: x - src))::BIGINT AS total, list_contains(a, src + 1) AS next FROM (SELECT src, list(dst) AS a FROM e GROUP BY src)"))
def adjacency_higher_order(spark, sf_dir):
    a = graph(spark, sf_dir, "copurchase").edges.groupBy("src").agg(F.collect_list("dst").alias("a"))
    return a.select("src", F.size(F.filter("a", lambda x: x > F.col("src"))).cast("long").alias("up"), F.aggregate(F.transform("a", lambda x: x - F.col("src")), F.lit(0).cast("long"), lambda s, x: s + x).alias("total"), F.array_contains("a", F.col("src") + 1).alias("next"))


@query(sql.text(LAT, f"SELECT sp AS src_pid, count(*) AS targets, max(c) FILTER (dp = sp) AS own FROM (SELECT sp, dp, count(*) AS c FROM {PID} GROUP BY ALL) GROUP BY sp"))
def transition_maps(spark, sf_dir):
    c = lat(spark, sf_dir).edges.groupBy("src_pid", "dst_pid").agg(F.count("*").alias("c"))
    m = c.groupBy("src_pid").agg(F.map_from_entries(F.collect_list(F.struct("dst_pid", "c"))).alias("m"))
    return m.select("src_pid", F.size(F.map_keys("m")).cast("long").alias("targets"), F.try_element_at("m", F.col("src_pid")).alias("own"))


@query("SELECT (json_extract(props, '$.k'))::INTEGER AS k, count(*) AS n, max(json_object('k', json_extract(props, '$.k')::INTEGER)::VARCHAR) AS j FROM events GROUP BY 1")
def events_json_k(spark, sf_dir):
    e = load_table(spark, sf_dir, "events").select(F.get_json_object("props", "$.k").cast("int").alias("k"), F.to_json(F.from_json("props", "k int")).alias("j"))
    return e.groupBy("k").agg(F.count("*").alias("n"), F.max("j").alias("j"))


@query("SELECT user_id, round(coalesce(sum(value) FILTER (event_type = 'purchase') / nullif(count(*) FILTER (event_type = 'error'), 0), -1), 4) AS share FROM events GROUP BY user_id")
def safe_share(spark, sf_dir):
    bought, failed = F.sum(F.when(F.col("event_type") == "purchase", F.col("value"))), F.count(F.when(F.col("event_type") == "error", 1))
    return load_table(spark, sf_dir, "events").groupBy("user_id").agg(F.round(F.coalesce(F.try_divide(bought, failed), F.lit(-1.0)), 4).alias("share"))


# Graph basics.


@query(sql.text(sql.base("weblinks"), "SELECT id, (SELECT count(*) FROM e WHERE dst = id) AS ins, (SELECT count(*) FROM e WHERE src = id) AS outs FROM v"))
def degrees_in_out(spark, sf_dir):
    g = graph(spark, sf_dir, "weblinks")
    ends = g.edges.select(F.col("src").alias("id"), F.lit(0).alias("i"), F.lit(1).alias("o")).union(g.edges.select("dst", F.lit(1), F.lit(0))).union(g.vertices.select("id", F.lit(0), F.lit(0)))
    return ends.groupBy("id").agg(F.sum("i").alias("ins"), F.sum("o").alias("outs"))  # one shuffle for both


@query(sql.text([*sql.base("hub"), "label_r(id, root, round) AS (SELECT id, id, 0 FROM v UNION ALL SELECT w.dst, min(r.root), max(r.round) + 1 FROM label_r r JOIN walk w ON r.id = w.src WHERE r.round < 40 GROUP BY w.dst)"], "SELECT id AS node, root FROM label_r WHERE round = 40 AND id <> root"))
def components_hub(spark, sf_dir):
    return components(graph(spark, sf_dir, "hub").edges.select(F.col("src").alias("a"), F.col("dst").alias("b")))


@query(sql.text([*sql.base("copurchase"), "level_r(id, level) AS (SELECT min(id), 0 FROM v UNION SELECT e.dst, level + 1 FROM level_r JOIN e ON e.src = level_r.id WHERE level < 30)"], "SELECT id, min(level)::INTEGER AS level FROM level_r GROUP BY id"))
def bfs_levels_from_min(spark, sf_dir):
    g = graph(spark, sf_dir, "copurchase")
    return bfs_levels(g.edges, g.vertices.agg(F.min("id")).first()[0])


@query(sql.text(sql.base("copurchase"), "SELECT a.src AS id, count(DISTINCT b.dst) AS n FROM e a JOIN e b ON a.dst = b.src AND b.dst <> a.src GROUP BY a.src"))
def two_hop_counts(spark, sf_dir):
    e = graph(spark, sf_dir, "copurchase").edges
    b = e.select(F.col("src").alias("dst"), F.col("dst").alias("far"))
    return e.select("src", "dst").join(b, "dst").filter("src <> far").groupBy(F.col("src").alias("id")).agg(F.count_distinct("far").alias("n"))


@query(sql.text(sql.base("copurchase"), """
SELECT id, round(coalesce(t, 0) / (d * (d - 1) / 2::DOUBLE), 6) AS cc FROM (SELECT src AS id, count(*) AS d FROM e GROUP BY src HAVING count(*) > 1)
LEFT JOIN (SELECT a.src AS id, count(*) AS t FROM e a JOIN e b ON a.src = b.src AND a.dst < b.dst JOIN e c ON c.src = a.dst AND c.dst = b.dst GROUP BY a.src) USING (id)"""))
def clustering_coefficient(spark, sf_dir):
    from .measures import triangles

    e = graph(spark, sf_dir, "copurchase").edges
    t = triangles(e).select(F.explode(F.array("a", "b", "c")).alias("id")).groupBy("id").agg(F.count("*").alias("t"))
    d = e.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("d")).filter("d > 1")
    return d.join(t, "id", "left").select("id", F.round(F.coalesce("t", F.lit(0)) / (F.col("d") * (F.col("d") - 1) / 2), 6).alias("cc"))


@query(sql.text(LAT, f"SELECT sp AS src_pid, dp AS dst_pid, count(*) AS n FROM {PID} WHERE sp < dp GROUP BY ALL"))
def edge_cut_between_blocks(spark, sf_dir):
    return lat(spark, sf_dir).edges.filter("src_pid < dst_pid").groupBy("src_pid", "dst_pid").agg(F.count("*").alias("n"))


# Functions of one's own.


@query(sql.text([*LAT, sql.plain(5)], "SELECT id, round(pr * n, 6) AS x FROM ranks, n"))
def udf_relative_rank(spark, sf_dir):
    n = lat(spark, sf_dir).n

    @F.pandas_udf("double")
    def relative(pr: pd.Series) -> pd.Series:
        return pr * n

    return ranks5(spark, sf_dir).select("id", F.round(relative("pr"), 6).alias("x"))


@query(sql.text([*LAT, sql.plain(5)], "SELECT pid, round(sum((2 * place - c - 1) * pr) / (c * sum(pr)), 6) AS gini FROM (SELECT pid, pr, row_number() OVER (PARTITION BY pid ORDER BY pr) AS place, count(*) OVER (PARTITION BY pid) AS c FROM ranks JOIN v USING (id)) GROUP BY pid, c"))
def udaf_gini(spark, sf_dir):
    @F.pandas_udf("double")
    def gini(pr: pd.Series) -> float:
        x = pr.sort_values().to_numpy()
        place = pd.RangeIndex(1, len(x) + 1).to_numpy()
        return float(((2 * place - len(x) - 1) * x).sum() / (len(x) * x.sum()))

    return ranks5(spark, sf_dir).join(lat(spark, sf_dir).vertices.select("id", "pid"), "id").groupBy("pid").agg(F.round(gini("pr"), 6).alias("gini"))


_PATH = [
    "e AS (SELECT * FROM (VALUES (1::BIGINT, 2::BIGINT), (2, 1), (2, 3), (3, 2)) t(src, dst))",
    "v AS (SELECT DISTINCT src AS id FROM e)",
    "n AS (SELECT count(*)::DOUBLE AS n FROM v)",
    "walk AS MATERIALIZED (SELECT src, dst, 1::DOUBLE / count(*) OVER (PARTITION BY src) AS w FROM e UNION ALL SELECT id, id, 0 FROM v)",
]


@query(sql.text([*_PATH, sql.plain(300)], "SELECT id, round(pr * n, 6) AS pr FROM ranks, n"))
def udtf_power_iterate(spark, sf_dir):
    """A table function over the edge array of one tiny block: the path of three."""

    @F.udtf(returnType="id: bigint, pr: double")
    class PowerIterate:
        def eval(self, src: list, dst: list):
            import numpy as np

            ids, flat = np.unique([*src, *dst], return_inverse=True)
            a, b, n = flat[: len(src)], flat[len(src) :], len(ids)
            x, deg = np.full(n, 1 / n), np.bincount(a, minlength=n)
            for _ in range(300):
                x = 0.85 * np.bincount(b, weights=x[a] / deg[a], minlength=n) + 0.15 / n
            for i, v in zip(ids.tolist(), (x * n).round(6).tolist(), strict=True):
                yield i, v

    arr = lambda xs: F.array(*[F.lit(x).cast("long") for x in xs])
    return PowerIterate(arr([1, 2, 2, 3]), arr([2, 1, 3, 2]))


@query("SELECT (1::BIGINT << 56) | c_custkey AS id, c_nationkey::BIGINT AS attr FROM customer")
def map_tag_ids(spark, sf_dir):
    def tag(batches):
        for b in batches:
            keys = b.column("c_custkey").to_numpy()
            yield pa.RecordBatch.from_arrays([pa.array(keys | (1 << 56), pa.int64()), b.column("c_nationkey").cast(pa.int64())], names=["id", "attr"])

    return load_table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").mapInArrow(tag, "id long, attr long")


