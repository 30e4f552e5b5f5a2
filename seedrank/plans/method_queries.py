"""Registered queries of the methods, their pieces and their measures, each with its SQL where there is one.

Graphs at fixed iteration counts, so that both sides agree; ranks times n, to six places.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import blockphase, measures
from ..operators.local import find_blocks_frame, local_rank_frame
from ..operators.partitioning import partition_report
from . import oracles as sql
from .graph import RankGraph, graph, is_built, once
from .iterate import Halt, pushed_updates, updates
from .methods import METHODS, SEEDED, TRACE, init_uniform, rank, scores, seed, seed_distances, trace_all, trace_deals, transition

LOCAL = {"iters": 40}
#: The graphs' partitions in the registered queries.
DEAL = {"lattice": ("range", 6), "hub": ("colocate", 6), "copurchase": ("range", 6)}

Query = Callable[[SparkSession, str], DataFrame]


def scaled(g: RankGraph, ranks: DataFrame) -> DataFrame:
    return ranks.select("id", F.round(F.col("pr") * g.n, 6).alias("pr"))


def plain_query(name: str, k: int, dangling: str = "drop") -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, name)
        return scaled(g, updates(g, init_uniform(g), k, dangling=dangling))

    return q


def rank_query(method: str, name: str) -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, name, *DEAL[name])
        return scaled(g, updates(g, seed(g, method, **LOCAL), 10))

    return q


def seed_query(method: str) -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
        return scaled(g, seed(g, method, **LOCAL))

    return q


def local_query(name: str, dangling: str = "spread") -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        held = graph(spark, sf_dir, name, *DEAL[name]).held(iters=40, dangling=dangling)
        return held.select("id", "block", F.round(F.col("lp") * F.col("size"), 6).alias("lp"))

    return q


def blocks_query(name: str, unit: str = "component") -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        return graph(spark, sf_dir, name, *DEAL[name]).held(iters=1, unit=unit).select("id", "pid", "block")

    return q


def transition_query(spread: str, multiplicity: bool = False) -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
        return transition(g, g.held(**LOCAL), spread, multiplicity).select("src_block", "dst_block", F.round("w", 6).alias("w"))

    return q


def start_query(kind: str) -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
        return blockphase.block_start(g.held(**LOCAL), kind, g.n, g.n_blocks(**LOCAL)).select("block", F.round("br", 9).alias("br"))

    return q


def score_query(method: str) -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
        return scores(g, method, **LOCAL).select("block", F.round(F.col("br") * g.n_blocks(**LOCAL), 6).alias("br"))

    return q


#: The curves' last superstep: each method has reached every threshold by then.
LAST = 62


#: TRACE in Arrow's types.
TRACE_TABLE = pa.schema([("method", pa.string()), ("superstep", pa.int32()), ("phase", pa.string()), *[(c, pa.float64()) for c in ("dfc", "l1_step", "linf_step", "wall_s")], ("msgs", pa.int64())])


def all_traces(spark: SparkSession, sf_dir: str, name: str = "lattice", last: int = LAST, methods: Sequence[str] = tuple(METHODS), distances: bool = True) -> DataFrame:
    """The traces of the seven methods, or of some, on one graph, made once an application; without `distances` dfc may be null."""
    g = graph(spark, sf_dir, name, *DEAL[name])
    key = (sf_dir, name, "traces", last, *methods)
    if not distances and not is_built(spark, key):
        key = (*key, "moves")
    rows = once(spark, key, lambda: trace_all(g, methods, last, distances=distances, **LOCAL))
    # A table goes to the plan itself; a list of rows is dealt out to tasks.
    return spark.createDataFrame(pa.Table.from_pylist(rows, TRACE_TABLE), TRACE)


def curve_query(column: str, methods: list[str] | None = None, name: str = "lattice") -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        t = all_traces(spark, sf_dir, name, methods=methods or tuple(METHODS), distances=column == "dfc")
        return t.filter(f"{column} is not null").select("method", "superstep", F.round(column, 6).alias(column))

    return q


def plain_halt30(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice")
    return scaled(g, rank(g, "plain", Halt.fixed(30)).ranks)


def per_edge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The vertex-centric exchange: every edge's contribution is a message of its own until it is summed at its target."""
    g = graph(spark, sf_dir, "lattice")
    state = init_uniform(g)
    for _ in range(5):
        sent = state.join(g.walk, state["id"] == g.walk["src"]).select("dst", (F.col("pr") * F.col("w")).alias("c"))
        gathered = sent.groupBy("dst").agg(F.collect_list("c").alias("c"))  # no combiner, as in that model
        state = gathered.select(F.col("dst").alias("id"), (F.lit(0.85) * F.aggregate("c", F.lit(0.0), lambda a, x: a + x) + F.lit(0.15 / g.n)).alias("pr"))
    return scaled(g, state)


def by_block(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The subgraph-centric exchange: contributions are folded by sending partition and target before they are sent."""
    g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
    home = g.vertices.select(F.col("id").alias("src"), F.col("pid").alias("from_pid"))
    walk = g.walk.join(home, "src")
    state = init_uniform(g)
    for _ in range(5):
        folded = state.join(walk, state["id"] == walk["src"]).groupBy("from_pid", "dst").agg(F.sum(F.col("pr") * F.col("w")).alias("c"))
        state = folded.groupBy("dst").agg(F.sum("c").alias("c")).select(F.col("dst").alias("id"), (F.lit(0.85) * F.col("c") + F.lit(0.15 / g.n)).alias("pr"))
    return scaled(g, state)


def local_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
    return local_rank_frame(g.vertices, g.edges, iters=40).select("id", "block", F.round(F.col("lp") * F.col("size"), 6).alias("lp"))


def seeded_by_frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seed_sized where no partition may be held by a task, so that the local phase goes by joins."""
    g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
    narrow = RankGraph(spark, g.vertices, g.edges, p=g.p, local_bytes=0)
    return scaled(narrow, updates(narrow, seed(narrow, "seed_sized", **LOCAL), 10))


def blocks_frame(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "hub", *DEAL["hub"])
    return find_blocks_frame(g.vertices, g.edges)


def reach_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.reach(all_traces(spark, sf_dir)).select("method", "delta", "superstep")


def gain_supersteps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.gain(measures.reach(all_traces(spark, sf_dir))).filter("gain is not null")


def slopes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.slope(all_traces(spark, sf_dir, methods=["plain"])).select("method", "superstep", F.round("slope", 4).alias("slope"))


def oscillation_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.oscillations(all_traces(spark, sf_dir))


def report_query(name: str, scheme: str, p: int = 6) -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, name, scheme, p)
        return partition_report(g.vertices, g.edges, g.held(iters=1), scheme, p)

    return q


def graph_report_query(name: str) -> Query:
    def q(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = graph(spark, sf_dir, name)
        return measures.graph_report(g.vertices, g.edges, g.directed)

    return q


def messages_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.messages(graph(spark, sf_dir, "hub", *DEAL["hub"]).edges)


def concentration(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
    return measures.block_concentration(scores(g, "block_native", **LOCAL))


def cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice", *DEAL["lattice"])
    held = g.held(**LOCAL)
    inside = g.edges.filter("src_pid = dst_pid").join(held.select(F.col("id").alias("src"), "block"), "src").groupBy("block").agg(F.count("*").alias("m"))
    big = held.groupBy("block").agg(F.count("*").alias("c")).join(inside, "block", "left").agg(F.max("c").alias("c"), F.coalesce(F.max("m"), F.lit(0)).alias("m"))
    whole = g.edges.agg(F.count("*").alias("e"), F.sum((F.col("src_pid") != F.col("dst_pid")).cast("long")).alias("r"))
    row = big.crossJoin(F.broadcast(whole))  # one row each
    model = measures.cost_model(g.n, F.col("e"), F.col("r"), g.n_blocks(**LOCAL), F.col("c"), F.col("m"), 40, 30, g.p)
    return row.select(*[v.cast("double").alias(k) for k, v in model.items()])


def scale_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seed_sized on 3, 6 and 9 partitions: distance of the seed, and cut share."""
    ps = (3, 6, 9)
    found = seed_distances([(graph(spark, sf_dir, "lattice", "range", p), LOCAL) for p in ps])
    rows = [(p, r["seed_dfc"], r["cut_share"]) for p, r in zip(ps, found, strict=True)]
    return spark.createDataFrame(rows, "p int, seed_dfc double, cut_share double").select("p", F.round("seed_dfc", 6).alias("seed_dfc"), F.round("cut_share", 6).alias("cut_share"))


def personalised(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice")
    total = g.vertices.filter("id % 100 = 0").count()
    jump = g.vertices.filter("id % 100 = 0").select("id", F.lit(1.0 / total).alias("weight"))
    return scaled(g, updates(g, init_uniform(g), 5, jump=jump))


def warm_start(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice")
    earlier = updates(g, init_uniform(g), 4)
    return scaled(g, rank(g, "plain", Halt.fixed(4), seed_ranks=earlier).ranks)


PRUNE_BELOW = 1e-2


def pruned(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "lattice")
    return scaled(g, pushed_updates(g, 10, PRUNE_BELOW / g.n)[0])


def pruned_messages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges over which news goes at each update, of all there are."""
    g = graph(spark, sf_dir, "lattice")
    sent = pushed_updates(g, 10, PRUNE_BELOW / g.n)[1]
    return spark.createDataFrame([(k + 1, m) for k, m in enumerate(sent)], "update long, messages long")


def pruned_sql(select: str) -> str:
    """Vertices hold what they have been told (s) and what they have told (told); who has moved by `below` tells the difference."""
    news = f"CASE WHEN r.round = 0 OR abs(r.pr - r.told) >= {PRUNE_BELOW}::DOUBLE / (SELECT n FROM n) THEN r.pr - r.told ELSE 0 END"
    own = "max(CASE WHEN l.src = l.dst THEN {} END)"
    got = f"(sum({news} * l.w) + {own.format('r.s')})"
    steps = (
        "push(id, pr, told, s, news, round) AS (SELECT id, 1 / (SELECT n FROM n), 0::DOUBLE, 0::DOUBLE, 0::BIGINT, 0 FROM v UNION ALL "
        f"SELECT l.dst, {sql.A} * {got} + {sql.B} / (SELECT n FROM n), {own.format('r.told + ' + news)}, {got}, "
        f"count(*) FILTER (l.src <> l.dst AND ({news}) <> 0), max(r.round) + 1 FROM push r JOIN walk l ON r.id = l.src WHERE r.round < 10 GROUP BY l.dst)"
    )
    return sql.text([*sql.base("lattice"), steps], select)


def overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "hub", *DEAL["hub"])
    return measures.topk_overlap(updates(g, init_uniform(g), 5), updates(g, init_uniform(g), 20), 100)


def dfc_full_outer(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "copurchase")
    a, b = updates(g, init_uniform(g), 3), updates(g, init_uniform(g), 6)
    return measures.dfc(a.filter("id % 3 > 0"), b.filter("id % 5 > 0")).select(F.round("dfc", 6).alias("dfc"))


def registry() -> dict[str, tuple[Query, str | None]]:
    r: dict[str, tuple[Query, str | None]] = {}
    for name in ("lattice", "copurchase", "hub"):
        r[f"plain_{name}_10"] = plain_query(name, 10), sql.text([*sql.base(name), sql.plain(10)], sql.RANKS.format("ranks"))
    five = sql.text([*sql.base("lattice"), sql.plain(5)], sql.RANKS.format("ranks"))
    r["plain_per_edge_lattice"], r["plain_by_block_lattice"] = (per_edge, five), (by_block, five)
    r["plain_halt30_lattice"] = plain_halt30, sql.text([*sql.base("lattice"), sql.plain(29)], sql.RANKS.format("ranks"))
    r["plain_weblinks_drop"] = plain_query("weblinks", 6), sql.text([*sql.base("weblinks"), sql.plain(6)], sql.RANKS.format("ranks"))
    spread = [*sql.base("weblinks"), "lost AS MATERIALIZED (SELECT id FROM v WHERE id NOT IN (SELECT src FROM e))", "p0 AS MATERIALIZED (SELECT id, 1 / (SELECT n FROM n) AS pr FROM v)"]
    for i in range(1, 7):
        spread.append(f"p{i} AS MATERIALIZED (SELECT w.dst AS id, {sql.A} * (sum(r.pr * w.w) + (SELECT sum(pr) FROM p{i - 1} JOIN lost USING (id)) / (SELECT n FROM n)) + {sql.B} / (SELECT n FROM n) AS pr FROM p{i - 1} r JOIN walk w ON r.id = w.src GROUP BY w.dst)")
    r["plain_weblinks_spread"] = plain_query("weblinks", 6, "spread"), sql.text(spread, sql.RANKS.format("p6"))
    one_lp = "SELECT id, block, round(lp * size, 6) AS lp FROM held"
    lat = sql.base("lattice", *DEAL["lattice"])
    r["local_rank_lattice_p6"] = local_query("lattice"), sql.text([*lat, *sql.local()], one_lp)
    r["local_rank_frame_lattice_p6"] = local_frame, r["local_rank_lattice_p6"][1]
    cop = sql.base("copurchase", *DEAL["copurchase"])
    r["local_rank_drop_copurchase_p6"] = local_query("copurchase", "drop"), sql.text([*cop, *sql.local(dangling="drop")], one_lp)
    hub = sql.base("hub", *DEAL["hub"])
    block = "SELECT id, pid, block FROM held"
    r["blocks_lattice_p6"] = blocks_query("lattice"), sql.text([*lat, *sql.local(1)], block)
    r["blocks_hub_colocate_p6"] = blocks_query("hub"), sql.text([*hub, *sql.local(1, rounds=60)], block)
    r["blocks_frame_hub"] = blocks_frame, r["blocks_hub_colocate_p6"][1]
    r["blocks_partition_unit"] = blocks_query("lattice", "partition"), sql.text([*lat, *sql.local(1, unit="partition")], block)
    held = [*lat, *sql.local()]
    for kind in ("uniform", "sized"):
        r[f"block_start_{kind}"] = start_query(kind), sql.text(held, f"SELECT block, round(br, 9) AS br FROM ({sql.start(kind)})")
    trans = "SELECT src_block, dst_block, round(w, 6) AS w FROM trans"
    r["transition_native_lattice_p6"] = transition_query("native"), sql.text([*held, sql.transition("native")], trans)
    r["transition_meta_lattice_p6"] = transition_query("meta"), sql.text([*held, sql.transition("meta")], trans)
    r["transition_meta_multi"] = transition_query("meta", True), sql.text([*held, sql.transition("meta", True)], trans)
    for m in ("block_native", "block_native_sized", "block_meta", "block_meta_sized"):
        spec = METHODS[m]
        r["block_score_" + m.removeprefix("block_")] = score_query(m), sql.text([*held, *sql.block_phase(spec.start, spec.spread)], "SELECT block, round(br * (SELECT s FROM s), 6) AS br FROM scores")
    for m in SEEDED:
        r[f"seed_vector_{m}"] = seed_query(m), sql.text([*held, *sql.seed(m, METHODS)], sql.RANKS.format("seed"))
        for name, parts in (("lattice", held), ("hub", [*hub, *sql.local(rounds=60)])):
            r[f"rank_{m}_{name}_p6"] = rank_query(m, name), sql.text([*parts, *sql.seed(m, METHODS), sql.plain(10, "SELECT id, pr FROM seed")], sql.RANKS.format("ranks"))
    r["rank_seed_sized_lattice_by_frames"] = seeded_by_frames, r["rank_seed_sized_lattice_p6"][1]
    r |= curve_registry(held)
    curve = "SELECT method, superstep::INTEGER AS superstep, round(dfc, 6) AS dfc FROM trace WHERE dfc IS NOT NULL"
    r["dfc_curve_copurchase"] = curve_query("dfc", name="copurchase"), sql.text(curve_parts([*cop, *sql.local()], LAST), curve)
    r["workload_hub_curves"] = hub_curves, " UNION ALL ".join(f"SELECT '{s}' AS scheme, * FROM ({sql.text(curve_parts([*sql.base('hub', s, 6), *sql.local(rounds=60)], LAST, ['plain', 'seed_sized']), curve)})" for s in ("mod", "colocate"))
    three = [(n, sql.text(sql.base(n, s, 6), f"SELECT '{n}' AS graph, count(*) AS raw, count(DISTINCT (src, b.pid)) AS by_source, count(DISTINCT (a.pid, dst)) AS by_target FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst WHERE a.pid <> b.pid")) for n, (s, _) in DEAL.items()]
    r["workload_messages"] = workload_messages, " UNION ALL ".join(f"SELECT * FROM ({q})" for _, q in three)
    units = []
    for n, (s, p) in DEAL.items():
        for unit in ("component", "partition"):
            parts = [*sql.base(n, s, p), *sql.local(dangling="drop", rounds=60 if n == "hub" else 400, unit=unit), *sql.seed("seed_sized", METHODS), sql.plain(99, name="truth")]
            units.append("SELECT * FROM (" + sql.text(parts, f"SELECT '{n}' AS graph, '{unit}' AS unit, (SELECT count(DISTINCT block) FROM held) AS blocks, round((SELECT sum(abs(a.pr - b.pr)) FROM seed a JOIN truth b USING (id)), 6) AS seed_dfc") + ")")
    r["workload_block_unit"] = block_units, " UNION ALL ".join(units)
    for name, scheme in (("lattice", "range"), ("lattice", "mod"), ("lattice", "attr"), ("hub", "colocate")):
        parts = [*sql.base(name, scheme, 6), *sql.local(1, rounds=60 if scheme == "colocate" else 400)]
        r[f"partition_report_{scheme}"] = report_query(name, scheme), sql.text(parts, f"""
SELECT '{scheme}' AS scheme, 6 AS p, round((SELECT avg((a.pid <> b.pid)::INTEGER) FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst), 6) AS cut_share,
  round((SELECT max(c) / (sum(c) / 6.0::DOUBLE) FROM (SELECT count(*)::DOUBLE AS c FROM v GROUP BY pid)), 6) AS balance,
  count(*) AS blocks, count(*) FILTER (c = 1) AS singletons, max(c) AS max_block FROM (SELECT count(*) AS c FROM blocks GROUP BY block)""")
    r["partition_report_labelprop"] = report_query("copurchase", "labelprop"), None
    r["partition_report_multilevel"] = report_query("copurchase", "multilevel"), None
    for name in ("lattice", "copurchase", "hub", "weblinks"):
        half = "" if name == "weblinks" else " / 2"
        tri = "NULL::BIGINT" if name == "weblinks" else "(SELECT count(*) FROM e a JOIN e b ON a.dst = b.src AND a.src < a.dst AND b.src < b.dst JOIN e c ON c.src = a.src AND c.dst = b.dst)"
        r[f"graph_report_{name}"] = graph_report_query(name), sql.text(sql.base(name), f"""
SELECT (SELECT count(*) FROM v) AS vertices, (SELECT count(*){half} FROM e)::BIGINT AS edges, round((SELECT count(*){half} FROM e)::DOUBLE / (SELECT count(*) FROM v), 6) AS edges_per_vertex,
  (SELECT max(c) FROM (SELECT count(*) AS c FROM e GROUP BY src)) AS max_degree, {tri} AS triangles""")
    r["messages_raw_combined"] = messages_query, sql.text(hub, "SELECT count(*) AS raw, count(DISTINCT (src, b.pid)) AS by_source, count(DISTINCT (a.pid, dst)) AS by_target FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst WHERE a.pid <> b.pid")
    r["block_concentration"] = concentration, sql.text([*held, *sql.block_phase("uniform", "native")], "SELECT round(sum(abs(br - 1 / s)), 6) AS l1, round(max(abs(br * s - 1)), 6) AS worst FROM scores, s")
    r["cost_model"] = cost, sql.text([*lat, *sql.local(1)], """
SELECT (40 * ((SELECT max(size) FROM sized) + (SELECT max(m) FROM (SELECT count(*) AS m FROM near JOIN sized ON sized.id = near.src GROUP BY block))))::DOUBLE AS local_ops,
  (10 * ((SELECT count(DISTINCT block) FROM sized) + (SELECT count(*) FROM e) - (SELECT count(*) FROM near)))::DOUBLE AS block_ops, 30 * ((SELECT count(*) FROM v) + (SELECT count(*) FROM e)) / 6::DOUBLE AS global_ops""")
    sweep = []
    for p in (3, 6, 9):
        parts = [*sql.base("lattice", "range", p), *sql.local(), *sql.seed("seed_sized", METHODS), sql.plain(99, name="truth")]
        sweep.append("SELECT * FROM (" + sql.text(parts, f"SELECT {p} AS p, round((SELECT sum(abs(a.pr - b.pr)) FROM seed a JOIN truth b USING (id)), 6) AS seed_dfc, round((SELECT avg((a.pid <> b.pid)::INTEGER) FROM e JOIN v a ON a.id = e.src JOIN v b ON b.id = e.dst), 6) AS cut_share") + ")")
    r["scale_sweep_p369"] = scale_sweep, " UNION ALL ".join(sweep)
    jump = f"CASE WHEN l.dst % 100 = 0 THEN {sql.B} / (SELECT count(*) FROM v WHERE id % 100 = 0) ELSE 0 END"
    r["personalised_lattice"] = personalised, sql.text([*sql.base("lattice"), sql.iterate("ranks", "SELECT id, 1 / (SELECT n FROM n) AS pr FROM v", "walk", 5, f"{sql.A} * sum(r.pr * l.w) + max({jump})")], sql.RANKS.format("ranks"))
    r["warm_start_lattice"] = warm_start, sql.text([*sql.base("lattice"), sql.plain(7)], sql.RANKS.format("ranks"))
    r["pruned_lattice"] = pruned, pruned_sql("SELECT id, round(pr * (SELECT n FROM n), 6) AS pr FROM push WHERE round = 10")
    r["pruned_messages"] = pruned_messages, pruned_sql("SELECT round::BIGINT AS update, sum(news)::BIGINT AS messages FROM push WHERE round > 0 GROUP BY round")
    top = "SELECT id FROM {} ORDER BY round(pr, 12) DESC, id LIMIT 100"
    r["topk_overlap"] = overlap, sql.text([*sql.base("hub"), sql.plain(5, name="early"), sql.plain(20, name="late")], f"SELECT count(*) / 100::DOUBLE AS overlap FROM ({top.format('early')}) JOIN ({top.format('late')}) USING (id)")
    r["dfc_full_outer"] = dfc_full_outer, sql.text([*sql.base("copurchase"), sql.plain(3, name="a"), sql.plain(6, name="b")], "SELECT round(sum(abs(coalesce(x.pr, 0) - coalesce(y.pr, 0))), 6) AS dfc FROM (SELECT * FROM a WHERE id % 3 > 0) x FULL JOIN (SELECT * FROM b WHERE id % 5 > 0) y USING (id)")
    return r


def hub_curves(spark: SparkSession, sf_dir: str) -> DataFrame:
    schemes = ("mod", "colocate")
    traces = trace_deals([graph(spark, sf_dir, "hub", s, 6) for s in schemes], ["plain", "seed_sized"], LAST, **LOCAL)
    rows = [(s, r["method"], r["superstep"], r["dfc"]) for s, found in zip(schemes, traces, strict=True) for r in found]
    return spark.createDataFrame(rows, "scheme string, method string, superstep int, dfc double").withColumn("dfc", F.round("dfc", 6))


def workload_messages(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = [measures.messages(graph(spark, sf_dir, n, *how).edges).select(F.lit(n).alias("graph"), "raw", "by_source", "by_target") for n, how in DEAL.items()]
    return out[0].union(out[1]).union(out[2])


def block_units(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name, deal in DEAL.items():
        g = graph(spark, sf_dir, name, *deal)
        units = ("component", "partition")
        found = seed_distances([(g, {"unit": unit, "dangling": "drop", **LOCAL}) for unit in units])
        rows += [(name, unit, r["blocks"], r["seed_dfc"]) for unit, r in zip(units, found, strict=True)]
    return spark.createDataFrame(rows, "graph string, unit string, blocks long, seed_dfc double").withColumn("seed_dfc", F.round("seed_dfc", 6))


def curve_parts(held: list[str], last: int, methods: list[str] | None = None) -> list[str]:
    """Curves of the methods in one text, as CTE trace(method, superstep, dfc, l1, linf): every vector's recursion keeps its rounds."""
    parts = [*held, sql.plain(99, name="truth")]
    curves = []
    for m in methods or METHODS:
        spec = METHODS[m]
        at = spec.seed_superstep
        begin = "SELECT id, 1 / (SELECT n FROM n) AS pr FROM v"
        if m != "plain":
            if spec.spread is None:
                parts.append(f"scores_{m} AS ({sql.start(spec.start)})")
                curves.append(f"SELECT '{m}' AS method, 1 AS superstep, sum(abs(h.lp * c.br - t.pr)) AS dfc, NULL::DOUBLE AS l1, NULL::DOUBLE AS linf FROM held h JOIN scores_{m} c USING (block) JOIN truth t USING (id)")
            else:
                tables = [p.replace("trans ", f"trans_{m} ").replace("FROM trans ", f"FROM trans_{m} ").replace("blinks ", f"blinks_{m} ") for p in sql.block_phase(spec.start, spec.spread, 9, f"scores_{m}")]
                parts += tables
                of_scores = f"sum(abs(h.lp * c.br - t.pr)), NULL, NULL FROM scores_{m}_r c JOIN held h USING (block) JOIN truth t USING (id)"
                curves.append(f"SELECT '{m}', 1, {of_scores} WHERE round = 0")
                curves.append(f"SELECT '{m}', round + 2, {of_scores} WHERE round < 9 GROUP BY round")
            parts.append(f"seed_{m} AS MATERIALIZED (SELECT h.id, h.lp * c.br AS pr FROM held h JOIN scores_{m} c USING (block))")
            begin = f"SELECT id, pr FROM seed_{m}"
        parts.append(sql.plain(last - at, begin, name=f"g_{m}"))
        curves.append(f"SELECT '{m}', round + {at}, sum(abs(pr - t)), sum(abs(pr - was)), max(abs(pr - was)) FROM (SELECT r.*, t.pr AS t, lag(r.pr) OVER (PARTITION BY id ORDER BY round) AS was FROM g_{m}_r r JOIN truth t USING (id)) GROUP BY round")
    parts.append("trace(method, superstep, dfc, l1, linf) AS MATERIALIZED (" + " UNION ALL ".join(curves) + ")")
    return parts


def curve_registry(held: list[str], last: int = LAST) -> dict[str, tuple[Query, str | None]]:
    parts = curve_parts(held, last)
    deltas = "(SELECT unnest([0.1, 0.01, 0.001, 0.0001])::DOUBLE AS delta)"
    reach = f"SELECT method, delta, min(superstep) FILTER (dfc <= delta)::INTEGER AS superstep FROM trace, {deltas} GROUP BY ALL"

    def curve(c: str, keep: str = "true") -> str:
        return sql.text(parts, f"SELECT method, superstep::INTEGER AS superstep, round({c}, 6) AS {'dfc' if c == 'dfc' else c + '_step'} FROM trace WHERE {c} IS NOT NULL AND {keep}")

    return {
        "dfc_curve_plain": (curve_query("dfc", ["plain"]), curve("dfc", "method = 'plain'")),
        "dfc_curve_seed_sized": (curve_query("dfc", ["seed_sized"]), curve("dfc", "method = 'seed_sized'")),
        "dfc_curve_all_seven": (curve_query("dfc"), curve("dfc")),
        "l1_curve_plain": (curve_query("l1_step", ["plain"]), curve("l1", "method = 'plain'")),
        "linf_curve_plain": (curve_query("linf_step", ["plain"]), curve("linf", "method = 'plain'")),
        "oscillation_count": (oscillation_count, None),
        "reach_all_seven": (reach_all, sql.text(parts, reach)),
        "gain_supersteps": (gain_supersteps, sql.text(parts, f"SELECT m.method, delta, round((b.superstep - m.superstep) / b.superstep::DOUBLE, 6) AS gain FROM ({reach}) m JOIN ({reach}) b USING (delta) WHERE b.method = 'plain' AND m.method <> 'plain' AND m.superstep IS NOT NULL AND b.superstep IS NOT NULL")),
        "slope_plain": (slopes, sql.text(parts, "SELECT * FROM (SELECT method, superstep::INTEGER AS superstep, round(dfc / lag(dfc) OVER (ORDER BY superstep), 4) AS slope FROM trace WHERE method = 'plain') WHERE slope IS NOT NULL")),
    }
