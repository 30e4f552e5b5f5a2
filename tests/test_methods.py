"""Hand-sized graphs against dense solves and worked values, and the invariants the methods must keep."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from seedrank.operators import kernels, measures
from seedrank.operators.local import find_blocks_frame, local_rank, local_rank_frame
from seedrank.plans.graph import RankGraph, from_edges, graph
from seedrank.plans.iterate import Halt, pushed_updates, updates
from seedrank.plans.methods import METHODS, SEEDED, init_uniform, rank, reference, scores, seed, seed_distances, trace_all

from .dense import both, solve

PATH3, STAR = [(1, 2), (2, 3)], [(0, 1), (0, 2), (0, 3)]
TRIANGLES = [(1, 2), (2, 3), (1, 3), (3, 4), (4, 5), (5, 6), (4, 6)]


def make(spark, edges, pid=None, directed=False, p=2):
    df = spark.createDataFrame(edges, "src long, dst long")
    return from_edges(df, directed=directed, p=p, pid=pid)


def values(df, c="pr"):
    return {r["id"]: r[c] for r in df.collect()}


@pytest.mark.parametrize("edges", [STAR, PATH3, TRIANGLES])
def test_plain_reaches_the_dense_solution(spark, edges):
    g = make(spark, edges)
    got = values(updates(g, init_uniform(g), 80))
    want = solve(both(edges), sorted(got))
    assert got == pytest.approx(want, abs=1e-5)
    assert sum(got.values()) == pytest.approx(1) and min(got.values()) >= 0.15 / g.n


def test_worked_values(spark):
    g = make(spark, PATH3, pid=F.when(F.col("id") <= 2, 0).otherwise(1))
    how = {"iters": 60}
    assert values(g.held(**how), "lp") == pytest.approx({1: 0.5, 2: 0.5, 3: 1.0})
    native = {r["block"]: r["br"] for r in scores(g, "block_native", **how).collect()}
    assert native == pytest.approx({1: 0.762887, 3: 0.237113}, abs=1e-5)
    sized = {r["block"]: r["br"] for r in scores(g, "block_meta_sized", **how).collect()}
    assert sized == pytest.approx({1: 0.461397, 3: 0.538603}, abs=1e-6)
    exact = spark.createDataFrame([(k, float(v)) for k, v in solve(both(PATH3), [1, 2, 3]).items()], "id long, ref double")
    dfc = {m: measures.dfc(seed(g, m, **how), exact).first()[0] for m in SEEDED}
    assert dfc == pytest.approx({"seed_sized": 0.306306, "seed_uniform": 0.486486, "block_native": 0.249373, "block_native_sized": 0.249373, "block_meta": 0.486486, "block_meta_sized": 0.563692}, abs=2e-5)


def test_sized_seed_is_exact_without_a_cut(spark):
    g = make(spark, [*PATH3, (10, 11)], pid=F.when(F.col("id") < 10, 0).otherwise(1))
    want = {1: 0.154054, 2: 0.291892, 3: 0.154054, 10: 0.2, 11: 0.2}
    assert values(seed(g, "seed_sized", iters=150)) == pytest.approx(want, abs=1e-6)


def test_dangling_drop_and_spread(spark):
    g = make(spark, [(0, 1), (0, 2), (1, 2)], directed=True)
    drop, spread = values(updates(g, init_uniform(g), 60)), values(updates(g, init_uniform(g), 60, dangling="spread"))
    assert drop == pytest.approx({0: 0.05, 1: 0.07125, 2: 0.131812}, abs=1e-6)
    assert spread == pytest.approx({0: 0.197580, 1: 0.281551, 2: 0.520869}, abs=1e-5)
    assert spread == pytest.approx({k: v / sum(drop.values()) for k, v in drop.items()}, abs=1e-5)


def test_lone_vertex_and_dirty_edges(spark):
    dirty = [(1, 1), (1, 2), (1, 2), (2, 1), (-5, 7), (9, 9)]
    g = make(spark, dirty)
    assert {tuple(r) for r in g.edges.select("src", "dst").collect()} == {(1, 2), (2, 1), (-5, 7), (7, -5)} and g.n == 5
    assert values(g.held(iters=40), "lp")[9] == pytest.approx(1.0)
    assert values(g.held(iters=40, dangling="drop"), "lp")[9] == pytest.approx(0.15)
    none = make(spark, [])
    assert none.n == 0 and updates(none, init_uniform(none), 3).count() == 0


def test_kernel_blocks_stop_by_themselves():
    a, b = np.array([0, 1, 1, 2, 3, 4]), np.array([1, 0, 2, 1, 4, 3])
    block = kernels.weak_components(a, b, 6)
    assert block.tolist() == [0, 0, 0, 3, 3, 5]
    together, sweeps, _ = kernels.block_power(a, b, block, 0.85, 1e-6, None, "spread")
    alone, own, _ = kernels.block_power(a[:4], b[:4], block[:3], 0.85, 1e-6, None, "spread")
    assert together[:3].tolist() == alone.tolist() and sweeps[:3].tolist() == own.tolist() and sweeps[3] == 1
    for k in (0, 3, 5):
        assert together[block == k].sum() == pytest.approx(1)


def test_random_graphs_kernel_against_frame_and_blocks(spark):
    rng = np.random.default_rng(4)
    edges = [(int(x), int(y)) for x, y in rng.integers(0, 120, (150, 2))]
    g = make(spark, edges, pid=F.col("id") % 3, p=3)
    held = g.held(iters=12)
    frame = local_rank_frame(g.vertices, g.edges, iters=12)
    assert values(held, "lp") == pytest.approx(values(frame, "lp"), abs=1e-12)
    assert values(held, "block") == values(find_blocks_frame(g.vertices, g.edges), "block")
    sums = held.groupBy("block").agg(F.sum("lp").alias("s")).collect()
    assert all(r["s"] == pytest.approx(1) for r in sums)
    for m in SEEDED:
        assert sum(values(seed(g, m, iters=12)).values()) == pytest.approx(1) or m.startswith("block_meta") or g.dangling.count()


def test_equal_blocks_make_sized_and_uniform_alike(spark):
    g = make(spark, TRIANGLES, pid=F.when(F.col("id") <= 3, 0).otherwise(1))
    for a, b in (("seed_uniform", "seed_sized"), ("block_native", "block_native_sized"), ("block_meta", "block_meta_sized")):
        assert values(seed(g, a, iters=50)) == pytest.approx(values(seed(g, b, iters=50)), abs=1e-12)
    assert all(v == pytest.approx(1 / 6, abs=0.05) for v in values(seed(g, "seed_sized", iters=50)).values())


def test_partition_of_everything_starts_at_the_answer(spark):
    g = make(spark, TRIANGLES, pid=F.lit(0), p=1)
    want = solve(both(TRIANGLES), list(range(1, 7)))
    assert values(seed(g, "seed_sized", iters=120)) == pytest.approx(want, abs=1e-7)


def test_all_methods_share_the_limit_and_contract(spark, sf):
    g = graph(spark, sf, "lattice", "range", 3)
    rows = trace_all(g, last=20)
    for m in METHODS:
        own = [r for r in rows if r["method"] == m]
        assert [r["superstep"] for r in own] == list(range(1, 21))
        glob = [r for r in own if r["phase"] == "global"]
        for a, b in zip(glob, glob[1:], strict=False):
            assert b["dfc"] <= 0.85 * a["dfc"] + 1e-5
            assert b["l1_step"] <= 0.85 * a["l1_step"] + 1e-12
    at = {(r["method"], r["superstep"]): r["dfc"] for r in rows}
    assert at["seed_sized", 2] < at["seed_uniform", 2] + 1e-9 and at["seed_sized", 2] < at["plain", 1]
    native = abs(at["block_native", 11] - at["block_native_sized", 11])
    assert native <= 0.85**9 * 2


def test_halting_rules(spark, sf):
    g = graph(spark, sf, "lattice")
    ref = reference(g)
    by_dfc = rank(g, "plain", Halt.dfc(0.01), ref=ref)
    assert by_dfc.trace[-1]["dfc"] <= 0.01 < by_dfc.trace[-2]["dfc"]
    by_l1, by_linf = rank(g, "plain", Halt.l1(0.01)), rank(g, "plain", Halt.linf(1e-4))
    assert by_l1.trace[-1]["l1_step"] <= 0.01 < by_l1.trace[-2]["l1_step"]
    assert by_linf.trace[-1]["linf_step"] <= 1e-4
    assert rank(g, "plain", Halt.l1(0.0, cap=4)).trace[-1]["superstep"] == 4
    assert by_l1.trace_frame().count() == len(by_l1.trace)


def test_warm_start_goes_on_from_where_it_was(spark, sf):
    g = graph(spark, sf, "lattice")
    earlier = rank(g, "plain", Halt.fixed(9)).ranks
    assert values(rank(g, "plain", Halt.fixed(5), seed_ranks=earlier).ranks) == pytest.approx(values(updates(g, init_uniform(g), 12)), abs=1e-12)


def test_superstep_plan_moves_only_ranks(spark, sf):
    from seedrank.plans.iterate import superstep

    g = graph(spark, sf, "lattice")
    g.walk.count()
    kept = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        state = superstep(g, init_uniform(g), ["pr"]).drop("before_pr")
        plan = superstep(g, state, ["pr"])._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", kept)
    assert "Cartesian" not in plan and "Python" not in plan and "Arrow" not in plan
    assert "partial_sum" in plan
    body = [x for x in plan.split("InMemoryRelation")[0].splitlines() if "Exchange" in x]
    assert all("dst#" in x or "id#" in x for x in body) and not any("hashpartitioning(src#" in x for x in body)


def test_bucketed_edges_give_the_same_ranks(spark, sf):
    g = graph(spark, sf, "copurchase", "range", 2)
    want = values(updates(g, init_uniform(g), 4))
    g.use_bucketed("walk_of_copurchase", 4)
    assert values(updates(g, init_uniform(g), 4)) == pytest.approx(want, abs=1e-15)
    spark.sql("DROP TABLE walk_of_copurchase")


def test_label_propagation_balances_and_cuts_less_than_a_hash(spark, sf):
    a, b = graph(spark, sf, "lattice", "labelprop", 4), graph(spark, sf, "lattice", "hash", 4)
    loads = [r["count"] for r in a.vertices.groupBy("pid").count().collect()]
    assert max(loads) <= 1.2 * a.n / 4
    cut = lambda g: g.edges.filter("src_pid <> dst_pid").count()
    assert cut(a) < 0.8 * cut(b)


def test_measures_on_made_up_traces(spark):
    from seedrank.plans.methods import TRACE

    rows = [("plain", s, "global", d, l1, None, 2.0, None) for s, d, l1 in ((1, 0.5, None), (2, 0.05, 0.4), (3, 0.02, 0.5), (4, 0.005, 0.1))]
    rows += [("seed_sized", s, "global", d, None, None, 1.0, None) for s, d in ((1, 0.09, ), (2, 0.009))]
    t = spark.createDataFrame(rows, TRACE)
    got = {(r["method"], r["delta"]): (r["superstep"], r["wall_s"]) for r in measures.reach(t).collect()}
    assert got["plain", 0.1] == (2, 4.0) and got["plain", 0.01] == (4, 8.0) and got["plain", 0.001] == (None, None) and got["seed_sized", 0.01] == (2, 2.0)
    assert {(r["delta"], r["gain"]) for r in measures.gain(measures.reach(t)).collect() if r["gain"] is not None} == {(0.1, 0.5), (0.01, 0.5)}
    assert {(r["method"], r["changes"]) for r in measures.oscillations(t).collect()} == {("plain", 1)}
    sweep = spark.createDataFrame([("m", 0.1, 3, 10), ("m", 0.1, 6, 5)], "method string, delta double, p int, superstep int")
    assert [r["speedup"] for r in measures.speedup(sweep).orderBy("p").collect()] == [1.0, 2.0]


def test_diameter_and_messages(spark):
    g = make(spark, [(i, i + 1) for i in range(10)], pid=F.col("id") % 2)
    assert measures.diameter_bound(g.edges, 4) == 10
    m = measures.messages(g.edges).first()
    assert m["raw"] == 20 and m["by_source"] == 11 and m["by_target"] == 11


def test_workloads_keep_the_reported_pattern(spark):
    from seedrank.plans import workloads as w

    sf = "/root/testdata/sf0.01"
    t = {(r["method"], r["delta"]): r["superstep"] for r in measures.reach(w.traces(spark, sf, "hub", ["plain", "seed_sized"], last=58)).collect()}
    assert [t["plain", d] for d in measures.DELTAS] == [14, 28, 42, 56]
    assert [t["seed_sized", d] for d in measures.DELTAS] == [4, 9, 17, 26]
    share = [(t["plain", d] - t["seed_sized", d]) / t["plain", d] for d in measures.DELTAS]
    assert share == sorted(share, reverse=True)  # larger gains at looser thresholds


@pytest.mark.parametrize("directed", [False, True])
@pytest.mark.parametrize("dangling", ["spread", "drop"])
def test_local_phase_by_joins_is_the_kernel(spark, directed, dangling):
    """Each block stops by itself at the same sweep with the same values, directed graphs and both units included."""
    rng = np.random.default_rng(11)
    edges = [tuple(map(int, e)) for e in rng.integers(0, 60, (90, 2))]
    g = make(spark, edges, pid=F.col("id") % 3, directed=directed)
    for unit in ("component", "partition"):
        for how in ({"eps": 1e-3}, {"iters": 6}):
            want, got = ({r["id"]: r.asDict() for r in f(g.vertices, g.edges, dangling=dangling, unit=unit, **how).collect()} for f in (local_rank, local_rank_frame))
            assert want.keys() == got.keys()
            for i, w in want.items():
                assert (got[i]["block"], got[i]["size"], got[i]["lp_iters"]) == (w["block"], w["size"], w["lp_iters"])
                assert got[i]["lp"] == pytest.approx(w["lp"], abs=1e-12) and got[i]["lp_l1"] == pytest.approx(w["lp_l1"], abs=1e-12)


def test_budget_chooses_the_local_phase(spark, sf):
    g = graph(spark, sf, "lattice", "range", 6)
    narrow = RankGraph(spark, g.vertices, g.edges, p=6, local_bytes=0)
    want, got = ({r["id"]: r["lp"] for r in x.held().collect()} for x in (g, narrow))
    assert got == pytest.approx(want, abs=1e-12)
    assert "PythonUDF" not in narrow.held()._jdf.queryExecution().optimizedPlan().toString()


def test_hot_sources_are_dealt_out(spark):
    """A star of 400 leaves with at most 50 edges a place: the same ranks, and no place holds all of the centre's edges."""
    g = make(spark, [(0, i) for i in range(1, 401)] + [(i, i + 1) for i in range(1, 60)])
    want = values(updates(g, init_uniform(g), 8))
    salted = RankGraph(spark, g.vertices, g.edges, hot_degree=50)
    assert values(updates(salted, init_uniform(salted), 8)) == pytest.approx(want, abs=1e-15)
    places = salted.walk.filter("src = 0").groupBy("at").count().collect()
    assert len(places) == 8 and max(r["count"] for r in places) < 120
    run = rank(salted, "plain", Halt.fixed(9))
    assert values(run.ranks) == pytest.approx(want, abs=1e-15)


def test_news_only_updates(spark, sf):
    """With a limit of 0 all news goes and the ranks are plain's; with more, ranks stay within the limit's bound and fewer messages go."""
    g = graph(spark, sf, "lattice")
    want = values(updates(g, init_uniform(g), 12))
    exact, every = pushed_updates(g, 12, 0.0)
    assert values(exact) == pytest.approx(want, abs=1e-12)
    below = 0.05 / g.n
    near, sent = pushed_updates(g, 12, below)
    got = values(near)
    assert sum(abs(got[i] - want[i]) for i in want) <= 0.05 * 0.85 / 0.15
    assert sent[0] == every[0] == g.edges.count() and sent[-1] < 0.3 * every[-1] and sum(sent) < 0.7 * sum(every)


def test_meta_scores_that_spread_what_is_lost(spark):
    """Blocks without a neighbour lose their score in the meta graph; `spread` gives it to all, as by the dense solution."""
    g = make(spark, [(0, 2), (2, 4), (1, 3), (6, 8), (4, 5)], pid=F.col("id") % 2)
    held = {r["id"]: r["block"] for r in g.held().collect()}
    blocks = sorted(set(held.values()))
    at = {b: i for i, b in enumerate(blocks)}
    m = np.zeros((len(blocks), len(blocks)))
    for r in g.edges.filter("src_pid <> dst_pid").collect():
        m[at[held[r["src"]]], at[held[r["dst"]]]] = 1
    lost = m.sum(axis=1) == 0
    assert lost.any() and not lost.all()
    m[~lost] /= m[~lost].sum(axis=1, keepdims=True)
    for method in ("block_meta", "block_meta_sized"):
        sizes = np.array([sum(b == x for x in held.values()) for b in blocks], dtype=float)
        x = np.full(len(blocks), 1 / len(blocks)) if method == "block_meta" else sizes / sizes.sum()
        for _ in range(9):
            x = 0.85 * (x @ m + x[lost].sum() / len(blocks)) + 0.15 / len(blocks)
        got = {r["block"]: r["br"] for r in scores(g, method, meta_dangling="spread").collect()}
        assert [got[b] for b in blocks] == pytest.approx(x, abs=1e-12) and sum(got.values()) == pytest.approx(1)


def test_multilevel_cuts_little_and_balances(spark):
    """Two far-apart cliques a part, a ring of them: found although no scheme knows where they lie. Odd graphs are defined."""
    from seedrank.operators.multilevel import multilevel

    rng = np.random.default_rng(3)
    name = rng.permutation(240)
    edges = [(int(name[20 * c + i]), int(name[20 * c + j])) for c in range(12) for i in range(20) for j in range(i) if rng.random() < 0.4]
    edges += [(int(name[20 * c]), int(name[20 * ((c + 1) % 12) + 5])) for c in range(12)]
    g = make(spark, edges)
    for coarse_to in (1500, 40):  # at once, and over levels
        placed = {r["id"]: r["pid"] for r in multilevel(g.vertices, g.edges, 4, coarse_to=coarse_to).collect()}
        loads = np.bincount(list(placed.values()), minlength=4)
        assert len(placed) == 240 and loads.max() <= 1.1 * 60
        assert sum(placed[a] != placed[b] for a, b in edges) <= (12 if coarse_to == 1500 else 0.2 * len(edges))
    alone = spark.range(50).select("id")
    assert multilevel(alone, g.edges.limit(0), 4, coarse_to=8).filter("pid between 0 and 3").count() == 50
    assert multilevel(alone.limit(0), g.edges.limit(0), 4).count() == 0


def test_multilevel_against_range_on_the_lattice(spark):
    sf = "/root/testdata/sf0.01"
    cut = lambda g: g.edges.filter("src_pid <> dst_pid").count()
    own, given = graph(spark, sf, "lattice", "multilevel", 6), graph(spark, sf, "lattice", "range", 6)
    assert cut(own) <= 2 * cut(given)
    assert max(r["count"] for r in own.vertices.groupBy("pid").count().collect()) <= 1.1 * own.n / 6


@pytest.mark.parametrize("directed", [False, True])
def test_a_graph_in_one_task_has_the_traces_of_the_joins(spark, directed):
    """All seven methods, phase by phase, with lone vertices and blocks without links among them; and the same reference."""
    rng = np.random.default_rng(5)
    edges = [tuple(map(int, e)) for e in rng.integers(-3, 40, (60, 2))] + [(70, 71), (1 << 57, 4)]
    ids = spark.createDataFrame([(i,) for i in sorted({*range(-3, 40), 70, 71, 90, 1 << 57})], "id long")
    whole = from_edges(spark.createDataFrame(edges, "src long, dst long"), vertices=ids, pid=F.pmod("id", F.lit(3)), p=3, directed=directed)
    joins = RankGraph(spark, whole.vertices, whole.edges, directed=directed, p=3, whole_bytes=0)
    assert whole.in_one_task and not joins.in_one_task
    methods = ["plain", "block_native"] if directed else list(METHODS)
    got, want = (trace_all(g, methods, 13, iters=30) for g in (whole, joins))
    assert [(r["method"], r["superstep"], r["phase"]) for r in got] == [(r["method"], r["superstep"], r["phase"]) for r in want]
    for a, b in zip(got, want, strict=True):
        for c in ("dfc", "l1_step", "linf_step"):
            assert a[c] == (b[c] if b[c] is None else pytest.approx(b[c], abs=1e-12))
    refs = [{r["id"]: r["ref"] for r in reference(g).collect()} for g in (whole, joins)]
    assert refs[0] == pytest.approx(refs[1], abs=1e-15)


def test_a_query_of_plain_traces_plain_alone_without_joins(spark, sf, monkeypatch):
    from seedrank.plans import method_queries, methods

    for name in ("traced", "updates"):
        monkeypatch.setattr(methods, name, lambda *a, **b: pytest.fail("a superstep by joins"))
    rows = method_queries.all_traces(spark, sf, "copurchase", 19, methods=["plain"]).collect()
    assert {(r["method"], r["superstep"]) for r in rows} == {("plain", k) for k in range(1, 20)}


def test_multilevel_takes_a_dense_small_graph_as_arrays(spark):
    """Links between n coarse vertices may be n squared: the driver needs some numbers for each, not objects."""
    import tracemalloc

    from seedrank.operators.multilevel import multilevel

    n = 600
    ids = spark.range(n).select("id")
    edges = ids.select(F.col("id").alias("src")).crossJoin(ids.select(F.col("id").alias("dst"))).filter("src <> dst")
    tracemalloc.start()
    placed = multilevel(ids, edges, 4, coarse_to=n, rounds=1)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    print(f"{peak / (n * (n - 1)):.0f} bytes a link")
    assert placed.count() == n and peak < 120 * n * (n - 1)


def test_fixed_sweeps_move_an_id_and_a_number(spark):
    """Without vertices that lose rank to others no other column moves; alone in a block they keep theirs, as in `local_rank`."""
    g = make(spark, [*TRIANGLES, (20, 21), (21, 22), (8, 9)], pid=F.when(F.col("id") == 9, 1).otherwise(0))
    for dangling in ("spread", "drop"):
        framed = local_rank_frame(g.vertices, g.edges, iters=7, dangling=dangling)
        want, got = ({r["id"]: r.asDict() for r in f.collect()} for f in (local_rank(g.vertices, g.edges, iters=7, dangling=dangling), framed))
        assert want.keys() == got.keys()
        for i, w in want.items():
            assert (got[i]["pid"], got[i]["block"], got[i]["size"], got[i]["lp_iters"]) == (w["pid"], w["block"], w["size"], w["lp_iters"])
            assert (got[i]["lp"], got[i]["lp_l1"]) == pytest.approx((w["lp"], w["lp_l1"]), abs=1e-12)
        assert "live" not in framed._jdf.queryExecution().optimizedPlan().toString() and "ExistingRDD" not in framed._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("directed", [False, True])
@pytest.mark.parametrize("unit", ["component", "partition"])
@pytest.mark.parametrize("how", [{"iters": 30, "dangling": "spread"}, {"iters": 30, "dangling": "drop"}, {"eps": 1e-5}])
def test_the_local_phase_over_arrays_is_that_of_the_partitions(spark, monkeypatch, directed, unit, how):
    from seedrank.operators import whole

    monkeypatch.setattr(whole, "PIECE", 7)
    rng = np.random.default_rng(6)
    edges = [tuple(map(int, e)) for e in rng.integers(0, 60, (70, 2))]
    ids = spark.createDataFrame([(i,) for i in range(62)], "id long")
    g = from_edges(spark.createDataFrame(edges, "src long, dst long"), vertices=ids, pid=F.col("id") % 3, p=3, directed=directed)
    want = local_rank(g.vertices, g.edges, unit=unit, **how).toPandas().sort_values("id")
    pairs = g.edges.select("src", "dst").toPandas().to_numpy()
    arrays = whole.Arrays(np.arange(62), [(pairs[:, 0], pairs[:, 1])], False)
    blocks = whole.Blocks(arrays, np.arange(62) % 3, unit=unit, **how)
    assert blocks.lp == pytest.approx(want["lp"].to_numpy(), abs=1e-14) and blocks.s == want["block"].nunique()
    smallest = {}
    for v, b in enumerate(blocks.at):
        smallest.setdefault(b, v)
    assert [smallest[b] for b in blocks.at] == want["block"].tolist()
    assert blocks.cut_share == pytest.approx(g.edges.agg(F.avg((F.col("src_pid") != F.col("dst_pid")).cast("double"))).first()[0])


def test_a_trace_in_one_task_deals_no_edges_and_keeps_no_local_phase(spark, sf):
    g = graph(spark, sf, "lattice", "range", 5)
    assert len(trace_all(g, ["plain", "seed_sized"], 4, iters=3)) == 8
    assert "edges" not in g.__dict__ and "_held" not in g.__dict__


def test_curves_of_the_hub_and_of_copurchase_deal_no_edges(spark, sf):
    from seedrank.plans import method_queries

    for name, scheme in (("hub", "colocate"), ("copurchase", "range")):
        g = graph(spark, sf, name, scheme, 7)
        g.__dict__.pop("edges", None)
        trace_all(g, ["plain", "seed_sized"], 4, **method_queries.LOCAL)
        assert "edges" not in g.__dict__ and "_held" not in g.__dict__


def test_seed_distances_over_arrays_are_those_of_the_joins(spark, sf, monkeypatch):
    from seedrank.plans import methods

    deals = [graph(spark, sf, "lattice", "range", p) for p in (3, 4)]
    cases = [(g, {"iters": 20, "unit": u, "dangling": "drop"}) for g in deals for u in ("component", "partition")]
    shared = {}
    joins = [RankGraph(spark, g.vertices, g.edges, p=g.p, whole_bytes=0, shared=shared) for g in deals]
    want = methods.seed_distances([(joins[deals.index(g)], how) for g, how in cases])
    monkeypatch.setattr(methods, "reference", lambda *a, **b: pytest.fail("a reference of its own"))
    got = methods.seed_distances(cases)
    assert [r["blocks"] for r in got] == [r["blocks"] for r in want]
    for c in ("seed_dfc", "cut_share"):
        assert [r[c] for r in got] == pytest.approx([r[c] for r in want], abs=1e-12)


def test_edges_both_ways_are_shuffled_and_kept_once(spark, sf):
    from seedrank.sources.edges import undirect

    df = spark.createDataFrame([(1, 2), (2, 1), (3, 1), (4, 4), (None, 2), (5, None)], "src long, dst long")
    both_ways = undirect(df)
    assert sorted(map(tuple, both_ways.collect())) == [(1, 2), (1, 3), (2, 1), (3, 1)]
    assert both_ways._jdf.queryExecution().optimizedPlan().toString().count("LogicalRDD") == 1
    g = graph(spark, sf, "lattice", "range", 5)
    assert 2 * spark.read.parquet(*g.links.inputFiles()).count() == g.links.count() == g.links.distinct().count()


def test_vertices_are_found_from_the_edges_as_kept(spark, sf):
    from seedrank.sources.edges import RECIPES

    for name in ("hub", "copurchase"):
        kept = []

        def keep(edges, kept=kept):
            kept.append(edges)
            return spark.createDataFrame(edges.collect(), edges.schema)

        vertices, edges = RECIPES[name][0](spark, sf, keep)
        assert len(kept) == 1 and edges.count() == 2 * kept[0].count()
        assert not any("lineitem" in f for d in (vertices, edges) for f in d.inputFiles())
        assert {r["id"] for r in vertices.collect()} == {r["src"] for r in edges.collect()}


def test_vertices_of_the_lattice_are_not_written_again(spark, sf):
    g = graph(spark, sf, "lattice", "range", 5)
    assert all("events.parquet" in f for f in g.vertices.inputFiles())
    assert g.each_once.count() * 2 == g.links.count()


@pytest.mark.parametrize("piece", [5, 1 << 20])
def test_sums_over_incoming_edges(monkeypatch, piece):
    from seedrank.operators import whole

    monkeypatch.setattr(whole, "PIECE", piece)
    rng = np.random.default_rng(3)
    for degree in ([], [0, 0], [1], [0, 3, 2, 0, 90, 1, 2], [40] * 5, list(rng.integers(0, 4, 300)), [2] * 200 + [500, 0, 0, 60]):
        degree = np.array(degree, dtype=np.int64)
        n = len(degree)
        src, dst = rng.integers(0, max(1, n), degree.sum()).astype(np.int32), np.repeat(np.arange(n), degree)
        sent = [np.append(rng.random(n), 0.0) for _ in range(2)]
        got, upto = np.full((2, n), np.nan), 0
        for first, end, sums in whole.Sums(src, degree).pieces(sent):
            assert first == upto
            got[:, first:end], upto = sums, end
        assert upto == n
        for x, y in zip(sent, got, strict=True):
            assert y == pytest.approx(np.bincount(dst, weights=x[src], minlength=n), abs=1e-12)


def test_methods_share_a_pass_over_the_edges(monkeypatch):
    from seedrank.operators import whole

    passes, pieces_ = [], whole.Sums.pieces
    monkeypatch.setattr(whole.Sums, "pieces", lambda self, sent: passes.append(len(sent)) or pieces_(self, sent))
    g = whole.Arrays(np.arange(5), [(np.array([0, 1, 2]), np.array([1, 2, 3]))], True)
    blocks = whole.Blocks(g, np.array([0, 0, 1, 1, 1]), iters=3)
    methods = {"plain": (None, None), "seed_sized": ("sized", None), "seed_uniform": ("uniform", None)}
    del passes[:]
    together = {r[:2]: r[3:6] for r in whole.traced(g, blocks, methods, 20, 0.85, 100)}
    assert passes == [1] * 99 + [1] + [3] * 18
    monkeypatch.setattr(whole, "MOVED", 1)  # one after another
    alone = {r[:2]: r[3:6] for r in whole.traced(g, blocks, methods, 20, 0.85, 100)}
    assert together == alone and len(alone) == 60


def test_deals_of_one_graph_are_traced_in_one_task(spark, sf, monkeypatch):
    from seedrank.plans import methods

    deals = [graph(spark, sf, "hub", s, 6) for s in ("mod", "colocate")]
    want = [trace_all(g, ["plain", "seed_sized"], 9, iters=10) for g in deals]
    tasks, whole_traces = [], methods.whole_traces
    monkeypatch.setattr(methods, "whole_traces", lambda *a, **b: tasks.append(a) or whole_traces(*a, **b))
    got = methods.trace_deals(deals, ["plain", "seed_sized"], 9, iters=10)
    assert len(tasks) == 1
    for a, b in zip(got, want, strict=True):
        assert [(r["method"], r["superstep"], r["dfc"]) for r in a] == [(r["method"], r["superstep"], pytest.approx(r["dfc"], abs=1e-14)) for r in b]
    assert got[0] != got[1] and len(got[0]) == 18


def odd_events(spark, folder):
    """A lattice with equal times, null users, times and types, and users of one event, in a folder of its own."""
    rng = np.random.default_rng(11)
    kinds, rows = ["click", "view", "error", None], []
    for i in rng.permutation(400):
        user = None if i % 13 == 0 else int(rng.integers(-3, 20))
        ts = None if i % 17 == 0 else 1_704_067_200 + int(rng.integers(-40, 40)) * 300
        rows.append((int(i) * 7, ts, user, kinds[rng.integers(0, 4)], 1.0, "{}"))
    raw = spark.createDataFrame(rows, "event_id long, s long, user_id long, event_type string, value double, props string")
    raw.select("event_id", F.timestamp_seconds("s").cast("timestamp_ntz").alias("ts"), "user_id", "event_type", "value", "props").write.parquet(f"{folder}/events.parquet")
    return str(folder)


def test_one_task_makes_the_links_of_the_lattice_itself(spark, tmp_path, monkeypatch):
    from seedrank.operators import whole
    from seedrank.plans import graph as graphs

    folder = odd_events(spark, tmp_path)
    with monkeypatch.context() as m:
        m.setattr(graphs, "Scratch", lambda *a: pytest.fail("the links were written"))
        deals = [graph(spark, folder, "lattice", scheme, 3) for scheme in ("range", "attr")]
        got = trace_all(deals[0], ["plain", "seed_sized"], 9, iters=10), trace_all(deals[1], ["plain", "seed_sized"], 9, iters=10)
        seeds = seed_distances([(g, {"iters": 10}) for g in deals])
        ref = {r["id"]: r["ref"] for r in reference(deals[0]).collect()}
        rows = whole.rows([deals[0].vertices], deals[0].whole_links).toArrow().to_batches()
    arrays, _ = whole.read(rows, False, 1, True)
    assert sorted(zip(arrays.ids[arrays.src], arrays.ids[arrays.dst], strict=True)) == sorted(map(tuple, deals[0].links.select("src", "dst").collect()))
    joins = [RankGraph(spark, g.vertices, g.edges, p=3, whole_bytes=0) for g in deals]
    for a, g in zip(got, joins, strict=True):
        assert [(r["method"], r["superstep"], r["dfc"]) for r in a] == [(r["method"], r["superstep"], pytest.approx(r["dfc"], abs=1e-12)) for r in trace_all(g, ["plain", "seed_sized"], 9, iters=10)]
    assert [r["seed_dfc"] for r in seeds] == pytest.approx([seed_distances([(g, {"iters": 10})])[0]["seed_dfc"] for g in joins], abs=1e-12)
    assert ref == pytest.approx({r["id"]: r["ref"] for r in reference(joins[0]).collect()}, abs=1e-12)


def test_the_first_of_equal_ids_has_their_links():
    from seedrank.operators.whole import chain_pairs

    ids, home, at = np.array([3, 3, 8]), np.array([1, 1, 1]), np.array([0, 10, 20])
    links = {(int(a), int(b)) for x, y in chain_pairs(ids, home, at, np.zeros(3, dtype=np.int8)) for a, b in zip(x, y, strict=True)}
    assert links == {(0, 2)}


@pytest.mark.parametrize("query", ["dfc_curve_seed_sized", "l1_curve_plain", "slope_plain"])
def test_curves_of_the_lattice_are_made_without_a_file(spark, tmp_path, monkeypatch, query):
    from seedrank.plans import graph as graphs
    from seedrank.plans import method_queries

    folder = odd_events(spark, tmp_path)
    monkeypatch.setattr(graphs, "Scratch", lambda *a: pytest.fail("the links were written"))
    assert method_queries.registry()[query][0](spark, folder).count() > 60


def test_moves_are_traced_without_a_reference(spark, monkeypatch):
    from seedrank.plans import methods

    edges = spark.createDataFrame([(i, i + 1) for i in range(9)] + [(0, 5), (2, 7)], "src long, dst long")
    whole = from_edges(edges, pid=F.pmod("id", F.lit(2)), p=2)
    joins = RankGraph(spark, whole.vertices, whole.edges, p=2, whole_bytes=0)
    some = ["plain", "seed_sized"]
    want = trace_all(whole, some, 6, iters=5)
    monkeypatch.setattr(methods, "reference", lambda *a, **b: pytest.fail("a reference"))
    for g in (whole, joins):
        got = trace_all(g, some, 6, iters=5, distances=False)
        assert all(r["dfc"] is None for r in got)
        assert [(r["method"], r["superstep"], r["l1_step"], r["linf_step"]) for r in got] == [(r["method"], r["superstep"], *(r[c] and pytest.approx(r[c], abs=1e-12) for c in ("l1_step", "linf_step"))) for r in want]


def test_no_array_pass_of_a_trace_of_moves_is_a_reference_s(monkeypatch):
    from seedrank.operators import whole

    g = whole.Arrays(np.arange(5), [(np.array([0, 1, 2]), np.array([1, 2, 3]))], True)
    monkeypatch.setattr(whole.Arrays, "plain", lambda *a: pytest.fail("a reference"))
    rows = list(whole.traced(g, None, {"plain": (None, None)}, 7, 0.85, 100, distances=False))
    assert len(rows) == 7 and all(r[3] is None for r in rows) and all(r[4] > 0 for r in rows[1:])


def test_a_trace_is_part_of_the_plan(spark, sf):
    from seedrank.plans import method_queries

    plan = method_queries.all_traces(spark, sf, methods=["plain"])._jdf.queryExecution().optimizedPlan().toString()
    assert "LocalRelation" in plan and "RDD" not in plan


def test_the_local_phase_keeps_no_places_for_vertices_alone_in_their_block():
    """A star of stars of which all but a few are cut off: some 27 bytes a vertex beside the graph, over 90 before; and the same values."""
    import tracemalloc

    from seedrank.operators import whole

    n = 400_000
    a = np.arange(1000, n)
    g = whole.Arrays(np.arange(n), [(a, a % 1000)], True)
    pid = np.where(a[0] <= np.arange(n), 1 + np.arange(n) % 2, 0).astype(np.int32)
    pid[1000:1010] = 0
    tracemalloc.start()
    blocks = whole.Blocks(g, pid, iters=7)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 50 * n
    own = np.isin(np.arange(n), [*range(10), *range(1000, 1010)])
    assert blocks.s == n - 10 and blocks.lp[~own] == pytest.approx(1.0, abs=1e-15) and blocks.lp[own] == pytest.approx(0.5, abs=1e-15)


def test_a_hub_of_sixty_times_the_tables_goes_to_one_task(spark):
    """9,959,940 vertices and 14,138,100 edges; it went by joins, whose tables and shuffles filled the disk."""
    edges = spark.range(14_138_100).select(F.col("id").alias("src"), F.col("id").alias("dst"))
    g = RankGraph(spark, spark.range(9_959_940).select("id", F.lit(0).alias("pid")), lambda: (edges, edges))
    assert g.in_one_task


def test_whole_partitions_as_blocks_take_few_bytes_a_vertex(monkeypatch):
    """51 bytes a vertex beside the graph, 59 before; ranks are those of the kernel."""
    import tracemalloc

    from seedrank.operators import whole

    monkeypatch.setattr(whole, "PIECE", 1 << 14)
    monkeypatch.setattr(whole, "CACHED", 1 << 12)
    n, rng = 400_000, np.random.default_rng(3)
    a = np.arange(1000, n)
    b = rng.integers(0, 1000, len(a))
    g, pid = whole.Arrays(np.arange(n), [(a, b)], True), (rng.integers(0, 6, n) * 5 - 7).astype(np.int32)
    tracemalloc.start()
    blocks = whole.Blocks(g, pid, iters=7, dangling="drop", unit="partition")
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    inside = pid[g.src] == pid[g.dst]
    block = np.unique(pid, return_inverse=True)[1]
    want = kernels.block_power(g.src[inside], g.dst[inside], block, 0.85, 0.0, 7, "drop")[0]
    assert blocks.s == 6 and blocks.at.tolist() == block.tolist() and blocks.lp == pytest.approx(want, abs=1e-14)
    assert peak < 55 * n


@pytest.mark.parametrize("method, directed", [("seed_sized", False), ("block_meta", False), ("plain", True)])
def test_a_timed_run_in_one_task_is_that_of_the_joins(spark, monkeypatch, method, directed):
    """The same rows, messages and vectors; and nothing is dealt, laid out or held by joins for it."""
    from seedrank.operators import whole as arrays
    from seedrank.plans.methods import OWN
    from seedrank.plans.workloads import timed_run

    rng = np.random.default_rng(8)
    edges = [tuple(map(int, e)) for e in rng.integers(0, 40, (70, 2))]
    ids = spark.createDataFrame([(i,) for i in range(43)], "id long")
    made = from_edges(spark.createDataFrame(edges, "src long, dst long"), vertices=ids, pid=F.col("id") % 3 - 1, p=3, directed=directed)
    joins = RankGraph(spark, made.vertices, made.edges, directed=directed, p=3, whole_bytes=0)
    plain = made.edges.select("src", "dst")
    whole = RankGraph(spark, made.vertices, lambda: (plain, None), directed=directed, p=3)
    got, want = (timed_run(g, method, 0.01) for g in (whole, joins))
    assert not {"edges", "walk", "_held"} & whole.__dict__.keys()
    assert (got["superstep"], got["msgs"]) == (want["superstep"], want["msgs"]) and got["superstep"] > 2
    for a, b in zip(got["trace"], want["trace"], strict=True):
        assert [a[c] for c in ("method", "superstep", "phase", "msgs")] == [b[c] for c in ("method", "superstep", "phase", "msgs")]
        for c in ("dfc", "l1_step", "linf_step"):
            assert a[c] == (b[c] if b[c] is None else pytest.approx(b[c], abs=1e-12))
    runs = [rank(g, method, Halt.dfc(0.01), ref=OWN, every=2, exchange="edge") for g in (whole, joins)]
    assert runs[0].trace[-1]["msgs"] == runs[1].trace[-1]["msgs"] > want["trace"][-1]["msgs"]
    for found in ("ranks", "seed"):
        a, b = (values(getattr(r, found)) for r in runs)
        assert a == pytest.approx(b, abs=1e-12)
    monkeypatch.setattr(arrays, "PIECE", 7)
    pairs = plain.toPandas().to_numpy()
    g = arrays.Arrays(np.arange(43), [(pairs[:, 0], pairs[:, 1])], False)
    assert arrays.messages(g, (np.arange(43) % 3 - 1).astype(np.int32)) == (joins.messages["raw"], joins.messages["by_target"])
