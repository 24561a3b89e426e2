"""Closed forms, golden values and invariants of the proximity core."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from netcorr.functions import accuracy
from netcorr.functions.accuracy import DECAY, null_heuristic
from netcorr.operators import baselines, events, graph, measure, nulls, synth
from netcorr.operators import proximity as px
from netcorr.operators import score as sc
from netcorr.operators.components import component_labels
from netcorr.plans.runtime import numbered


def arcs_of(spark, pairs, directed=False):
    e = spark.createDataFrame([(a, b, 1.0) for a, b in pairs], "src long, dst long, weight double")
    return e if directed else graph.symmetrize(e)


def occ_of(spark, **sets):
    return spark.createDataFrame([(e, n) for e, s in sets.items() for n in s], "event string, node long").withColumn("first_ts", F.lit(None).cast("timestamp"))


def nodes_of(spark, n):
    return spark.range(n).select(F.col("id").alias("node"))


STAR = [(0, k) for k in range(1, 11)]
SETS = {"A": (0, 5, 10, 15), "B": (0, 3, 5, 8), "C": (0, 6, 12, 18)}


@pytest.mark.parametrize("m,want", [(2, 0.0418902501), (5, 0.1601566868), (10, 0.3356338067)])
def test_star(spark, m, want):
    occ = occ_of(spark, q=range(1, m + 1))
    moves = graph.transition(arcs_of(spark, STAR))
    assert measure.rho_exact(moves, nodes_of(spark, 11), occ).first()["rho_lo"] == pytest.approx(want, abs=1e-9)
    assert baselines.neighbour_share(arcs_of(spark, STAR), occ).first()["value"] == 0


def test_complete_graph_is_the_heuristic(spark):
    edges = graph.complete(nodes_of(spark, 9))
    moves = graph.transition(graph.symmetrize(edges))
    r = measure.rho_exact(moves, nodes_of(spark, 9), occ_of(spark, q=range(4))).first()
    assert r["rho_lo"] == pytest.approx(null_heuristic(9, 4), abs=1e-12) == pytest.approx(0.4869653344, abs=1e-9)


def test_small_graphs(spark):
    one = measure.rho_exact(graph.transition(arcs_of(spark, [(0, 1)])), nodes_of(spark, 2), occ_of(spark, q=(0, 1))).first()
    assert one["rho_lo"] == 1
    chain = graph.transition(arcs_of(spark, [(0, 1), (1, 2), (2, 3)], directed=True))
    occ = occ_of(spark, q=(0, 2))
    b = {r["start"]: (r["lo"], r["hi"]) for r in px.dht_iterative(chain, events.problems(occ), events.targets(occ), 4).collect()}
    assert b[0] == pytest.approx((DECAY, DECAY)) and b[2] == pytest.approx((0, 0))
    tri = graph.transition(arcs_of(spark, [(0, 1), (1, 2), (0, 2)]))
    occ = occ_of(spark, q=(0, 3))
    b = {r["start"]: (r["lo"], r["hi"]) for r in px.dht_iterative(tri, events.problems(occ), events.targets(occ), 20).collect()}
    assert b[3] == (0, 0) and b[0][0] == 0 and b[0][1] < 1e-8


def test_start_inside_set_is_zero(spark):
    moves = graph.transition(arcs_of(spark, [(0, 1)]))
    assert tuple(px.dht_iterative_one(moves, 1, [0, 1], 3).select("lo", "hi").first()) == (0, 0)


def test_nation_golden_values(spark, tiny):
    arcs = graph.symmetrize(graph.nation_ring(spark, tiny))
    nodes, moves, occ = graph.nation_nodes(spark, tiny), graph.transition(arcs), occ_of(spark, **SETS)
    assert arcs.count() == 148
    rho = {r["event"]: r["rho_lo"] for r in measure.rho_exact(moves, nodes, occ).collect()}
    assert rho == pytest.approx({"A": 0.567885, "B": 0.226733, "C": 0.048778}, abs=1e-6)
    b = {r["t"]: (r["lo"], r["hi"]) for r in px.dht_iterative(moves, occ.where("event = 'A' and node = 0").select(F.col("event").alias("set_id"), F.col("node").alias("start")), events.targets(occ), 4, every=True).collect()}
    want = {1: (0.6, 0.677389), 2: (0.636788, 0.656572), 3: (0.644457, 0.649823), 4: (0.645895, 0.647579)}
    for t, (lo, hi) in want.items():
        assert b[t] == pytest.approx((lo, hi), abs=1e-6)
        assert lo <= 0.6464227632 <= hi and hi - lo <= DECAY**t
    two = nulls.enumerated_moments(nulls.null_enumerate(moves, nodes, 2, sweeps=25), 2).first()
    assert two["sets"] == 300 and two["mean"] == pytest.approx(0.0610499633, abs=1e-8) and two["var_rho"] == pytest.approx(0.0065757758, abs=1e-8)
    # The crude bound one step later is the look-ahead bound.
    p, t = events.problems(occ), events.targets(occ)
    ahead = {(r["set_id"], r["start"]): r["hi"] for r in px.dht_iterative(moves, p, t, 2).collect()}
    crude = {(r["set_id"], r["start"]): r["hi"] for r in px.crude_bounds(moves, p, t, 3).collect()}
    assert all(crude[k] == pytest.approx(v, abs=1e-12) for k, v in ahead.items())


def test_sweeps_equal_dense(spark, tiny):
    moves = graph.transition(graph.symmetrize(graph.nation_ring(spark, tiny)))
    t = events.targets(occ_of(spark, **SETS))
    a = {(r["set_id"], r["node"]): r["h"] for r in px.dht_all_starts(moves, t).collect()}
    b = {(r["set_id"], r["node"]): r["h"] for r in px.dht_exact_dense(moves, graph.nation_nodes(spark, tiny), t).collect()}
    assert all(a.get(k, 0) == pytest.approx(v, abs=1e-10) for k, v in b.items()) and len(b) == 63
    with pytest.raises(ValueError):
        px.dht_exact_dense(moves, graph.nation_nodes(spark, tiny), t, limit=3)


def test_walks_agree_however_they_are_made(spark, tiny):
    arcs = graph.symmetrize(graph.nation_ring(spark, tiny))
    occ = occ_of(spark, **SETS)
    starts = events.problems(occ)
    paths = [{(r["start"], r["walk"]): r["path"] for r in p.collect()} for p in (px.walk_paths(graph.adjacency(arcs), starts, 20, 5), px.walk_paths(graph.adjacency(arcs, block=65_536), starts, 20, 5, cut_every=2), px.walk_paths_local(graph.adjacency(arcs), starts, 20, 5))]
    assert paths[0] == paths[1] == paths[2]
    exact = {(r["set_id"], r["node"]): r["h"] for r in px.dht_exact_dense(graph.transition(arcs), graph.nation_nodes(spark, tiny), events.targets(occ.where("node <> 0"))).collect()}
    p = starts.where("start = 0")
    long, short = (px.dht_walks(graph.adjacency(arcs), p, events.targets(occ), 2000, s, local=True).collect() for s in (12, 4))
    for a, b in zip(sorted(long, key=lambda r: r["set_id"]), sorted(short, key=lambda r: r["set_id"])):
        assert b["lo"] <= a["lo"] <= a["hi"] <= b["hi"] and a["hits"] + a["misses"] + a["dead"] == 2000
        assert a["hi"] - a["lo"] == pytest.approx(DECAY**12 * a["misses"] / 2000)
        assert abs((a["lo"] + a["hi"]) / 2 - exact[a["set_id"], 0]) < 4 * 0.5 / math.sqrt(2000)
    with pytest.raises(ValueError):
        px.dht_walks(graph.adjacency(arcs), p, events.targets(occ), 10, 0)


def test_node_mean_share_is_the_first_lower_bound(spark, tiny):
    arcs, occ = graph.symmetrize(graph.nation_ring(spark, tiny)), occ_of(spark, **SETS)
    share = {r["event"]: r["value"] for r in baselines.neighbour_share(arcs, occ, "node_mean").collect()}
    b = measure.rho(px.dht_iterative(graph.transition(arcs), events.problems(occ), events.targets(occ), 1), occ)
    assert share == pytest.approx({r["event"]: r["rho_lo"] for r in b.collect()})


def test_ties_over_ranges_equal_all_pairs(spark):
    """Long bounds that reach over many others, equal bounds, events without a score, one event and none."""
    draw = np.random.default_rng(3)
    lows = np.round(draw.uniform(0, 400, 300), 1)
    rows = [(f"e{i}", float(x), float(x + (90 if i == 7 else w))) for i, (x, w) in enumerate(zip(lows, np.round(draw.exponential(0.3, 300), 1)))]
    rows += [("n1", None, None), ("n2", None, None), ("same1", 500.0, 500.0), ("same2", 500.0, 500.0), ("alone", 900.0, 901.0)]
    z = spark.createDataFrame(rows, "event string, z_lo double, z_hi double").repartition(7)
    want = {e: lo is not None and any(f != e and a is not None and a <= hi and lo <= b for f, a, b in rows) for e, lo, hi in rows}
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        got = {r["event"]: r["tied"] for r in sc.find_ties(z).collect()}
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert got == want and want["same1"] and not want["alone"] and 0 < sum(want.values()) < len(want)
    assert sc.find_ties(z.where("event = 'alone'")).first()["tied"] is False and sc.find_ties(z.limit(0)).count() == 0


def test_sums_over_pairs_without_making_them(spark, tiny):
    arcs, occ = graph.symmetrize(graph.nation_ring(spark, tiny)), occ_of(spark, **SETS, one=[3])
    near = {(r["start"], r["node"]): r["dist"] for r in px.distances(arcs, occ.select(F.col("node").alias("start")), 2).collect()}
    far = {r["event"]: r["value"] for r in baselines.mean_distance(arcs, occ, 2).collect()}
    assert far == pytest.approx({e: np.mean([near.get((a, b), 3) for a in m for b in m if a != b]) for e, m in SETS.items()})
    score = spark.createDataFrame([(a, b, 1.0 / (1 + d)) for (a, b), d in near.items()], "start long, node long, score double")
    rho = {r["event"]: r["rho"] for r in measure.rho_pairwise(score, occ).collect()}
    held = {**SETS, "one": [3]}
    assert rho == pytest.approx({e: sum(1.0 / (1 + near[a, b]) for a in m for b in m if a != b and (a, b) in near) / len(m) for e, m in held.items()})


def test_dense_meets_only_components_that_hold_a_member(spark):
    """Two parts and a single node: each set has rows in its own part alone; the others have 0 or cannot reach it."""
    arcs = spark.createDataFrame([(0, 1, 1.0), (1, 0, 1.0), (5, 6, 1.0), (6, 5, 1.0)], "src long, dst long, weight double")
    nodes = spark.createDataFrame([(v,) for v in (0, 1, 5, 6, 9)], "node long")
    sets = spark.createDataFrame([("a", 0), ("b", 6), ("c", 9)], "set_id string, node long")
    assert {(r["set_id"], r["node"], r["h"]) for r in px.dht_exact_dense(graph.transition(arcs), nodes, sets).collect()} == {("a", 1, 1.0), ("b", 5, 1.0)}
    assert {(r["set_id"], r["node"], r["h"]) for r in px.hitting_time_exact(graph.transition(arcs), nodes, sets).collect()} == {("a", 1, 1.0), ("b", 5, 1.0)}


def test_scores_and_ties(spark):
    rho = spark.createDataFrame([("a", 3, 0.5, 0.6), ("b", 3, 0.55, 0.58), ("c", 3, 0.1, 0.2)], "event string, m long, rho_lo double, rho_hi double")
    bg = spark.createDataFrame([(3, 0.1, 0.3, 0.04)], "m long, mean_lo double, mean_hi double, var_rho double")
    z = sc.adjusted_score(rho, bg)
    assert {r["event"]: r["tied"] for r in sc.find_ties(z).collect()} == {"a": True, "b": True, "c": False}
    assert [r["event"] for r in sc.rank_events(z, 2).orderBy("rank").collect()] == ["b", "a"]
    flat = sc.adjusted_score(rho, bg.withColumn("var_rho", F.lit(0.0)))
    assert flat.where("z_lo is not null").count() == 0
    p = spark.createDataFrame([(0.0,), (1.6448536,), (-1.0,)], "z double").select(sc.normal_pvalue("z").alias("p")).collect()
    assert [r["p"] for r in p] == pytest.approx([0.5, 0.05, 0.841345], abs=1e-5)


def test_components_and_chains(spark):
    chain = [(k, k + 1) for k in range(200)] + [(1000, 999), (999, 998), (5, 5)]
    e = spark.createDataFrame([*chain, (None, 3)], "src long, dst long")
    got = {r["node"]: r["component"] for r in component_labels(e).collect()}
    assert got == {**{k: 0 for k in range(201)}, 998: 998, 999: 998, 1000: 998}
    assert component_labels(e.limit(0)).count() == 0


def test_graph_upkeep(spark):
    dirty = spark.createDataFrame([(1, 2, 1.0), (2, 1, 2.0), (3, 3, 1.0), (None, 1, 1.0), (2, 3, 0.0)], "src long, dst long, weight double")
    assert [tuple(r) for r in graph.canonical_edges(dirty).collect()] == [(1, 2, 2.0)]
    e = spark.createDataFrame([(a, b, 1.0) for a in range(60) for b in range(a + 1, 60)], "src long, dst long, weight double")
    some, more = ({tuple(r) for r in graph.drop_edges(e, p).select("src", "dst").collect()} for p in (0.6, 0.2))
    assert some < more and graph.drop_edges(e, 0.0).count() == e.count() and graph.drop_edges(e, 1.0).count() == 0
    hub = arcs_of(spark, [(0, k) for k in range(1, 11)])
    adj = graph.adjacency(hub, block=4)
    assert adj.where("node = 0").count() == 3 and adj.where("node = 0").first()["deg"] == 10
    ids = {r["name"]: r["node"] for r in graph.assign_ids(spark.createDataFrame([("x",), ("a",), ("x",)], "name string"), "name").collect()}
    assert ids == {"a": 0, "x": 1}


def test_random_sets_are_sets(spark):
    s = events.random_sets(nodes_of(spark, 50), 7, 30).groupBy("set_id").agg(F.countDistinct("node").alias("n"), F.max("r").alias("r")).collect()
    assert len(s) == 30 and all(r["n"] == 7 and r["r"] == 7 for r in s)
    everything = events.random_sets(nodes_of(spark, 5), 5, 2).count()
    assert everything == 10
    everything = events.random_sets(nodes_of(spark, 10), 6, 4)
    assert everything.groupBy("set_id").agg(F.countDistinct("node").alias("n")).where("n = 6").count() == 4


def test_cascade_edges(spark):
    arcs = arcs_of(spark, [(k, k + 1) for k in range(20)])
    first = spark.createDataFrame([(0,)], "node long")
    none = synth.cascade(arcs, first, 0.0, 5)
    assert none.count() == 1 and none.first()["died"]
    assert synth.cascade(arcs, first, 1.0, 5).count() == 6
    assert synth.random_expansion(nodes_of(spark, 21), first, 6).distinct().count() == 6


def test_interpolation_and_monotone_repair(spark):
    bg = spark.createDataFrame([(4, 0.3, 0.3, 0.4), (8, 0.2, 0.2, 0.8)], "m long, mean_lo double, mean_hi double, var_h double")
    got = {r["m"]: (r["mean_lo"], r["var_rho"]) for r in nulls.interpolate(bg, spark.createDataFrame([(2,), (6,), (9,)], "m long")).collect()}
    assert got[2] == pytest.approx((0.3, 0.2)) and got[6] == pytest.approx((0.25, 0.1)) and got[9] == pytest.approx((0.2, 0.8 / 9))
    assert [r["mean_lo"] for r in nulls.non_decreasing(bg).orderBy("m").collect()] == [0.3, 0.3]


def test_hubs_are_split_without_a_difference(spark, monkeypatch):
    pairs = [(0, k) for k in range(1, 30)] + [(k, k + 1) for k in range(1, 25)] + [(40, 41)]
    moves = graph.transition(arcs_of(spark, pairs))
    occ = occ_of(spark, a=(0, 5, 9, 29), b=(3, 4, 40), c=(7, 99))
    solve = lambda: {(r["set_id"], r["start"]): (r["lo"], r["hi"]) for r in px.dht_iterative(moves, events.problems(occ), events.targets(occ), 5).collect()}
    whole = solve()
    monkeypatch.setattr(px, "HUB", 4)
    assert px.split_hubs(moves)[1].count() >= 1
    for k, (lo, hi) in solve().items():
        assert whole[k] == pytest.approx((lo, hi), abs=1e-12)


def test_converged_problems_leave(spark):
    moves = graph.transition(arcs_of(spark, [*STAR, (20, 21)]))
    occ = occ_of(spark, q=range(1, 6), near=(20, 21), none=(1, 30))
    problems, targets = events.problems(occ), events.targets(occ)
    far = {(r["set_id"], r["start"]): r for r in px.dht_iterative(moves, problems, targets, 24, cut_every=6).collect()}
    got = {(r["set_id"], r["start"]): r for r in px.dht_iterative(moves, problems, targets, 24, cut_every=2, tol=1e-3).collect()}
    assert set(got) == set(far)
    for k, r in got.items():
        assert r["lo"] - 1e-9 <= far[k]["lo"] and far[k]["hi"] <= r["hi"] + 1e-9 and r["hi"] - r["lo"] <= 1e-3


@pytest.mark.parametrize("weighted", [False, True])
def test_walks_over_blocks_are_the_same_walks(spark, monkeypatch, weighted):
    e = [(0, k, float(1 + k % 3)) for k in range(1, 40)] + [(k, k + 1, 2.0) for k in range(1, 39)]
    arcs = graph.symmetrize(spark.createDataFrame(e, "src long, dst long, weight double"))
    starts = spark.createDataFrame([(0,), (7,), (39,), (77,)], "start long")
    walk = lambda adj: {(r["start"], r["walk"]): r["path"] for r in px.walk_paths(adj, starts, 20, 5, weighted=weighted).collect()}
    plain = walk(graph.adjacency(arcs, weighted))
    assert walk(graph.adjacency(arcs, weighted, block=4)) == plain
    monkeypatch.setattr(graph, "HUB_ARCS", 16)
    bucketed = graph.adjacency(arcs, weighted, block=4)
    assert bucketed.where("node = 0").count() == 10 and walk(bucketed) == plain
    if not weighted:
        assert {(r["start"], r["walk"]): r["path"] for r in px.walk_paths_local(bucketed, starts, 20, 5).collect()} == plain
        assert {(r["start"], r["walk"]): r["path"] for r in px.walk_paths_local(bucketed, starts, 20, 5, limit_bytes=8).collect()} == plain


def nation_moves(spark):
    return graph.transition(graph.symmetrize(graph.nation_ring(spark, "/root/testdata/sf0.001")))


def test_null_mean_over_sets_is_that_over_pairs(spark):
    """Every (node, rest) pair belongs to one set, so both means agree; and they grow with the size."""
    moves, nodes = nation_moves(spark), nodes_of(spark, 25)
    before = 0.0
    for m in (2, 3):
        sets = nulls.enumerated_moments(nulls.null_enumerate(moves, nodes, m), m).first()
        rests = nodes.select(F.array("node").alias("s")) if m == 2 else nodes.alias("a").join(nodes.withColumnRenamed("node", "b"), F.col("node") < F.col("b")).select(F.array("node", "b").alias("s"))
        named = rests.select(F.concat_ws(",", F.col("s").cast("array<string>")).alias("set_id"), F.explode("s").alias("node"))
        h = px.dht_all_starts(moves, named, sweeps=30)
        pairs = h.agg(F.sum("h")).first()[0] / (math.comb(25, m - 1) * (25 - m + 1))
        assert sets["sets"] == math.comb(25, m) and sets["mean"] == pytest.approx(pairs, abs=1e-9) and sets["mean"] > before
        before = sets["mean"]


def test_sampled_values_keep_their_error(spark):
    """Walk estimates leave the error of their number no more often than its chance says."""
    moves, occ = nation_moves(spark), occ_of(spark, **SETS)
    exact = {(r["set_id"], r["node"]): r["h"] for e in SETS for r in px.dht_all_starts(moves, events.targets(occ).where(F.col("set_id") == e)).collect()}
    arcs, outside = graph.symmetrize(graph.nation_ring(spark, "/root/testdata/sf0.001")), [(e, v) for e, v in exact]
    problems = spark.createDataFrame(outside, "set_id string, start long")
    eps, far, n = accuracy.walk_error(60, 0.05), 0, 0
    for seed in range(6):
        for r in px.dht_walks(graph.adjacency(arcs), problems, events.targets(occ), 60, 12, seed=seed, local=True).collect():
            n += 1
            far += not r["lo"] - eps <= exact[r["set_id"], r["start"]] <= r["hi"] + eps
    assert n > 300 and far / n <= 0.05


def test_confidence_is_joint(spark):
    rows = spark.createDataFrame([("a", 100, 20, 0.6, 0.7), ("b", 20, 20, 0.6, 0.7)], "event string, m long, starts_used long, rho_lo double, rho_hi double")
    for r in measure.with_confidence(rows, 600, 0.05).collect():
        k, slack = r["starts_used"], 0.6 - r["conf_lo"]
        own = math.sqrt(math.log(2 / (1 - 0.95**0.5)) / (2 * k)) if k < r["m"] else 0.0
        delta = 2 * math.exp(-2 * 600 * (slack - own) ** 2)
        held = (1 - delta) ** k * (1 - 2 * math.exp(-2 * k * own * own) if own else 1)
        assert held == pytest.approx(0.95, abs=1e-9)
    assert accuracy.sets_needed(0.1, 1e-4, 0.05) == accuracy.starts_needed(0.1, 1e-4, 0.05) == 211


def test_ranks_and_places(spark):
    import pandas as pd

    values = [(f"e{k}", float(k * 37 % 11), float(k * k % 7)) for k in range(60)] + [("none", None, 1.0)]
    d = spark.createDataFrame(values, "event string, a double, b double").repartition(5)
    p = pd.DataFrame([v[1:] for v in values if v[1] is not None], columns=["a", "b"])
    assert baselines.spearman(d, "a", "b").first()["spearman"] == pytest.approx(p.a.rank().corr(p.b.rank()), abs=1e-12)
    at = {r["event"]: r["at"] for r in numbered(d, "at", "event").collect()}
    assert [e for e, _ in sorted(at.items(), key=lambda x: x[1])] == sorted(at) and set(at.values()) == set(range(61))
    assert numbered(d.limit(0), "at", "event").count() == 0


def test_truncated_hitting_time_two_ways(spark):
    arcs = arcs_of(spark, [*STAR, (1, 2)])
    occ = occ_of(spark, q=(1, 4, 7), none=(3, 50))
    p, t = events.problems(occ), events.targets(occ)
    sure = {(r["set_id"], r["start"]): r["steps"] for r in px.hitting_time_truncated_iterative(graph.transition(arcs), p, t, 6).collect()}
    drawn = {(r["set_id"], r["start"]): r["steps"] for r in px.hitting_time_truncated(graph.adjacency(arcs), p, t, 6, 2000).collect()}
    assert sure["none", 3] == 6 and all(drawn[k] == pytest.approx(v, abs=0.15) for k, v in sure.items())


def test_katz_refuses_a_large_beta(spark):
    arcs = arcs_of(spark, STAR)
    starts = spark.createDataFrame([(0,)], "start long")
    assert px.katz(arcs, starts, 0.3, 2).count() > 0
    with pytest.raises(ValueError):
        px.katz(arcs, starts, 0.35, 2)
