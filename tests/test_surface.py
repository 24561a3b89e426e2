"""Walks over groups, time joins, Python functions, and streams beside static tables and late rows."""

import random

import pytest
from pyspark.sql import functions as F

from netcorr.functions.accuracy import walk_error
from netcorr.functions.python_functions import kendall_tau
from netcorr.operators import events, graph, temporal
from netcorr.operators import proximity as px
from netcorr.sources import tables
from netcorr.streaming import arrivals


def test_walks_over_groups_follow_the_projection(spark):
    """Groups that overlap, one of one member, one that repeats: the walk is that of the weighted edges."""
    held = {"a": (0, 1, 2, 3), "b": (2, 3), "c": (3, 4, 5), "d": (9,), "e": (6, 7)}
    rows = [(g, v) for g, vs in held.items() for v in vs] + [("a", 1), (None, 2), ("b", None)]
    df = spark.createDataFrame(rows, "g string, v long")
    groups, members = graph.projection(df, "g", "v")
    assert members.count() == sum(len(v) for v in held.values() if len(v) > 1)
    problems = spark.createDataFrame([("q", v) for v in (0, 1, 2, 6, 9)], "set_id string, start long")
    targets = spark.createDataFrame([("q", 4), ("q", 5)], "set_id string, node long")
    moves = graph.transition(graph.symmetrize(graph.edges_from_groups(df, "g", "v")), weighted=True)
    nodes = spark.range(10).select(F.col("id").alias("node"))
    exact = {r["node"]: r["h"] for r in px.dht_exact_dense(moves, nodes, targets).collect()}
    got = {r["start"]: r for r in px.dht_walks_projected(groups, members, problems, targets, 4000, 8).collect()}
    for v, r in got.items():
        assert r["lo"] - walk_error(4000, 1e-4) <= exact.get(v, 0) <= r["hi"] + walk_error(4000, 1e-4)
    assert got[9]["dead"] == 4000 and got[6]["hits"] == 0 and 0 < exact[0] < exact[2]
    # Blocks of three members and groups: the same walks.
    small = px.walk_paths_projected(*graph.projection(df, "g", "v", block=3), problems, 50, 4)
    whole = px.walk_paths_projected(groups, members, problems, 50, 4)
    assert {tuple(map(str, r)) for r in small.collect()} == {tuple(map(str, r)) for r in whole.collect()}


def test_rows_of_a_projection_are_memberships(spark):
    one = spark.range(3000).select(F.lit("all").alias("g"), F.col("id").alias("v"))
    groups, members = graph.projection(one, "g", "v", block=500)
    assert members.count() == 3000 and groups.count() == 3000
    paths = px.walk_paths_projected(groups, members, spark.range(20).select(F.col("id").alias("start")), 5, 2).collect()
    assert len(paths) == 100 and all(p["path"][0] != p["start"] and p["path"][0] != p["path"][1] for p in paths)


def test_membership_variants_agree(spark, monkeypatch):
    paths = spark.createDataFrame([(1, 0, [2, 3, 1, 4]), (1, 1, []), (2, 0, [1, 9]), (3, 0, [7])], "start long, walk long, path array<long>")
    problems = spark.createDataFrame([("q", 1), ("q", 2), ("r", 1), ("none", 3)], "set_id string, start long")
    targets = spark.createDataFrame([("q", 1), ("q", 4), ("r", 3), ("r", None)], "set_id string, node long")
    found = lambda how: sorted(tuple(map(str, r)) for r in px.first_hits(paths, problems, targets, how).collect())
    want = found("join")
    assert ("q", "1", "0", "4", "4") in want and ("none", "3", "0", "None", "1") in want
    assert found("broadcast") == want and found("array") == want
    monkeypatch.setattr(px, "ARRAY_MEMBERS", 1)
    monkeypatch.setattr(px, "BROADCAST_TARGETS", 1)
    assert found("broadcast") == want and found("array") == want
    with pytest.raises(ValueError):
        px.first_hits(paths, problems, targets, "guess")


def test_asof_join_equals_a_search(spark):
    draw = random.Random(5)
    right = [(draw.choice("ab"), draw.randrange(4000), k) for k in range(60)] + [("a", 2000, 98), ("a", 2000, 99), ("b", None, 1), (None, 5, 1)]
    left = [(k, draw.choice("abc"), draw.randrange(4200)) for k in range(300)] + [(300, None, 7), (301, "a", None), (302, "a", 2000), (302, "a", 2000)]
    stamp = lambda c: F.timestamp_seconds(c).alias(c)
    l = spark.createDataFrame(left, "id long, k string, at long").select("id", "k", stamp("at"))
    r = spark.createDataFrame(right, "k string, since long, v long").select("k", stamp("since"), "v")

    def latest(k, at):
        fit = [(s, v) for kk, s, v in right if kk == k and k is not None and s is not None and at is not None and s <= at]
        return max(fit)[1] if fit else None

    want = sorted((i, str(latest(k, at))) for i, k, at in left)
    for width in (100, 100_000):
        got = sorted((x["id"], str(x["v"])) for x in temporal.asof_join(l, r, "k", "at", "since", ["v"], width).collect())
        assert got == want
    assert temporal.asof_join(l, r.limit(0), "k", "at", "since", ["v"]).where("v is not null").count() == 0
    assert temporal.asof_join(l.limit(0), r, "k", "at", "since", ["v"]).count() == 0


def test_kendall_tau(spark):
    df = spark.createDataFrame([("up", float(k), float(k * k)) for k in range(6)] + [("down", float(k), -float(k)) for k in range(6)] + [("flat", float(k), 1.0) for k in range(3)] + [("tied", 1.0, 1.0), ("tied", 2.0, 1.0), ("tied", 3.0, 2.0), ("tied", None, 5.0)], "g string, a double, b double")
    tau = {r["g"]: r["t"] for r in df.groupBy("g").agg(kendall_tau("a", "b").alias("t")).collect()}
    assert tau["up"] == 1 and tau["down"] == -1 and tau["flat"] is None and tau["tied"] == pytest.approx(2 / 6**0.5)


def test_late_rows_are_counted_and_filled_in(spark, tiny, tmp_path):
    e = tables.load(spark, tiny, "events").where("event_type = 'purchase'")
    late = F.dayofmonth("ts") < 4
    folder = str(tmp_path / "in")
    e.where(~late).coalesce(1).write.mode("append").parquet(folder)
    source = tables.event_stream(spark, folder)
    point = str(tmp_path / "point")

    def run():
        q = arrivals.tumbling_counts(arrivals.occurrences_of(source), late="1 day").writeStream.format("noop").outputMode("append").option("checkpointLocation", point).trigger(availableNow=True).start()
        q.awaitTermination()
        return arrivals.late_rows(q)

    assert run() == 0
    e.where(late).coalesce(1).write.mode("append").parquet(folder)
    n = arrivals.occurrences_of(e.where(late)).count()
    # Counted after the partial sums of a batch, so late rows of one window and event count once.
    assert 0 < run() <= n

    index = px.walk_paths_local(graph.adjacency(graph.symmetrize(graph.same_moment(spark, tiny, 3600))), e.select(F.col("user_id").alias("start")), 8, 4).cache()
    store = str(tmp_path / "store")
    step = arrivals.rescoring_batch(index, store, 4)
    step(arrivals.occurrences_of(e.where(~late)), 0)
    before = spark.read.parquet(f"{store}/scores").count()
    assert arrivals.backfill(arrivals.occurrences_of(e), store, step) == arrivals.occurrences_of(e.where(late)).distinct().count()
    assert arrivals.backfill(arrivals.occurrences_of(e), store, step) == 0
    new = spark.read.parquet(f"{store}/scores").where("batch = 1")
    assert {r["event"] for r in new.collect()} == {r["event"] for r in arrivals.occurrences_of(e.where(late)).select("event").distinct().collect()} and before > 0
    want = {r["event"]: r["m"] for r in events.event_sizes(events.props(spark, tiny)).collect()}
    assert {r["event"]: r["m"] for r in arrivals.latest_scores(spark, store).collect()} == want


def test_static_nodes_beside_arrivals(spark):
    occ = spark.createDataFrame([("e", 1), ("e", 2)], "event string, node long")
    known = spark.createDataFrame([(1, 5)], "node long, deg long")
    assert {(r["node"], r["deg"]) for r in arrivals.with_static(occ, known).collect()} == {(1, 5), (2, None)}
