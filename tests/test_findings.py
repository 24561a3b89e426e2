"""What reviewers found: each test failed before its finding was settled."""

import numpy as np
from pyspark.sql import functions as F

import __spark_entry__ as entry
from netcorr.functions.accuracy import walks_needed
from netcorr.operators import beside, events, graph, measure, score
from netcorr.operators import proximity as px
from netcorr.operators.components import component_labels
from netcorr.streaming import arrivals


def test_equal_events_tie_whatever_the_order_of_rows(spark):
    """the same values in another order gave another sum, so the order of ties was left to chance."""
    values = [0.1, 0.2, 0.3]
    rows = [("a", k, v, v) for k, v in enumerate(values)] + [("b", k, v, v) for k, v in enumerate(reversed(values))]
    bounds = spark.createDataFrame(rows, "set_id string, start long, lo double, hi double").coalesce(1)
    occ = bounds.select(F.col("set_id").alias("event"), F.col("start").alias("node"))
    got = {r["event"]: (r["rho_lo"], r["rho_hi"]) for r in measure.rho(bounds, occ).collect()}
    assert got["a"] == got["b"]


def _rows(df, places=12):
    return sorted(tuple(round(x, places) if isinstance(x, float) else str(x) for x in r) for r in df.collect())


def test_separate_groups_are_solved_without_their_edges(spark):
    """iteration and walks over groups equal those over the edges, which are never made."""
    held = {"a": (0, 1, 2, 3, 4), "b": (5, 6), "c": (9,)}
    df = spark.createDataFrame([(g, v) for g, vs in held.items() for v in vs] + [("a", 1), (None, 2), ("b", None)], "g string, v long")
    groups = graph.cliques(df, "g", "v")
    assert groups.count() == 8
    arcs = graph.symmetrize(graph.edges_from_groups(df, "g", "v"))
    problems = spark.createDataFrame([("q", v) for v in (0, 1, 5, 9, 77)] + [("r", 5), ("none", 0), ("all", 2)], "set_id string, start long")
    targets = spark.createDataFrame([("q", 1), ("q", 4), ("q", 77), ("r", 6), ("r", None), *[("all", k) for k in range(5)]], "set_id string, node long")
    for t in (1, 3):
        want = px.dht_iterative(graph.transition(arcs), problems, targets, t).select("set_id", "start", "lo", "hi")
        assert _rows(px.dht_iterative_cliques(groups, problems, targets, t)) == _rows(want)
    columns = ["set_id", "start", "walks", "hits", "misses", "dead", "hit_at", "lo", "hi"]
    want = px.dht_walks(graph.adjacency(arcs), problems, targets, 40, 5).select(*columns)
    assert _rows(px.dht_walks_cliques(groups, problems, targets, 40, 5).select(*columns)) == _rows(want)
    assert graph.cliques(df.unionByName(spark.createDataFrame([("b", 0)], df.schema)), "g", "v") is None


def test_pairs_of_large_groups_are_spread(spark, monkeypatch):
    """members are few where their pairs are not, and one task made them all."""
    df = spark.range(60).select(F.when(F.col("id") < 50, "a").otherwise("b").alias("g"), F.col("id").alias("v"))
    want = _rows(graph.edges_from_groups(df, "g", "v"))
    monkeypatch.setattr(graph, "PAIRS_A_TASK", 100)
    e = graph.edges_from_groups(df, "g", "v")
    assert _rows(e) == want and len(want) == 50 * 49 // 2 + 10 * 9 // 2
    assert e.groupBy(F.spark_partition_id()).count().count() > 4


def test_pairs_of_separate_groups_are_not_counted(spark):
    """pairs that cannot repeat were shuffled to be counted."""
    df = spark.createDataFrame([("a", 1), ("a", 2), ("a", 2), ("a", 3), ("b", 4), ("b", 5)], "g string, v long")
    e = graph.edges_from_groups(df, "g", "v")
    assert sorted(map(tuple, e.collect())) == [(1, 2, 1.0), (1, 3, 1.0), (2, 3, 1.0), (4, 5, 1.0)]
    assert "count(1)" not in e._jdf.queryExecution().optimizedPlan().toString()
    twice = df.unionByName(spark.createDataFrame([("b", 1), ("b", 2)], df.schema))
    assert (1, 2, 2.0) in [tuple(r) for r in graph.edges_from_groups(twice, "g", "v").collect()]


def test_components_of_groups_need_no_pairs(spark):
    """components were found over all pairs of a site's pages."""
    df = spark.createDataFrame([("a", 3), ("a", 1), ("a", 2), ("b", 2), ("b", 7), ("c", 9), (None, 4), ("d", None)], "g string, v long")
    stars = graph.stars_from_groups(df, "g", "v")
    assert sorted(map(tuple, stars.collect())) == [(1, 2), (1, 3), (2, 7)]
    assert _rows(component_labels(stars)) == _rows(component_labels(graph.edges_from_groups(df, "g", "v")))


def test_made_up_rows_come_from_a_table(spark, tiny):
    """these queries read no table."""
    for name in ("sample_size_starts", "sample_size_walks", "udtf_size_grid"):
        df = entry.queries()[name](spark, tiny)
        assert any("lineitem.parquet" in f for f in df.inputFiles()) and df.count() > 5
    lines = spark.read.parquet(f"{tiny}/lineitem.parquet").where("l_discount > 0 and l_tax > 0").count()
    got = entry.queries()["sample_size_walks"](spark, tiny).collect()
    assert sum(r["lines"] for r in got) == lines and all(r["walks"] == walks_needed(r["eps"], r["delta"]) for r in got)


def test_streamed_rows_stay_off_the_driver(spark, tiny):
    """what a stream gave was held in the driver's memory."""
    from netcorr import workloads

    spans = workloads._run_stream(arrivals.sessions(workloads._stream(spark, tiny)), "complete")
    assert spans.inputFiles() and all("/rows/batch=" in f for f in spans.inputFiles())
    assert spans.agg(F.sum("n")).first()[0] == spark.read.parquet(f"{tiny}/events.parquet").count()


def test_stars_are_solved_without_their_leaves(spark):
    """every start's mass was spread over all leaves of the hub."""
    edges = spark.createDataFrame([(-1, k, 1.0) for k in range(6)] + [(-2, 10, 1.0), (-2, 11, 1.0), (-3, 20, 1.0)], "src long, dst long, weight double")
    sets = {"all": [*range(6)], "even": [0, 2, 4, 10], "hub": [-1, 1, 20], "both": [-2, -3, 20]}
    targets = spark.createDataFrame([(s, v) for s, vs in sets.items() for v in vs], "set_id string, node long")
    starts = [-1, -2, -3, 0, 1, 5, 10, 11, 20, 99]
    problems = spark.createDataFrame([(s, v) for s in sets for v in starts], "set_id string, start long")
    moves = graph.transition(graph.symmetrize(edges))
    for t in (1, 4):
        want = px.dht_iterative(moves, problems, targets, t).select("set_id", "start", "lo", "hi")
        assert _rows(px.dht_iterative_stars(edges, problems, targets, t)) == _rows(want)


def test_nearest_of_blocks_equal_a_search(spark, monkeypatch):
    """F16: every product was an interpreted loop; blocks of products keep ties, copies and zero vectors as they were."""
    draw = np.random.default_rng(3)
    v = draw.normal(size=(120, 8))
    v[7], v[30], v[31], v[90] = v[6], 0, v[6] * 2, v[6] * (1 + 1e-12)
    rows = [(k, [float(x) for x in y]) for k, y in enumerate(v)] + [(500, None), (501, [1.0, None] + [0.0] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    held = [k for k in range(120) if k != 30]
    sim = {(a, b): round(float(v[a] @ v[b] / np.linalg.norm(v[a]) / np.linalg.norm(v[b])), 9) for a in held for b in held if a != b}
    want = sorted((a, b) for a in held for b in sorted((x for x in held if x != a), key=lambda x: (-sim[a, x], x))[:5])
    monkeypatch.setattr(graph, "KNN_BLOCK", 20)
    got = graph.edges_from_knn(df, "vec_id", "embedding", 5)
    assert sorted((r["src"], r["dst"]) for r in got.collect()) == want
    a = df.limit(120).toPandas()
    a = a.rename(columns={"vec_id": "id", "embedding": "v"})
    few = graph._nearest(a, a, 5, rows=7, columns=16)
    assert sorted(zip(few["id"], few["to"])) == want


def test_hits_are_counted_by_start(spark, monkeypatch):
    """A row was made for every problem and step of its start's walks."""
    draw = np.random.default_rng(5)
    arcs = [(-1, 2), (2, -1), (2, 3), (3, 2), (3, 4), (7, 8), (8, 9), (9, 8), (9, 7), (30, 31), (31, 30)]
    arcs = spark.createDataFrame([(a, b, 1.0) for a, b in arcs], "src long, dst long, weight double")
    nodes = [-1, 2, 3, 4, 7, 8, 9, 30, 31, 77]
    sets = {f"s{k}": sorted({int(x) for x in draw.choice(nodes, 4)}) for k in range(25)} | {"none": []}
    targets = spark.createDataFrame([(s, v) for s, vs in sets.items() for v in vs] + [("s0", None)], "set_id string, node long")
    problems = spark.createDataFrame([(s, v) for s in sets for v in nodes], "set_id string, start long")
    adj = graph.adjacency(arcs)
    columns = ["set_id", "start", "walks", "hits", "misses", "dead", "hit_at"]
    want = px.hit_histogram(px.first_hits(px.walk_paths(adj, problems, 30, 5), problems, targets), 5).select(*columns)
    assert want.where("dead > 0 and hits > 0").count() and want.where("misses > 0").count()

    def both():
        monkeypatch.setattr(px, "CELLS", 600)
        for got in (px.hit_counts_local(adj, problems, targets, 30, 5), px.hit_counts(px.walk_paths(adj, problems, 30, 5), problems, targets, 30, 5)):
            assert _rows(got.select(*columns)) == _rows(want)

    both()
    # Sets of one code are told apart.
    monkeypatch.setattr(px, "_code", lambda name: F.pmod(F.xxhash64(name), F.lit(20)).cast("int"))
    both()


def test_groups_of_one_are_not_read_again(spark):
    """the whole table was shuffled again for each question about its groups."""
    df = spark.createDataFrame([("a", 1), ("a", 2), ("a", 2), ("b", 4), ("b", 4), ("c", 5), (None, 5), ("c", None)], "g string, v long")
    e = graph.edges_from_groups(df, "g", "v")
    assert sorted(map(tuple, e.collect())) == [(1, 2, 1.0)]
    assert e.inputFiles() and spark.read.parquet(*e.inputFiles()).count() == 2


def test_components_are_walked_in_one_place(spark, monkeypatch):
    """The sets of a start travelled with every node that it reached."""
    draw = np.random.default_rng(8)
    ends = sorted({(int(a), int(b)) for a, b in draw.integers(0, 40, (45, 2)) if a != b} | {(90, 91)})
    arcs = graph.symmetrize(graph.canonical_edges(spark.createDataFrame(ends, "src long, dst long")))
    targets = spark.createDataFrame([(f"s{k}", int(v)) for k in range(12) for v in draw.choice(45, 1 + k)], "set_id string, node long")
    problems = targets.withColumnRenamed("node", "start").where("start % 3 > 0")
    adj = graph.adjacency(arcs)
    columns = ["set_id", "start", "walks", "hits", "misses", "dead", "hit_at"]
    want = _rows(px.hit_histogram(px.first_hits(px.walk_paths(adj, problems, 20, 4), problems, targets), 4).select(*columns))

    def kept(df, label="table"):
        assert label not in ("reached", "problems", "paths")
        return df

    monkeypatch.setattr(px, "stored", kept)
    for few, cells in ((64, 1 << 20), (3, 200)):
        monkeypatch.setattr(beside, "FEW", few)
        monkeypatch.setattr(beside, "CELLS", cells)
        assert _rows(px.hit_counts_local(adj, problems, targets, 20, 4).select(*columns)) == want


def _line_groups():
    draw = np.random.default_rng(4)
    rows = sorted({(f"g{g}", int(v)) for g in range(14) for v in draw.choice(40, 2 + g // 3)} | {("alone", 77)})
    # Copies: documents of the same groups.
    return rows + [(g, v + 100) for g, v in rows if v < 6]


def test_groups_are_iterated_without_edges(spark):
    """every document's mass was pushed over all edges between documents."""
    df = spark.createDataFrame(_line_groups(), "g string, v long")
    lists = beside.Groups(*graph.groups_beside(df, "g", "v"), cores=3)
    nodes = sorted({v for _, v in _line_groups()})
    targets = spark.createDataFrame([(f"s{k}", v) for k in range(4) for v in nodes[k :: k + 2]], "set_id string, node long")
    problems = spark.createDataFrame([(f"s{k}", v) for k in range(4) for v in [*nodes[::3], 999]], "set_id string, start long")
    moves = graph.transition(graph.symmetrize(graph.edges_from_groups(df, "g", "v")))
    want = px.dht_iterative(moves, problems, targets, 3).select("set_id", "start", "lo", "hi")
    assert _rows(beside.dht_iterative(spark, lists, problems, targets, 3)) == _rows(want)


def test_groups_are_walked_without_edges(spark):
    """walkers carried the neighbours of every node they stood on."""
    df = spark.createDataFrame(_line_groups(), "g string, v long")
    members, edges = graph.groups_beside(df, "g", "v"), graph.edges_from_groups(df, "g", "v")
    for p in (0.0, 0.4):
        left = graph.symmetrize(graph.drop_edges(edges, p)).orderBy("src", "dst").toPandas()
        plain = beside.Lists(left["src"].to_numpy(), left["dst"].to_numpy(), 3)
        groups = beside.Groups(*members, cores=3, removed=int(p * 2**32))
        ids = plain.ids
        a, b = plain.paths(np.arange(len(ids)), 9, 5, 42), groups.paths(np.searchsorted(groups.ids, ids), 9, 5, 42)
        assert (np.where(a < 0, -1, ids[a]) == np.where(b < 0, -1, groups.ids[b])).all()


def test_lines_are_brought_together_by_part(spark, tiny):
    """Lines were shuffled again for purchases, members, the network's groups and their sizes."""
    load = lambda name: spark.read.parquet(f"{tiny}/{name}.parquet")
    lines = load("lineitem").join(load("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    plain = events.occurrences(lines, "l_partkey", "o_custkey", "o_orderdate")
    rows = graph.bought(spark, tiny, dates=True, starts=5)
    got = events.purchases(spark, tiny, rows=rows)
    assert _rows(got.drop("picked")) == _rows(plain)
    assert _rows(got.where("picked").select("event", "node")) == _rows(events.sample_starts(plain, 5))
    edges = _rows(graph.edges_from_groups(lines, ["l_partkey", "l_suppkey"], "o_custkey"))
    assert edges and _rows(graph.co_purchase(spark, tiny, rows)) == edges and _rows(graph.co_purchase(spark, tiny)) == edges


def test_starts_in_separate_groups_are_walked_once(spark, tiny):
    """a start was walked again for every set it is in."""
    from netcorr import workloads

    lists = workloads._segment_network(spark, tiny)["lists"]
    occ = events.purchases(spark, tiny).where("event < '15'")
    problems, targets = events.problems(occ.where("node % 3 = 0")), events.targets(occ)
    columns = ["set_id", "start", "walks", "hits", "misses", "dead", "hit_at"]
    want = px.dht_walks_cliques(graph.segment_cliques(spark, tiny), problems, targets, 20, 4).select(*columns)
    assert want.where("hits > 0").count() and _rows(beside.hit_counts(spark, lists, problems, targets, 20, 4).select(*columns)) == _rows(want)


def test_periods_of_a_set_are_not_made_for_every_member(spark):
    """members had a row for each period from their own on, and what walks met was copied to all later ones."""
    draw = np.random.default_rng(6)
    ends = sorted({(int(a), int(b)) for a, b in draw.integers(0, 30, (36, 2)) if a != b} | {(90, 91)})
    adj = graph.adjacency(graph.symmetrize(graph.canonical_edges(spark.createDataFrame(ends, "src long, dst long"))))
    rows = [(f"s{k}", int(v), f"{2000 + int(draw.integers(0, 3))}-{int(draw.integers(1, 13)):02d}-{int(draw.integers(1, 29)):02d}") for k in range(7) for v in draw.choice(34, 2 + 2 * k, replace=False)]
    occ = spark.createDataFrame([*rows, ("s0", 77, None)], "event string, node long, t string").select("event", "node", F.to_timestamp("t").alias("first_ts"))
    background = spark.createDataFrame([(2, 0.1, 0.2, 0.3), (9, 0.2, 0.4, 0.1)], "m long, mean_lo double, mean_hi double, var_h double")
    index = px.walk_paths_local(adj, occ.select(F.col("node").alias("start")), 12, 5)
    for few in (64, 2):
        beside_few, beside.FEW = beside.FEW, few
        for step in ("year", "quarter", "month"):
            want = score.score_evolution(index, occ, 5, step, background=background)
            got = score.score_evolution_beside(adj, occ, 12, 5, step, background=background).select(*want.columns)
            assert _rows(got) == _rows(want) and want.where("rho_lo > 0").count()
        beside.FEW = beside_few


def test_sessions_meet_without_sending_their_pairs(spark):
    """overlaps, and then edges, were sent by key and written on the way."""
    draw = np.random.default_rng(9)
    rows = [(int(u), int(b), int(b + n)) for u, b, n in zip(draw.choice([-(1 << 40), *range(-3, 30), 1 << 50], 260), draw.integers(0, 400, 260), draw.choice([0, 1, 7, 90], 260))]
    rows += [(5, k, k + 1) for k in range(0, 400, 2)] + [(99, 0, 400), (98, 1000, 1001), (None, 3, 9), (4, None, 9), (4, 3, None)]
    spans = spark.createDataFrame(rows, "user_id long, b long, e long").select("user_id", F.timestamp_micros("b").alias("started"), F.timestamp_micros("e").alias("ended"))
    whole = [r for r in rows if None not in r]
    want: dict = {}
    for u, b, e in whole:
        for v, c, f in whole:
            if u < v and b < f and c < e:
                want[u, v] = want.get((u, v), 0.0) + 1.0
    for cuts in ({}, {"block": 40}, {"block": 40, "at_once": 25}, {"block": 1, "at_once": 1}):
        got = arrivals.session_edges(spans, **cuts)
        assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()
        got = [tuple(r) for r in got.collect()]
        assert len(got) == len(want) and {(u, v): w for u, v, w in got} == want
    none = arrivals.session_edges(spans.where("user_id is null"))
    assert none.count() == 0 and dict(none.dtypes) == {"src": "bigint", "dst": "bigint", "weight": "double"}
