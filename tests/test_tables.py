import collections
import re

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from netcorr import workloads
from netcorr.operators import events, graph
from netcorr.operators import proximity as px
from netcorr.operators import score as sc
from netcorr.sources import tables
from netcorr.streaming import arrivals


def test_entry_has_rows(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) == 5 and all(r["z_lo"] > 0 for r in rows)


def test_every_oracle_belongs_to_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv", "tsv"])
def test_edges_survive_a_format(spark, tmp_path, fmt):
    e = spark.createDataFrame([("g", 1, 2, 0.5)], "graph_id string, src long, dst long, weight double")
    path = str(tmp_path / fmt)
    if fmt in ("csv", "tsv"):
        e.write.options(header=True, sep="\t" if fmt == "tsv" else ",").csv(path)
    else:
        tables.write_table(e, path, fmt)
    assert [tuple(r) for r in tables.read_edges(spark, path, fmt).collect()] == [("g", 1, 2, 0.5)]


def test_bucketed_tables_join_without_an_exchange(spark):
    a = spark.range(1000).select(F.col("id").alias("node"), (F.col("id") * 2).alias("x"))
    spark.sql("DROP TABLE IF EXISTS bucket_a")
    spark.sql("DROP TABLE IF EXISTS bucket_b")
    left, right = tables.save_bucketed(a, "bucket_a", buckets=4), tables.save_bucketed(a, "bucket_b", buckets=4)
    plan = left.hint("merge").join(right, "node")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan


def test_filters_and_columns_reach_the_scan(spark, tiny):
    plan = graph.co_order(spark, tiny, returned=True)._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(l_returnflag,R)" in plan and "l_extendedprice" not in plan


def test_snapshots_grow(spark, tiny):
    occ = events.purchases(spark, tiny).where("event = '7'")
    m = [r["m"] for r in sc.snapshots(occ, "year").groupBy("period").agg(F.count("*").alias("m")).orderBy("period").collect()]
    assert m == sorted(m) and m[-1] == occ.count()


def test_streams(spark, tiny, tmp_path):
    e = tables.load(spark, tiny, "events")
    parts = str(tmp_path / "in")
    e.where("event_id % 2 = 0").coalesce(1).write.mode("append").parquet(parts)
    e.where("event_id % 2 = 1").coalesce(1).write.mode("append").parquet(parts)
    occ = arrivals.occurrences_of(tables.event_stream(spark, parts))

    def run(df, name, mode):
        q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table(name)

    want = {(r["event"], r["node"]): r["first_ts"] for r in events.props(spark, tiny).collect()}
    got = run(arrivals.first_occurrences(occ), "firsts", "complete").collect()
    assert {(r["event"], r["node"]): r["first_ts"] for r in got} == want
    once = run(arrivals.memberships(occ), "members", "append")
    assert {(r["event"], r["node"]) for r in once.collect()} == set(want)
    sizes = run(arrivals.running_sizes(occ), "sizes", "update").groupBy("event").agg(F.max("m").alias("m"))
    assert {r["event"]: r["m"] for r in sizes.collect()} == {r["event"]: r["m"] for r in events.event_sizes(events.props(spark, tiny)).collect()}
    follow = run(arrivals.view_then_purchase(tables.event_stream(spark, parts)), "follow", "append").count()
    v, p = e.where("event_type = 'view'"), e.where("event_type = 'purchase'")
    batch = v.alias("v").join(p.alias("p"), F.expr("v.user_id = p.user_id and p.ts >= v.ts and p.ts <= v.ts + interval 1 hour")).count()
    assert follow == batch


def test_replayed_batches_change_nothing(spark, tiny, tmp_path):
    occ = events.props(spark, tiny)
    arcs = graph.symmetrize(graph.same_moment(spark, tiny, 3600))
    index = px.walk_paths_local(graph.adjacency(arcs), occ.select(F.col("node").alias("start")), 8, 4).cache()
    step = arrivals.rescoring_batch(index, str(tmp_path / "s"), 4)
    rows = occ.select("event", "node", F.col("first_ts").alias("ts"))
    half = F.pmod(F.col("node"), F.lit(2)) == 0
    for k, part in ((0, rows.where(half)), (1, rows.where(~half)), (1, rows.where(~half))):
        step(part, k)
    got = {r["event"]: (r["m"], round(r["rho_lo"], 12)) for r in arrivals.latest_scores(spark, str(tmp_path / "s")).collect()}
    whole = px.dht_from_index(index, occ, 4).groupBy("set_id").agg(F.count("*").alias("m"), F.avg("lo").alias("lo"))
    want = {r["set_id"]: (r["m"], round(r["lo"], 12)) for r in whole.collect()}
    touched = {e for e in want if got[e][0] == want[e][0]}
    assert touched and all(got[e] == want[e] for e in touched)


def test_all_purchased_parts_are_scored(spark, tiny):
    occ = events.purchases(spark, tiny)
    size = {r["event"]: r["m"] for r in occ.groupBy("event").agg(F.count("*").alias("m")).collect()}
    assert max(map(int, size)) > 40
    every = {r["event"]: r for r in workloads._scores(workloads._purchase_scores(spark, tiny)).collect()}
    assert {e: r["m"] for e, r in every.items()} == size
    few = occ.where("cast(event as bigint) <= 10")
    alone = sc.score_events(graph.customer_nodes(spark, tiny), graph.symmetrize(graph.co_purchase(spark, tiny)), few, grid=[20, 40], method="local_walks", **workloads._LIGHT)
    for r in workloads._scores(alone).collect():
        assert r["rho_lo"] == pytest.approx(every[r["event"]]["rho_lo"], abs=1e-8) and r["e_rho"] == pytest.approx(every[r["event"]]["e_rho"], abs=1e-8)


def test_queries_cover_their_whole_tables(spark, tiny):
    parts = {r["event"] for r in events.purchases(spark, tiny).select("event").distinct().collect()}
    for query in (workloads.evolution_year, workloads.khop_pairs, workloads.event_communities):
        assert {r["event"] for r in query(spark, tiny).select("event").distinct().collect()} == parts
    o = tables.load(spark, tiny, "orders", "o_orderkey", "o_custkey", "o_orderdate").collect()
    first = {}
    for r in o:
        first[r["o_custkey"]] = min(first.get(r["o_custkey"], r["o_orderdate"]), r["o_orderdate"])
    had = {r["o_orderkey"]: r["had_before"] for r in workloads.asof_background(spark, tiny).collect()}
    assert had == {r["o_orderkey"]: r["o_orderdate"] > first[r["o_custkey"]] for r in o}
    for query in (workloads.ppr_scores, workloads.katz_scores):
        assert query(spark, tiny).select("start").distinct().count() == 25
    docs = tables.load(spark, tiny, "documents", "text").collect()
    seen = collections.Counter(w for r in docs for w in set(re.findall("[a-z]{4,}", (r["text"] or "").lower())))
    assert {r["event"] for r in workloads._keywords(spark, tiny).select("event").distinct().collect()} == {w for w, n in seen.items() if n >= 20}


def test_lines_of_many_documents_link_them(spark, tmp_path):
    rows = [(k, f"a passage that very many documents share\nown text of document number {k}") for k in range(60)]
    rows += [(60, "a passage that only two documents share"), (61, "a passage that only two documents share"), (62, None)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    edges = {(r["src"], r["dst"]): r["weight"] for r in graph.shared_lines(spark, str(tmp_path)).collect()}
    assert edges == {(a, b): 1.0 for b in range(60) for a in range(b)} | {(60, 61): 1.0}
    got = {r["node"]: r["component"] for r in workloads.components_doc(spark, str(tmp_path)).collect()}
    assert got == dict.fromkeys(range(60), 0) | {60: 60, 61: 60, 62: 62}


def test_evolution_is_standardized(spark, tiny):
    rows = workloads.evolution_year(spark, tiny).where("event in ('7', '42')").collect()
    assert rows and all(r["z_lo"] <= r["z_hi"] for r in rows)
    occ = events.purchases(spark, tiny).where("event = '7'")
    index = px.walk_paths_local(graph.adjacency(graph.symmetrize(graph.co_purchase(spark, tiny))), occ.select(F.col("node").alias("start")), 16, 6)
    flat = spark.createDataFrame([(1, 0.1, 0.3, 0.4), (1000, 0.1, 0.3, 0.4)], "m long, mean_lo double, mean_hi double, var_h double")
    for r in sc.score_evolution(index, occ, 6, "year", background=flat).collect():
        assert r["z_lo"] == pytest.approx((r["rho_lo"] - 0.2) / (0.4 / r["m"]) ** 0.5) and r["z_hi"] == pytest.approx((r["rho_hi"] - 0.2) / (0.4 / r["m"]) ** 0.5)
