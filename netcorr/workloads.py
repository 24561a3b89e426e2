"""Registered queries: graphs, events, proximities, null models, scores and the experiments, on the given tables.

Each has a DuckDB counterpart in this file wherever SQL can express it. Floats are rounded on both sides, to 9 places for
bounds and 6 for standardized scores.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netcorr import oracles as sq
from netcorr.functions import accuracy
from netcorr.functions.accuracy import DECAY
from netcorr.functions.draws import mix_sql
from netcorr.operators import baselines as bl
from netcorr.operators import events as ev
from netcorr.operators import graph as gr
from netcorr.operators import beside, measure, nulls, synth
from netcorr.operators import proximity as px
from netcorr.operators import score as sc
from netcorr.operators.components import all_component_labels
from netcorr.plans.runtime import cut, shared_dir, stored
from netcorr.sources import tables
from netcorr.streaming import arrivals

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracles() -> dict[str, str]:
    return dict(ORACLES)


def _r(*columns: str, places: int = 9):
    return [F.round(c, places).alias(c) for c in columns]


def _scores(df: DataFrame, *more: str) -> DataFrame:
    return df.select("event", F.col("m").cast("long").alias("m"), *_r("rho_lo", "rho_hi", "e_rho"), *_r("var_rho", places=12), *_r("z_lo", "z_hi", places=6), *more)


# --- graphs ---------------------------------------------------------------------------------------------------------

BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "customer": gr.co_purchase,
    "segment": gr.segment_nation,
    "part": gr.co_order,
    "part_returned": lambda s, d: gr.co_order(s, d, returned=True),
    "doc": gr.shared_lines,
    "site": gr.same_site,
    "user": gr.same_moment,
    "nation": gr.nation_ring,
    "star": lambda s, d: gr.supplier_star(s, d)[1],
}

for _name, _build in BUILDERS.items():
    register(f"graph_{_name}_edges", sq.query(sq.graph(_name), "SELECT src, dst, weight FROM e"))(lambda s, d, b=_build: b(s, d).select("src", "dst", "weight"))


@register(
    "graph_knn_edges",
    """WITH v AS (SELECT vec_id AS id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings),
n AS (SELECT id, v, sqrt(list_dot_product(v, v)) AS norm FROM v),
p AS (SELECT a.id AS src, b.id AS dst, round(list_dot_product(a.v, b.v) / (a.norm * b.norm), 9) AS sim FROM n a JOIN n b ON a.id <> b.id WHERE a.norm > 0 AND b.norm > 0)
SELECT src, dst FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY sim DESC, dst) AS r FROM p) WHERE r <= 5""",
)
def graph_knn_edges(spark, d):
    return gr.edges_from_knn(tables.load(spark, d, "embeddings", "vec_id", "embedding"), "vec_id", "embedding", 5).select("src", "dst")


@register("graph_turn_arcs", "SELECT a.conv_id * 4294967296 + a.turn AS src, b.conv_id * 4294967296 + b.turn AS dst FROM (SELECT DISTINCT conv_id, turn FROM conversations) a JOIN (SELECT DISTINCT conv_id, turn FROM conversations) b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1")
def graph_turn_arcs(spark, d):
    return gr.turn_chain(spark, d)[1].select("src", "dst")


@register(
    "graph_stats",
    sq.query(
        [*sq.graph("part_returned"), ("d", "SELECT nodes.node, count(arcs.dst) AS deg FROM nodes LEFT JOIN arcs ON arcs.src = nodes.node GROUP BY 1")],
        "SELECT count(*) AS nodes, CAST(sum(deg) // 2 AS BIGINT) AS edges, count(*) FILTER (WHERE deg = 0) AS isolated, max(deg) AS max_deg, round(avg(deg), 9) AS mean_deg, CAST(median(deg) AS DOUBLE) AS median_deg FROM d",
    ),
)
def graph_stats(spark, d):
    return gr.graph_stats(gr.part_nodes(spark, d), gr.co_order(spark, d, returned=True)).withColumn("mean_deg", F.round("mean_deg", 9))


@register("degrees_with_isolated", sq.query(sq.graph("customer"), "SELECT nodes.node, count(arcs.dst) AS deg, coalesce(sum(weight), 0) AS wdeg FROM nodes LEFT JOIN arcs ON arcs.src = nodes.node GROUP BY 1"))
def degrees_with_isolated(spark, d):
    return gr.degrees(gr.customer_nodes(spark, d), gr.symmetrize(gr.co_purchase(spark, d)))


@register("transition_rows", sq.query(sq.graph("customer", weighted=True), "SELECT src, dst, round(p, 9) AS p FROM moves"))
def transition_rows(spark, d):
    return gr.transition(gr.symmetrize(gr.co_purchase(spark, d)), weighted=True).select("src", "dst", *_r("p"))


@register("adjacency_blocks", sq.query([*sq.graph("nation"), ("k", "SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS place, count(*) OVER (PARTITION BY src) AS deg FROM arcs")], "SELECT src AS node, CAST(place // 4 AS INTEGER) AS block, deg, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS nbrs FROM k GROUP BY 1, 2, 3"))
def adjacency_blocks(spark, d):
    return gr.adjacency(gr.symmetrize(gr.nation_ring(spark, d)), block=4).select("node", "block", "deg", F.array_join(F.col("nbrs").cast("array<string>"), ",").alias("nbrs"))


_REACH = "SELECT node, node AS other FROM nodes UNION SELECT r.node, arcs.dst FROM r JOIN arcs ON arcs.src = r.other"


@register("components_site", sq.query([*sq.graph("site"), ("r*", _REACH)], "SELECT node, min(other) AS component FROM r GROUP BY 1"))
def components_site(spark, d):
    return all_component_labels(tables.load(spark, d, "pages", "page_id").select(F.col("page_id").alias("node")), gr.same_site_stars(spark, d))


@register("components_doc", sq.query([*sq.graph("doc"), ("r*", _REACH)], "SELECT node, min(other) AS component FROM r GROUP BY 1"))
def components_doc(spark, d):
    return all_component_labels(gr.doc_nodes(spark, d), gr.shared_line_stars(spark, d))


@register(
    "subgraph_induced",
    sq.query([*sq.graph("customer"), ("few", f"SELECT node FROM nodes ORDER BY {mix_sql('node', '0', '3')}, node LIMIT 400")], "SELECT src, dst, weight FROM e WHERE src IN (SELECT node FROM few) AND dst IN (SELECT node FROM few)"),
)
def subgraph_induced(spark, d):
    return gr.induced_subgraph(gr.customer_nodes(spark, d), gr.co_purchase(spark, d), 400)[1]


@register("edges_removed", sq.query(sq.graph("customer"), f"SELECT src, dst FROM e WHERE {mix_sql('src', 'dst', '7')} >= {int(0.3 * 2**32)}"))
def edges_removed(spark, d):
    return gr.drop_edges(gr.co_purchase(spark, d), 0.3).select("src", "dst")


_DATED = """SELECT a.p AS src, b.p AS dst, min(a.o_orderdate) AS first_ts
FROM (SELECT DISTINCT l_orderkey, l_partkey AS p, o_orderdate FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' AND l_linestatus = 'F') a
JOIN (SELECT DISTINCT l_orderkey, l_partkey AS p FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F') b ON a.l_orderkey = b.l_orderkey AND a.p < b.p GROUP BY 1, 2"""


@register("graph_asof_year", f"SELECT src, dst FROM ({_DATED}) WHERE first_ts < TIMESTAMP '1997-01-01'")
def graph_asof_year(spark, d):
    li = tables.load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_linestatus").where("l_returnflag = 'R' and l_linestatus = 'F'").select("l_orderkey", "l_partkey").distinct()
    o = tables.load(spark, d, "orders", "o_orderkey", "o_orderdate")
    a = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", F.col("l_partkey").alias("src"), "o_orderdate")
    pairs = a.join(li.withColumnRenamed("l_partkey", "dst"), "l_orderkey").where("src < dst").groupBy("src", "dst").agg(F.min("o_orderdate").alias("first_ts"))
    return gr.graph_asof(pairs, F.lit("1997-01-01").cast("timestamp")).select("src", "dst")


@register("two_hop_projection", sq.query(sq.graph("part_returned", weighted=True), "SELECT src, dst, round(p, 9) AS p FROM moves"))
def two_hop_projection(spark, d):
    """The walk over orders, two steps at a time, equals the walk on the weighted projection; its pairs are only made here to show it."""
    li = tables.load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_linestatus").where("l_returnflag = 'R' and l_linestatus = 'F'")
    to, back = gr.two_hop_arcs(li, "l_orderkey", "l_partkey")
    both = to.join(back.withColumnRenamed("node", "dst"), "grp").where("node <> dst")
    return both.groupBy(F.col("node").alias("src"), "dst").agg(F.round(F.sum(F.col("p") / (F.col("size") - 1)), 9).alias("p"))


@register(
    "graph_validation",
    sq.query(
        [*sq.graph("customer"), ("occ", sq.OCC["purchases"])],
        "SELECT * FROM (VALUES ('edge_end_unknown', (SELECT count(*) FROM arcs WHERE src NOT IN (SELECT node FROM nodes))), ('self_loop', (SELECT count(*) FROM e WHERE src = dst)), ('weight_not_positive', (SELECT count(*) FROM e WHERE NOT weight > 0)), ('repeated_edge', (SELECT count(*) FROM (SELECT src, dst FROM e GROUP BY 1, 2 HAVING count(*) > 1))), ('occurrence_unknown', (SELECT count(*) FROM occ WHERE node NOT IN (SELECT node FROM nodes)))) v(problem, rows)",
    ),
)
def graph_validation(spark, d):
    return gr.validate_graph(gr.customer_nodes(spark, d), gr.co_purchase(spark, d), ev.purchases(spark, d))


# --- events ---------------------------------------------------------------------------------------------------------


@register("event_first_occurrence", sq.query([("occ", sq.OCC["purchases"])], "SELECT event, node, strftime(first_ts, '%Y-%m-%d') AS first_day FROM occ"))
def event_first_occurrence(spark, d):
    return ev.purchases(spark, d).select("event", "node", F.date_format("first_ts", "yyyy-MM-dd").alias("first_day"))


@register("event_sizes", sq.query([("occ", sq.OCC["purchases"])], "SELECT event, count(*) AS m FROM occ GROUP BY 1 HAVING count(*) BETWEEN 25 AND 40"))
def event_sizes(spark, d):
    return ev.event_sizes(ev.purchases(spark, d), 25, 40)


@register("event_tokens", sq.query([("occ", sq.OCC["words"])], "SELECT event, count(*) AS m FROM occ GROUP BY 1 HAVING count(*) >= 20"))
def event_tokens(spark, d):
    return ev.event_sizes(ev.tokens_as_events(tables.load(spark, d, "documents", "doc_id", "text")), 20)


@register("event_category", sq.query([("occ", sq.OCC["purchases"])], "SELECT p_type AS category, count(DISTINCT event) AS events, count(*) AS occurrences FROM occ JOIN part ON event = CAST(p_partkey AS VARCHAR) GROUP BY 1"))
def event_category(spark, d):
    return ev.purchases(spark, d).join(ev.part_types(spark, d), "event").groupBy("category").agg(F.countDistinct("event").alias("events"), F.count("*").alias("occurrences"))


# --- proximity ------------------------------------------------------------------------------------------------------


def _segment_batch(spark, d, starts: int = 20):
    occ = ev.segments(spark, d)
    return ev.problems(ev.sample_starts(occ, starts)), ev.targets(occ), gr.symmetrize(gr.co_purchase(spark, d))


_SEGMENT = [*sq.graph("customer"), ("occ", sq.OCC["segments"]), *sq.starts(20), *sq.batch(*sq.OWN)]
_BOUNDS = "SELECT set_id, start, round(lo, 9) AS lo, round(hi, 9) AS hi FROM bounds"


@register("dht_iterative_bounds", sq.query([*_SEGMENT, *sq.iterate(3)], _BOUNDS))
def dht_iterative_bounds(spark, d):
    p, t, arcs = _segment_batch(spark, d)
    return px.dht_iterative(gr.transition(arcs), p, t, 3).select("set_id", "start", *_r("lo", "hi"))


@register("dht_crude_bounds", sq.query([*_SEGMENT, *sq.iterate(2, crude=True)], _BOUNDS))
def dht_crude_bounds(spark, d):
    p, t, arcs = _segment_batch(spark, d)
    return px.crude_bounds(gr.transition(arcs), p, t, 2).select("set_id", "start", *_r("lo", "hi"))


_NATION = [*sq.graph("nation"), ("occ", sq.OCC["nation_sets"]), *sq.starts(None), *sq.batch(*sq.OWN)]


def _nation_sets(spark) -> DataFrame:
    rows = [(e, n) for e, s in (("A", (0, 5, 10, 15)), ("B", (0, 3, 5, 8)), ("C", (0, 6, 12, 18))) for n in s]
    return spark.createDataFrame(rows, "event string, node long").withColumn("first_ts", F.lit(None).cast("timestamp"))


@register("dht_iterative_convergence", sq.query([*_NATION, *sq.iterate(6, every=True)], "SELECT set_id, t, round(avg(lo), 9) AS lo, round(avg(hi), 9) AS hi FROM bounds GROUP BY 1, 2"))
def dht_iterative_convergence(spark, d):
    occ = _nation_sets(spark)
    b = px.dht_iterative(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), ev.problems(occ), ev.targets(occ), 6, every=True)
    return b.groupBy("set_id", "t").agg(F.round(F.avg("lo"), 9).alias("lo"), F.round(F.avg("hi"), 9).alias("hi"))


def _fixed_point(sweeps: int, of: str = "occ", seed: str = "set_id, node") -> list[tuple[str, str]]:
    """tg, moves -> h(set_id, node, h): sweeps of the one-step equation, unrolled."""
    parts = [("h0", f"SELECT DISTINCT set_id, node, 1.0 / {sq.D} AS h FROM tg")]
    for k in range(1, sweeps + 1):
        parts.append((f"h{k}", f"SELECT h.set_id, v.src AS node, {sq.D} * sum(v.p * h.h) AS h FROM h{k - 1} h JOIN moves v ON v.dst = h.node WHERE NOT EXISTS (SELECT 1 FROM tg WHERE tg.set_id = h.set_id AND tg.node = v.src) GROUP BY 1, 2 UNION ALL SELECT set_id, node, h FROM h0"))
    return [*parts, ("h", f"SELECT set_id, node, h FROM h{sweeps} EXCEPT SELECT set_id, node, h FROM h0")]


@register("dht_all_starts_nation", sq.query([*_NATION, *_fixed_point(28)], "SELECT set_id, node, round(h, 9) AS h FROM h"))
def dht_all_starts_nation(spark, d):
    h = px.dht_all_starts(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), ev.targets(_nation_sets(spark)))
    return h.select("set_id", "node", *_r("h"))


@register("dht_exact_nation", sq.query([*_NATION, *_fixed_point(34)], "SELECT set_id, node, round(h, 9) AS h FROM h"))
def dht_exact_nation(spark, d):
    h = px.dht_exact_dense(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), gr.nation_nodes(spark, d), ev.targets(_nation_sets(spark)))
    return h.select("set_id", "node", *_r("h"))


_WALKS, _STEPS = 32, 8
_WALK = [*_SEGMENT, *sq.walk(_WALKS, _STEPS)]


def _segment_walks(spark, d, local: bool):
    p, t, arcs = _segment_batch(spark, d)
    return px.dht_walks(gr.adjacency(arcs), p, t, _WALKS, _STEPS, local=local)


@register("dht_walk_bounds", sq.query(_WALK, _BOUNDS))
def dht_walk_bounds(spark, d):
    return _segment_walks(spark, d, False).select("set_id", "start", *_r("lo", "hi"))


@register("dht_walk_hit_histogram", sq.query(_WALK, "SELECT set_id, start, walks, hits, misses, dead FROM hist"))
def dht_walk_hit_histogram(spark, d):
    return _segment_walks(spark, d, True).select("set_id", "start", "walks", "hits", "misses", "dead")


_CAPS = " UNION ALL ".join(
    f"SELECT {s} AS steps, set_id, start, sum(CASE WHEN hit <= {s} THEN power({sq.D}, hit - 1) ELSE 0 END) / count(*) AS lo, count(*) FILTER (WHERE (hit IS NULL OR hit > {s}) AND steps >= {s}) * power({sq.D}, {s}) / count(*) AS w FROM hits GROUP BY 2, 3" for s in range(1, _STEPS + 1)
)


@register("dht_walk_convergence", sq.query([*_WALK, ("caps", _CAPS)], "SELECT steps, round(avg(lo), 9) AS lo, round(avg(lo + w), 9) AS hi FROM caps GROUP BY 1"))
def dht_walk_convergence(spark, d):
    p, t, arcs = _segment_batch(spark, d)
    hits = px.first_hits(px.walk_paths_local(gr.adjacency(arcs), p, _WALKS, _STEPS), p, t).crossJoin(F.broadcast(spark.range(1, _STEPS + 1).select(F.col("id").cast("int").alias("cap"))))
    got = F.when(F.col("hit") <= F.col("cap"), F.pow(F.lit(DECAY), F.col("hit") - 1)).otherwise(0.0)
    missed = F.when(~F.coalesce(F.col("hit") <= F.col("cap"), F.lit(False)) & (F.col("steps") >= F.col("cap")), F.pow(F.lit(DECAY), F.col("cap"))).otherwise(0.0)
    each = hits.groupBy("cap", "set_id", "start").agg(F.avg(got).alias("lo"), F.avg(missed).alias("w"))
    return each.groupBy(F.col("cap").alias("steps")).agg(F.round(F.avg("lo"), 9).alias("lo"), F.round(F.avg(F.col("lo") + F.col("w")), 9).alias("hi"))


@register("walk_index_first_hit", sq.query(_WALK, "SELECT set_id, start, walk, coalesce(hit, 0) AS hit, steps FROM hits"))
def walk_index_first_hit(spark, d):
    p, t, arcs = _segment_batch(spark, d)
    index = px.walk_paths(gr.adjacency(arcs), p, _WALKS, _STEPS)
    return px.first_hits(index, p, t).select("set_id", "start", "walk", F.coalesce("hit", F.lit(0)).cast("long").alias("hit"), F.col("steps").cast("long").alias("steps"))


@register("dht_weighted", sq.query([*sq.graph("customer", weighted=True), ("occ", sq.OCC["segments"]), *sq.starts(10), *sq.batch(*sq.OWN), *sq.iterate(2)], _BOUNDS))
def dht_weighted(spark, d):
    occ = ev.segments(spark, d)
    moves = gr.transition(gr.symmetrize(gr.co_purchase(spark, d)), weighted=True)
    return px.dht_iterative(moves, ev.problems(ev.sample_starts(occ, 10)), ev.targets(occ), 2).select("set_id", "start", *_r("lo", "hi"))


@register("dht_weighted_walks", sq.query([*sq.graph("customer"), ("occ", sq.OCC["segments"]), *sq.starts(5), *sq.batch(*sq.OWN), *sq.walk(16, 4, weighted=True)], "SELECT set_id, start, walks, hits, misses, dead FROM hist"))
def dht_weighted_walks(spark, d):
    occ = ev.segments(spark, d)
    adj = gr.adjacency(gr.symmetrize(gr.co_purchase(spark, d)), weighted=True)
    return px.dht_walks(adj, ev.problems(ev.sample_starts(occ, 5)), ev.targets(occ), 16, 4, weighted=True).select("set_id", "start", "walks", "hits", "misses", "dead")


_TURNS = [
    ("t", "SELECT DISTINCT ON (conv_id, turn) conv_id * 4294967296 + turn AS node, role FROM conversations"),
    ("arcs", "SELECT a.node AS src, b.node AS dst, 1.0 AS weight FROM t a JOIN t b ON b.node = a.node + 1"),
    ("moves", "SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY src) AS p FROM arcs"),
    ("occ", "SELECT role AS event, node FROM t"),
    ("sizes", "SELECT event, count(*) AS m FROM occ GROUP BY 1"),
    ("picked", "SELECT event, node FROM occ"),
    *sq.batch(*sq.OWN),
    *sq.iterate(4),
]


@register("dht_directed", sq.query(_TURNS, _BOUNDS))
def dht_directed(spark, d):
    nodes, arcs = gr.turn_chain(spark, d)
    occ = ev.occurrences(nodes, "role", "node")
    return px.dht_iterative(gr.transition(arcs), ev.problems(occ), ev.targets(occ), 4).select("set_id", "start", *_r("lo", "hi"))


@register("dht_agreement", sq.query([*_SEGMENT, *[(f"a_{n}" if n == "bounds" else n, s) for n, s in sq.iterate(3)], *sq.walk(_WALKS, _STEPS)], "SELECT b.set_id, round(avg(abs((a.lo + a.hi) / 2 - (b.lo + b.hi) / 2)), 9) AS gap, count(*) AS problems FROM a_bounds a JOIN bounds b USING (set_id, start) GROUP BY 1"))
def dht_agreement(spark, d):
    """Iteration and sampling on the same problems."""
    p, t, arcs = _segment_batch(spark, d)
    a = px.dht_iterative(gr.transition(arcs), p, t, 3).select("set_id", "start", ((F.col("lo") + F.col("hi")) / 2).alias("it"))
    b = px.dht_walks(gr.adjacency(arcs), p, t, _WALKS, _STEPS, local=True).select("set_id", "start", ((F.col("lo") + F.col("hi")) / 2).alias("mc"))
    return a.join(b, ["set_id", "start"]).groupBy("set_id").agg(F.round(F.avg(F.abs(F.col("it") - F.col("mc"))), 9).alias("gap"), F.count("*").alias("problems"))


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Segments on the segment-and-nation network, closed-form mean, sampled variance, ranked."""
    scored = sc.score_events(gr.customer_nodes(spark, d), gr.symmetrize(gr.segment_nation(spark, d)), ev.segments(spark, d), grid=[10, 30], pairs=50, starts=20, iterations=3, mean="heuristic")
    return sc.find_ties(sc.rank_events(scored)).select("event", "m", "rho_lo", "rho_hi", "e_rho", "var_rho", "z_lo", "z_hi", "rank", "tied")


# --- baselines ------------------------------------------------------------------------------------------------------


@register("hitting_time_truncated", sq.query([*_SEGMENT, *sq.walk(_WALKS, 6)], "SELECT set_id, start, round(avg(coalesce(hit, 6)), 9) AS steps FROM hits GROUP BY 1, 2"))
def hitting_time_truncated(spark, d):
    p, t, arcs = _segment_batch(spark, d)
    return px.hitting_time_truncated(gr.adjacency(arcs), p, t, 6, _WALKS).select("set_id", "start", *_r("steps"))


_CUT_SHORT = " + ".join(f"sum(CASE WHEN k = {k} THEN hit * {6 - k} ELSE 0 END)" for k in range(1, 6))


@register("hitting_time_truncated_iterative", sq.query([*_SEGMENT, *sq.iterate(5)], f"SELECT pb.set_id, pb.start, round(6 - coalesce({_CUT_SHORT}, 0), 9) AS steps FROM pb LEFT JOIN got USING (set_id, start) GROUP BY 1, 2"))
def hitting_time_truncated_iterative(spark, d):
    p, t, arcs = _segment_batch(spark, d)
    return px.hitting_time_truncated_iterative(gr.transition(arcs), p, t, 6).select("set_id", "start", *_r("steps"))


def _steps_sql(n: int) -> list[tuple[str, str]]:
    parts = [("h0", "SELECT a.set_id, nodes.node, 0.0::DOUBLE AS h FROM (SELECT DISTINCT set_id FROM tg) a, nodes")]
    for k in range(1, n + 1):
        parts.append((f"h{k}", f"SELECT h.set_id, v.src AS node, CASE WHEN bool_or(tg.node IS NOT NULL) THEN 0.0 ELSE 1 + sum(v.p * h.h) END AS h FROM h{k - 1} h JOIN moves v ON v.dst = h.node LEFT JOIN tg ON tg.set_id = h.set_id AND tg.node = v.src GROUP BY 1, 2"))
    return parts


@register("hitting_time_exact_nation", sq.query([*_NATION, *_steps_sql(420)], "SELECT h.set_id, h.node, round(h.h, 5) AS h FROM h420 h WHERE NOT EXISTS (SELECT 1 FROM tg WHERE tg.set_id = h.set_id AND tg.node = h.node)"))
def hitting_time_exact_nation(spark, d):
    h = px.hitting_time_exact(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), gr.nation_nodes(spark, d), ev.targets(_nation_sets(spark)))
    return h.select("set_id", "node", *_r("h", places=5))


def _ppr_sql(alpha: float, n: int) -> list[tuple[str, str]]:
    parts = [("m0", "SELECT node AS start, node, 1.0::DOUBLE AS mass FROM nodes")]
    parts += [(f"m{k}", f"SELECT m.start, v.dst AS node, sum(m.mass * v.p * {1 - alpha}) AS mass FROM m{k - 1} m JOIN moves v ON v.src = m.node GROUP BY 1, 2") for k in range(1, n + 1)]
    return parts


@register("ppr_scores", sq.query([*sq.graph("nation"), *_ppr_sql(0.15, 5)], "SELECT start, node, round(0.15 * sum(mass), 9) AS score FROM (" + " UNION ALL ".join(f"SELECT * FROM m{k}" for k in range(6)) + ") GROUP BY 1, 2"))
def ppr_scores(spark, d):
    starts = gr.nation_nodes(spark, d).select(F.col("node").alias("start"))
    return px.personalized_pagerank(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), starts, 0.15, 5).select("start", "node", *_r("score"))


_KATZ = [("k1", "SELECT src AS start, dst AS node, 1.0::DOUBLE AS n FROM arcs"), *[(f"k{i}", f"SELECT k.start, a.dst AS node, sum(k.n) AS n FROM k{i - 1} k JOIN arcs a ON a.src = k.node GROUP BY 1, 2") for i in (2, 3)]]


@register("katz_scores", sq.query([*sq.graph("nation"), *_KATZ], "SELECT start, node, round(sum(s), 9) AS score FROM (" + " UNION ALL ".join(f"SELECT start, node, n * power(0.05, {i}) AS s FROM k{i}" for i in (1, 2, 3)) + ") GROUP BY 1, 2"))
def katz_scores(spark, d):
    starts = gr.nation_nodes(spark, d).select(F.col("node").alias("start"))
    return px.katz(gr.symmetrize(gr.nation_ring(spark, d)), starts, 0.05, 3).select("start", "node", *_r("score"))


_EACH = ("each", "SELECT occ.event, occ.node, count(a.dst) AS deg, count(o.node) AS hits FROM occ LEFT JOIN arcs a ON a.src = occ.node LEFT JOIN occ o ON o.event = occ.event AND o.node = a.dst GROUP BY 1, 2")


@register(
    "neighbour_share",
    sq.query(
        [*sq.graph("customer"), ("occ", sq.OCC["segments"]), _EACH],
        "SELECT event, round(sum(hits) / CAST(sum(deg) AS DOUBLE), 9) AS edge_pooled, round(avg(CASE WHEN deg > 0 THEN hits / CAST(deg AS DOUBLE) ELSE 0 END), 9) AS node_mean, round(avg(CASE WHEN hits > 0 THEN 1.0 ELSE 0.0 END), 9) AS any_neighbour FROM each GROUP BY 1",
    ),
)
def neighbour_share(spark, d):
    arcs, occ = cut(gr.symmetrize(gr.co_purchase(spark, d))), ev.segments(spark, d)
    out = None
    for mode in ("edge_pooled", "node_mean", "any_neighbour"):
        one = bl.neighbour_share(arcs, occ, mode).select("event", F.round("value", 9).alias(mode))
        out = one if out is None else out.join(one, "event")
    return out


_STAR_OCC = "SELECT 'all' AS event, CAST(s_suppkey AS BIGINT) AS node FROM supplier UNION ALL SELECT 'even', CAST(s_suppkey AS BIGINT) FROM supplier WHERE s_suppkey % 2 = 0"


@register(
    "star_counterexample",
    sq.query(
        [*sq.graph("star"), ("occ", _STAR_OCC), *sq.starts(None), ("n", "SELECT count(*) AS leaves FROM supplier")],
        f"SELECT event, 0.0::DOUBLE AS share, round({sq.D} * ((m - 1) / CAST(leaves AS DOUBLE)) / (1 - {sq.D} * {sq.D} * (1 - (m - 1) / CAST(leaves AS DOUBLE))), 9) AS rho FROM sizes, n",
    ),
)
def star_counterexample(spark, d):
    """Neighbours say nothing on the star, the first-hit measure does; the oracle is the closed form."""
    _, edges = gr.supplier_star(spark, d)
    leaves = edges.select("dst")
    occ = leaves.select(F.lit("all").alias("event"), F.col("dst").alias("node")).unionByName(leaves.where("dst % 2 = 0").select(F.lit("even").alias("event"), F.col("dst").alias("node")))
    arcs = gr.symmetrize(edges)
    share = bl.neighbour_share(arcs, occ, "edge_pooled").select("event", F.round("value", 9).alias("share"))
    b = px.dht_iterative_stars(edges, ev.problems(occ), ev.targets(occ), 24)
    return share.join(measure.rho(b, occ), "event").select("event", "share", F.round("rho_lo", 9).alias("rho"))


def _levels(cap: int) -> list[tuple[str, str]]:
    parts = [("d0", "SELECT DISTINCT node AS start, node, 0 AS dist FROM occ")]
    for k in range(1, cap + 1):
        parts.append((f"d{k}", f"SELECT DISTINCT d.start, a.dst AS node, {k} AS dist FROM d{k - 1} d JOIN arcs a ON a.src = d.node WHERE NOT EXISTS (SELECT 1 FROM (" + " UNION ALL ".join(f"SELECT start, node FROM d{j}" for j in range(k)) + ") s WHERE s.start = d.start AND s.node = a.dst)"))
    return [*parts, ("reach", " UNION ALL ".join(f"SELECT * FROM d{k}" for k in range(cap + 1)))]


_BOUGHT = "SELECT event, node FROM (" + sq.OCC["purchases"] + ")"


@register("khop_pairs", sq.query([*sq.graph("customer"), ("occ", _BOUGHT), *_levels(3), ("found", "SELECT a.event, r.dist AS k, count(*) AS pairs FROM occ a JOIN occ b ON a.event = b.event AND a.node < b.node JOIN reach r ON r.start = a.node AND r.node = b.node GROUP BY 1, 2")], "SELECT g.event, g.k, coalesce(pairs, 0) AS pairs FROM (SELECT DISTINCT event, CAST(k AS INTEGER) AS k FROM occ, range(1, 4) r(k)) g LEFT JOIN found f ON f.event = g.event AND f.k = g.k"))
def khop_pairs(spark, d):
    return bl.khop_pairs(gr.symmetrize(gr.co_purchase(spark, d)), ev.purchases(spark, d), 3)


@register("mean_distance", sq.query([*sq.graph("customer"), ("occ", _BOUGHT), *_levels(3)], "SELECT a.event, round(avg(coalesce(r.dist, 4)), 9) AS value FROM occ a JOIN occ b ON a.event = b.event AND a.node <> b.node LEFT JOIN reach r ON r.start = a.node AND r.node = b.node GROUP BY 1"))
def mean_distance(spark, d):
    return bl.mean_distance(gr.symmetrize(gr.co_purchase(spark, d)), ev.purchases(spark, d), 3).select("event", *_r("value"))


@register("popularity_rank", sq.query([("occ", sq.OCC["purchases"])], "SELECT event, count(*) AS m, row_number() OVER (ORDER BY count(*) DESC, event) AS rank FROM occ GROUP BY 1"))
def popularity_rank(spark, d):
    return bl.popularity_rank(ev.purchases(spark, d))


@register("pair_association", sq.query([("occ", sq.OCC["types"]), ("s", "SELECT event, count(*) AS m FROM occ GROUP BY 1"), ("p", "SELECT a.event AS a, b.event AS b, count(*) AS support FROM occ a JOIN occ b ON a.node = b.node AND a.event < b.event GROUP BY 1, 2 HAVING count(*) >= 2")], "SELECT p.a, p.b, support, round(support / CAST(x.m AS DOUBLE), 9) AS confidence, round(support * CAST((SELECT count(DISTINCT node) FROM occ) AS DOUBLE) / (x.m * y.m), 9) AS lift FROM p JOIN s x ON x.event = p.a JOIN s y ON y.event = p.b"))
def pair_association(spark, d):
    return bl.pair_association(ev.purchases(spark, d, "p_type")).select("a", "b", "support", *_r("confidence", "lift"))


# --- the measure ----------------------------------------------------------------------------------------------------

_OWN_H = "SELECT set_id, node, round(h, 9) AS h FROM h"


@register(
    "rho_exact_nation",
    sq.query(
        [*sq.graph("nation"), ("occ", sq.OCC["nation_sets"]), ("tg", "SELECT a.event || '#' || a.node AS set_id, b.node FROM occ a JOIN occ b ON a.event = b.event AND a.node <> b.node"), *_fixed_point(30)],
        "SELECT occ.event, round(avg(coalesce(h.h, 0)), 9) AS rho FROM occ LEFT JOIN h ON h.set_id = occ.event || '#' || occ.node AND h.node = occ.node GROUP BY 1",
    ),
)
def rho_exact_nation(spark, d):
    occ = _nation_sets(spark)
    r = measure.rho_exact(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), gr.nation_nodes(spark, d), occ)
    return r.select("event", F.round("rho_lo", 9).alias("rho"))


_RHO_COLUMNS = "SELECT event, m, starts_used, round(rho_lo, 9) AS rho_lo, round(rho_hi, 9) AS rho_hi FROM rho"


@register("rho_iterative", sq.query([*_SEGMENT, *sq.iterate(3), *sq.RHO], _RHO_COLUMNS))
def rho_iterative(spark, d):
    r = measure.rho_iterative(gr.transition(gr.symmetrize(gr.co_purchase(spark, d))), ev.segments(spark, d), 20, 3)
    return r.select("event", "m", "starts_used", *_r("rho_lo", "rho_hi"))


#: The joint guarantee is a product: every start's walks hold, and the sampled members do, each with the root of 0.95.
_SLACK = f"(CASE WHEN starts_used < m THEN sqrt(ln(2 / (1 - sqrt(0.95))) / (2 * starts_used)) + sqrt(ln(2 / (1 - power(0.95, 0.5 / starts_used))) / (2.0 * {_WALKS})) ELSE sqrt(ln(2 / (1 - power(0.95, 1.0 / starts_used))) / (2.0 * {_WALKS})) END)"


@register("rho_walks", sq.query([*_WALK, *sq.RHO], f"SELECT event, m, starts_used, round(rho_lo, 9) AS rho_lo, round(rho_hi, 9) AS rho_hi, round(greatest(0, rho_lo - {_SLACK}), 9) AS conf_lo, round(least(1, rho_hi + {_SLACK}), 9) AS conf_hi FROM rho"))
def rho_walks(spark, d):
    r = measure.rho_walks(gr.adjacency(gr.symmetrize(gr.co_purchase(spark, d))), ev.segments(spark, d), 20, _WALKS, _STEPS, local=True)
    return measure.with_confidence(r, _WALKS).select("event", "m", "starts_used", *_r("rho_lo", "rho_hi", "conf_lo", "conf_hi"))


@register("rho_pairwise_katz", sq.query([*sq.graph("nation"), ("occ", sq.OCC["nation_sets"]), *_KATZ, ("z", " UNION ALL ".join(f"SELECT start, node, n * power(0.05, {i}) AS s FROM k{i}" for i in (1, 2, 3)))], "SELECT a.event, round(sum(coalesce(z.s, 0)) / 4, 9) AS rho FROM occ a JOIN occ b ON a.event = b.event AND a.node <> b.node LEFT JOIN z ON z.start = a.node AND z.node = b.node GROUP BY 1"))
def rho_pairwise_katz(spark, d):
    occ = _nation_sets(spark)
    k = px.katz(gr.symmetrize(gr.nation_ring(spark, d)), gr.nation_nodes(spark, d).select(F.col("node").alias("start")), 0.05, 3)
    return measure.rho_pairwise(k, occ).select("event", *_r("rho"))


# --- the null model -------------------------------------------------------------------------------------------------


@register("null_heuristic_curve", sq.query([("nodes", sq.NODES["customer"])], f"SELECT m, round({sq.heuristic('(SELECT count(*) FROM nodes)', 'm')}, 9) AS mean FROM range(2, 101) r(m)"))
def null_heuristic_curve(spark, d):
    n = gr.customer_nodes(spark, d).count()
    return nulls.null_heuristic(spark.range(2, 101).select(F.col("id").alias("m")), n).select("m", F.round("mean_lo", 9).alias("mean"))


@register("null_heuristic_isolated", sq.query(sq.graph("part_returned"), f"SELECT m, round({sq.heuristic('(SELECT count(*) FROM nodes)', 'm')} * (SELECT avg(CASE WHEN node IN (SELECT src FROM arcs) THEN 1.0 ELSE 0.0 END) FROM nodes), 9) AS mean FROM range(2, 101) r(m)"))
def null_heuristic_isolated(spark, d):
    nodes = gr.part_nodes(spark, d)
    share = nulls.linked_share(gr.degrees(nodes, gr.symmetrize(gr.co_order(spark, d, returned=True))))
    return nulls.null_heuristic(spark.range(2, 101).select(F.col("id").alias("m")), nodes.count(), linked_share=share).select("m", F.round("mean_lo", 9).alias("mean"))


_PAIRS = [*sq.graph("customer"), *sq.random_sets(20, 60, "n20"), *sq.batch("SELECT set_id, node AS start FROM n20 WHERE r = 1", "SELECT set_id, node FROM n20"), *sq.iterate(3)]


@register("null_pairs_mean_var", sq.query(_PAIRS, "SELECT 20::BIGINT AS m, round(avg(lo), 9) AS mean_lo, round(avg(hi), 9) AS mean_hi, round(var_samp((lo + hi) / 2), 9) AS var_h, round(var_samp((lo + hi) / 2) / 20, 12) AS var_rho, count(*) AS pairs FROM bounds"))
def null_pairs_mean_var(spark, d):
    moves = gr.transition(gr.symmetrize(gr.co_purchase(spark, d)))
    return nulls.null_by_pairs(gr.customer_nodes(spark, d), 20, 60, moves=moves, iterations=3).select("m", *_r("mean_lo", "mean_hi", "var_h"), *_r("var_rho", places=12), "pairs")


_SETS = [*sq.graph("nation"), *sq.random_sets(4, 40, "n4"), *sq.batch("SELECT set_id, node AS start FROM n4", "SELECT set_id, node FROM n4"), *sq.iterate(4), ("rhos", "SELECT set_id, avg((lo + hi) / 2) AS rho, avg(lo) AS rho_lo, avg(hi) AS rho_hi FROM bounds GROUP BY 1")]


@register("null_sets_mean_var", sq.query(_SETS, "SELECT 4::BIGINT AS m, round(avg(rho_lo), 9) AS mean_lo, round(avg(rho_hi), 9) AS mean_hi, round(var_samp(rho) * 4, 9) AS var_h, round(var_samp(rho), 9) AS var_rho, count(*) AS pairs FROM rhos"))
def null_sets_mean_var(spark, d):
    moves = gr.transition(gr.symmetrize(gr.nation_ring(spark, d)))
    return nulls.set_moments(nulls.null_by_sets(gr.nation_nodes(spark, d), 4, 40, None, moves, iterations=4), 4).select("m", *_r("mean_lo", "mean_hi", "var_h", "var_rho"), "pairs")


_ENUMERATE = [
    *sq.graph("nation"),
    ("tg", "SELECT a.node || ',' || b.node AS set_id, unnest([a.node, b.node]) AS node FROM nodes a JOIN nodes b ON a.node < b.node"),
    *_fixed_point(16),
    ("trip", "SELECT a.node AS x, b.node AS y, c.node AS z FROM nodes a JOIN nodes b ON a.node < b.node JOIN nodes c ON b.node < c.node"),
    ("every", "SELECT x, y, z, (coalesce((SELECT h FROM h WHERE set_id = y || ',' || z AND node = x), 0) + coalesce((SELECT h FROM h WHERE set_id = x || ',' || z AND node = y), 0) + coalesce((SELECT h FROM h WHERE set_id = x || ',' || y AND node = z), 0)) / 3 AS rho FROM trip"),
]


@register("null_enumerated_nation", sq.query(_ENUMERATE, "SELECT 3 AS m, count(*) AS sets, round(avg(rho), 9) AS mean, round(var_pop(rho), 9) AS var_rho FROM every"))
def null_enumerated_nation(spark, d):
    every = nulls.null_enumerate(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), gr.nation_nodes(spark, d), 3, sweeps=16)
    return nulls.enumerated_moments(every, 3).select("m", "sets", *_r("mean", "var_rho"))


@register("pvalue_exact_nation", sq.query([*_ENUMERATE, ("own", "SELECT rho FROM every WHERE x = 0 AND y = 5 AND z = 10")], "SELECT round(avg(CASE WHEN every.rho >= own.rho - 1e-12 THEN 1.0 ELSE 0.0 END), 9) AS p FROM every, own"))
def pvalue_exact_nation(spark, d):
    every = cut(nulls.null_enumerate(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), gr.nation_nodes(spark, d), 3, sweeps=16))
    own = every.where("set_key = '0,5,10'").first()["rho"]
    return sc.exact_pvalue(every, own).select(*_r("p"))


@register("pvalue_mc", sq.query(_SETS, "SELECT round((1 + count(*) FILTER (WHERE rho >= 0.2)) / CAST(1 + count(*) AS DOUBLE), 9) AS p FROM rhos"))
def pvalue_mc(spark, d):
    moves = gr.transition(gr.symmetrize(gr.nation_ring(spark, d)))
    return sc.mc_pvalue(nulls.null_by_sets(gr.nation_nodes(spark, d), 4, 40, None, moves, iterations=4), 0.2).select(*_r("p"))


@register("null_all_starts", sq.query([*sq.graph("nation"), *sq.random_sets(3, 20, "n3"), ("tg", "SELECT set_id, node FROM n3"), *_fixed_point(12)], "SELECT 4::BIGINT AS m, round(sum(h) / (20.0 * 22), 9) AS mean FROM h"))
def null_all_starts(spark, d):
    return nulls.null_by_all_starts(gr.nation_nodes(spark, d), 4, 20, gr.transition(gr.symmetrize(gr.nation_ring(spark, d)))).select("m", *_r("mean"))


_GRID = (10, 20, 40)
_GRID_SETS = [p for m in _GRID for p in sq.random_sets(m, 60, f"n{m}")]
_GRID_BATCH = sq.batch(*(" UNION ALL ".join(f"SELECT set_id, node{c} FROM n{m}{w}" for m in _GRID) for c, w in ((" AS start", " WHERE r = 1"), ("", ""))))
_SIZES = ("rho", "SELECT CAST(m AS VARCHAR) AS event, m, 1 AS starts_used, 0.0::DOUBLE AS rho_lo, 0.0::DOUBLE AS rho_hi FROM range(5, 61) r(m)")


@register("background_interpolated", sq.query([*sq.graph("customer"), *_GRID_SETS, *_GRID_BATCH, *sq.iterate(3), _SIZES, *sq.standardized()], "SELECT m, round(mean_lo, 9) AS mean_lo, round(mean_hi, 9) AS mean_hi, round(var_h / m, 12) AS var_rho FROM looked"))
def background_interpolated(spark, d):
    """Null moments of every size from 5 to 60, sampled at three of them."""
    moves = cut(gr.transition(gr.symmetrize(gr.co_purchase(spark, d))))
    grid = nulls.build_background(gr.customer_nodes(spark, d), list(_GRID), pairs=60, moves=moves, iterations=3)
    return nulls.interpolate(cut(grid), spark.range(5, 61).select(F.col("id").alias("m"))).select("m", *_r("mean_lo", "mean_hi"), *_r("var_rho", places=12))


#: Errors and chances of failure as lineitem holds them, with the lines that have them.
_RISKS = "SELECT round(l_discount, 2) AS eps, round(l_tax, 2) AS delta, count(*) AS lines FROM lineitem WHERE l_discount > 0 AND l_tax > 0 GROUP BY 1, 2"


def _risks(spark, d) -> DataFrame:
    li = tables.load(spark, d, "lineitem", "l_discount", "l_tax").where("l_discount > 0 and l_tax > 0")
    return li.groupBy(F.round("l_discount", 2).alias("eps"), F.round("l_tax", 2).alias("delta")).agg(F.count("*").alias("lines"))


@register("sample_size_walks", f"SELECT eps, delta, lines, CAST(ceil(ln(2 / delta) / (2 * eps * eps)) AS BIGINT) AS walks FROM ({_RISKS})")
def sample_size_walks(spark, d):
    """Walks for an error of each line's discount that fails with the chance of its tax."""
    accuracy.register_sql(spark)
    tables.register_views(spark, risks=_risks(spark, d))
    return spark.sql("SELECT eps, delta, lines, walks_needed(eps, delta) AS walks FROM risks")


@register("sample_size_starts", f"SELECT eps, d AS delta, d2 AS delta2, lines, (SELECT min(k) FROM range(1, 60000) r(k) WHERE power(1 - d, k) * (1 - 2 * exp(-2 * k * eps * eps)) >= 1 - d2) AS starts FROM (SELECT eps, delta / 10000 AS d, 0.05::DOUBLE AS d2, lines FROM ({_RISKS}))")
def sample_size_starts(spark, d):
    """Members to sample for the same errors, where a member's walks fail with a ten-thousandth of the tax; null where none suffice."""

    def needed(batches):
        for b in batches:
            starts = [accuracy.starts_needed(*r) for r in zip(b["eps"].tolist(), b["delta"].tolist(), b["delta2"].tolist())]
            yield b.assign(starts=pd.array(starts, "Int64"))

    risks = _risks(spark, d).select("eps", (F.col("delta") / 10000).alias("delta"), F.lit(0.05).alias("delta2"), "lines")
    return risks.mapInPandas(needed, "eps double, delta double, delta2 double, lines long, starts long")


# --- scores ---------------------------------------------------------------------------------------------------------


def _arcs_or_cliques(spark, d, graph):
    """(arcs, cliques) of a network of customers: that of segments as groups where they are separate, else by its edges."""
    groups = gr.segment_cliques(spark, d) if graph is gr.segment_nation else None
    return (gr.symmetrize(graph(spark, d)) if groups is None else None), groups


def _segment_network(spark, d) -> dict:
    """The network of segments for a score of many events: where its members fit beside the walks, a start is walked once for all its sets."""
    c = tables.load(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    members = gr.groups_beside(c, ["c_nationkey", "c_mktsegment"], "c_custkey")
    if members is not None:
        return {"arcs": None, "lists": beside.Groups(*members, cores=spark.sparkContext.defaultParallelism)}
    arcs, groups = _arcs_or_cliques(spark, d, gr.segment_nation)
    return {"arcs": arcs, "cliques": groups}


def _segment_scores(spark, d, graph=gr.segment_nation, **how):
    arcs, groups = _arcs_or_cliques(spark, d, graph)
    return sc.score_events(gr.customer_nodes(spark, d), arcs, ev.segments(spark, d), cliques=groups, **({"grid": [10, 30], "pairs": 30, "starts": 10, "iterations": 3} | how))


def _scores_sql(name: str, occ: str, mean: str = "pairs", t: int = 3, pairs: int = 30, k: int | None = 10, grid=(10, 30), **how) -> list[tuple[str, str]]:
    return sq.scores(name, occ, list(grid), pairs, k, sq.iterate(t), mean, **how)


#: Settings of the purchase scores: walks, steps, sampled members, random pairs.
_LIGHT = {"walks": 64, "max_steps": 12, "starts": 20, "pairs": 100}
#: Those of the paper's experiments.
_FULL = {"walks": 600, "max_steps": 12, "starts": 50, "pairs": 1500}


def _walk_scores_sql(name: str, occ: str, grid: tuple[int, ...], how: dict, **more) -> list[tuple[str, str]]:
    return sq.scores(name, occ, list(grid), how["pairs"], how["starts"], sq.walk(how["walks"], how["max_steps"]), **more)


_ROWS = f"SELECT {sq.SCORE_COLUMNS} FROM scores"


@register("score_segments", sq.query(_scores_sql("segment", sq.OCC["segments"], "heuristic"), _ROWS))
def score_segments(spark, d):
    return _scores(_segment_scores(spark, d, mean="heuristic"))


@register("score_segments_walks", sq.query(_walk_scores_sql("segment", sq.OCC["segments"], (10, 30, 100, 300), _FULL), _ROWS))
def score_segments_walks(spark, d):
    """The segments on the network of nation and segment, at the settings of the paper's experiments."""
    return _scores(_segment_scores(spark, d, method="local_walks", grid=[10, 30, 100, 300], **_FULL))


def _document_network(spark, d) -> dict:
    """The network of documents for a score: by its groups where their members fit beside the walks, else by its arcs."""
    members = gr.groups_beside(gr.document_lines(spark, d), "line", "doc_id")
    if members is None:
        return {"arcs": gr.symmetrize(gr.shared_lines(spark, d))}
    return {"arcs": None, "lists": beside.Groups(*members, cores=spark.sparkContext.defaultParallelism)}


@register("score_languages", sq.query(_scores_sql("doc", sq.OCC["languages"], "heuristic_linked"), _ROWS))
def score_languages(spark, d):
    return _scores(sc.score_events(gr.doc_nodes(spark, d), **_document_network(spark, d), occ=ev.languages(spark, d), grid=[10, 30], pairs=30, starts=10, iterations=3, mean="heuristic_linked"))


def _purchase_scores(spark, d, rows: DataFrame | None = None, **network):
    """Every bought part on a network of customers, their own where none is given; rows as ``gr.bought`` gives them."""
    rows = gr.bought(spark, d, starts=_LIGHT["starts"]) if rows is None else rows
    network = network or {"arcs": gr.symmetrize(gr.co_purchase(spark, d, rows))}
    return stored(sc.score_events(gr.customer_nodes(spark, d), occ=ev.purchases(spark, d, rows=rows), grid=[20, 40], method="local_walks", **network, **_LIGHT), "scores")


_PURCHASE = _walk_scores_sql("customer", sq.OCC["purchases"], (20, 40), _LIGHT)
_MID = "(z_lo + z_hi) / 2"


def _top(order: str) -> str:
    return f"SELECT event, CAST(m AS BIGINT) AS m, round(z_lo, 6) AS z_lo, round(z_hi, 6) AS z_hi, row_number() OVER (ORDER BY {_MID} {order} NULLS LAST, event) AS rank FROM scores ORDER BY rank LIMIT 5"


@register("score_purchases_topk", sq.query(_PURCHASE, _top("DESC")))
def score_purchases_topk(spark, d):
    return sc.rank_events(_purchase_scores(spark, d), 5).select("event", F.col("m").cast("long").alias("m"), *_r("z_lo", "z_hi", places=6), "rank")


@register("score_bottomk", sq.query(_PURCHASE, _top("ASC")))
def score_bottomk(spark, d):
    return sc.rank_events(_purchase_scores(spark, d), 5, ascending=True).select("event", F.col("m").cast("long").alias("m"), *_r("z_lo", "z_hi", places=6), "rank")


_IN_CATEGORY = "SELECT category, event, CAST(m AS BIGINT) AS m, round(rho_lo, 9) AS rho_lo, round(rho_hi, 9) AS rho_hi, round(z_lo, 6) AS z_lo, round(z_hi, 6) AS z_hi, rank FROM c WHERE rank <= 5"


def _in_category(spark, d, ascending: bool = False) -> DataFrame:
    """The five best or worst parts of every type, with their sizes and bounds."""
    z = _purchase_scores(spark, d).where("z_lo is not null").join(ev.part_types(spark, d), "event").withColumn("z", (F.col("z_lo") + F.col("z_hi")) / 2)
    return ev.rank_within(z, "category", "z", 5, ascending).select("category", "event", F.col("m").cast("long").alias("m"), *_r("rho_lo", "rho_hi"), *_r("z_lo", "z_hi", places=6), "rank")


@register("score_by_category", sq.query([*_PURCHASE, ("c", f"SELECT p_type AS category, event, m, rho_lo, rho_hi, z_lo, z_hi, row_number() OVER (PARTITION BY p_type ORDER BY {_MID} DESC, event) AS rank FROM scores JOIN part ON event = CAST(p_partkey AS VARCHAR) WHERE z_lo IS NOT NULL")], _IN_CATEGORY))
def score_by_category(spark, d):
    return _in_category(spark, d)


@register("score_ties", sq.query([*_PURCHASE, ("o", "SELECT event, z_lo, z_hi, max(z_hi) OVER (ORDER BY z_lo, event ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before, lead(z_lo) OVER (ORDER BY z_lo, event) AS after FROM scores")], "SELECT event, coalesce(before >= z_lo, false) OR coalesce(after <= z_hi, false) AS tied FROM o"))
def score_ties(spark, d):
    return sc.find_ties(_purchase_scores(spark, d)).select("event", "tied")


@register("score_ties_resolved")
def score_ties_resolved(spark, d):
    """Ties left before each round of refinement, which walks only tied events again."""
    rows = gr.bought(spark, d, starts=10)
    nodes, arcs, occ = gr.customer_nodes(spark, d), cut(gr.symmetrize(gr.co_purchase(spark, d, rows))), ev.purchases(spark, d, rows=rows)

    def rescore(events: DataFrame, walks: int, steps: int) -> DataFrame:
        some = occ.join(events, "event", "left_semi")
        return cut(sc.score_events(nodes, arcs, some, grid=[20, 40], pairs=30, starts=10, method="local_walks", walks=walks, max_steps=steps, mean="heuristic"))

    first = rescore(occ.select("event").distinct(), 32, 2)
    _, left = sc.resolve_ties(rescore, first, 32, 2, max_rounds=2)
    return spark.createDataFrame([(k, n) for k, n in enumerate(left)], "round int, ties long")


_Z = f"SELECT event, {_MID} AS z FROM scores"


def _two(first: str, second: str, final: str) -> str:
    """A query over the results, a and b, of two others."""
    return f"WITH a AS ({first}), b AS ({second}) {final}"


@register(
    "network_compare",
    _two(
        sq.query(_scores_sql("customer", sq.OCC["segments"]), _Z),
        sq.query(_scores_sql("segment", sq.OCC["segments"]), _Z),
        "SELECT event, round(a.z, 6) AS z_g1, round(b.z, 6) AS z_g2, CAST(CASE WHEN a.z >= b.z THEN 1 WHEN b.z > a.z THEN 2 END AS INTEGER) AS winner FROM a FULL JOIN b USING (event)",
    ),
)
def network_compare(spark, d):
    """Which of two networks over customers explains each segment."""
    return sc.compare_networks(_segment_scores(spark, d, gr.co_purchase), _segment_scores(spark, d)).select("event", *_r("z_g1", "z_g2", places=6), "winner")



def _year_edges(year: int) -> str:
    return sq.pairs_of(f"(SELECT * FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' AND l_linestatus = 'F' AND year(o_orderdate) = {year})", "l_orderkey", "l_partkey")


def _year_scores(year: int) -> str:
    return "SELECT * FROM (" + sq.query(_scores_sql("part_returned", sq.OCC["brands"], grid=(40, 90), edges=_year_edges(year)), f"SELECT {sq.SCORE_COLUMNS}, CAST({year} AS INTEGER) AS year FROM scores") + ")"


#: The order years of the given tables.
_YEARS = range(1995, 2002)


@register("snapshot_scores", " UNION ALL ".join(map(_year_scores, _YEARS)))
def snapshot_scores(spark, d):
    """Brands on the parts network of each order year."""
    out = None
    years = tables.load(spark, d, "orders", "o_orderdate").select(F.year("o_orderdate").alias("year")).dropna().distinct()
    for year in sorted(r["year"] for r in years.collect()):
        s = sc.score_events(gr.part_nodes(spark, d), gr.symmetrize(gr.co_order(spark, d, returned=True, year=year)), ev.part_brands(spark, d), grid=[40, 90], pairs=30, starts=10, iterations=3)
        row = _scores(s).withColumn("year", F.lit(year))
        out = row if out is None else out.unionByName(row)
    return out


def _keywords(spark, d, least: int = 20):
    """All words in at least so many documents."""
    words = cut(ev.tokens_as_events(tables.load(spark, d, "documents", "doc_id", "text")))
    return words.join(ev.event_sizes(words, least).select("event"), "event", "left_semi")


_KEYWORDS = "SELECT event, node, first_ts FROM (SELECT *, count(*) OVER (PARTITION BY event) AS m FROM (" + sq.OCC["words"] + ")) WHERE m >= 20"


@register("keyword_scores", sq.query(_walk_scores_sql("doc", _KEYWORDS, (10, 30, 100), _LIGHT), f"SELECT {sq.SCORE_COLUMNS}, row_number() OVER (ORDER BY {_MID} DESC NULLS LAST, event) AS rank, row_number() OVER (ORDER BY m DESC, event) AS popularity FROM scores"))
def keyword_scores(spark, d):
    """All words in at least 20 documents, ranked by score and by popularity."""
    words = _keywords(spark, d)
    scored = cut(sc.score_events(gr.doc_nodes(spark, d), **_document_network(spark, d), occ=words, grid=[10, 30, 100], method="local_walks", **_LIGHT))
    popular = bl.popularity_rank(words).select("event", F.col("rank").alias("popularity"))
    ranked = sc.rank_events(scored).join(popular, "event")
    return _scores(ranked, "rank", "popularity")


@register(
    "clique_inflation",
    _two(sq.query(_PURCHASE, _Z), sq.query(_walk_scores_sql("segment", sq.OCC["purchases"], (20, 40), _LIGHT), _Z), "SELECT round((SELECT avg(z) FROM a), 6) AS own_network, round((SELECT avg(z) FROM b), 6) AS other_network"),
)
def clique_inflation(spark, d):
    """The same purchases on the network they made and on one they did not make."""
    rows = gr.bought(spark, d, starts=_LIGHT["starts"])
    a, b = _purchase_scores(spark, d, rows), _purchase_scores(spark, d, rows, **_segment_network(spark, d))
    mid = (F.col("z_lo") + F.col("z_hi")) / 2
    return a.agg(F.avg(mid).alias("own_network")).join(b.agg(F.avg(mid).alias("other_network")), how="cross").select(*_r("own_network", "other_network", places=6))


@register("rank_agreement", sq.query([*_PURCHASE, ("k", f"SELECT rank() OVER (ORDER BY {_MID}) + (count(*) OVER (PARTITION BY {_MID}) - 1) / 2.0 AS ra, rank() OVER (ORDER BY m) + (count(*) OVER (PARTITION BY m) - 1) / 2.0 AS rb FROM scores WHERE z_lo IS NOT NULL")], "SELECT round(corr(ra, rb), 6) AS spearman FROM k"))
def rank_agreement(spark, d):
    """Size is not correlation: rank correlation of the score with the size."""
    z = _purchase_scores(spark, d).withColumn("z", (F.col("z_lo") + F.col("z_hi")) / 2)
    return bl.spearman(z, "z", "m").select(*_r("spearman", places=6))


@register("event_communities", sq.query([*sq.graph("customer"), ("occ", _BOUGHT), ("r*", "SELECT event, node, node AS other FROM occ UNION SELECT r.event, r.node, arcs.dst FROM r JOIN arcs ON arcs.src = r.other JOIN occ ON occ.event = r.event AND occ.node = arcs.dst"), ("c", "SELECT event, node, min(other) AS component FROM r GROUP BY 1, 2")], "SELECT c.event, c.component, count(DISTINCT c.node) AS nodes, count(x.node) AS edges FROM c LEFT JOIN e ON e.src = c.node LEFT JOIN c x ON x.event = c.event AND x.node = e.dst GROUP BY 1, 2"))
def event_communities(spark, d):
    return bl.event_communities(gr.co_purchase(spark, d), ev.purchases(spark, d))


# --- time -----------------------------------------------------------------------------------------------------------


def _snap(step: str) -> tuple[str, str]:
    return ("snap", f"SELECT event, node, unnest(generate_series(date_trunc('{step}', first_ts), (SELECT max(date_trunc('{step}', first_ts)) FROM occ), INTERVAL 1 {step})) AS period FROM occ")


_EVOLVED = [2, 5, 11, 25, 60]


def _evolution(spark, d, occ, step, rows: DataFrame | None = None):
    adjacency = cut(gr.adjacency(gr.symmetrize(gr.co_purchase(spark, d, rows))))
    background = cut(nulls.build_background(gr.customer_nodes(spark, d), _EVOLVED, pairs=200, adjacency=adjacency, walks=16, max_steps=6, local=True))
    out = sc.score_evolution_beside(adjacency, occ, 16, 6, step, background=background)
    return out.select("event", F.date_format("period", "yyyy-MM-dd").alias("period"), "m", "starts_used", *_r("rho_lo", "rho_hi"), *_r("z_lo", "z_hi", places=6))


def _part_evolution(spark, d, step):
    rows = gr.bought(spark, d, dates=True)
    return _evolution(spark, d, ev.purchases(spark, d, rows=rows), step, rows)


def _evolution_sql(occ: str, step: str) -> str:
    """Snapshots as sets of their own, beside the random pairs of a fixed network."""
    pb = "SELECT event || '@' || strftime(period, '%Y-%m-%d') AS set_id, node FROM snap"
    problems, targets, null = f"SELECT set_id, node AS start FROM ({pb})", pb, []
    for m in _EVOLVED:
        null += sq.random_sets(m, 200, f"n{m}")
        problems += f" UNION ALL SELECT set_id, node FROM n{m} WHERE r = 1"
        targets += f" UNION ALL SELECT set_id, node FROM n{m}"
    means = ("rho", "SELECT set_id AS event, count(*) AS m, count(*) AS starts_used, avg(lo) AS rho_lo, avg(hi) AS rho_hi FROM bounds WHERE NOT starts_with(set_id, 'null#') GROUP BY 1")
    return sq.query(
        [*sq.graph("customer"), ("occ", occ), _snap(step), *null, *sq.batch(problems, targets), *sq.walk(16, 6), means, *sq.standardized()],
        "SELECT split_part(event, '@', 1) AS event, split_part(event, '@', 2) AS period, m, starts_used, round(rho_lo, 9) AS rho_lo, round(rho_hi, 9) AS rho_hi, round(z_lo, 6) AS z_lo, round(z_hi, 6) AS z_hi FROM scores",
    )


@register("evolution_quarter", _evolution_sql(sq.OCC["purchases"], "quarter"))
def evolution_quarter(spark, d):
    return _part_evolution(spark, d, "quarter")


@register("evolution_year", _evolution_sql(sq.OCC["purchases"], "year"))
def evolution_year(spark, d):
    return _part_evolution(spark, d, "year")


@register("evolution_types_month", _evolution_sql(sq.OCC["types"], "month"))
def evolution_types_month(spark, d):
    return _evolution(spark, d, ev.purchases(spark, d, "p_type"), "month")


@register(
    "evolution_newcomers",
    sq.query(
        [*sq.graph("customer"), ("occ", sq.OCC["types"]), ("nw", "SELECT event, node, date_trunc('year', first_ts) AS period FROM occ"), ("li", "SELECT DISTINCT a.event, a.node FROM nw a JOIN arcs ON arcs.src = a.node JOIN nw b ON b.event = a.event AND b.node = arcs.dst AND b.period < a.period")],
        "SELECT nw.event, strftime(period, '%Y-%m-%d') AS period, count(*) AS newcomers, count(li.node) AS linked FROM nw LEFT JOIN li ON li.event = nw.event AND li.node = nw.node GROUP BY 1, 2",
    ),
)
def evolution_newcomers(spark, d):
    out = sc.newcomer_kinds(gr.symmetrize(gr.co_purchase(spark, d)), ev.purchases(spark, d, "p_type"), "year")
    return out.select("event", F.date_format("period", "yyyy-MM-dd").alias("period"), "newcomers", "linked")


# --- synthetic events -----------------------------------------------------------------------------------------------

_SEEDS = f"SELECT node FROM nodes ORDER BY {mix_sql('node', '0', '5')}, node LIMIT 10"


def _cascade_sql(p: float, rounds: int, stop: int) -> list[tuple[str, str]]:
    coin = mix_sql("src", "dst", "13")
    parts = [*sq.graph("customer"), ("live", f"SELECT src, dst FROM arcs WHERE {coin} < {int(p * 2**32)}"), ("c0", f"SELECT node, 0 AS round FROM ({_SEEDS})")]
    for k in range(1, rounds + 1):
        parts.append((f"c{k}", f"SELECT * FROM c{k - 1} UNION ALL SELECT DISTINCT dst, {k} FROM live JOIN c{k - 1} c ON c.node = live.src AND c.round = {k - 1} WHERE (SELECT count(*) FROM c{k - 1}) <= {stop} AND dst NOT IN (SELECT node FROM c{k - 1})"))
    return parts


@register("cascade_members", sq.query(_cascade_sql(0.1, 12, 150), "SELECT node, round FROM c12"))
def cascade_members(spark, d):
    nodes = gr.customer_nodes(spark, d)
    return synth.cascade(gr.symmetrize(gr.co_purchase(spark, d)), synth.seeds(nodes, 10), 0.1, 150).select("node", "round")


@register("random_expansion", sq.query([("nodes", sq.NODES["customer"]), ("s", _SEEDS)], f"SELECT node FROM s UNION ALL (SELECT node FROM nodes WHERE node NOT IN (SELECT node FROM s) ORDER BY {mix_sql('node', '1', '17')}, node LIMIT 90)"))
def random_expansion(spark, d):
    nodes = gr.customer_nodes(spark, d)
    return synth.random_expansion(nodes, synth.seeds(nodes, 10), 100)


@register("cascade_vs_random")
def cascade_vs_random(spark, d, chances=(0.05, 0.1, 0.3)):
    """Scores of cascades and of random sets of their sizes, all in one batch."""
    nodes, arcs = gr.customer_nodes(spark, d), cut(gr.symmetrize(gr.co_purchase(spark, d)))
    first, occ = cut(synth.seeds(nodes, 10)), None
    for p in chances:
        c = synth.cascade(arcs, first, p, 150)
        both = c.select(F.lit(f"cascade@{p}").alias("event"), "node").unionByName(synth.random_expansion(nodes, first, c.count()).select(F.lit(f"random@{p}").alias("event"), "node"))
        occ = both if occ is None else occ.unionByName(both)
    scored = sc.score_events(nodes, arcs, cut(occ), grid=[10, 40, 160], pairs=100, starts=40, method="local_walks", walks=100, max_steps=8)
    return scored.select(F.split("event", "@")[0].alias("kind"), F.split("event", "@")[1].cast("double").alias("p_ac"), F.col("m").cast("long").alias("m"), F.round((F.col("z_lo") + F.col("z_hi")) / 2, 6).alias("z"))


def _removed_scores(p: float) -> str:
    edges = f"SELECT * FROM ({sq.EDGES['doc']}) WHERE {mix_sql('src', 'dst', '7')} >= {int(p * 2**32)}"
    chain = sq.scores("doc", sq.OCC["languages"], [50, 200], 100, 30, sq.walk(60, 8), edges=edges)
    return "SELECT * FROM (" + sq.query(chain, f"SELECT event, {p}::DOUBLE AS p_rm, round({_MID}, 6) AS z FROM scores") + ")"


@register("edge_removal_scores", " UNION ALL ".join(_removed_scores(p) for p in (0.0, 0.3, 0.6, 0.9)))
def edge_removal_scores(spark, d, removed=(0.0, 0.3, 0.6, 0.9)):
    """Languages on the document network as edges go; the background is rebuilt for each share."""
    nodes, occ = gr.doc_nodes(spark, d), ev.languages(spark, d)
    members = gr.groups_beside(gr.document_lines(spark, d), "line", "doc_id")
    edges, cores = cut(gr.shared_lines(spark, d)) if members is None else None, spark.sparkContext.defaultParallelism
    out = None
    for p in removed:
        if members is None:
            network = {"arcs": gr.symmetrize(gr.drop_edges(edges, p))}
        else:
            network = {"arcs": None, "lists": beside.Groups(*members, cores=cores, removed=int(p * 2**32))}
        s = sc.score_events(nodes, **network, occ=occ, grid=[50, 200], pairs=100, starts=30, method="local_walks", walks=60, max_steps=8)
        row = s.select("event", F.lit(p).alias("p_rm"), F.round((F.col("z_lo") + F.col("z_hi")) / 2, 6).alias("z"))
        out = row if out is None else out.unionByName(row)
    return out


_TOY = [
    *sq.graph("nation"),
    ("tg", "SELECT a.node || ',' || b.node || ',' || c.node AS set_id, unnest([a.node, b.node, c.node]) AS node FROM nodes a JOIN nodes b ON a.node < b.node JOIN nodes c ON b.node < c.node"),
    *_fixed_point(20),
    ("four", "SELECT [a.node, b.node, c.node, d.node] AS s FROM nodes a JOIN nodes b ON a.node < b.node JOIN nodes c ON b.node < c.node JOIN nodes d ON c.node < d.node"),
    ("member", "SELECT s, unnest(s) AS node FROM four"),
    ("named", "SELECT s, node, array_to_string(list_filter(s, lambda x: x <> node), ',') AS set_id FROM member"),
    ("every", "SELECT s, sum(coalesce(h.h, 0)) / 4 AS rho FROM named LEFT JOIN h USING (set_id, node) GROUP BY 1"),
    ("own", "SELECT CASE WHEN s = [0, 5, 10, 15] THEN 'A' WHEN s = [0, 3, 5, 8] THEN 'B' WHEN s = [0, 6, 12, 18] THEN 'C' END AS event, rho FROM every WHERE s IN ([0, 5, 10, 15], [0, 3, 5, 8], [0, 6, 12, 18])"),
]


@register("toy_examples", sq.query(_TOY, "SELECT own.event, round(own.rho, 6) AS rho, round(avg(CASE WHEN every.rho >= own.rho - 1e-9 THEN 1.0 ELSE 0.0 END), 6) AS p, round((own.rho - avg(every.rho)) / sqrt(var_pop(every.rho)), 4) AS z FROM own, every GROUP BY own.event, own.rho"))
def toy_examples(spark, d):
    """Exact p-values beside scores of the three nation sets."""
    moves, nodes, occ = gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), gr.nation_nodes(spark, d), _nation_sets(spark)
    every = cut(nulls.null_enumerate(moves, nodes, 4, sweeps=20))
    mean, var = every.agg(F.avg("rho"), F.var_pop("rho")).first()
    rho = measure.rho_exact(moves, nodes, occ).select("event", "rho_lo")
    above = every.join(F.broadcast(rho)).groupBy("event").agg(F.first("rho_lo").alias("r"), F.avg(F.when(F.col("rho") >= F.col("rho_lo") - 1e-9, 1.0).otherwise(0.0)).alias("p"))
    return above.select("event", F.round("r", 6).alias("rho"), F.round("p", 6).alias("p"), F.round((F.col("r") - mean) / var**0.5, 4).alias("z"))


# --- relational surface ---------------------------------------------------------------------------------------------


def _sized(spark, d) -> DataFrame:
    """(event, category, m) of purchases."""
    return ev.event_sizes(ev.purchases(spark, d)).join(ev.part_types(spark, d), "event")


_SIZED = [("occ", sq.OCC["purchases"]), ("z", "SELECT event, p_type AS category, count(*) AS m FROM occ JOIN part ON event = CAST(p_partkey AS VARCHAR) GROUP BY 1, 2")]


@register("scores_cube", sq.query(_SIZED, "SELECT coalesce(category, 'all') AS category, coalesce(CAST(m > 30 AS VARCHAR), 'all') AS large, CAST(GROUPING(category, m > 30) AS BIGINT) AS level, count(*) AS events, round(avg(m), 9) AS mean_m FROM z GROUP BY CUBE (category, m > 30)"))
def scores_cube(spark, d):
    z = _sized(spark, d).withColumn("large", F.col("m") > 30)
    out = z.cube("category", "large").agg(F.grouping_id().cast("long").alias("level"), F.count("*").alias("events"), F.round(F.avg("m"), 9).alias("mean_m"))
    return out.withColumns({c: F.coalesce(F.col(c).cast("string"), F.lit("all")) for c in ("category", "large")})


@register("scores_rollup_time", sq.query([("occ", sq.OCC["types"])], "SELECT coalesce(y, 'all') AS y, coalesce(q, 'all') AS q, newcomers FROM (SELECT CAST(year(first_ts) AS VARCHAR) AS y, CAST(quarter(first_ts) AS VARCHAR) AS q, count(*) AS newcomers FROM occ GROUP BY ROLLUP (1, 2))"))
def scores_rollup_time(spark, d):
    occ = ev.purchases(spark, d, "p_type").select(F.year("first_ts").alias("y"), F.quarter("first_ts").alias("q"))
    out = occ.rollup("y", "q").agg(F.count("*").alias("newcomers"))
    return out.select(*[F.coalesce(F.col(c).cast("string"), F.lit("all")).alias(c) for c in ("y", "q")], "newcomers")


@register("scores_window_moving", sq.query([("occ", sq.OCC["types"]), ("n", "SELECT event, date_trunc('year', first_ts) AS p, count(*) AS n FROM occ GROUP BY 1, 2")], "SELECT event, strftime(p, '%Y') AS year, CAST(sum(n) OVER w AS BIGINT) AS m, round(avg(n) OVER (PARTITION BY event ORDER BY p ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 9) AS moving, CAST(n - coalesce(lag(n) OVER w, 0) AS BIGINT) AS change FROM n WINDOW w AS (PARTITION BY event ORDER BY p)"))
def scores_window_moving(spark, d):
    n = ev.purchases(spark, d, "p_type").groupBy("event", F.date_trunc("year", "first_ts").alias("p")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("event").orderBy("p")
    return n.select("event", F.date_format("p", "yyyy").alias("year"), F.sum("n").over(w).alias("m"), F.round(F.avg("n").over(w.rowsBetween(-2, 0)), 9).alias("moving"), (F.col("n") - F.coalesce(F.lag("n").over(w), F.lit(0))).alias("change"))


_HALVES = "SELECT p_type AS event, o_custkey AS node, o_orderdate < TIMESTAMP '1998-01-01' AS early FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey"


@register("scores_setops", sq.query([("h", _HALVES), ("x", "SELECT event, node FROM h WHERE early"), ("y", "SELECT event, node FROM h WHERE NOT early")], "SELECT kind, event, count(*) AS nodes FROM (SELECT 'both' AS kind, * FROM (SELECT * FROM x INTERSECT SELECT * FROM y) UNION ALL SELECT 'only_first', * FROM (SELECT * FROM x EXCEPT SELECT * FROM y) UNION ALL SELECT 'either', * FROM (SELECT * FROM x UNION SELECT * FROM y)) GROUP BY 1, 2"))
def scores_setops(spark, d):
    """The buyers of each type before 1998 and since: in both, only before, in either."""
    o = tables.load(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    kind = tables.load(spark, d, "part", "p_partkey", "p_type")
    rows = tables.load(spark, d, "lineitem", "l_orderkey", "l_partkey").join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(kind, F.col("l_partkey") == F.col("p_partkey"))
    early = F.col("o_orderdate") < F.lit("1998-01-01").cast("timestamp")
    a, b = (rows.where(c).select(F.col("p_type").alias("event"), F.col("o_custkey").alias("node")).distinct() for c in (early, ~early))
    parts = {"both": a.intersect(b), "only_first": a.exceptAll(b), "either": a.unionByName(b).distinct()}
    out = None
    for name, df in parts.items():
        one = df.select(F.lit(name).alias("kind"), "event", "node")
        out = one if out is None else out.unionByName(one)
    return out.groupBy("kind", "event").agg(F.count("*").alias("nodes"))


@register("asof_background", sq.query([("z", "SELECT a.o_orderkey, a.o_orderdate, max(b.o_orderdate) AS before FROM orders a LEFT JOIN orders b ON b.o_custkey = a.o_custkey AND b.o_orderdate < a.o_orderdate GROUP BY 1, 2")], "SELECT o_orderkey, before IS NOT NULL AS had_before, CAST(coalesce(date_diff('day', before, o_orderdate), -1) AS BIGINT) AS days FROM z"))
def asof_background(spark, d):
    """The order in force before each order of a customer: an as-of join by one window."""
    o = tables.load(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    before = F.max(F.unix_timestamp("o_orderdate")).over(Window.partitionBy("o_custkey").orderBy(F.unix_timestamp("o_orderdate")).rangeBetween(Window.unboundedPreceding, -1))
    days = F.datediff("o_orderdate", F.timestamp_seconds("before"))
    return o.withColumn("before", before).select("o_orderkey", F.col("before").isNotNull().alias("had_before"), F.coalesce(days, F.lit(-1)).cast("long").alias("days"))


@register("interval_pairs", "SELECT a.user_id AS u, b.user_id AS v, count(*) AS n FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id < b.user_id AND abs(epoch(a.ts) - epoch(b.ts)) <= 30 GROUP BY 1, 2")
def interval_pairs(spark, d):
    """Users with an event of a type within 30 seconds of each other: an equi-join on buckets and their neighbours."""
    e = tables.load(spark, d, "events", "ts", "user_id", "event_type").withColumn("s", F.col("ts").cast("double")).withColumn("bucket", F.floor(F.col("s") / 30))
    a = e.select(F.col("user_id").alias("u"), "event_type", F.col("s").alias("su"), F.explode(F.array(F.col("bucket") - 1, F.col("bucket"), F.col("bucket") + 1)).alias("bucket"))
    b = e.select(F.col("user_id").alias("v"), "event_type", F.col("s").alias("sv"), "bucket")
    return a.join(b, ["event_type", "bucket"]).where((F.col("u") < F.col("v")) & (F.abs(F.col("su") - F.col("sv")) <= 30)).groupBy("u", "v").agg(F.count("*").alias("n"))


@register("score_sql_surface", sq.query([*_PURCHASE], "SELECT event, round((rho_lo - " + sq.heuristic("(SELECT count(*) FROM nodes)", "m") + ") / sqrt(var_rho), 6) AS z FROM scores"))
def score_sql_surface(spark, d):
    """The score again in SQL, over temporary views and the engine's SQL functions."""
    accuracy.register_sql(spark)
    tables.register_views(spark, event_scores=_purchase_scores(spark, d))
    n = gr.customer_nodes(spark, d).count()
    return spark.sql(f"SELECT event, round(z_score(rho_lo, null_mean({n}, m), var_rho), 6) AS z FROM event_scores")


# --- streaming ------------------------------------------------------------------------------------------------------


def _run_stream(df: DataFrame, mode: str) -> DataFrame:
    """Run a stream over what is there into files on the shared folder, a folder a batch, so that nothing gathers on the driver."""
    spark, name = df.sparkSession, f"stream_{uuid.uuid4().hex}"
    at, batches = f"{shared_dir(spark)}/{name}", []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{at}/rows/batch={number}")
        if number not in batches:
            batches.append(number)

    q = df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{at}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    if not batches:
        return spark.createDataFrame([], df.schema)
    # In complete mode a batch holds all rows anew.
    last = batches[-1:] if mode == "complete" else batches
    return spark.read.schema(df.schema).parquet(*[f"{at}/rows/batch={k}" for k in last])


def _stream(spark, d) -> DataFrame:
    """The events table as a stream of files; times become timestamps, as watermarks ask for."""
    raw = spark.read.parquet(f"{d}/events.parquet").schema
    return spark.readStream.schema(raw).parquet(f"{d}/events.parque[t]").withColumn("ts", F.col("ts").cast("timestamp"))


@register("stream_first_occurrence", sq.query([("occ", sq.OCC["props"])], "SELECT event, node, strftime(first_ts, '%Y-%m-%d %H:%M:%S') AS first_ts FROM occ"))
def stream_first_occurrence(spark, d):
    """What changes is given out with every batch; the last row of a pair is its earliest time."""
    out = _run_stream(arrivals.first_occurrences(arrivals.occurrences_of(_stream(spark, d))), "update")
    return out.groupBy("event", "node").agg(F.date_format(F.min("first_ts"), "yyyy-MM-dd HH:mm:ss").alias("first_ts"))


@register("stream_daily_counts", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS period, CAST(json_extract(props, '$.k') AS VARCHAR) AS event, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1, 2")
def stream_daily_counts(spark, d):
    out = _run_stream(arrivals.tumbling_counts(arrivals.occurrences_of(_stream(spark, d))), "complete")
    return out.select(F.date_format("period", "yyyy-MM-dd").alias("period"), "event", "n")


@register("stream_daily_newcomers", sq.query([("occ", sq.OCC["props"])], "SELECT strftime(date_trunc('day', first_ts), '%Y-%m-%d') AS period, event, count(*) AS newcomers FROM occ GROUP BY 1, 2"))
def stream_daily_newcomers(spark, d):
    """Nodes that an event reaches for the first time, by day: repeats are no newcomers."""
    first = _run_stream(arrivals.first_occurrences(arrivals.occurrences_of(_stream(spark, d))), "complete")
    return first.groupBy(F.date_format(F.date_trunc("day", "first_ts"), "yyyy-MM-dd").alias("period"), "event").agg(F.count("*").alias("newcomers"))


@register("stream_sliding_counts", "SELECT strftime(p, '%Y-%m-%d') AS period, event, count(*) AS n FROM (SELECT CAST(json_extract(props, '$.k') AS VARCHAR) AS event, unnest(generate_series(date_trunc('day', ts) - INTERVAL 6 DAY, date_trunc('day', ts), INTERVAL 1 DAY)) AS p FROM events WHERE event_type = 'purchase') GROUP BY 1, 2")
def stream_sliding_counts(spark, d):
    out = _run_stream(arrivals.sliding_counts(arrivals.occurrences_of(_stream(spark, d))), "complete")
    return out.select(F.date_format("period", "yyyy-MM-dd").alias("period"), "event", "n")


@register("stream_sessions", "SELECT user_id, count(*) AS sessions, CAST(sum(n) AS BIGINT) AS events FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= ts - INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY 1, 2) GROUP BY 1")
def stream_sessions(spark, d):
    out = _run_stream(arrivals.sessions(_stream(spark, d)), "complete")
    return out.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@register("stream_scores", sq.query([*sq.graph("user"), ("occ", sq.OCC["props"]), *sq.starts(None), *sq.batch(*sq.OWN), *sq.walk(16, 6)], "SELECT set_id AS event, count(*) AS m, round(avg(lo), 9) AS rho_lo, round(avg(hi), 9) AS rho_hi FROM bounds GROUP BY 1"))
def stream_scores(spark, d):
    """Scores after the stream has ended equal those of the whole table."""
    arcs = gr.symmetrize(gr.same_moment(spark, d))
    users = tables.load(spark, d, "events", "user_id").select(F.col("user_id").alias("start")).distinct()
    index = cut(px.walk_paths_local(gr.adjacency(arcs), users, 16, 6))
    store = f"{shared_dir(spark)}/scores-{uuid.uuid4().hex}"
    q = arrivals.occurrences_of(_stream(spark, d)).writeStream.foreachBatch(arrivals.rescoring_batch(index, store, 6)).option("checkpointLocation", f"{store}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return arrivals.latest_scores(spark, store).select("event", "m", *_r("rho_lo", "rho_hi"))


# --- cost -----------------------------------------------------------------------------------------------------------


def _timed(df: DataFrame) -> float:
    t = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - t


@register("timing_algorithms")
def timing_algorithms(spark, d, problems: int = 50, sizes=(15, 75, 300)):
    """Seconds a problem of iteration and of sampled walks, by set size."""
    nodes, arcs = gr.customer_nodes(spark, d), cut(gr.symmetrize(gr.co_purchase(spark, d)))
    moves, adj, rows = cut(gr.transition(arcs)), cut(gr.adjacency(arcs)), []
    for m in sizes:
        p, t = (cut(x) for x in nulls.random_problems(nodes, m, problems))
        for n in (1, 9):
            rows.append(("iterative", n, m, _timed(px.dht_iterative(moves, p, t, n)) / problems))
        for s in (1, 17):
            rows.append(("walks", s, m, _timed(px.dht_walks(adj, p, t, 600, s, local=True)) / problems))
    return spark.createDataFrame(rows, "method string, steps int, m int, secs_a_problem double")


@register("timing_one")
def timing_one(spark, d):
    """Seconds of one H, one R of 50 sampled members and one Z with a ready background, at 600 walks of 12 steps."""
    nodes, adj = gr.customer_nodes(spark, d), cut(gr.adjacency(gr.symmetrize(gr.co_purchase(spark, d))))
    p, t = (cut(x) for x in nulls.random_problems(nodes, 75, 1))
    one = cut(ev.segments(spark, d).where("event = 'BUILDING'"))
    ready = cut(nulls.null_by_pairs(nodes, 300, 200, adjacency=adj, walks=100, local=True))

    def measured():
        return measure.rho_walks(adj, one, 50, 600, 12, local=True)

    rows = [
        ("H", _timed(px.dht_walks(adj, p, t, 600, 12, local=True))),
        ("R", _timed(measured())),
        ("Z", _timed(sc.adjusted_score(measured(), nulls.interpolate(ready, ev.event_sizes(one).select("m"))))),
    ]
    return spark.createDataFrame(rows, "what string, secs double")


@register("scale_by_nodes")
def scale_by_nodes(spark, d, shares=(0.25, 0.5, 1.0), problems: int = 50):
    """Seconds a problem of sampled walks on induced subgraphs, for sets of half a percent and five percent."""
    nodes, edges, rows = gr.part_nodes(spark, d), cut(gr.co_order(spark, d, returned=True)), []
    total = nodes.count()
    for share in shares:
        few, inside = gr.induced_subgraph(nodes, edges, int(total * share))
        few, adj = cut(few), cut(gr.adjacency(gr.symmetrize(inside)))
        for part in (0.005, 0.05):
            m = max(2, int(total * share * part))
            p, t = (cut(x) for x in nulls.random_problems(few, m, problems))
            rows.append((int(total * share), m, _timed(px.dht_walks(adj, p, t, 600, 12, local=True)) / problems))
    return spark.createDataFrame(rows, "n int, m int, secs_a_problem double")


@register("memory_by_edges", sq.query([*sq.graph("part"), ("x", "SELECT name, arcs FROM (SELECT 'part' AS name, count(*) AS arcs FROM arcs)")], "SELECT name, arcs, 8 * arcs AS neighbour_bytes FROM x"))
def memory_by_edges(spark, d):
    """Bytes of neighbours in the adjacency against arcs."""
    adj = gr.adjacency(gr.symmetrize(gr.co_order(spark, d)))
    return adj.agg(F.lit("part").alias("name"), F.sum(F.size("nbrs")).alias("arcs"), (8 * F.sum(F.size("nbrs"))).alias("neighbour_bytes"))


def _saturation(n: int) -> str:
    return "SELECT * FROM (" + sq.query([*sq.graph("customer"), ("occ", sq.OCC["segments"]), *sq.starts(10), *sq.batch(*sq.OWN), *sq.walk(n, 8)], f"SELECT CAST({n} AS INTEGER) AS walks, round(avg(lo), 9) AS mean, round(stddev_samp(lo), 9) AS sd FROM bounds") + ")"


@register("walk_saturation", " UNION ALL ".join(map(_saturation, (50, 100, 200, 400, 600, 1200, 2400))))
def walk_saturation(spark, d, counts=(50, 100, 200, 400, 600, 1200, 2400)):
    """Mean of the lower bounds and their spread over problems as walks grow."""
    p, t, arcs = _segment_batch(spark, d, 10)
    adj, out = cut(gr.adjacency(arcs)), None
    for n in counts:
        b = px.dht_walks(adj, p, t, n, 8, local=True).agg(F.lit(n).alias("walks"), F.round(F.avg("lo"), 9).alias("mean"), F.round(F.stddev_samp("lo"), 9).alias("sd"))
        out = b if out is None else out.unionByName(b)
    return out


_CURVE = {"customer": (gr.customer_nodes, gr.co_purchase), "segment": (gr.customer_nodes, gr.segment_nation), "part_returned": (gr.part_nodes, lambda spark, d: gr.co_order(spark, d, returned=True))}
_CURVE_SIZES = (5, 20, 80)


def _null_point(name: str, m: int) -> str:
    chain = [*sq.graph(name), *sq.random_sets(m, 1500, "ns"), *sq.batch("SELECT set_id, node AS start FROM ns WHERE r = 1", "SELECT set_id, node FROM ns"), *sq.walk(100, 8)]
    h = sq.heuristic("(SELECT count(*) FROM nodes)", str(m))
    mid = "(avg(lo) + avg(hi)) / 2"
    linked = "(SELECT avg(CASE WHEN node IN (SELECT src FROM arcs) THEN 1.0 ELSE 0.0 END) FROM nodes)"
    return "SELECT * FROM (" + sq.query(chain, f"SELECT '{name}' AS graph_id, {m}::BIGINT AS m, round(avg(lo), 9) AS mean_lo, round(avg(hi), 9) AS mean_hi, round(sqrt(var_samp((lo + hi) / 2) / count(*)), 9) AS se, round({h}, 9) AS heuristic, round({h} * {linked}, 9) AS heuristic_linked, round({h} / ({mid}) - 1, 6) AS relative_gap FROM bounds") + ")"


@register("null_curve_vs_heuristic", " UNION ALL ".join(_null_point(g, m) for g in _CURVE for m in _CURVE_SIZES))
def null_curve_vs_heuristic(spark, d, pairs: int = 1500):
    """Sampled null mean with its error beside the closed form, on three networks."""
    out = None
    for name, (nodes_of, edges_of) in _CURVE.items():
        nodes, (arcs, groups) = nodes_of(spark, d), _arcs_or_cliques(spark, d, edges_of)
        if groups is None:
            arcs = cut(arcs)
            over, deg = {"adjacency": cut(gr.adjacency(arcs))}, gr.degrees(nodes, arcs)
        else:
            over, deg = {"cliques": groups}, nodes.join(groups.select("node", (F.col("size") - 1).alias("deg")), "node", "left").fillna(0)
        bg = nulls.build_background(nodes, list(_CURVE_SIZES), pairs=pairs, walks=100, max_steps=8, local=True, **over)
        share = nulls.linked_share(deg)
        form = nulls.null_heuristic(bg.select("m"), nodes.count()).select("m", F.col("mean_lo").alias("heuristic"))
        row = bg.join(form, "m").select(
            F.lit(name).alias("graph_id"),
            "m",
            *_r("mean_lo", "mean_hi"),
            F.round(F.sqrt(F.col("var_h") / F.col("pairs")), 9).alias("se"),
            *_r("heuristic"),
            F.round(F.col("heuristic") * share, 9).alias("heuristic_linked"),
            F.round(F.col("heuristic") / ((F.col("mean_lo") + F.col("mean_hi")) / 2) - 1, 6).alias("relative_gap"),
        )
        out = row if out is None else out.unionByName(row)
    return out


# --- smaller pieces -------------------------------------------------------------------------------------------------


@register("raw_rank", sq.query([*_SEGMENT, *sq.iterate(3), *sq.RHO], "SELECT event, round(rho_lo, 9) AS rho_lo, row_number() OVER (ORDER BY rho_lo DESC, event) AS rank FROM rho"))
def raw_rank(spark, d):
    """Events by the raw measure, which does not allow for their sizes."""
    r = measure.rho_iterative(gr.transition(gr.symmetrize(gr.co_purchase(spark, d))), ev.segments(spark, d), 20, 3)
    return bl.raw_rank(r).select("event", *_r("rho_lo"), "rank")


@register("random_placement", sq.query([("nodes", sq.NODES["customer"]), *sq.random_sets(40, 1, "n40")], "SELECT 'random#40' AS event, node FROM n40"))
def random_placement(spark, d):
    return bl.random_placement(gr.customer_nodes(spark, d), 40)


@register("assigned_ids", "SELECT p_partkey, p_brand, dense_rank() OVER (ORDER BY p_brand) - 1 AS node FROM part")
def assigned_ids(spark, d):
    return gr.assign_ids(tables.load(spark, d, "part", "p_partkey", "p_brand"), "p_brand").select("p_partkey", "p_brand", "node")


@register("dht_walks_safety_cap", sq.query([*_NATION, *sq.walk(8, 64)], _BOUNDS))
def dht_walks_safety_cap(spark, d):
    """Walks without a working step cap, only the safety cap."""
    occ = _nation_sets(spark)
    adj = gr.adjacency(gr.symmetrize(gr.nation_ring(spark, d)))
    return px.dht_walks(adj, ev.problems(occ), ev.targets(occ), 8, 64, local=True).select("set_id", "start", *_r("lo", "hi"))


@register("operation_counts", sq.query(_WALK, f"SELECT set_id, count(*) AS walks, CAST(sum(coalesce(hit, steps)) AS BIGINT) AS steps_walked, count(*) * {_STEPS} AS most_steps, (SELECT count(*) FROM arcs) * 3 AS edges_touched FROM hits GROUP BY 1"))
def operation_counts(spark, d):
    """Steps, each with a look-up of the set, that walks need until they hit or end, the most they could, and the arcs
    that three iterations go over."""
    p, t, arcs = _segment_batch(spark, d)
    arcs = cut(arcs)
    hits = px.first_hits(px.walk_paths_local(gr.adjacency(arcs), p, _WALKS, _STEPS), p, t)
    n = F.count("*")
    return hits.groupBy("set_id").agg(n.alias("walks"), F.sum(F.coalesce("hit", "steps")).cast("long").alias("steps_walked"), (n * _STEPS).alias("most_steps"), F.lit(3 * arcs.count()).cast("long").alias("edges_touched"))


def _tail_sql(z: str) -> str:
    """Upper tail of the normal law by the same rational polynomial."""
    x = f"(abs({z}) / sqrt(2.0))"
    t = f"(1 / (1 + 0.3275911 * {x}))"
    # Fixed values of the approximation.
    series = f"{t} * (0.254829592::DOUBLE + {t} * (-0.284496736::DOUBLE + {t} * (1.421413741::DOUBLE + {t} * (-1.453152027::DOUBLE + {t} * 1.061405429::DOUBLE))))"
    return f"(CASE WHEN {z} >= 0 THEN {series} * exp(-{x} * {x}) / 2 ELSE 1 - {series} * exp(-{x} * {x}) / 2 END)"


@register("normal_pvalues", sq.query([*_scores_sql("segment", sq.OCC["segments"], "heuristic"), ("mid", f"SELECT event, {_MID} AS z FROM scores")], f"SELECT event, round(z, 6) AS z, round({_tail_sql('z')}, 6) AS p, {_tail_sql('z')} <= 0.05 AS correlated FROM mid"))
def normal_pvalues(spark, d):
    """Approximate upper tails of the segments' scores, and the decision at 5 percent."""
    z = _segment_scores(spark, d, mean="heuristic").withColumn("z", (F.col("z_lo") + F.col("z_hi")) / 2)
    return sc.is_correlated(z.withColumn("p", sc.normal_pvalue("z"))).select("event", *_r("z", "p", places=6), "correlated")
