"""More registered queries: walks over groups, accuracy, time joins, summaries, streams and Python functions."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netcorr import oracles as sq
from netcorr import workloads as wl
from netcorr.functions import accuracy
from netcorr.functions.python_functions import kendall_tau, register_python
from netcorr.operators import events as ev
from netcorr.operators import graph as gr
from netcorr.operators import measure, nulls, temporal
from netcorr.operators import proximity as px
from netcorr.operators import score as sc
from netcorr.plans.runtime import cut, shared_dir
from netcorr.sources import tables
from netcorr.streaming import arrivals
from netcorr.workloads import register

_r = wl._r

# --- walks over groups ----------------------------------------------------------------------------------------------


def _bought_together(spark, d):
    o = tables.load(spark, d, "orders", "o_orderkey", "o_custkey")
    li = tables.load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey")
    return gr.projection(li.join(o, F.col("l_orderkey") == F.col("o_orderkey")), ["l_partkey", "l_suppkey"], "o_custkey")


_BOUGHT_WALK = sq.walk_groups(32, 8, "lineitem JOIN orders ON l_orderkey = o_orderkey", "l_partkey, l_suppkey", "o_custkey")


@register("dht_projected_walks", sq.query([("occ", sq.OCC["segments"]), *sq.starts(20), *sq.batch(*sq.OWN), *_BOUGHT_WALK], "SELECT set_id, start, hits, misses, dead, round(lo, 9) AS lo, round(hi, 9) AS hi FROM hist JOIN bounds USING (set_id, start)"))
def dht_projected_walks(spark, d):
    """Walks on the weighted network of customers who bought the same, over the purchases themselves."""
    occ = ev.segments(spark, d)
    h = px.dht_walks_projected(*_bought_together(spark, d), ev.problems(ev.sample_starts(occ, 20)), ev.targets(occ), 32, 8)
    return h.select("set_id", "start", "hits", "misses", "dead", *_r("lo", "hi"))


_SEGMENT_WALK = sq.walk_groups(64, 12, "customer", "c_nationkey, c_mktsegment", "c_custkey")


@register("score_segments_projected", sq.query(sq.scores("segment", sq.OCC["segments"], [10, 30, 100, 300], 100, 20, _SEGMENT_WALK), wl._ROWS))
def score_segments_projected(spark, d):
    """Segments on the network of nation and segment without making its cliques."""
    c = tables.load(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    both = gr.projection(c, ["c_nationkey", "c_mktsegment"], "c_custkey")
    return wl._scores(sc.score_events(gr.customer_nodes(spark, d), None, ev.segments(spark, d), grid=[10, 30, 100, 300], method="projected_walks", projected=both, **wl._LIGHT))


# --- accuracy -------------------------------------------------------------------------------------------------------


@register("bracket_width", sq.query([*wl._NATION, *sq.iterate(6, every=True)], f"SELECT set_id, t, round(max(hi - lo), 9) AS width, max(hi - lo) <= power({sq.D}, t) + 1e-12 AS within FROM bounds GROUP BY 1, 2"))
def bracket_width(spark, d):
    """The widest bracket after each iteration, which the weight of the next step bounds."""
    occ = wl._nation_sets(spark)
    b = px.dht_iterative(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), ev.problems(occ), ev.targets(occ), 6, every=True)
    wide = F.max(F.col("hi") - F.col("lo"))
    return b.groupBy("set_id", "t").agg(F.round(wide, 9).alias("width"), (wide <= F.pow(F.lit(accuracy.DECAY), F.first("t")) + 1e-12).alias("within"))


_EPS = accuracy.walk_error(100, 0.05)
_OUTSIDE = [
    *sq.graph("nation"),
    ("occ", sq.OCC["nation_sets"]),
    ("tg", "SELECT event AS set_id, node FROM occ"),
    ("pb", "SELECT u.set_id, nodes.node AS start FROM (SELECT DISTINCT set_id FROM tg) u, nodes WHERE NOT EXISTS (SELECT 1 FROM tg WHERE tg.set_id = u.set_id AND tg.node = nodes.node)"),
    *wl._fixed_point(34),
    *sq.walk(100, 12),
]


@register("coverage_walks", sq.query(_OUTSIDE, f"SELECT b.set_id, count(*) AS problems, avg(CASE WHEN h.h BETWEEN lo - {_EPS!r} AND hi + {_EPS!r} THEN 1.0 ELSE 0.0 END) >= 0.95 AS covered, round(max(abs((lo + hi) / 2 - h.h)), 9) AS worst FROM bounds b JOIN h ON h.set_id = b.set_id AND h.node = b.start GROUP BY 1"))
def coverage_walks(spark, d):
    """Sampled values beside exact ones: at least the promised share lies within the error of 100 walks."""
    arcs, nodes, t = cut(gr.symmetrize(gr.nation_ring(spark, d))), gr.nation_nodes(spark, d), ev.targets(wl._nation_sets(spark))
    exact = cut(px.dht_exact_dense(gr.transition(arcs), nodes, t)).withColumnRenamed("node", "start")
    got = px.dht_walks(gr.adjacency(arcs), exact.select("set_id", "start"), t, 100, 12, local=True).join(exact, ["set_id", "start"])
    inside = F.col("h").between(F.col("lo") - _EPS, F.col("hi") + _EPS)
    worst = F.max(F.abs((F.col("lo") + F.col("hi")) / 2 - F.col("h")))
    return got.groupBy("set_id").agg(F.count("*").alias("problems"), (F.avg(F.when(inside, 1.0).otherwise(0.0)) >= 0.95).alias("covered"), F.round(worst, 9).alias("worst"))


@register("dht_membership", sq.query(wl._WALK, "SELECT v AS membership, set_id, start, walks, hits, misses, dead FROM hist, (VALUES ('array'), ('broadcast'), ('join')) m(v)"))
def dht_membership(spark, d):
    """The ways to tell whether a step is inside the set, on the same walks."""
    p, t, arcs = wl._segment_batch(spark, d)
    paths, out = cut(px.walk_paths_local(gr.adjacency(arcs), p, wl._WALKS, wl._STEPS)), None
    for how in ("array", "broadcast", "join"):
        h = px.hit_histogram(px.first_hits(paths, p, t, how), wl._STEPS).select(F.lit(how).alias("membership"), "set_id", "start", "walks", "hits", "misses", "dead")
        out = h if out is None else out.unionByName(h)
    return out


@register("rho_sampled_starts", sq.query([*sq.graph("nation"), ("occ", sq.OCC["nation_sets"]), *sq.starts(2), *sq.batch(*sq.OWN), *sq.iterate(5), *sq.RHO], wl._RHO_COLUMNS))
def rho_sampled_starts(spark, d):
    r = measure.rho_iterative(gr.transition(gr.symmetrize(gr.nation_ring(spark, d))), wl._nation_sets(spark), 2, 5)
    return r.select("event", "m", "starts_used", *_r("rho_lo", "rho_hi"))


@register("memory_measured")
def memory_measured(spark, d, shares=(0.25, 0.5, 1.0)):
    """Bytes of the adjacency as Arrow holds it, for shares of the edges: they grow with arcs."""
    edges, out = cut(gr.co_order(spark, d)), None
    for share in shares:
        adj = gr.adjacency(gr.symmetrize(gr.drop_edges(edges, 1 - share)))

        def sizes(batches):
            import pyarrow as pa

            for b in batches:
                yield pa.RecordBatch.from_pydict({"bytes": pa.array([b.nbytes], pa.int64()), "arcs": pa.array([len(b.column("nbrs").flatten())], pa.int64())})

        row = adj.select("node", "block", "deg", "nbrs").mapInArrow(sizes, "bytes long, arcs long").agg(F.lit(share).alias("share"), F.sum("arcs").alias("arcs"), F.sum("bytes").alias("bytes")).withColumn("bytes_an_arc", F.round(F.col("bytes") / F.col("arcs"), 3))
        out = row if out is None else out.unionByName(row)
    return out


# --- rankings -------------------------------------------------------------------------------------------------------


@register(
    "khop_ranked",
    sq.query(
        [
            *wl._PURCHASE,
            ("k", f"SELECT event, row_number() OVER (ORDER BY {wl._MID} DESC NULLS LAST, event) AS rank, count(*) OVER () AS n FROM scores"),
            ("chosen", "SELECT event, rank FROM k WHERE rank <= 3 OR rank > n - 3 OR abs(rank - (n + 1) // 2) <= 1"),
            ("all_occ", "SELECT event, node FROM occ"),
            ("few", "SELECT o.event, o.node FROM all_occ o JOIN chosen USING (event)"),
            *[(n, s.replace("FROM occ", "FROM few")) for n, s in wl._levels(3)],
            ("found", "SELECT a.event, r.dist AS k, count(*) AS pairs FROM few a JOIN few b ON a.event = b.event AND a.node < b.node JOIN reach r ON r.start = a.node AND r.node = b.node GROUP BY 1, 2"),
        ],
        "SELECT c.event, c.rank, CAST(g.k AS INTEGER) AS k, coalesce(pairs, 0) AS pairs FROM chosen c CROSS JOIN range(1, 4) g(k) LEFT JOIN found f ON f.event = c.event AND f.k = g.k",
    ),
)
def khop_ranked(spark, d):
    """Pairs within 1 to 3 steps for the events at the top, in the middle and at the bottom of the ranking."""
    rows = gr.bought(spark, d, starts=wl._LIGHT["starts"])
    ranked = cut(sc.rank_events(wl._purchase_scores(spark, d, rows)).select("event", "rank"))
    n = ranked.count()
    chosen = F.broadcast(ranked.where((F.col("rank") <= 3) | (F.col("rank") > n - 3) | (F.abs(F.col("rank") - (n + 1) // 2) <= 1)))
    some = ev.purchases(spark, d, rows=rows).join(chosen.select("event"), "event", "left_semi")
    return wl.bl.khop_pairs(gr.symmetrize(gr.co_purchase(spark, d, rows)), some, 3).join(chosen, "event").select("event", "rank", "k", "pairs")


@register("score_bottom_by_category", sq.query([*wl._PURCHASE, ("c", f"SELECT p_type AS category, event, m, rho_lo, rho_hi, z_lo, z_hi, row_number() OVER (PARTITION BY p_type ORDER BY {wl._MID}, event) AS rank FROM scores JOIN part ON event = CAST(p_partkey AS VARCHAR) WHERE z_lo IS NOT NULL")], wl._IN_CATEGORY))
def score_bottom_by_category(spark, d):
    return wl._in_category(spark, d, ascending=True)


# --- time and summaries ---------------------------------------------------------------------------------------------

_QUARTERS = ("held", "SELECT event, p + INTERVAL 3 MONTH AS since, CAST(sum(count(*)) OVER (PARTITION BY event ORDER BY p) AS BIGINT) AS m FROM (SELECT event, date_trunc('quarter', first_ts) AS p FROM occ) GROUP BY event, p")


def _quarters(spark, d) -> DataFrame:
    """(event, since, m): the size of each type's set at the end of a quarter, in force from then on."""
    n = ev.purchases(spark, d, "p_type").groupBy("event", F.date_trunc("quarter", "first_ts").alias("p")).agg(F.count("*").alias("n"))
    return n.select("event", (F.col("p") + F.expr("interval 3 months")).alias("since"), F.sum("n").over(Window.partitionBy("event").orderBy("p")).alias("m"))


@register(
    "asof_sizes",
    sq.query(
        [("occ", sq.OCC["types"]), _QUARTERS, ("sold", "SELECT p_type AS event, o_orderdate AS sold_at FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey")],
        "SELECT s.event, CAST(year(sold_at) AS INTEGER) AS year, count(*) AS lines, count(h.m) AS matched, CAST(coalesce(sum(h.m), 0) AS BIGINT) AS total FROM sold s ASOF LEFT JOIN held h ON s.event = h.event AND s.sold_at >= h.since GROUP BY 1, 2",
    ),
)
def asof_sizes(spark, d):
    """Every line sold beside the size its type's set had in force at the order's date."""
    o = tables.load(spark, d, "orders", "o_orderkey", "o_orderdate")
    kind = tables.load(spark, d, "part", "p_partkey", "p_type")
    sold = tables.load(spark, d, "lineitem", "l_orderkey", "l_partkey").join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(kind, F.col("l_partkey") == F.col("p_partkey")).select(F.col("p_type").alias("event"), F.col("o_orderdate").alias("sold_at"))
    both = temporal.asof_join(sold, _quarters(spark, d), "event", "sold_at", "since", ["m"])
    return both.groupBy("event", F.year("sold_at").alias("year")).agg(F.count("*").alias("lines"), F.count("m").alias("matched"), F.coalesce(F.sum("m"), F.lit(0)).cast("long").alias("total"))


@register(
    "evolution_moving",
    "WITH z AS (SELECT event, period, CAST(round((z_lo + z_hi) * 1e6) AS BIGINT) AS z FROM (" + wl.ORACLES["evolution_types_month"] + ")) SELECT event, period, round(CAST(sum(z) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS DOUBLE) / (2e6 * count(z) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)), 9) AS moving, round(CAST(z - lag(z) OVER w AS DOUBLE) / 2e6, 9) AS change FROM z WINDOW w AS (PARTITION BY event ORDER BY period)",
)
def evolution_moving(spark, d):
    """Standardized scores of types by month, smoothed over three months, and their change; sums are of whole numbers."""
    w = Window.partitionBy("event").orderBy("period")
    near = w.rowsBetween(-2, 0)
    z = wl.evolution_types_month(spark, d).select("event", "period", F.round((F.col("z_lo") + F.col("z_hi")) * 1e6).cast("long").alias("z"))
    moving = F.sum("z").over(near).cast("double") / (F.lit(2e6) * F.count("z").over(near))
    return z.select("event", "period", F.round(moving, 9).alias("moving"), F.round((F.col("z") - F.lag("z").over(w)).cast("double") / 2e6, 9).alias("change"))


_NEW_BY_MONTH = ("n", "SELECT event, date_trunc('month', first_ts) AS p, count(*) AS n FROM occ GROUP BY 1, 2")


@register(
    "evolution_trend",
    sq.query(
        [("occ", sq.OCC["types"]), _NEW_BY_MONTH, ("x", "SELECT a.event, sign(b.n - a.n) AS s FROM n a JOIN n b ON a.event = b.event AND a.p < b.p")],
        "SELECT event, round(sum(s) / sqrt(count(*) * CAST(sum(abs(s)) AS DOUBLE)), 9) AS tau FROM x GROUP BY 1",
    ),
)
def evolution_trend(spark, d):
    """Whether the newcomers of a type grow: rank agreement of months and newcomers."""
    n = ev.purchases(spark, d, "p_type").groupBy("event", F.date_trunc("month", "first_ts").alias("p")).agg(F.count("*").alias("n"))
    return n.groupBy("event").agg(kendall_tau(F.unix_timestamp("p").cast("double"), F.col("n").cast("double")).alias("tau")).select("event", *_r("tau"))


@register("scores_window_ranks", sq.query(wl._SIZED, "SELECT event, category, dense_rank() OVER w AS dense, round(percent_rank() OVER w, 9) AS share, CAST(ntile(4) OVER (PARTITION BY category ORDER BY m DESC, event) AS INTEGER) AS quarter FROM z WINDOW w AS (PARTITION BY category ORDER BY m DESC)"))
def scores_window_ranks(spark, d):
    w = Window.partitionBy("category").orderBy(F.desc("m"))
    return wl._sized(spark, d).select("event", "category", F.dense_rank().over(w).cast("long").alias("dense"), F.round(F.percent_rank().over(w), 9).alias("share"), F.ntile(4).over(Window.partitionBy("category").orderBy(F.desc("m"), "event")).alias("quarter"))


@register(
    "scores_summary",
    sq.query(wl._SIZED, "SELECT category, count(*) AS events, round(stddev_samp(m), 9) AS sd, CAST(quantile_disc(m, 0.9) AS BIGINT) AS p90, arg_max(event, m * 10000000000 + CAST(event AS BIGINT)) AS largest, arg_min(event, m * 10000000000 + CAST(event AS BIGINT)) AS smallest, round(corr(m, CAST(event AS DOUBLE)), 6) AS correlation, round(covar_samp(m, CAST(event AS DOUBLE)), 4) AS covariance, true AS approx_close FROM z GROUP BY 1"),
)
def scores_summary(spark, d):
    """Sizes of events by category: spread, quantiles, extremes, and how they go with the number of the part."""
    number = F.col("event").cast("long")
    one = F.col("m") * 10_000_000_000 + number
    close = F.abs(F.approx_count_distinct("event", 0.02) - F.count("*")) <= 0.2 * F.count("*") + 1
    return _sized_numbers(spark, d).groupBy("category").agg(
        F.count("*").alias("events"),
        F.round(F.stddev_samp("m"), 9).alias("sd"),
        F.percentile_approx("m", 0.9, 1_000_000).alias("p90"),
        F.max_by("event", one).alias("largest"),
        F.min_by("event", one).alias("smallest"),
        F.round(F.corr(F.col("m").cast("double"), number.cast("double")), 6).alias("correlation"),
        F.round(F.covar_samp(F.col("m").cast("double"), number.cast("double")), 4).alias("covariance"),
        close.alias("approx_close"),
    )


def _sized_numbers(spark, d) -> DataFrame:
    return wl._sized(spark, d)


@register("scores_pivot", sq.query([("occ", sq.OCC["types"]), ("y", "SELECT event, year(first_ts) AS y FROM occ")], "SELECT event, " + ", ".join(f"count(*) FILTER (WHERE y = {y}) AS y{y}" for y in wl._YEARS) + " FROM y GROUP BY 1"))
def scores_pivot(spark, d):
    """Newcomers of each type, a column a year."""
    y = ev.purchases(spark, d, "p_type").withColumn("y", F.year("first_ts"))
    return y.groupBy("event").pivot("y", list(wl._YEARS)).count().fillna(0).select("event", *[F.col(str(k)).alias(f"y{k}") for k in wl._YEARS])


@register("score_records", sq.query(wl._SIZED, "SELECT event, CAST(to_json({'event': event, 'category': category, 'm': m}) AS VARCHAR) AS record FROM z"))
def score_records(spark, d):
    return wl._sized(spark, d).select("event", F.to_json(F.struct("event", "category", "m")).alias("record"))


@register("scores_partitioned", sq.query(wl._SIZED, "SELECT category, count(*) AS events, CAST(sum(m) AS BIGINT) AS occurrences FROM z GROUP BY 1"))
def scores_partitioned(spark, d):
    """Sizes written by category and read back, a folder each."""
    path = f"{shared_dir(spark)}/scores-{uuid.uuid4().hex}"
    tables.write_table(wl._sized(spark, d), path, partition_by=("category",))
    back = spark.read.schema("event string, m long, category string").parquet(path)
    return back.groupBy("category").agg(F.count("*").alias("events"), F.sum("m").alias("occurrences"))


@register(
    "sql_views",
    sq.query(
        [*sq.graph("customer"), ("occ", sq.OCC["segments"])],
        "SELECT occ.event, count(DISTINCT occ.node) AS nodes, count(a.dst) AS arcs, count(x.node) AS inside FROM occ JOIN nodes USING (node) LEFT JOIN arcs a ON a.src = occ.node LEFT JOIN occ x ON x.event = occ.event AND x.node = a.dst GROUP BY 1",
    ),
)
def sql_views(spark, d):
    """Arcs of each event's members and those that stay inside, in SQL over the engine's views."""
    tables.register_views(spark, graph_nodes=gr.customer_nodes(spark, d), graph_edges=gr.symmetrize(gr.co_purchase(spark, d)), occurrences=ev.segments(spark, d))
    return spark.sql(
        """SELECT o.event, count(DISTINCT o.node) AS nodes, count(a.dst) AS arcs, count(x.node) AS inside
        FROM occurrences o JOIN graph_nodes n ON n.node = o.node LEFT JOIN graph_edges a ON a.src = o.node LEFT JOIN occurrences x ON x.event = o.event AND x.node = a.dst GROUP BY o.event"""
    )


@register("udtf_size_grid", "SELECT DISTINCT l_returnflag, CAST(round_even(2 * power(n / 2.0::DOUBLE, k / 5.0), 0) AS BIGINT) AS m FROM (SELECT l_returnflag, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1), range(6) r(k)")
def udtf_size_grid(spark, d):
    """A grid of sizes up to that of the largest set, the parts with lines of each return flag."""
    register_python(spark)
    parts = tables.load(spark, d, "lineitem", "l_returnflag", "l_partkey").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("n"))
    tables.register_views(spark, flagged=parts)
    return spark.sql("SELECT f.l_returnflag, g.m FROM flagged f, LATERAL size_grid(2, f.n, 6) g")


@register("udtf_walk_trace", sq.query([*sq.graph("nation"), ("pb", "SELECT 'x' AS set_id, node AS start FROM nodes"), ("tg", "SELECT 'x' AS set_id, node FROM nodes"), *sq.walk(3, 6)], "SELECT start, walk, step, node FROM paths WHERE step > 0"))
def udtf_walk_trace(spark, d):
    """Traces of single walks on the small network of nations, whose adjacency travels as two arrays."""
    register_python(spark)
    adj = gr.adjacency(gr.symmetrize(gr.nation_ring(spark, d)))
    held = adj.agg(F.sort_array(F.collect_list(F.struct("node", "nbrs"))).alias("x")).select(F.col("x.node").alias("nodes"), F.col("x.nbrs").alias("nbrs"))
    starts = gr.nation_nodes(spark, d).join(spark.range(3).withColumnRenamed("id", "walk"), how="cross")
    tables.register_views(spark, traced_starts=starts.join(F.broadcast(held), how="cross"))
    return spark.sql("SELECT s.node AS start, s.walk, t.step, t.node FROM traced_starts s, LATERAL walk_trace(s.node, s.walk, 6, s.nodes, s.nbrs) t")


# --- streaming ------------------------------------------------------------------------------------------------------


@register("stream_static_degrees", sq.query([*sq.graph("user"), ("d", "SELECT src, count(*) AS deg FROM arcs GROUP BY 1"), ("p", "SELECT CAST(json_extract(props, '$.k') AS VARCHAR) AS event, user_id FROM events WHERE event_type = 'purchase' AND json_extract(props, '$.k') IS NOT NULL")], "SELECT event, count(*) AS arrivals, CAST(sum(coalesce(deg, 0)) AS BIGINT) AS degrees FROM p LEFT JOIN d ON d.src = p.user_id GROUP BY 1"))
def stream_static_degrees(spark, d):
    """Arrivals beside the degrees of their users, which a static table holds."""
    deg = cut(gr.symmetrize(gr.same_moment(spark, d)).groupBy(F.col("src").alias("node")).agg(F.count("*").alias("deg")))
    seen = arrivals.with_static(arrivals.occurrences_of(wl._stream(spark, d)), deg)
    return wl._run_stream(seen.groupBy("event").agg(F.count("*").alias("arrivals"), F.sum(F.coalesce("deg", F.lit(0))).alias("degrees")), "complete")


@register("stream_view_purchase", "SELECT v.user_id, count(*) AS followed FROM events v JOIN events p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase' AND p.ts >= v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR GROUP BY 1")
def stream_view_purchase(spark, d):
    """Purchases within an hour of a view, by an interval join of two streams."""
    met = wl._run_stream(arrivals.view_then_purchase(wl._stream(spark, d)), "append")
    return met.groupBy("user_id").agg(F.count("*").alias("followed"))


_SPANS = [
    ("g", "SELECT user_id, ts, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= ts - INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events"),
    ("s", "SELECT user_id, min(ts) AS b, max(ts) + INTERVAL 30 MINUTE AS e FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) GROUP BY user_id, k"),
]


@register("stream_session_edges", sq.query(_SPANS, "SELECT x.user_id AS src, y.user_id AS dst, CAST(count(*) AS DOUBLE) AS weight FROM s x JOIN s y ON x.user_id < y.user_id AND x.b < y.e AND y.b < x.e GROUP BY 1, 2"))
def stream_session_edges(spark, d):
    """Users with sessions at the same time, from streamed sessions."""
    spans = wl._run_stream(arrivals.sessions(wl._stream(spark, d)), "complete")
    return arrivals.session_edges(spans)


_USERS = [("nodes", "SELECT DISTINCT user_id AS node FROM events")]


@register(
    "stream_scores_standardized",
    sq.query(
        [
            *sq.graph("user"), *_USERS, ("occ", sq.OCC["props"]), *sq.starts(None), *sq.random_sets(3, 100, "n3"), *sq.random_sets(12, 100, "n12"),
            *sq.batch(sq.OWN[0] + " UNION ALL SELECT set_id, node FROM n3 WHERE r = 1 UNION ALL SELECT set_id, node FROM n12 WHERE r = 1", sq.OWN[1] + " UNION ALL SELECT set_id, node FROM n3 UNION ALL SELECT set_id, node FROM n12"),
            *sq.walk(16, 6), *sq.RHO, *sq.standardized(),
        ],
        "SELECT event, m, round(rho_lo, 9) AS rho_lo, round(z_lo, 6) AS z_lo, round(z_hi, 6) AS z_hi FROM scores",
    ),
)
def stream_scores_standardized(spark, d):
    """Scores kept up to date by batches, beside a background of a fixed network."""
    users = cut(tables.load(spark, d, "events", "user_id").select(F.col("user_id").alias("node")).distinct())
    adj = cut(gr.adjacency(gr.symmetrize(gr.same_moment(spark, d))))
    index = cut(px.walk_paths_local(adj, users.select(F.col("node").alias("start")), 16, 6))
    background = cut(nulls.build_background(users, [3, 12], pairs=100, adjacency=adj, walks=16, max_steps=6, local=True))
    store = f"{shared_dir(spark)}/scores-{uuid.uuid4().hex}"
    run = arrivals.rescoring_batch(index, store, 6, background=background)
    q = arrivals.occurrences_of(wl._stream(spark, d)).writeStream.foreachBatch(run).option("checkpointLocation", f"{store}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return arrivals.latest_scores(spark, store).select("event", "m", *_r("rho_lo"), *_r("z_lo", "z_hi", places=6))
