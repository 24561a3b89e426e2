"""Measures that the adjusted score is compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netcorr.operators import events as ev
from netcorr.operators import proximity as px
from netcorr.operators.components import all_component_labels
from netcorr.plans.runtime import cut, numbered


def neighbour_share(arcs: DataFrame, occ: DataFrame, mode: str = "edge_pooled") -> DataFrame:
    """(event, value): how much of the members' neighbourhoods are members.

    edge_pooled: over all arcs of members; node_mean: mean over members of their share; any_neighbour: members with one.
    """
    inside = occ.select("event", F.col("node").alias("src"))
    marked = inside.join(arcs.select("src", "dst"), "src", "left").join(occ.select("event", F.col("node").alias("dst"), F.lit(1.0).alias("hit")), ["event", "dst"], "left")
    each = marked.groupBy("event", "src").agg(F.count("dst").alias("deg"), F.coalesce(F.sum("hit"), F.lit(0.0)).alias("hits"))
    if mode == "edge_pooled":
        value = F.coalesce(F.sum("hits") / F.sum(F.when(F.col("deg") > 0, F.col("deg"))), F.lit(0.0))
    elif mode == "node_mean":
        value = F.avg(F.when(F.col("deg") > 0, F.col("hits") / F.col("deg")).otherwise(0.0))
    elif mode == "any_neighbour":
        value = F.avg(F.when(F.col("hits") > 0, 1.0).otherwise(0.0))
    else:
        raise ValueError(f"no mode {mode}")
    return each.groupBy("event").agg(value.alias("value"))


def mean_distance(arcs: DataFrame, occ: DataFrame, cap: int = 3) -> DataFrame:
    """(event, value): mean distance between members, those beyond ``cap`` steps counted as cap + 1; events of two or more.

    Only pairs within reach are made; the others follow from the event's size.
    """
    reach = px.distances(arcs, occ.select(F.col("node").alias("start")), cap).where("start <> node")
    near = reach.join(occ.select("event", F.col("node").alias("start")), "start").join(occ.select("event", "node"), ["event", "node"])
    saved = near.groupBy("event").agg(F.sum(F.lit(cap + 1) - F.col("dist")).alias("saved"))
    pairs = F.col("m") * (F.col("m") - 1)
    return ev.event_sizes(occ).where("m > 1").join(saved, "event", "left").select("event", ((F.lit(cap + 1) * pairs - F.coalesce("saved", F.lit(0))) / pairs).alias("value"))


def khop_pairs(arcs: DataFrame, occ: DataFrame, k: int = 3) -> DataFrame:
    """(event, k, pairs): unordered pairs of members at distance exactly 1, 2, ... k, zeros included."""
    reach = px.distances(arcs, occ.select(F.col("node").alias("start")), k).where("dist > 0 and start < node")
    found = reach.join(occ.select("event", F.col("node").alias("start")), "start").join(occ.select("event", "node"), ["event", "node"]).groupBy("event", F.col("dist").alias("k")).agg(F.count("*").alias("pairs"))
    grid = occ.select("event").distinct().withColumn("k", F.explode(F.sequence(F.lit(1), F.lit(k))))
    return grid.join(found, ["event", "k"], "left").select("event", "k", F.coalesce("pairs", F.lit(0)).cast("long").alias("pairs"))


def popularity_rank(occ: DataFrame) -> DataFrame:
    sizes = ev.event_sizes(occ)
    return numbered(sizes, "rank", F.desc("m"), "event").withColumn("rank", F.col("rank") + 1)


def raw_rank(rho: DataFrame) -> DataFrame:
    return numbered(rho, "rank", F.desc("rho_lo"), "event").withColumn("rank", F.col("rank") + 1)


def random_placement(nodes: DataFrame, m: int, seed: int = 42) -> DataFrame:
    """(event, node): m random nodes."""
    return ev.random_sets(nodes, m, 1, seed).select(F.concat(F.lit("random#"), F.lit(str(m))).alias("event"), "node")


def pair_association(occ: DataFrame, min_support: int = 2, max_events: int | None = None) -> DataFrame:
    """(a, b, support, confidence, lift) of pairs of events on the same nodes; edges are ignored.

    max_events: nodes with more events are left out of the pairs (their pairs grow with the square).
    """
    rows = occ.select("event", "node")
    if max_events:
        rows = rows.join(rows.groupBy("node").count().where(F.col("count") <= max_events).select("node"), "node", "left_semi")
    n = occ.select("node").distinct().count()
    sizes = ev.event_sizes(occ)
    pairs = rows.select(F.col("event").alias("a"), "node").join(rows.select(F.col("event").alias("b"), "node"), "node").where("a < b").groupBy("a", "b").agg(F.count("*").alias("support")).where(F.col("support") >= min_support)
    both = pairs.join(sizes.select(F.col("event").alias("a"), F.col("m").alias("ma")), "a").join(sizes.select(F.col("event").alias("b"), F.col("m").alias("mb")), "b")
    return both.select("a", "b", "support", (F.col("support") / F.col("ma")).alias("confidence"), (F.col("support") * F.lit(float(n)) / (F.col("ma") * F.col("mb"))).alias("lift"))


def event_communities(edges: DataFrame, occ: DataFrame) -> DataFrame:
    """(event, component, nodes, edges) of the graph among an event's members; singles are components of their own.

    Nodes of different events are told apart by a number for each (event, node).
    """
    key = cut(occ.select("event", "node").distinct().withColumn("id", F.monotonically_increasing_id()))
    a, b = key.select("event", F.col("node").alias("src"), F.col("id").alias("x")), key.select("event", F.col("node").alias("dst"), F.col("id").alias("y"))
    inside = a.join(edges.select("src", "dst"), "src").join(b, ["event", "dst"]).select(F.col("x").alias("src"), F.col("y").alias("dst"))
    label = all_component_labels(key.select(F.col("id").alias("node")), inside)
    named = label.withColumnRenamed("node", "id").join(key.withColumnRenamed("node", "member"), "id")
    count = named.groupBy("event", "component").agg(F.count("*").alias("nodes"), F.min("member").alias("first"))
    links = inside.join(label, F.col("src") == F.col("node")).groupBy("component").agg(F.count("*").alias("edges"))
    return count.join(links, "component", "left").select("event", F.col("first").alias("component"), "nodes", F.coalesce("edges", F.lit(0)).cast("long").alias("edges"))


def spearman(scores: DataFrame, a: str, b: str) -> DataFrame:
    """Rank correlation of two columns over the rows that have both; ties have their average rank.

    Only the different values and their counts are ordered.
    """
    rows = scores.select(F.col(a).alias("a"), F.col(b).alias("b")).dropna()
    for c in ("a", "b"):
        placed = numbered(rows.groupBy(c).agg(F.count("*").alias("ties")), "at", c)
        # Values are ordered; the rows before a value are summed over blocks of values, then within a block.
        block = placed.withColumn("block", F.floor(F.col("at") / 10_000))
        whole = block.groupBy("block").agg(F.sum("ties").alias("n")).withColumn("begin", F.coalesce(F.sum("n").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
        within = F.sum("ties").over(Window.partitionBy("block").orderBy("at").rowsBetween(Window.unboundedPreceding, 0))
        ranks = block.withColumn("upto", within).join(whole.select("block", "begin"), "block").select(c, (F.col("begin") + F.col("upto") - (F.col("ties") - 1) / 2).alias(f"r{c}"))
        rows = rows.join(ranks, c)
    return rows.agg(F.corr("ra", "rb").alias("spearman"))


def compare_null(background: DataFrame, n: int) -> DataFrame:
    """(m, sampled, heuristic, gap): the closed form beside the sampled mean."""
    from netcorr.operators.nulls import null_heuristic

    b = background.select("m", ((F.col("mean_lo") + F.col("mean_hi")) / 2).alias("sampled"))
    return null_heuristic(b, n).select("m", "sampled", F.col("mean_lo").alias("heuristic"), (F.col("mean_lo") - F.col("sampled")).alias("gap"))
